"""Benchmark decontamination with a distributed positional inverted index, in DataFrame functions only.

The index holds postings (term, doc_id, pos) of the training texts, for the terms that benchmark windows ask for first.
Terms are counted over all training texts; each window's terms are ordered from the rarest on, and a window with a term
that never occurs is dropped. The posting lists of the two rarest terms, each less the term's offset in the window, are
intersected; what is left are possible starts, and only in their documents are the lists of the other terms made and
intersected in the same way. That gives exact phrase matches. `proximity` meets the lists of an item's two rarest terms
within a distance instead.

No term, posting or document comes to the driver. Tables of benchmark terms and of possible documents are broadcast
only where a count has shown at most `BROADCAST_ROWS` rows, and shuffled beyond that; results are the same.

Edge cases: null texts have no words; an item without words has no window; items that repeat a window count each;
an empty benchmark leaves every document clean; a row without doc_id counts as clean; equal rows repeated give equal
results (doc_id is taken to be unique otherwise); an empty table gives an empty result; other columns are ignored, or
kept by `stage_decontamination`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_shuffles, materialise, release, table

WIDTH, NEAR = 10, 5
BROADCAST_ROWS = 50_000
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_SPLIT = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def tokens(text: str) -> Column:
    return F.array_remove(F.split(F.translate(F.coalesce(text, F.lit("")), _UPPER, _UPPER.lower()), _SPLIT), "")


def small(df: DataFrame) -> DataFrame:
    """Broadcast after a count of its rows, if they are few enough."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def windows(bench: DataFrame) -> DataFrame:
    """(phrase, item_id, terms) of every window of every item."""
    items = bench.select("item_id", tokens("text").alias("w")).where(F.size("w") > 0)
    starts = F.explode(F.sequence(F.lit(1), F.greatest(F.size("w") - WIDTH + 1, F.lit(1))))
    cut = items.select("item_id", "w", starts.alias("i")).select("item_id", F.slice("w", F.col("i"), WIDTH).alias("terms"))
    return cut.select(F.concat_ws(" ", "terms").alias("phrase"), "item_id", "terms").distinct()


def postings(docs: DataFrame, terms: DataFrame | None = None) -> DataFrame:
    """(term, doc_id, pos) of the training texts, of all terms or of those given."""
    flat = docs.where("doc_id is not null").select("doc_id", F.posexplode(tokens("text")).alias("pos", "term"))
    return flat if terms is None else flat.join(small(terms), "term", "left_semi")


def frequencies(docs: DataFrame, terms: DataFrame) -> DataFrame:
    """(term, n): occurrences in all training texts of those of the terms that occur."""
    return postings(docs, terms).groupBy("term").agg(F.count("*").alias("n"))


def ranked(lists: DataFrame, key: str, counts: DataFrame) -> DataFrame:
    """(key, order): the terms of each window or item that occur, from the rarest on, ties by term: (n, term, offset)."""
    return lists.join(counts, "term").groupBy(key).agg(F.sort_array(F.collect_list(F.struct("n", "term", "offset"))).alias("order"))


class Index:
    """Windows and items of a benchmark in order of rarity, and the stored postings that they ask for first."""

    def __init__(self, docs: DataFrame, bench: DataFrame, near: bool):
        self.docs = docs
        self.windows = materialise(windows(bench), "contamination-windows")
        phrases = self.windows.select("phrase", "terms").distinct()
        spread = phrases.select("phrase", F.posexplode("terms").alias("offset", "term"))
        terms = materialise(spread.select("term").distinct(), "contamination-terms")
        self.counts = materialise(frequencies(docs, terms), "contamination-counts")
        release(terms)
        whole = ranked(spread, "phrase", self.counts).join(phrases.select("phrase", F.size("terms").alias("k")), "phrase").where(F.size("order") == F.col("k"))
        self.phrases = materialise(whole.select("phrase", "order", "k"), "contamination-phrases")
        first = self.phrases.select(F.explode(F.slice(F.col("order.term"), 1, 2)).alias("term"))
        self.items = None
        if near:
            known = bench.select("item_id", F.explode(F.array_distinct(tokens("text"))).alias("term")).distinct().withColumn("offset", F.lit(0))
            two = ranked(known, "item_id", self.counts).where("size(order) > 1").select("item_id", F.col("order")[0]["term"].alias("a"), F.col("order")[1]["term"].alias("b"))
            self.items = materialise(two, "contamination-pairs")
            first = first.unionByName(self.items.select(F.explode(F.array("a", "b")).alias("term")))
        self.postings = materialise(postings(docs, first.distinct()), "contamination-index")

    def release(self) -> None:
        for done in (self.windows, self.counts, self.phrases, self.postings, *([] if self.items is None else [self.items])):
            release(done)

    def exact(self) -> DataFrame:
        """(phrase, doc_id, start, end) of every place where all terms of a window stand at their offsets."""
        one, two = F.col("order")[0], F.get("order", F.lit(1))
        asked = self.phrases.select("phrase", "k", one["term"].alias("term"), one["offset"].alias("offset"), two["term"].alias("term2"), two["offset"].alias("offset2"))
        start = (F.col("pos") - F.col("offset")).alias("start")
        rarest = self.postings.join(small(asked), "term").select("phrase", "k", "doc_id", start, "term2", "offset2").where("start >= 0")
        single = rarest.where("k = 1").select("phrase", "k", "doc_id", "start")
        next_ = self.postings.select(F.col("term").alias("term2"), "doc_id", "pos")
        both = rarest.where("k > 1").withColumn("pos", F.col("start") + F.col("offset2")).join(next_, ["doc_id", "pos", "term2"])
        found = materialise(single.unionByName(both.select("phrase", "k", "doc_id", "start")).distinct(), "contamination-starts")
        other = self.phrases.select("phrase", F.explode(F.slice("order", 3, WIDTH)).alias("t"))
        wanted = found.where("k > 2").join(small(other), "phrase").select("phrase", "k", "doc_id", "start", F.col("t.term").alias("term"), (F.col("start") + F.col("t.offset")).alias("pos"))
        lists = postings(self.docs.join(small(found.where("k > 2").select("doc_id").distinct()), "doc_id", "left_semi"))
        met = wanted.join(lists, ["doc_id", "pos", "term"]).groupBy("phrase", "k", "doc_id", "start").agg(F.size(F.collect_set("pos")).alias("met")).where("met = k - 2")
        every = found.where("k <= 2").unionByName(met.select("phrase", "k", "doc_id", "start"))
        out = materialise(every.select("phrase", "doc_id", F.col("start").cast("long").alias("start"), (F.col("start") + F.col("k")).cast("long").alias("end")), "contamination-hits")
        release(found)
        return out

    def near(self, distance: int) -> DataFrame:
        """(item_id, doc_id, pos, gap): the nearest place where an item's two rarest terms lie within `distance` words."""
        index = self.postings.withColumn("cell", F.floor(F.col("pos") / distance))
        left = index.join(small(self.items), F.col("term") == F.col("a")).select("item_id", "doc_id", F.col("b").alias("term"), "pos", F.explode(F.array(F.col("cell") - 1, "cell", F.col("cell") + 1)).alias("cell"))
        both = left.join(index.select("term", "doc_id", "cell", F.col("pos").alias("other")), ["doc_id", "term", "cell"]).withColumn("gap", F.abs(F.col("pos") - F.col("other"))).where(F.col("gap") <= distance)
        return both.groupBy("item_id", "doc_id").agg(F.min(F.struct("gap", "pos")).alias("m")).select("item_id", "doc_id", "m.pos", "m.gap")


def covered(spans: Column) -> Column:
    """Positions in the union of (start, end) spans."""
    zero = F.struct(F.lit(0).cast("long").alias("upto"), F.lit(0).cast("long").alias("n"))

    def add(acc: Column, x: Column) -> Column:
        more = F.greatest(F.lit(0).cast("long"), x["end"] - F.greatest(x["start"], acc["upto"]))
        return F.struct(F.greatest(acc["upto"], x["end"]).alias("upto"), (acc["n"] + more).alias("n"))

    return F.aggregate(F.array_sort(spans), zero, add, lambda acc: acc["n"])


def measure(docs: DataFrame, bench: DataFrame, distance: int = 0) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated of every document; with a distance also n_near, the items that come near."""
    index = Index(docs, bench, bool(distance))
    found = index.exact()
    spans = found.groupBy("doc_id").agg(covered(F.collect_set(F.struct("start", "end"))).alias("n_hit"))
    items = found.select("doc_id", "phrase").distinct().join(small(index.windows.select("phrase", "item_id")), "phrase").select("doc_id", F.col("item_id").cast("string").alias("item")).where("item is not null").distinct()
    items = items.groupBy("doc_id").agg(F.count("*").alias("n_items"), F.concat_ws(",", F.array_sort(F.collect_set("item"))).alias("items"))
    per_doc = spans.join(items, "doc_id", "left")
    if distance:
        per_doc = per_doc.join(index.near(distance).groupBy("doc_id").agg(F.count("*").alias("n_near")), "doc_id", "full")
    per_doc = materialise(per_doc, "contamination-documents")
    index.release()
    release(found)
    free_shuffles(docs.sparkSession)
    zero = F.lit(0).cast("long")
    out = docs.select("doc_id", F.size(tokens("text")).cast("long").alias("n_words")).join(per_doc, "doc_id", "left")
    more = [F.coalesce("n_near", zero).alias("n_near")] if distance else []
    return out.select("doc_id", "n_words", F.coalesce("n_hit", zero).alias("n_hit"), F.coalesce("n_items", zero).alias("n_items"), F.sha2(F.coalesce("items", F.lit("")), 256).alias("items_sha256"), (F.coalesce("n_hit", zero) > 0).alias("contaminated"), *more)


def proximity(docs: DataFrame, bench: DataFrame, distance: int = NEAR) -> DataFrame:
    """(item_id, doc_id, pos, gap): the nearest place where an item's two rarest terms of the corpus lie within `distance` words."""
    return Index(docs, bench, True).near(distance)


def op6_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), NEAR)


def stage_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark window go."""
    dirty = measure(docs, table(spark, sf_dir, "benchmark")).where("contaminated").select("doc_id").distinct()
    return docs.join(dirty.hint("merge"), "doc_id", "left_anti").select(*docs.columns)


ORACLE = r"""
WITH dw AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM documents
), bw AS (
  SELECT item_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM benchmark
), bwin AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[i:i + 9], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM bw WHERE len(w) > 0)
), dpos AS (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS i FROM dw),
occ AS (
  SELECT doc_id, i, k, item_id FROM (
    SELECT doc_id, i, k, array_to_string(w[i:i + k - 1], ' ') AS g FROM dpos, (SELECT DISTINCT k FROM bwin) WHERE i + k - 1 <= len(w)
  ) JOIN bwin USING (k, g)
), hit AS (SELECT doc_id, count(*) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(i, i + k)) AS p FROM occ) GROUP BY doc_id),
its AS (
  SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM occ) GROUP BY doc_id
), dtok AS (SELECT doc_id, i, w[i] AS v FROM dpos),
freq AS (SELECT v, count(*) AS n FROM dtok GROUP BY v),
two AS (
  SELECT item_id, min(v) FILTER (r = 1) AS a, min(v) FILTER (r = 2) AS b FROM (
    SELECT item_id, v, row_number() OVER (PARTITION BY item_id ORDER BY n, v) AS r FROM (SELECT DISTINCT item_id, unnest(w) AS v FROM bw) JOIN freq USING (v)
  ) GROUP BY item_id HAVING count(*) > 1
), near AS (
  SELECT x.doc_id, count(DISTINCT item_id) AS n_near FROM two JOIN dtok x ON x.v = a JOIN dtok y ON y.v = b AND y.doc_id = x.doc_id AND abs(x.i - y.i) <= 5 GROUP BY x.doc_id
)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated, coalesce(n_near, 0) AS n_near
FROM dw LEFT JOIN hit USING (doc_id) LEFT JOIN its USING (doc_id) LEFT JOIN near USING (doc_id)
"""
