"""MinHash near-dedup with tensored banding.

Each document is the set of its distinct 5-word shingles (fewer words: the whole sequence). Two small collections of
half keys are computed: 12 pairs of minhashes and 8 single minhashes, 32 minhashes in all. Every pair of a half key
of the first collection with one of the second forms the key of one table, so 32 minhashes serve 96 tables of three
minhashes each; plain banding would need 288. A pair of similarity 0.75 meets in no table with a chance of 6e-5.

Documents with the same set form a class, settled by two independent hashes of the set. Class representatives that
meet in a table are linked when their full sets reach the bound:

* Rounds: every document of a bucket is tried against one document of it, the same one as far as possible in all
  buckets; links are contracted, and only buckets that still hold several components go on. Candidates are at most as
  many as bucket rows.
* Rest: the documents left in such buckets are mostly false candidates. Their shingles are counted exactly. Of two
  sets that reach the bound, the first common shingle (in one order of all shingles, those that only one component
  holds first, then rare ones) stands among the first seventh of the smaller set and the first quarter of the larger
  one. Documents whose first shingles meet no other component are settled, the others are counted again among
  themselves. Pairs are then admitted by place, size and by bitmaps of both sets, all of which are exact bounds, so
  that nearly all that leaves the join is a link; no link between components is lost.

Edge cases: null or empty texts, or such without words, have an empty set, are linked with nothing and kept; rows
without doc_id are linked with nothing; equal rows repeated give equal results; an empty table gives an empty result;
other columns are ignored, or kept by `stage_neardup`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, U64, free_shuffles, materialise, mix, ordered_hash, release, set_hash, slices, table, utf8, window_hashes, word_hashes

SHINGLE = 5
PAIRS, SINGLES = 12, 8
ROUNDS, PEELS = 2, 2
LANES = 16  # 64-bit columns of a set's bitmap
_SEEDS = np.random.default_rng(99).integers(1, 2**63, 2 * PAIRS + SINGLES, dtype=np.uint64) * U64(2) + U64(1)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, family: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each row, flat, and each row's first one (n + 1 entries)."""
    word, first = word_hashes(LOWER[data], offsets, family)
    hashes, bounds, _ = window_hashes(word, first, SHINGLE)
    short = np.flatnonzero((np.diff(first) > 0) & (np.diff(first) < SHINGLE))
    few = dict(zip(short.tolist(), ordered_hash(word, first, family)[short], strict=True)) if len(short) else {}
    parts, sizes = [], np.zeros(len(first), np.int64)
    for i in range(len(first) - 1):
        own = np.unique(hashes[bounds[i] : bounds[i + 1]]) if i not in few else np.array([few[i]], U64)
        parts.append(own)
        sizes[i + 1] = len(own)
    return np.concatenate(parts) if parts else np.empty(0, U64), np.cumsum(sizes)


def minhashes(flat: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(minhashes x rows) of the rows with a set; rows without one hold the largest value."""
    out = np.full((len(_SEEDS), len(bounds) - 1), ~U64(0))
    some = np.flatnonzero(np.diff(bounds))
    if len(some):
        for k, seed in enumerate(_SEEDS):
            h = (flat ^ seed) * seed
            out[k, some] = np.minimum.reduceat(h ^ (h >> U64(29)), bounds[:-1][some])
    return out


def profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, n, h1, h2, pairs, singles): the set's size, its two hashes (one of each family), the half keys."""
    for batch in batches:
        data, offsets = utf8(batch.column(1))
        for a, b in slices(offsets):
            part, cut = data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
            flat, bounds = shingle_sets(part, cut)
            m = minhashes(flat, bounds)
            pairs = mix(m[0 : 2 * PAIRS : 2] + mix(m[1 : 2 * PAIRS : 2]) * U64(3) + np.arange(PAIRS, dtype=np.uint64)[:, None])
            singles = mix(m[2 * PAIRS :] + np.arange(100, 100 + SINGLES, dtype=np.uint64)[:, None])
            whole = [set_hash(flat, bounds), set_hash(*shingle_sets(part, cut, 1), 1)]
            lists = [pa.FixedSizeListArray.from_arrays(pa.array(x.T.reshape(-1).view(np.int64)), len(x)).cast(pa.list_(pa.int64())) for x in (pairs, singles)]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a).cast(pa.int64()), pa.array(np.diff(bounds)), *(pa.array(w.view(np.int64)) for w in whole), *lists], names=["doc_id", "n", "h1", "h2", "pairs", "singles"])


def bitmaps(flat: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(LANES x rows): for each row, one bit for each of 64 * LANES bins, set where an odd number of shingles falls."""
    rows, bits = len(bounds) - 1, 64 * LANES
    bins = (mix(flat.copy()) % U64(bits)).astype(np.int64) + np.repeat(np.arange(rows), np.diff(bounds)) * bits
    odd = (np.bincount(bins, minlength=rows * bits) & 1).astype(np.uint8)
    return np.packbits(odd.reshape(rows, LANES, 64), axis=2).view(np.int64).reshape(rows, LANES).T


def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc, n, shingles, b0, b1, ...): full sets by the second family, which the table keys do not use, and bitmaps."""
    for batch in batches:
        data, offsets = utf8(batch.column(1))
        for a, b in slices(offsets):
            flat, bounds = shingle_sets(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], 1)
            parts = [bitmaps(flat[bounds[i] : bounds[j]], bounds[i : j + 1] - bounds[i]) for i, j in slices(np.arange(b - a + 1), 512)]
            lanes = np.concatenate(parts, 1)
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a).cast(pa.int64()), pa.array(np.diff(bounds)), pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(flat.view(np.int64))), *(pa.array(x) for x in lanes)], names=["doc", "n", "shingles", *_LANES])


_LANES = [f"b{i}" for i in range(LANES)]
_SETS = ", ".join(["doc long", "n long", "shingles array<long>", *(f"{b} long" for b in _LANES)])


def buckets(heads: DataFrame) -> DataFrame:
    """(key, doc, n) of every table bucket with two documents or more, from (doc, n, pairs, singles)."""
    half = heads.select("doc", F.explode("pairs").alias("pair"))
    shared = half.groupBy("pair").agg(F.count("*").alias("m")).where("m > 1").select("pair")
    alive = half.join(shared, "pair").groupBy("doc").agg(F.collect_list("pair").alias("alive"))
    keyed = heads.select("doc", "n", "singles").join(alive, "doc")
    keyed = keyed.select("doc", "n", "singles", F.explode("alive").alias("pair")).select("doc", "n", "pair", F.explode("singles").alias("single"))
    keyed = materialise(keyed.select(F.xxhash64("pair", "single").alias("key"), "doc", "n"), "neardup-keys")
    full = keyed.groupBy("key").agg(F.count("*").alias("m")).where("m > 1").select("key")
    out = materialise(keyed.join(full, "key"), "neardup-buckets")
    release(keyed)
    return out


def fits(a: str, b: str) -> Column:
    """Set sizes that can reach the bound at all."""
    return 100 * F.least(a, b) >= 75 * F.greatest(a, b)


def verified(pairs: DataFrame, full: DataFrame) -> DataFrame:
    """The pairs (u, v) whose full sets reach the bound."""
    a = full.select(F.col("doc").alias("u"), F.col("shingles").alias("su"))
    b = full.select(F.col("doc").alias("v"), F.col("shingles").alias("sv"))
    both = pairs.select("u", "v").join(a, "u").join(b, "v")
    inter = F.size(F.array_intersect("su", "sv"))
    sized = both.select("u", "v", inter.alias("i"), (F.size("su") + F.size("sv")).alias("s"))
    return sized.where("100 * i >= 75 * (s - i)").select("u", "v")


def contract(comp: DataFrame, links: DataFrame) -> DataFrame:
    """Components (doc, comp) after joining those of each link: every component points at its least neighbour, pointers are followed, until no link joins two."""
    edges = links.join(comp.select(F.col("doc").alias("u"), F.col("comp").alias("a")), "u").join(comp.select(F.col("doc").alias("v"), F.col("comp").alias("b")), "v")
    edges = materialise(edges.where("a <> b").select("a", "b").distinct(), "neardup-edges")
    while not edges.isEmpty():
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        to = both.groupBy("a").agg(F.least("a", F.min("b")).alias("m"))
        step = to.select(F.col("a").alias("x"), F.col("m").alias("y"))
        to = materialise(to.join(step, F.col("m") == F.col("x"), "left").select("a", F.coalesce("y", "m").alias("m")), "neardup-to")
        moved = materialise(comp.join(to, F.col("comp") == F.col("a"), "left").select("doc", F.coalesce("m", "comp").alias("comp")), "neardup-comp")
        left = edges.join(to.select("a", F.col("m").alias("x")), "a").join(to.select(F.col("a").alias("b"), F.col("m").alias("y")), "b")
        left = materialise(left.where("x <> y").select(F.col("x").alias("a"), F.col("y").alias("b")).distinct(), "neardup-edges")
        for done in (edges, to, comp):
            release(done)
        comp, edges = moved, left
    release(edges)
    return comp


def star(rows: DataFrame, comp: DataFrame, salt: int) -> DataFrame:
    """Distinct pairs (u, v): each document with one of its bucket's that stands in another component."""
    open_ = rows.join(comp, "doc")
    pivot = open_.groupBy("key").agg(F.min(F.struct(F.xxhash64("doc", F.lit(salt)).alias("h"), "doc", "n", "comp")).alias("p"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("key", "p")
    near = open_.join(pivot, "key").where((F.col("comp") != F.col("p.comp")) & fits("n", "p.n"))
    return near.select(F.least("doc", "p.doc").alias("u"), F.greatest("doc", "p.doc").alias("v")).distinct()


def unsettled(rows: DataFrame, comp: DataFrame) -> DataFrame:
    """(doc, comp) of the documents in buckets of several components."""
    open_ = rows.join(comp, "doc")
    mixed = open_.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("key")
    return open_.join(mixed, "key", "left_semi").select("doc", "comp").distinct()


def postings(some: DataFrame, full: DataFrame) -> DataFrame:
    """(key, place, doc, n, comp): the first shingles, up to a quarter of the set, that more than one component holds."""
    flat = full.select("doc", "n", "shingles").join(some, "doc").select("doc", "n", "comp", F.explode("shingles").alias("key"))
    stats = flat.groupBy("key").agg(F.count("*").alias("df"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("key", "df")
    ranked = flat.join(stats, "key").groupBy("doc", "n", "comp").agg(F.sort_array(F.collect_set(F.struct("df", "key"))).alias("ranked"))
    alone = F.col("n") - F.size("ranked")  # shingles of one component stand before all others
    first = F.slice("ranked", 1, F.greatest(F.lit(0), F.floor(F.col("n") / 4) + 1 - alone).cast("int"))
    return ranked.select("doc", "n", "comp", alone.alias("alone"), F.posexplode(first).alias("i", "r")).select(F.col("r.key").alias("key"), (F.col("alone") + F.col("i")).alias("place"), "doc", "n", "comp")


def admitted(posts: DataFrame, full: DataFrame) -> DataFrame:
    """Distinct pairs (u, v) of different components that size, place and bitmaps allow to reach the bound."""
    rows = posts.join(full.select("doc", *_LANES), "doc")
    left = rows.where(7 * F.col("place") <= F.col("n")).select("key", *(F.col(c).alias(f"l_{c}") for c in ("place", "doc", "n", "comp", *_LANES)))
    total = F.col("l_n") + F.col("n")
    apart = sum((F.bit_count(F.col(f"l_{b}").bitwiseXOR(F.col(b))) for b in _LANES[1:]), F.bit_count(F.col("l_b0").bitwiseXOR(F.col("b0"))))
    smaller = (F.col("l_n") < F.col("n")) | ((F.col("l_n") == F.col("n")) & (F.col("l_doc") < F.col("doc")))
    after = F.least(F.col("l_n") - F.col("l_place"), F.col("n") - F.col("place"))  # common shingles from this one on, at most
    near = left.join(rows, "key").where((F.col("l_comp") != F.col("comp")) & smaller & fits("l_n", "n") & (7 * after >= 3 * total) & (7 * apart <= total))
    return near.select(F.least("l_doc", "doc").alias("u"), F.greatest("l_doc", "doc").alias("v")).distinct()


def components(docs: DataFrame, heads: DataFrame) -> DataFrame:
    """(doc, comp) of all representatives that stand in a bucket with others."""
    spark = docs.sparkSession
    rows = buckets(heads)
    comp = materialise(rows.select("doc", F.col("doc").alias("comp")).distinct(), "neardup-comp")
    full = materialise(docs.select("doc_id", "text").join(comp.select(F.col("doc").alias("doc_id")).hint("merge"), "doc_id", "left_semi").mapInArrow(sets, _SETS), "neardup-sets")
    free_shuffles(spark)

    def link(comp: DataFrame, pairs: DataFrame) -> DataFrame:
        found = materialise(verified(pairs, full), "neardup-links")
        comp = contract(comp, found)
        release(found)
        free_shuffles(spark)
        return comp

    for k in range(ROUNDS):
        comp = link(comp, star(rows, comp, k))
    some = unsettled(rows, comp)
    posts = materialise(postings(some, full), "neardup-first")
    release(rows)
    for _ in range(PEELS):
        free_shuffles(spark)
        live = posts.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.min(F.expr("7 * place - n")).alias("least")).where("lo < hi and least <= 0").select("key")
        fewer = materialise(postings(posts.join(live, "key", "left_semi").select("doc", "comp").distinct(), full), "neardup-first")
        release(posts)
        posts = fewer
    comp = link(comp, star(posts.drop("comp", "place"), comp, ROUNDS))
    left = posts.drop("comp").join(comp, "doc")
    comp = link(comp, admitted(left, full))
    release(posts)
    release(full)
    return comp


def group(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every document."""
    rows = materialise(docs.select("doc_id", "text").mapInArrow(profile, "doc_id long, n long, h1 long, h2 long, pairs array<long>, singles array<long>"), "neardup-profile")
    some = rows.where("n > 0 and doc_id is not null")
    least = some.groupBy("h1", "h2", "n").agg(F.min("doc_id").alias("rep"))
    classed = materialise(some.join(least, ["h1", "h2", "n"]).select("doc_id", "n", "rep", F.when(F.col("doc_id") == F.col("rep"), F.col("pairs")).alias("pairs"), F.when(F.col("doc_id") == F.col("rep"), F.col("singles")).alias("singles")), "neardup-classes")
    heads = classed.where("doc_id = rep").dropDuplicates(["doc_id"]).select(F.col("doc_id").alias("doc"), "n", "pairs", "singles")
    comp = components(docs, heads)
    joined = classed.select("doc_id", "n", "rep").join(comp.where("comp <> doc").withColumnRenamed("doc", "rep"), "rep", "left")
    linked = joined.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("comp", "rep").alias("component_id"))
    alone = rows.where("n = 0 or doc_id is null").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def op3_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return group(table(spark, sf_dir, "documents"))


def stage_neardup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, the one with the least doc_id."""
    gone = group(docs).where("not kept").select("doc_id").distinct()
    return docs.join(gone.hint("merge"), "doc_id", "left_anti").select(*docs.columns)


ORACLE = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w
  FROM documents
), sets AS (
  SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS s
  FROM words
), sized AS (SELECT doc_id, s, len(s) AS n FROM sets),
flat AS (SELECT doc_id, n, unnest(s) AS g FROM sized),
pairs AS (
  SELECT a.doc_id AS u, b.doc_id AS v FROM flat a JOIN flat b ON a.g = b.g AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 75 * (any_value(a.n) + any_value(b.n) - count(*))
), links AS (SELECT u, v FROM pairs UNION ALL SELECT v, u FROM pairs),
reach AS (
  SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT reach.a, links.v FROM reach JOIN links ON reach.b = links.u
), least AS (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a)
SELECT doc_id, CAST(n AS BIGINT) AS n_shingles, component_id, doc_id = component_id AS kept FROM sized JOIN least USING (doc_id)
"""
