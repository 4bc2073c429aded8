"""Quality rules: counts by rule, and the divergence of each document from its language's reference, DataFrame functions only.

A document's histogram of character classes and its histogram of common words are compared with the same histograms
of each language, summed over all documents of that language in the corpus, by Jensen-Shannon distance (base 2, 0 to
1). A document passes if a language with a word list, or its own language whichever that is, is near enough in both.
Documents of fewer than `MIN_DIVERGENCE_WORDS` words are too short to judge by divergence and pass on the base rules
alone.

Texts are read once: the counts are written to the scratch folder, and references and verdicts come from there. The
references of languages without a word list stay in a table that documents meet by their language.

Edge cases: a null text has no words and fails the base rules; a document that has no reference to be held against
doesn't fail by divergence; a null language is in no reference, and such documents are held against the listed
languages alone; equal rows repeated give equal results; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, table

# Frequent function words by language.
COMMON = {
    "en": "the of and to a in is that it for was on with as be by".split(),
    "de": "der die und in den von zu das mit sich des für auf im ist nicht".split(),
    "fr": "de la le et les en des un du une que est pour qui dans par".split(),
    "es": "de la que el en y los se del las un por con no una su".split(),
}
WORDS = sorted({w for ws in COMMON.values() for w in ws})
CLASSES = ("[^a-z]+", "[^A-Z]+", "[^0-9]+", r"[^\x20\x09-\x0D]+", r"[^.,;:!?'\"()-]+", r"[\x00-\x7F]+")  # what is taken away
MIN_WORDS, MAX_REPEATED = 10, 20  # base rules: fewest words, largest percentage of repeated words
MIN_DIVERGENCE_WORDS, MAX_CLASS, MAX_COMMON = 50, 0.28, 0.40
MOST, SALTS = 4096, 64  # references of a broadcast, about 600 bytes each; tasks that one language is dealt to beyond that
_SPACE = r"[\x20\x09-\x0D]+"


def let(value: Column, body) -> Column:
    """body(value), with value computed once."""
    return F.transform(F.array(value), lambda x: body(x))[0]


def covered(starts: Column, width: int) -> Column:
    """Positions covered by windows of `width` that begin at the sorted starts."""
    zero = F.struct(F.lit(0).alias("upto"), F.lit(0).cast("long").alias("n"))

    def add(acc: Column, p: Column) -> Column:
        return F.struct((p + width).alias("upto"), (acc["n"] + p + width - F.greatest(p, acc["upto"])).alias("n"))

    return F.aggregate(starts, zero, add, lambda acc: acc["n"])


def repeated_words(words: Column, width: int = 5) -> Column:
    """Words that lie in a window of `width` words that the text holds twice or more."""
    zero = F.lit(0).cast("long")

    def windows(h: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.size(h) - width), lambda i: F.xxhash64(*(h[i + k] for k in range(width))))

    def twice(g: Column) -> Column:
        order = F.sort_array(F.transform(g, lambda x, i: F.struct(x.alias("h"), i.alias("p"))))

        def starts(s: Column) -> Column:
            same = F.filter(s, lambda x, i: F.coalesce(F.get(s, i - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(s, i + 1)["h"] == x["h"], F.lit(False)))
            return F.sort_array(F.transform(same, lambda x: x["p"]))

        return covered(let(order, starts), width)

    def count(g: Column) -> Column:
        return F.when(F.size(F.array_distinct(g)) == F.size(g), zero).otherwise(twice(g))

    return F.when(F.size(words) <= width, zero).otherwise(let(let(F.transform(words, lambda w: F.xxhash64(w)), windows), count))


def common_words(words: Column) -> Column:
    """Occurrences of each word of WORDS, ASCII and other letters in either case."""
    found = F.filter(words, lambda w: F.lower(w).isin(WORDS))
    line = F.concat(F.lit(" "), F.lower(F.array_join(found, "  ")), F.lit(" "))  # two blanks between words: no match shares one

    def counts(s: Column) -> Column:
        return F.array(*(F.floor((F.length(s) - F.length(F.replace(s, F.lit(f" {w} "), F.lit("")))) / (len(w) + 2)).cast("long") for w in WORDS))

    return let(line, counts)


def features(docs: DataFrame) -> DataFrame:
    """doc_id, lang, the base counts, character classes and common words of every document."""
    text = F.coalesce("text", F.lit(""))
    by_word = let(
        F.array_remove(F.split(text, _SPACE), ""),
        lambda w: F.struct(F.size(w).cast("long").alias("n_words"), F.length(F.array_join(w, "")).cast("long").alias("word_chars"), repeated_words(w).alias("n_repeat_words"), common_words(w).alias("common")),
    )
    lines = let(F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")), lambda x: F.size(x) - F.size(F.array_distinct(x)))
    classes = F.array(*(F.length(F.regexp_replace(text, c, "")).cast("long") for c in CLASSES))
    out = docs.select("doc_id", "lang", by_word.alias("w"), F.length(F.regexp_replace(text, r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"), lines.cast("long").alias("n_dup_lines"), classes.alias("classes"), F.length(text).cast("long").alias("n_chars"))
    return out.select("doc_id", "lang", "w.*", "n_symbols", "n_dup_lines", F.concat("classes", F.array(F.col("n_chars") - F.aggregate("classes", F.lit(0).cast("long"), lambda a, x: a + x))).alias("classes"))


def references(counts: DataFrame) -> DataFrame:
    """(lang, c, w): for each language of the corpus the shares of character classes and of common words (last: all others)."""
    sums = [F.sum(F.col("classes")[i]).alias(f"c{i}") for i in range(len(CLASSES) + 1)] + [F.sum(F.col("common")[i]).alias(f"w{i}") for i in range(len(WORDS))]
    rows = counts.where("lang is not null").groupBy("lang").agg(F.sum("n_words").alias("n"), *sums)
    c, w = F.array(*(f"c{i}" for i in range(len(CLASSES) + 1))), F.array(*(f"w{i}" for i in range(len(WORDS))))
    zero = F.lit(0).cast("long")
    rows = rows.select("lang", "n", c.alias("c"), w.alias("w"), F.aggregate(c, zero, lambda a, x: a + x).alias("t"), F.aggregate(w, zero, lambda a, x: a + x).alias("u")).where("n > 0 and t > 0")
    return rows.select("lang", F.transform("c", lambda x: x / F.col("t")).alias("c"), F.transform(F.concat("w", F.array(F.col("n") - F.col("u"))), lambda x: x / F.col("n")).alias("w"))


def js_distance(p: Column, q: list[float] | Column) -> Column:
    """Jensen-Shannon distance of two histograms of shares."""
    zero = F.lit(0.0)

    def part(x: Column, m: Column) -> Column:
        return F.when(x > 0, x * F.log2(x / m)).otherwise(zero)

    other = q if isinstance(q, Column) else F.array(*map(F.lit, q))
    terms = F.zip_with(p, other, lambda x, y: part(x, (x + y) / 2) + part(y, (x + y) / 2))
    return F.sqrt(F.greatest(zero, F.aggregate(terms, zero, lambda a, x: a + x) / 2))


def shares(counts: DataFrame) -> DataFrame:
    """Adds p and q: a document's shares of character classes and of common words (last: all others)."""
    zero = F.lit(0).cast("long")
    total = F.greatest(F.aggregate("classes", zero, lambda a, x: a + x), F.lit(1))
    rest = F.col("n_words") - F.aggregate("common", zero, lambda a, x: a + x)
    p = counts.withColumn("_t", total).withColumn("p", F.transform("classes", lambda x: x / F.col("_t")))
    return p.withColumn("q", F.transform(F.concat("common", F.array(rest)), lambda x: x / F.greatest(F.col("n_words"), F.lit(1)))).drop("_t")


def near(c: list[float] | Column, w: list[float] | Column) -> Column:
    return (js_distance(F.col("p"), c) <= MAX_CLASS) & (js_distance(F.col("q"), w) <= MAX_COMMON)


def met(rows: DataFrame, own: DataFrame) -> DataFrame:
    """Rows with the reference of their language: broadcast up to MOST languages, beyond that joined with each language dealt to SALTS tasks."""
    if own.limit(MOST + 1).count() <= MOST:
        return rows.join(F.broadcast(own), "lang", "left")
    dealt = own.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("_salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")).join(dealt, ["lang", "_salt"], "left")


def judge(docs: DataFrame) -> DataFrame:
    """Base counts, base verdict and final verdict of every document."""
    counts = materialise(features(docs), "rules-features")
    refs = references(counts)
    listed = refs.where(F.col("lang").isin(list(COMMON))).orderBy("lang").collect()  # a row for each language of the list
    own = materialise(refs.where(~F.col("lang").isin(list(COMMON))), "rules-references").withColumnsRenamed({"c": "own_c", "w": "own_w"})
    base = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEATED * F.col("n_words"))
    rows = met(shares(counts), own)
    fits = [F.col("n_words") < MIN_DIVERGENCE_WORDS, F.col("own_c").isNotNull() & near(F.col("own_c"), F.col("own_w")), *(near(list(r.c), list(r.w)) for r in listed)]
    if not listed:
        fits.append(F.col("own_c").isNull())
    passed = reduce(lambda x, y: x | y, fits)
    return rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), (~base & passed).alias("kept"))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "documents"))


def _sql() -> str:
    words = ", ".join("'" + w + "'" for w in WORDS)
    langs = ", ".join("'" + k + "'" for k in COMMON)
    classes = ", ".join("length(regexp_replace(t, '" + c.replace("'", "''") + "', '', 'g'))" for c in CLASSES)

    def term(x: str) -> str:
        return f"CASE WHEN {x} > 0 THEN {x} * log2({x} / ((p + q) / 2)) ELSE 0 END"

    return f"""
WITH d AS (
  SELECT doc_id, lang, coalesce(text, '') AS t, list_filter(regexp_split_to_array(coalesce(text, ''), '{_SPACE}'), lambda x: x <> '') AS w FROM documents
), counted AS (
  SELECT doc_id, lang, w, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g')) AS n_symbols,
    len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]'))) - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')))) AS n_dup_lines,
    length(t) AS n_chars, [{classes}] AS c FROM d
), grams AS (
  SELECT doc_id, i, array_to_string(w[i:i + 4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM d)
), twice AS (SELECT doc_id, g FROM grams GROUP BY doc_id, g HAVING count(*) > 1),
rep AS (SELECT doc_id, count(*) AS n_repeat FROM (SELECT DISTINCT doc_id, unnest(range(i, i + 5)) AS p FROM grams JOIN twice USING (doc_id, g)) GROUP BY doc_id),
cls AS (
  SELECT doc_id, lang, 'c' AS kind, unnest(range(0, {len(CLASSES) + 1})) AS k, unnest(list_append(c, n_chars - list_sum(c))) AS x, n_chars AS total FROM counted
), word AS (SELECT doc_id, lang, n_words, lower(unnest(w)) AS v FROM counted),
found AS (SELECT doc_id, v, count(*) AS x FROM word WHERE v IN ({words}) GROUP BY doc_id, v),
com AS (
  SELECT doc_id, lang, n_words, v, coalesce(x, 0) AS x FROM counted CROSS JOIN (SELECT unnest([{words}]) AS v) LEFT JOIN found USING (doc_id, v)
), hist AS (
  SELECT doc_id, lang, kind, CAST(k AS VARCHAR) AS k, x, total FROM cls
  UNION ALL SELECT doc_id, lang, 'w', v, x, n_words FROM com
  UNION ALL SELECT doc_id, lang, 'w', '', n_words - sum(x), n_words FROM com GROUP BY doc_id, lang, n_words
), ref AS (
  SELECT lang AS ref, kind, k, sum(x) / (SELECT sum(total) FROM (SELECT DISTINCT doc_id, total FROM hist h2 WHERE h2.lang = h.lang AND h2.kind = h.kind)) AS q
  FROM hist h WHERE lang IS NOT NULL GROUP BY lang, kind, k
), js AS (
  SELECT doc_id, ref, kind, sqrt(greatest(0, sum({term('p')} + {term('q')}) / 2)) AS js
  FROM (SELECT doc_id, lang, kind, k, x / greatest(total, 1) AS p FROM hist) JOIN ref USING (kind, k) WHERE ref IN ({langs}) OR ref = lang GROUP BY doc_id, ref, kind
), fit AS (
  SELECT doc_id, bool_or(ok) AS ok FROM (
    SELECT doc_id, ref, bool_and(CASE kind WHEN 'c' THEN js <= {MAX_CLASS} ELSE js <= {MAX_COMMON} END) AS ok FROM js GROUP BY doc_id, ref
  ) GROUP BY doc_id
)
SELECT doc_id, n_words, word_chars, n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines, coalesce(n_repeat, 0) AS n_repeat_words,
  n_words < {MIN_WORDS} OR 100 * coalesce(n_repeat, 0) > {MAX_REPEATED} * n_words AS base_failed,
  NOT (n_words < {MIN_WORDS} OR 100 * coalesce(n_repeat, 0) > {MAX_REPEATED} * n_words) AND (n_words < {MIN_DIVERGENCE_WORDS} OR coalesce(ok, true)) AS kept
FROM counted LEFT JOIN rep USING (doc_id) LEFT JOIN fit USING (doc_id)
"""


ORACLE = _sql()
