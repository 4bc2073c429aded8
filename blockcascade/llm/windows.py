"""Substring dedup: Rabin-Karp hashes of every 50-word window, counted in Spark, merged into removal intervals.

A word goes when it lies in a window whose words also start in a document with a smaller doc_id. Windows are judged
on the input. To keep the shuffle small without missing a window:

* Copies (equal word sequences) are settled by a hash of the whole sequence.
* Each window is filed under the least hash of its 8-word grams; equal windows have equal grams. Neighbouring windows
  with the same gram form one run, filed as (gram, hash of the run's words). A run that also stands in an earlier
  document goes as a whole. Only grams whose runs differ between documents are opened into single windows, one
  representative for each distinct run, and these windows are counted by (gram, window hash).

Edge cases: null and empty texts have no words; doc_id is taken to be unique (equal rows repeated give equal
results); a row without doc_id removes nothing and keeps all its words; an empty table gives an empty result; other
columns are ignored, or kept by `remove`.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, free_shuffles, materialise, mix, ordered_hash, prefix_hash, ragged, release, sequence_hash, slices, span_bytes_hashes, spans_hash, table, utf8, window_hashes, word_hashes, words

WIDTH, GRAM = 50, 8
_OTHER = 0xC2B2AE3D27D4EB4F  # base of the second hash


def sliding_argmin(h: np.ndarray, width: int) -> np.ndarray:
    """Position of the least value in every run of `width` values (the first one of equals)."""
    n = len(h) - width + 1
    at = np.arange(len(h))
    best, span = h.copy(), 1
    while span < width:  # spans double; the last step overlaps
        step = min(span, width - span)
        left, right = best[: len(best) - step], best[step:]
        take = right < left
        at = np.where(take, at[step:], at[: len(at) - step])
        best = np.where(take, right, left)
        span += step
    return at[:n]


def runs(word: np.ndarray, second: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, ...]:
    """Runs of windows with the same least gram: (row, gram hash, run hash, first window, number of windows), words of the row.

    Grams are hashed from one family of word hashes and runs from the other, so that (gram, run) holds both.
    """
    if len(word) < WIDTH:
        e = np.empty(0, np.int64)
        return e, e.astype(U64), e.astype(U64), e, e
    # grams and windows over the flat sequence; those that cross rows are left out below
    prefix = prefix_hash(word, _OTHER)
    flat = np.arange(len(word) - GRAM + 1)
    gram = spans_hash(prefix, flat, flat + GRAM, _OTHER)
    least = sliding_argmin(gram, WIDTH - GRAM + 1)
    counts = np.maximum(np.diff(first) - WIDTH + 1, 0)
    row = np.repeat(np.arange(len(counts)), counts)
    window = ragged(first[:-1], counts)
    at = least[window]
    new = np.ones(len(window), bool)
    new[1:] = (at[1:] != at[:-1]) | (row[1:] != row[:-1])
    head = np.flatnonzero(new)
    size = np.diff(np.append(head, len(window)))
    start = window[head]
    return row[head], gram[at[head]], mix(sequence_hash(second, start, start + size + WIDTH - 1) ^ size.astype(U64)), start - first[row[head]], size


def profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, offsets = utf8(batch.column(1))
        for a, b in slices(offsets):
            starts, ends, first = words(part := data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
            word, second = (span_bytes_hashes(part, starts, ends, family) for family in (0, 1))
            row, gram, run, start, size = runs(word, second, first)
            bounds = np.searchsorted(row, np.arange(b - a + 1)).astype(np.int32)
            lists = [pa.ListArray.from_arrays(pa.array(bounds), pa.array(x)) for x in (gram.view(np.int64), run.view(np.int64), start.astype(np.int32), size.astype(np.int32))]
            whole = [pa.array(ordered_hash(own, first, family).view(np.int64)) for family, own in enumerate((word, second))]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a).cast(pa.int64()), pa.array(np.diff(first)), *whole, *lists], names=["doc_id", "n_words", "h1", "h2", "gram", "run", "start", "size"])


_PROFILE = "doc_id long, n_words long, h1 long, h2 long, gram array<long>, run array<long>, start array<int>, size array<int>"


def open_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Single windows of the runs named by each row: (gram, window hash, doc_id, start)."""
    for batch in batches:
        data, offsets = utf8(batch.column(1))
        asked = batch.column(2).to_pylist()
        for a, b in slices(offsets):
            second, first = word_hashes(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], 1)
            hashes, bounds, _ = window_hashes(second, first, WIDTH)
            doc = np.array([i - a for i in range(a, b) for _ in asked[i]], np.int64)
            if not len(doc):
                continue
            gram, start, size = (np.array([r[k] for i in range(a, b) for r in asked[i]], np.int64) for k in ("gram", "start", "size"))
            at = ragged(start, size)
            owner = np.repeat(np.arange(len(doc)), size)
            ids = np.array(batch.column(0).slice(a, b - a).to_pylist(), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(gram[owner]), pa.array(hashes[bounds[doc[owner]] + at].view(np.int64)), pa.array(ids[doc[owner]]), pa.array(at.astype(np.int32))], names=["gram", "window", "doc_id", "start"])


def removals(docs: DataFrame) -> DataFrame:
    """doc_id, and its word intervals [start, end) to remove as two arrays; only documents that lose words."""
    spark = docs.sparkSession
    parts = materialise(docs.select("doc_id", "text").where("doc_id is not null").mapInArrow(profile, _PROFILE).where(f"n_words >= {WIDTH}"), "window-runs")
    heads = parts.groupBy("h1", "h2").agg(F.min("doc_id").alias("head"))
    marked = parts.join(heads, ["h1", "h2"])
    copies = marked.where("doc_id > head").select("doc_id", F.lit(0).alias("start"), F.col("n_words").cast("int").alias("end"))
    copies = materialise(copies, "window-copies")
    flat = materialise(marked.where("doc_id = head").select("doc_id", F.inline(F.arrays_zip("gram", "run", "start", "size"))), "window-flat")
    release(parts)
    free_shuffles(spark)
    kinds = flat.groupBy("gram", "run").agg(F.min("doc_id").alias("head"), F.max("doc_id").alias("last"))
    kinds = materialise(kinds.withColumnRenamed("head", "first_doc"), "window-kinds")
    whole = flat.join(kinds.where("last > first_doc"), ["gram", "run"]).where("doc_id > first_doc").select("doc_id", "start", (F.col("start") + F.col("size") - 1 + WIDTH).alias("end"))
    varied = kinds.groupBy("gram").agg(F.min("first_doc").alias("a"), F.max("first_doc").alias("b"), F.count("*").alias("n")).where("n > 1 and a < b").select("gram")
    asked = flat.join(kinds.join(varied, "gram").withColumnRenamed("first_doc", "doc_id").drop("last"), ["gram", "run", "doc_id"])
    asked = asked.groupBy("doc_id").agg(F.collect_list(F.struct("gram", "start", "size")).alias("asked"))
    single = docs.select("doc_id", "text").join(asked, "doc_id").mapInArrow(open_runs, "gram long, window long, doc_id long, start int")
    single = materialise(single, "windows")
    free_shuffles(spark)
    least = single.groupBy("gram", "window").agg(F.min("doc_id").alias("first_doc"), F.max("doc_id").alias("last")).where("last > first_doc").drop("last")
    some = single.join(least, ["gram", "window"]).where("doc_id > first_doc").select("doc_id", "start", (F.col("start") + WIDTH).alias("end"))
    every = copies.unionByName(whole).unionByName(some)
    cuts = every.groupBy("doc_id").agg(F.collect_list(F.struct("start", "end")).alias("cut")).select("doc_id", F.col("cut.start").alias("cut_start"), F.col("cut.end").alias("cut_end"))
    cuts = materialise(cuts, "window-cuts")
    for done in (flat, kinds, single):
        release(done)
    free_shuffles(spark)
    return cuts


def _flags(n: int, starts: list[int] | None, ends: list[int] | None) -> np.ndarray:
    """Which of n words go: the union of the intervals."""
    depth = np.zeros(n + 1, np.int64)
    if starts:
        np.add.at(depth, starts, 1)
        np.subtract.at(depth, ends, 1)
    return np.cumsum(depth[:n]) > 0


def _apply(batches: Iterator[pa.RecordBatch], want_text: bool) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for text, starts, ends in zip(batch.column("text"), batch.column("cut_start"), batch.column("cut_end"), strict=True):
            parts = (text.as_py() or "").encode().split()  # bytes split at the same six characters
            gone = 0
            if starts.is_valid and len(starts):
                flags = _flags(len(parts), starts.as_py(), ends.as_py())
                gone, n = int(flags.sum()), len(parts)
                parts = [w for w, f in zip(parts, flags, strict=True) if not f]
            else:
                n = len(parts)
            kept = b" ".join(parts)
            rows.append((n, gone, kept.decode() if want_text else hashlib.sha256(kept).hexdigest()))
        n, gone, kept = zip(*rows, strict=True) if rows else ((), (), ())
        yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], names=["doc_id", "n_words", "n_removed", "kept"])


def remove(docs: DataFrame, want_text: bool = True) -> DataFrame:
    """doc_id, n_words, n_removed and the kept words (their text, or its SHA-256)."""
    cut = docs.select("doc_id", "text").join(removals(docs), "doc_id", "left")
    return cut.mapInArrow(lambda it: _apply(it, want_text), "doc_id long, n_words long, n_removed long, kept string")


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove(table(spark, sf_dir, "documents"), want_text=False).withColumnRenamed("kept", "kept_sha256")


ORACLE = r"""
WITH d AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(w[i:i + 49], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM d)),
early AS (SELECT g, min(doc_id) AS m FROM win GROUP BY g HAVING min(doc_id) < max(doc_id)),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS p FROM win JOIN early USING (g) WHERE m < doc_id),
word AS (SELECT doc_id, unnest(w) AS v, unnest(range(1, len(w) + 1)) AS p FROM d),
kept AS (SELECT doc_id, string_agg(v, ' ' ORDER BY p) AS t FROM word ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id),
n AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n, 0) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN kept USING (doc_id)
"""
