"""Language identification: multinomial naive Bayes over hashed character n-grams.

Counts of n-grams (1 to 3 code points, hashed to a fixed number of bins) and of documents are gathered from every
training document; the log-probability matrix (bins x languages) and the log of each language's share of the training
documents are sent to the executors, and batches are scored as sparse rows: one gather of matrix rows and one sum for
each document. More languages than `GROUP` go out as several matrices of at most that many languages, each scored in a
pass of its own, so that no broadcast grows with their number; the best of all is taken, and the posterior is over all.

Edge cases: a null text, one without a letter, or a model without any language gives `und` with score 0. Ties go to
the language that sorts first. An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fold, materialise, table

BINS = 1 << 15
GROUP = 128  # languages of one matrix: 16 MiB
_LETTER = re.compile(r"[^\W\d_]")
_MULT = (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D)


def grams(texts: list[str | None], bins: int = BINS) -> tuple[np.ndarray, np.ndarray]:
    """Bins of all n-grams of 1 to 3 code points, text by text, and each text's first entry (n + 1 entries)."""
    parts, bounds = [], [0]
    shift = np.uint32(32 - bins.bit_length() + 1)
    for text in texts:
        c = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
        if len(c):
            a = c * np.uint32(_MULT[0])
            b = (a[:-1] ^ (c[1:] * np.uint32(_MULT[1]))) * np.uint32(0x27D4EB2F)
            d = (b[:-1] ^ (c[2:] * np.uint32(_MULT[2]))) * np.uint32(0x165667B1)
            parts += [a >> shift, b >> shift, d >> shift]
        bounds.append(bounds[-1] + max(0, len(c)) + max(0, len(c) - 1) + max(0, len(c) - 2))
    return (np.concatenate(parts) if parts else np.empty(0, np.uint32)).astype(np.intp), np.asarray(bounds)


def _blocks(batch: pa.RecordBatch, limit: int = 400_000) -> Iterator[tuple[int, int, list[str | None]]]:
    """Runs of rows of about `limit` characters."""
    lo, size, run = 0, 0, []
    for i, text in enumerate(batch.column("text").to_pylist()):
        run.append(text)
        size += len(text or "")
        if size >= limit:
            yield lo, i + 1, run
            lo, size, run = i + 1, 0, []
    if run:
        yield lo, batch.num_rows, run


def train(docs: DataFrame, bins: int = BINS) -> list[tuple[list[str], np.ndarray, np.ndarray]]:
    """Groups of languages with the logs of their shares and of their n-grams (bins x languages), from all rows with a language."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = batch.column("lang").to_pylist()
            for lo, hi, texts in _blocks(batch):
                flat, bounds = grams(texts, bins)
                for lang in sorted(set(langs[lo:hi])):
                    own = [x == lang for x in langs[lo:hi]]
                    got = np.bincount(flat[np.repeat(own, np.diff(bounds))], minlength=bins + 1)
                    got[bins] = sum(own)  # the last entry counts documents
                    seen[lang] = seen[lang] + got if lang in seen else got
            while len(seen) > 64:  # memory of a task stays bounded however many languages there are
                yield _rows(*seen.popitem())
        for item in seen.items():
            yield _rows(*item)

    def _rows(lang: str, got: np.ndarray) -> pa.RecordBatch:
        at = np.flatnonzero(got)
        return pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int64()), pa.array(got[at], pa.int64())], names=["lang", "bin", "n"])

    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select("text", "lang")
    sums = materialise(known.mapInArrow(count, "lang string, bin long, n long").groupBy("lang", "bin").agg(F.sum("n").alias("n")), "language-counts")
    shares = [(r.lang, r.n) for r in sums.where(F.col("bin") == bins).orderBy("lang").select("lang", "n").toLocalIterator()]
    total, out = sum(n for _, n in shares), []
    for lo in range(0, len(shares), GROUP):
        own = shares[lo : lo + GROUP]
        langs = [k for k, _ in own]
        got = sums.where(F.col("lang").between(langs[0], langs[-1]) & (F.col("bin") < bins)).groupBy("lang").agg(F.collect_list("bin").alias("bins"), F.collect_list("n").alias("counts")).collect()  # GROUP rows of BINS counts at most
        matrix = np.ones((bins, len(langs)))
        for r in got:
            matrix[np.asarray(r.bins, np.intp), langs.index(r.lang)] += np.asarray(r["counts"], float)
        out.append((langs, np.log([n / total for _, n in own]), np.log(matrix / matrix.sum(0)).astype(np.float32)))
    return out


def posteriors(texts: list[str | None], prior: np.ndarray, matrix: np.ndarray) -> np.ndarray:
    """(texts x languages): log of the joint probability of each text and language."""
    flat, bounds = grams(texts, len(matrix))
    sums = np.tile(prior, (len(texts), 1))
    some = np.flatnonzero(np.diff(bounds))
    if len(some):
        sums[some] += np.add.reduceat(matrix[flat], bounds[:-1][some], axis=0, dtype=np.float64)
    return sums


_RESULT = "doc_id long, held_out boolean, text string, lang_pred string, best double, log_total double"


def classify(docs: DataFrame, model: list[tuple[list[str], np.ndarray, np.ndarray]]) -> DataFrame:
    """doc_id, held_out, predicted language and its posterior probability; one pass over the texts for each matrix."""
    context = docs.sparkSession.sparkContext
    rows = docs.select("doc_id", "held_out", "text", F.lit(None).cast("string").alias("lang_pred"), F.lit(None).cast("double").alias("best"), F.lit(None).cast("double").alias("log_total"))
    for k, part in enumerate(model):
        shared, last = context.broadcast(part), k == len(model) - 1

        def score(batches: Iterator[pa.RecordBatch], shared=shared, last=last) -> Iterator[pa.RecordBatch]:
            langs, prior, matrix = shared.value
            for batch in batches:
                pred, best, total = (batch.column(i).to_pylist() for i in (3, 4, 5))
                for lo, hi, texts in _blocks(batch):
                    sums = posteriors(texts, prior, matrix)
                    top = sums.argmax(1)
                    high = sums[np.arange(hi - lo), top]
                    logs = high + np.log(np.exp(sums - high[:, None]).sum(1))
                    for i, text in enumerate(texts):
                        at = lo + i
                        if text is None or not _LETTER.search(text):
                            continue
                        if pred[at] is None or high[i] > best[at]:
                            pred[at], best[at] = langs[top[i]], float(high[i])
                        total[at] = float(logs[i]) if total[at] is None else float(np.logaddexp(total[at], logs[i]))
                text = pa.nulls(batch.num_rows, pa.string()) if last else batch.column(2)
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(1), text, pa.array(pred, pa.string()), pa.array(best, pa.float64()), pa.array(total, pa.float64())], names=[x.split()[0] for x in _RESULT.split(", ")])

        rows = rows.mapInArrow(score, _RESULT)
    return rows.select(F.col("doc_id").cast("long").alias("doc_id"), "held_out", F.coalesce("lang_pred", F.lit("und")).alias("lang_pred"), F.coalesce(F.exp(F.col("best") - F.col("log_total")), F.lit(0.0)).alias("score"))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = fold(table(spark, sf_dir, "documents"), 4).withColumn("held_out", F.col("_fold") == 2)
    return classify(docs, train(docs.where(~F.col("held_out"))))
