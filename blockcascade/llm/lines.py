"""Line dedup by a deletion-neighbourhood join.

Texts are cut at line feeds; a line is the sequence of its words. A line with words goes when a line that stands
earlier (smaller doc_id, then smaller line number) has the same words; a line of at least `MIN_WORDS` words goes also
when such an earlier one is one word edit away (one word replaced, put in or left out). Lines are judged on the input.
The floor is one word more than the edits: below it, all lines are one edit apart, whatever they say.

Equal lines are settled by two independent 64-bit hashes, and the earliest of them stands for all. Of two lines one edit apart, the
first or the last half of the words is the same, so only lines that share a half with another go on to emit their
deletion variants: the line itself and all forms with one word left out, as hashed keys (with the place of the
missing word where lengths are equal). Lines that meet in a key are a pair with the earliest one there; each pair's
words are then compared, and the later line goes.

Edge cases: a null text counts as one without lines; empty and blank lines stay; rows without doc_id lose no line and
remove none; doc_id is taken to be unique (equal rows repeated lose the same lines); an empty table gives an empty
result; other columns are ignored, or kept by `stage_lines`.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, _powers, free_shuffles, materialise, mix, ordered_hash, prefix_hash, ragged, release, slices, spans_hash, table, utf8, word_hashes, words

EDITS = 1
MIN_WORDS = EDITS + 1
_A, _B = 0xC2B2AE3D27D4EB4F, 0x9FB21C651E98DF25


def cut(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words' hashes, and for each line with words: its row, its number in the row, its first word and word count."""
    starts, _, first = words(data, offsets)
    word, _ = word_hashes(data, offsets)
    feeds = np.flatnonzero(data == 10)
    line = np.searchsorted(feeds, starts)  # lines of the whole slice; a row's end also ends a line
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    new = np.ones(len(starts), bool)
    new[1:] = (line[1:] != line[:-1]) | (row[1:] != row[:-1])
    head = np.flatnonzero(new)
    size = np.diff(np.append(head, len(starts)))
    number = line[head] - np.searchsorted(feeds, offsets[:-1])[row[head]] if len(head) else head
    return word, row[head] if len(head) else head, number, head, size


def profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, line, n, h1, h2, halves) of every line with words; lines below the floor have no halves."""
    for batch in batches:
        data, offsets = utf8(batch.column(1))
        ids = batch.column(0).cast(pa.int64())
        for a, b in slices(offsets):
            word, row, number, head, size = cut(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
            if not len(head):
                continue
            pa_ = prefix_hash(word, _A)
            second = word_hashes(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], 1)[0]
            whole = [ordered_hash(own, np.append(head, len(word)), family) for family, own in enumerate((word, second))]
            tail = head + size
            halves = []
            for h in (size // 2, np.maximum((size - 1) // 2, 1)):  # the half of the shorter line of a pair, which has one word at least
                halves += [mix(spans_hash(pa_, head, head + h, _A) + U64(1)), mix(spans_hash(pa_, tail - h, tail, _A) + U64(2))]
            enough = size >= MIN_WORDS
            lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(4 * enough)).astype(np.int32)), pa.array(np.stack(halves, 1)[enough].reshape(-1).view(np.int64)))
            yield pa.RecordBatch.from_arrays([ids.slice(a, b - a).take(pa.array(row)), pa.array(number.astype(np.int32)), pa.array(size.astype(np.int32)), *(pa.array(x.view(np.int64)) for x in whole), lists], names=["doc_id", "line", "n", "h1", "h2", "halves"])


_PROFILE = "doc_id long, line int, n int, h1 long, h2 long, halves array<long>"


def variants(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Deletion neighbourhoods of the lines named: (doc_id, line, kind, k1, k2), and the line's text where kind is 0."""
    for batch in batches:
        data, offsets = utf8(batch.column(1))
        asked = batch.column(2).to_pylist()
        ids = np.array(batch.column(0).to_pylist(), np.int64)
        for a, b in slices(offsets):
            part = data[offsets[a] : offsets[b]]
            word, row, number, head, size = cut(part, offsets[a : b + 1] - offsets[a])
            want = [set(x) for x in asked[a:b]]
            take = np.array([i for i, (r, k) in enumerate(zip(row.tolist(), number.tolist(), strict=True)) if k in want[r]], np.int64)
            if not len(take):
                continue
            row, number, head, size = row[take], number[take], head[take], size[take]
            starts, ends, _ = words(part, offsets[a : b + 1] - offsets[a])
            raw = part.tobytes()
            texts = [raw[x:y].decode() for x, y in zip(starts[head].tolist(), ends[head + size - 1].tolist(), strict=True)]
            owner = np.repeat(np.arange(len(head)), size)
            gone = ragged(head, size)  # the word left out
            start, end = head[owner], head[owner] + size[owner]
            keys = []
            for base in (_A, _B):
                p, inverse = prefix_hash(word, base), _powers(base, len(word) + 1)[1]
                left = (p[gone] - p[start]) * inverse[start]
                right = (p[end] - p[gone + 1]) * inverse[start + 1]
                without = mix(left + right + (end - start - 1).astype(U64))
                place = mix(without ^ mix((gone - start + 1).astype(U64)))
                keys.append(np.concatenate([spans_hash(p, head, head + size, base), without, place]))
            line_of = np.concatenate([np.arange(len(head)), owner, owner])
            kind = np.concatenate([np.zeros(len(head), np.int32), np.full(len(owner), 1, np.int32), np.full(len(owner), 2, np.int32)])
            yield pa.RecordBatch.from_arrays([pa.array(ids[a:b][row[line_of]]), pa.array(number[line_of].astype(np.int32)), pa.array(kind), *(pa.array(k.view(np.int64)) for k in keys), pa.array(texts + [None] * (2 * len(owner)), pa.string())], names=["doc_id", "line", "kind", "k1", "k2", "text"])


def one_edit(a: list[bytes], b: list[bytes]) -> bool:
    """Whether two word sequences are at most one replaced, missing or additional word apart."""
    if abs(len(a) - len(b)) > 1:
        return False
    i = 0
    while i < len(a) and i < len(b) and a[i] == b[i]:
        i += 1
    j = 0
    while j < len(a) - i and j < len(b) - i and a[-1 - j] == b[-1 - j]:
        j += 1
    return max(len(a), len(b)) - i - j <= 1


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ok = [one_edit(x.encode().split(), y.encode().split()) for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
        yield pa.RecordBatch.from_arrays([c.filter(pa.array(ok, pa.bool_())) for c in batch.columns[:2]], names=["doc_id", "line"])


def repeated(docs: DataFrame) -> DataFrame:
    """(doc_id, gone): the numbers of the lines that go, for documents that lose some."""
    spark = docs.sparkSession
    flat = docs.where("doc_id is not null and text is not null").select("doc_id", "text").mapInArrow(profile, _PROFILE)
    flat = materialise(flat, "lines-all")
    known = flat.groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "line", "halves")).alias("e"), F.count("*").alias("m"))
    known = materialise(known.select("h1", "h2", "m", F.col("e.doc_id").alias("doc0"), F.col("e.line").alias("line0"), F.col("e.halves").alias("halves")), "lines-distinct")
    free_shuffles(spark)
    many = known.where("m > 1").select("h1", "h2", "doc0", "line0")
    exact = materialise(flat.select("doc_id", "line", "h1", "h2").join(many, ["h1", "h2"]).where("doc_id > doc0 or doc_id = doc0 and line > line0").select("doc_id", "line"), "lines-exact")
    release(flat)
    half = known.select(F.col("doc0").alias("doc_id"), F.col("line0").alias("line"), F.explode(F.array_distinct("halves")).alias("half"))
    shared = half.groupBy("half").agg(F.count("*").alias("m")).where("m > 1").select("half")
    alive = materialise(half.join(shared, "half").groupBy("doc_id").agg(F.collect_set("line").alias("asked")), "lines-alive")
    release(known)
    free_shuffles(spark)
    emitted = docs.select("doc_id", "text").join(alive.hint("merge"), "doc_id").mapInArrow(variants, "doc_id long, line int, kind int, k1 long, k2 long, text string")
    emitted = materialise(emitted, "lines-variants")
    free_shuffles(spark)
    # texts meet line numbers in a sort-merge join at every size: the plan does not change with the input
    # kind 0 meets kind 1 (one word more or less), kind 2 meets kind 2 (one word replaced)
    keyed = emitted.select("doc_id", "line", "kind", "k1", "k2", (F.col("kind") == 2).alias("same"))
    at = F.struct("doc_id", "line")
    met = keyed.groupBy("same", "k1", "k2").agg(F.min(F.when(F.col("kind") != 1, at)).alias("whole"), F.min(F.when(F.col("kind") == 1, at)).alias("part"), F.count("*").alias("m")).where("m > 1")
    partner = keyed.join(met, ["same", "k1", "k2"]).select("doc_id", "line", F.when(F.col("kind") == 0, F.col("part")).otherwise(F.col("whole")).alias("p"))
    partner = partner.where("p is not null and (p.doc_id < doc_id or p.doc_id = doc_id and p.line < line)").groupBy("doc_id", "line").agg(F.min("p").alias("p"))
    pairs = materialise(partner.select("doc_id", "line", F.col("p.doc_id").alias("doc0"), F.col("p.line").alias("line0")), "lines-pairs")
    texts = emitted.where("kind = 0").select("doc_id", "line", "text").dropDuplicates(["doc_id", "line"])
    left = pairs.join(texts.withColumnRenamed("text", "x"), ["doc_id", "line"])
    both = left.join(texts.select(F.col("doc_id").alias("doc0"), F.col("line").alias("line0"), F.col("text").alias("y")), ["doc0", "line0"])
    near = both.select("doc_id", "line", "x", "y").mapInArrow(_verify, "doc_id long, line int")
    gone = materialise(exact.unionByName(near).groupBy("doc_id").agg(F.collect_set("line").alias("gone")), "lines-gone")
    release(emitted)
    free_shuffles(spark)
    return gone


OUTPUT = ("__n_lines", "__n_removed", "__kept")  # names that no input column has


def _keep(batches: Iterator[pa.RecordBatch], want_text: bool) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for text, gone in zip(*batch.columns[-2:], strict=True):
            text, out = text.as_py(), set(gone.as_py() or ())
            lines = text.split("\n") if text is not None else []
            kept = "\n".join(x for i, x in enumerate(lines) if i not in out) if out else (text or "")
            rows.append((len(lines), len(out), kept if want_text else hashlib.sha256(kept.encode()).hexdigest()))
        n, k, kept = zip(*rows, strict=True) if rows else ((), (), ())
        own = batch.columns[: batch.num_columns - 2]
        yield pa.RecordBatch.from_arrays([*own, pa.array(n, pa.int64()), pa.array(k, pa.int64()), pa.array(kept, pa.string())], names=[*batch.schema.names[: batch.num_columns - 2], *OUTPUT])


def dedup(docs: DataFrame, *keep: str, want_text: bool = True) -> DataFrame:
    """The columns named (doc_id at least), and OUTPUT: lines, lines that go, and the kept ones (their text, or its SHA-256)."""
    gone = repeated(docs)
    names = [c for c in keep if c != "text"]
    gone = gone.select("doc_id", F.col("gone").alias("__gone"))
    rows = docs.select(*names, F.col("text").alias("__text")).join(gone.hint("merge"), "doc_id", "left").select(*names, "__text", "__gone")
    schema = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in names)
    return rows.mapInArrow(lambda it: _keep(it, want_text), f"{schema}, {OUTPUT[0]} long, {OUTPUT[1]} long, {OUTPUT[2]} string")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(table(spark, sf_dir, "documents"), "doc_id", want_text=False).toDF("doc_id", "n_lines", "n_removed", "kept_sha256")


def stage_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without their repeated lines; documents that lose all their words go."""
    n, removed, kept = OUTPUT
    out = dedup(docs, *docs.columns).where(f"{removed} = 0 or {kept} rlike '[^\\\\x20\\\\x09-\\\\x0D]'")
    new = {"text": F.when(F.col(n) > 0, F.col(kept)).alias("text")}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(F.col(removed) > 0, F.length(kept)).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType).alias("n_chars")
    return out.select(*(new.get(c, F.col(f"`{c}`")) for c in docs.columns))


ORACLE = r"""
WITH ls AS (
  SELECT doc_id, unnest(string_split(text, chr(10))) AS x, unnest(range(0, len(string_split(text, chr(10))))) AS line FROM documents WHERE text IS NOT NULL
), cut AS (
  SELECT doc_id, line, x, list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda y: y <> '') AS w FROM ls
), seq AS (
  SELECT doc_id, line, w, array_to_string(w, ' ') AS s, row_number() OVER (ORDER BY doc_id, line) AS o FROM cut WHERE len(w) > 0
), early AS (SELECT s, any_value(w) AS w, min(o) AS o FROM seq GROUP BY s),
part AS (SELECT s, o, i, array_to_string(list_concat(w[:i - 1], w[i + 1:]), ' ') AS g FROM (SELECT s, w, o, unnest(range(1, len(w) + 1)) AS i FROM early WHERE len(w) > 1)),
shorter AS (SELECT g, min(o) AS m FROM part GROUP BY g),
placed AS (SELECT g, i, min(o) AS m FROM part GROUP BY g, i),
near AS (
  SELECT e.o FROM early e JOIN shorter ON g = s WHERE m < e.o AND len(w) > 1
  UNION SELECT p.o FROM part p JOIN early e ON e.s = p.g WHERE e.o < p.o AND len(e.w) > 1
  UNION SELECT p.o FROM part p JOIN placed q ON q.g = p.g AND q.i = p.i WHERE m < p.o
), gone AS (
  SELECT doc_id, line FROM seq JOIN early USING (s) WHERE early.o < seq.o
  UNION SELECT doc_id, line FROM seq JOIN near USING (o)
), n AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id),
kept AS (SELECT doc_id, string_agg(x, chr(10) ORDER BY line) AS t FROM ls ANTI JOIN gone USING (doc_id, line) GROUP BY doc_id)
SELECT doc_id, CAST(coalesce(len(string_split(text, chr(10))), 0) AS BIGINT) AS n_lines, coalesce(n, 0) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM documents LEFT JOIN n USING (doc_id) LEFT JOIN kept USING (doc_id)
"""
