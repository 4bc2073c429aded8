"""Quality classifier: a byte-level convolutional network in numpy.

Bytes are embedded, learned filters of 8 bytes slide over the whole text in steps of 4, their responses are
max-pooled over overlapping chunks of 512 bytes (step 256), and the chunk features are combined (mean, maximum
and minimum over all chunks) into one probability. Nothing but the bytes of the text is an input.

The network is fitted on the driver on a bounded sample of the labelled documents that are there: at most `per_class`
rows of each class, in the order of a hash of doc_id. A text of more than `train_chars` characters is learned from by
`PIECES` pieces of equal length spread evenly over the whole text, ends included, so that memory stays bounded. Scoring
covers all bytes of every text.

Edge cases: a null text counts as empty, and an empty text gets a score like any other; labels that are null are
ignored and the least label counts where a doc_id has several; with labels of one class or none the score is that
class, or 0.5. An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fold, in_sample, one_blas_thread, slices, table, utf8

DIM, STEP, WIDTH, FILTERS = 8, 4, 8, 48
GROUP = STEP * DIM
BLOCK = 64  # conv positions of half a chunk
PAD = 256
THRESHOLD = 0.3
PIECES = 16


def padded(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes with every text padded to whole half chunks (one pad byte at least), and half chunks up to each text."""
    span = BLOCK * STEP
    blocks = np.diff(offsets) // span + 1
    bounds = np.concatenate([[0], np.cumsum(blocks)])
    out = np.full(bounds[-1] * span + STEP, PAD, np.intp)
    shift = np.repeat(bounds[:-1] * span - offsets[:-1], np.diff(offsets))
    out[np.arange(len(data)) + shift] = data
    return out, bounds


def halves_to_chunks(bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First and second half chunk of every chunk, and each text's first chunk (n + 1 entries)."""
    halves = np.diff(bounds)
    chunks = np.maximum(halves - 1, 1)
    first = np.concatenate([[0], np.cumsum(chunks)])
    at = np.arange(first[-1]) - np.repeat(first[:-1], chunks) + np.repeat(bounds[:-1], chunks)
    return at, np.minimum(at + 1, np.repeat(bounds[1:], chunks) - 1), first


class ByteNet:
    """The network's weights with forward pass, gradient and fitting."""

    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        self.embed = r.normal(0, 0.5, (257, DIM)).astype(np.float32)
        self.embed[PAD] = 0
        self.filters = r.normal(0, 0.15, (WIDTH * DIM, FILTERS)).astype(np.float32)
        self.bias = np.zeros(FILTERS, np.float32)
        self.out = r.normal(0, 0.1, 3 * FILTERS).astype(np.float32)
        self.shift = np.zeros(1, np.float32)
        self.constant: float | None = None

    def params(self) -> list[np.ndarray]:
        return [self.embed, self.filters, self.bias, self.out, self.shift]

    def conv(self, codes: np.ndarray, last: np.ndarray) -> np.ndarray:
        """Responses (positions x filters); position i sees bytes 4i to 4i + 7, a text's last one no byte of the next text."""
        x = self.embed[codes].reshape(-1, GROUP)
        y = x[1:] @ self.filters[GROUP:]
        y[last] = 0
        y += x[:-1] @ self.filters[:GROUP]
        return y

    def features(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, tuple]:
        codes, bounds = padded(data, offsets)
        last = bounds[1:] * BLOCK - 1
        y = self.conv(codes, last).reshape(-1, BLOCK, FILTERS)
        half = y.max(1)
        a, b, first = halves_to_chunks(bounds)
        chunk = np.maximum(np.maximum(half[a], half[b]) + self.bias, 0)
        mean = np.add.reduceat(chunk, first[:-1], axis=0) / np.diff(first)[:, None]
        top = np.maximum.reduceat(chunk, first[:-1], axis=0)
        low = np.minimum.reduceat(chunk, first[:-1], axis=0)
        return np.concatenate([mean, top, low], 1), (codes, last, y, half, a, b, first, chunk, top, low)

    def predict(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(offsets) - 1, self.constant)
        logit = (self.features(data, offsets)[0] @ self.out + self.shift).astype(float)
        return 1 / (1 + np.exp(-np.clip(logit, -40, 40)))

    def gradient(self, data: np.ndarray, offsets: np.ndarray, target: np.ndarray, weight: np.ndarray) -> list[np.ndarray]:
        feats, (codes, last, y, half, a, b, first, chunk, top, low) = self.features(data, offsets)
        p = 1 / (1 + np.exp(-np.clip(feats @ self.out + self.shift, -40, 40)))
        d = ((p - target) * weight / len(target)).astype(np.float32)
        g_out, g_shift = feats.T @ d, d.sum(keepdims=True)
        doc = np.repeat(np.arange(len(target)), np.diff(first))
        by_mean, by_top, by_low = self.out.reshape(3, FILTERS)

        def shared(hit: np.ndarray) -> np.ndarray:  # overlapping chunks often tie: they share the gradient
            return hit / np.add.reduceat(hit, first[:-1], axis=0, dtype=np.float32)[doc]

        g = d[doc, None] * (by_mean / np.diff(first)[doc, None] + by_top * shared(chunk == top[doc]) + by_low * shared(chunk == low[doc])) * (chunk > 0)
        g_bias = g.sum(0)
        winner = np.where((half[a] >= half[b]), a[:, None], b[:, None])  # half chunk that holds the maximum
        c, f = np.nonzero(g)
        block, value = winner[c, f], g[c, f].astype(np.float32)
        where = y.argmax(1)[block, f] + block * BLOCK  # conv position
        bytes_at = codes[where[:, None] * STEP + np.arange(WIDTH)]
        bytes_at[np.isin(where, last), STEP:] = PAD
        seen = self.embed[bytes_at].reshape(len(where), -1)
        g_filters = np.zeros_like(self.filters)
        for k in range(FILTERS):
            mine = f == k
            g_filters[:, k] = value[mine] @ seen[mine]
        back = (value[:, None] * self.filters.T[f]).reshape(-1, DIM)
        g_embed = np.stack([np.bincount(bytes_at.ravel(), back[:, k], 257) for k in range(DIM)], 1).astype(np.float32)
        g_embed[PAD] = 0
        return [g_embed, g_filters, g_bias, g_out, g_shift]

    @staticmethod
    def cut(text: bytes, target: float, r: np.random.Generator) -> bytes:
        """Now and then a short piece of a good text, so that being short is no sign of poor quality."""
        if target != 1 or len(text) < 8 or r.random() > 0.3:
            return text
        size = int(np.exp(r.uniform(1.4, 6)))
        at = int(r.integers(0, max(1, len(text) - size)))
        return text[at : at + size]

    def fit(self, texts: list[bytes], target: np.ndarray, epochs: int = 9, batch: int = 32, rate: float = 4e-3, seed: int = 11) -> ByteNet:
        """Adam on balanced classes; the order of rows is fixed by the seed."""
        if len(set(target.tolist())) < 2:
            self.constant = float(target[0]) if len(target) else 0.5
            return self
        one_blas_thread()
        share = target.mean()
        weight = np.where(target == 1, 0.5 / share, 0.5 / (1 - share))
        r = np.random.default_rng(seed)
        first, second = [np.zeros_like(p) for p in self.params()], [np.zeros_like(p) for p in self.params()]
        step, total = 0, epochs * -(-len(texts) // batch)
        for _ in range(epochs):
            order = r.permutation(len(texts))
            for lo in range(0, len(order), batch):
                rows = order[lo : lo + batch]
                data, offsets = joined([self.cut(texts[i], target[i], r) for i in rows])
                step += 1
                now = rate * (1 - (step - 1) / total)
                for p, g, m, v in zip(self.params(), self.gradient(data, offsets, target[rows], weight[rows]), first, second, strict=True):
                    m += 0.1 * (g - m)
                    v += 0.01 * (g * g - v)
                    p -= (now * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
        return self


def joined(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)


def spread(text: str, train_chars: int) -> Column:
    """A text of at most train_chars characters, or that many in PIECES pieces spread over all of it."""
    size, length = F.length(text), train_chars // PIECES
    starts = [F.floor((size - length) * k / (PIECES - 1)).cast("int") + 1 for k in range(PIECES)]
    return F.when(size <= train_chars, F.col(text)).otherwise(F.concat(*(F.substring(text, at, length) for at in starts)))


def sample(docs: DataFrame, labels: DataFrame, per_class: int, train_chars: int) -> list:
    """At most per_class rows of each class, by a hash of doc_id: a bounded number of bounded texts."""
    known = labels.where(F.col("quality").isin(0, 1)).groupBy("doc_id").agg(F.min("quality").cast("int").alias("quality"))
    known = fold(known, 5).where("_fold <> 0").select("doc_id", "quality", F.xxhash64("doc_id").alias("_order"))
    known = known.join(docs.select("doc_id").hint("merge"), "doc_id", "left_semi")
    sizes = {r.quality: r["count"] for r in known.groupBy("quality").count().collect()}
    picked = None
    for q in (0, 1):
        one = known.where(F.col("quality") == q).where(in_sample("doc_id", sizes.get(q, 0), per_class)).orderBy("_order", "doc_id").limit(per_class)
        picked = one if picked is None else picked.union(one)
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).select("doc_id", spread("text", train_chars).alias("text"))
    got = texts.join(F.broadcast(picked), "doc_id").groupBy("doc_id", "quality", "_order").agg(F.min("text").alias("text"))  # 2 * per_class rows
    return got.orderBy("_order", "doc_id").collect()


def train(docs: DataFrame, labels: DataFrame, per_class: int = 1500, train_chars: int = 32_768) -> ByteNet:
    rows = sample(docs, labels, per_class, train_chars)
    return ByteNet().fit([r.text.encode() for r in rows], np.array([r.quality for r in rows], float))


def score(docs: DataFrame, net: ByteNet, *keep: str, names: tuple[str, str] = ("score", "predicted")) -> DataFrame:
    """Adds score and predicted (under other names if asked) to the columns named; texts are read whole."""
    model = docs.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = utf8(batch.column(len(keep)))
            got = [model.value.predict(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]) for a, b in slices(offsets)]
            p = np.concatenate(got) if got else np.empty(0)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(p, pa.float64()), pa.array((p >= THRESHOLD).astype(np.int32))], names=[*keep, *names])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema)
    return docs.select(*keep, F.col("text").alias("__text")).mapInArrow(run, f"{schema}, `{names[0]}` double, `{names[1]}` int")


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    net = train(docs, table(spark, sf_dir, "labels"))
    held = fold(docs, 5).select("doc_id", (F.col("_fold") == 0).alias("held_out"), "text")
    return score(held, net, "doc_id", "held_out")


def stage_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go; all columns of the others stay."""
    net = train(docs, table(spark, sf_dir, "labels"))
    own = [f"`{c}`" for c in docs.columns]
    return score(docs, net, *docs.columns, names=("__score", "__predicted")).where("__predicted = 1").select(*own)
