"""Language-model scoring: corpus-wide unigram counts, and a causal self-attention model on subword ids, in numpy.

Unigram part: counts of all words of all training texts, taken while ids are made, are summed in Spark by a hash of the
word. The `HEAD` most frequent words (a fixed number) go to the executors; the other words of each document meet their
counts in a join.

Attention part: words become subword ids of the public byte-level vocabulary. One attention layer and one dense layer
give the probability of the next id's class, and the id's share of its class the rest. Classes hold ids that follow
alike ids: how often each id comes after each of `KINDS` kinds of ids (the most frequent ones, and groups of the others)
is counted over all training texts, and ids move between classes as long as that tells more of the class from what
comes before. A text is cut into windows of `WINDOW`
ids that step by `STEP`: each id is scored once, in the first window that reaches it, under a causal mask; the text's
score adds up log10 probabilities of all ids and of the end.

Fitting: the ids of all whole texts are written once. Training texts are dealt into `ROUNDS` by a hash of their ids; in
a round each task starts from the same weights and learns from all its texts of that round, every id being asked for
once in a pass, and the changes are averaged in Spark, weighted by use. Sums are of integers, so that their order does
not matter. Corpora of fewer than `FEW` ids are passed several times. The driver holds weights and counts by id only.

Edge cases: a null text counts as empty, and an empty one is its end alone; without training documents all counts are
0 and the model keeps its first weights; rows are told apart by their own number, so that repeated rows or rows
without doc_id get results of their own; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import contextlib
import copy
import ctypes
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import Bpe, default_file
from .common import LOWER, U64, Places, fold, head_bound, materialise, one_blas_thread, ragged, release, slices, span_bytes_hashes, table, utf8, word_hashes, words

HEAD = 1 << 17
END_WORD = np.int64(-0x5EED5EED5EED5EED)
WINDOW, STEP, DIM, HIDDEN, CLASSES = 24, 18, 16, 32, 32
TOP = np.float32(60)  # activations are cut here, so that no exponential overflows
SLICE = 3 << 19
KEPT = 1 << 20  # words whose ids a process keeps
ROUNDS, FEW, MOST_PASSES = 4, 1 << 22, 16
RATE = 1.5e-2
KINDS, OWN_KIND, MOVES = 64, 48, 30  # kinds of ids before, those of one frequent id, and rounds of moves between classes
_ONES = np.ones((64, 1), np.float32)  # row sums by a product: faster than sums over short rows
_SCALE = np.float32(DIM**-0.5)
_ZEROS = np.zeros(64 * 64, np.float32)
ROWS = 384
CHUNK = 1 << 18  # bytes of ids whose windows are shuffled together
UNIT = float(1 << 20)  # changes of weights are summed in steps of 1 / UNIT


class Subwords:
    """Subword ids of words, keeping those of words met before (at most KEPT) by a hash of the word, with 8 ids each on average."""

    def __init__(self, bpe: Bpe):
        self.bpe = bpe
        self.forget()

    def forget(self) -> None:
        self.known, self.at, self.size, self.ids = np.empty(0, U64), np.empty(0, np.int32), np.empty(0, np.int32), np.empty(0, id_type(self.bpe.size))

    def __call__(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids of all rows, each word under a leading blank, and each row's first one (n + 1 entries)."""
        starts, ends, first = words(data, offsets)
        self.met = np.empty(0, U64), np.empty(0, np.int64), first
        if not len(starts):
            return np.empty(0, np.int64), np.zeros(len(first), np.int64)
        hashes = span_bytes_hashes(data, starts, ends)
        order = np.argsort(hashes)
        ranked = hashes[order]
        head = np.flatnonzero(np.concatenate([[True], ranked[1:] != ranked[:-1]]))
        use = np.empty(len(order), np.int64)  # each word's number among the distinct ones
        use[order] = np.repeat(np.arange(len(head)), np.diff(np.append(head, len(order))))
        own, where = ranked[head], order[head]
        self.met = own, use, first  # distinct words, each word's number among them, and each row's first word
        if len(self.known) > KEPT or len(self.ids) > 8 * KEPT:
            self.forget()
        at = np.searchsorted(self.known, own)
        old = at < len(self.known)
        old[old] = self.known[at[old]] == own[old]
        new = where[~old]
        raw = data.tobytes()
        ids, bounds = self.bpe.merge([b" " + raw[a:b] for a, b in zip(starts[new].tolist(), ends[new].tolist(), strict=True)])
        self.at, self.size = np.insert(self.at, at[~old], len(self.ids) + bounds[:-1]), np.insert(self.size, at[~old], np.diff(bounds))
        self.known, self.ids = np.insert(self.known, at[~old], own[~old]), np.concatenate([self.ids, ids.astype(self.ids.dtype)])
        at = np.searchsorted(self.known, own)[use]
        size = self.size[at]
        return self.ids[ragged(self.at[at], size)].astype(np.int64), np.concatenate([[0], np.cumsum(size)])[first]


_kept: list[Subwords] = []  # that of the last vocabulary that this process met, from task to task


def subwords(bpe: Bpe) -> Subwords:
    if not _kept or _kept[0].bpe is not bpe:
        _kept[:] = [Subwords(bpe)]
    return _kept[0]


class Attention:
    """Weights, batched forward pass, gradient and fitting."""

    def __init__(self, vocabulary: int, end: int, seed: int = 3):
        r = np.random.default_rng(seed)

        def init(*shape: int) -> np.ndarray:
            return r.normal(0, shape[0] ** -0.5, shape).astype(np.float32)

        self.end = end
        self.embed = r.normal(0, 0.3, (vocabulary, DIM)).astype(np.float32)
        self.place = r.normal(0, 0.1, (WINDOW, DIM)).astype(np.float32)
        self.q, self.k, self.v, self.o = (init(DIM, DIM) for _ in range(4))
        self.up, self.up_b, self.down = init(DIM, HIDDEN), np.zeros(HIDDEN, np.float32), init(HIDDEN, DIM)
        self.out, self.out_b = init(DIM, CLASSES), np.zeros(CLASSES, np.float32)
        self.mask = np.tril(np.ones((WINDOW, WINDOW), np.float32))
        self.set_classes(np.zeros(vocabulary))

    def set_classes(self, counts: np.ndarray, after: np.ndarray | None = None) -> None:
        """Ids into classes, and each id's log share of its class.

        Classes are of about equal weight by falling count; with `after` (how often each id comes after each kind) each
        id then moves to the class whose ids come after the likeliest kinds for it, until none does.
        """
        weight = counts + 1.0
        order = np.argsort(-counts, kind="stable")
        before = np.cumsum(weight[order]) - weight[order]
        self.cls = np.empty(len(counts), np.int64)
        self.cls[order] = np.minimum(before / weight.sum() * CLASSES, CLASSES - 1).astype(np.int64)
        if after is not None:
            (met,) = np.nonzero(after.sum(1))
            seen, prior = after[met], 20 * after.sum(0) / max(1, after.sum())
            for _ in range(MOVES):
                own = np.eye(CLASSES)[self.cls[met]].T @ seen + prior + 1e-9
                new = np.argmax(seen @ np.log(own / own.sum(1, keepdims=True)).T, 1)
                if (new == self.cls[met]).all():
                    break
                self.cls[met] = new
        self.share = np.log(weight / np.bincount(self.cls, weight, CLASSES)[self.cls])

    NAMES = ("place", "q", "k", "v", "o", "up", "up_b", "down", "out", "out_b")

    def weights(self) -> list[np.ndarray]:
        return [getattr(self, name) for name in self.NAMES]

    def packed(self) -> np.ndarray:
        """All weights but the embeddings, in rows of DIM."""
        return np.concatenate([w.reshape(-1, DIM) for w in self.weights()])

    def unpack(self, rows: np.ndarray) -> None:
        """The weights become views of these rows and change with them."""
        at = 0
        for name, w in zip(self.NAMES, self.weights(), strict=True):
            setattr(self, name, rows[at : at + w.size // DIM].reshape(w.shape))
            at += w.size // DIM

    def folded(self) -> np.ndarray:
        """What embeddings are multiplied by: to meet other embeddings as queries do keys, and for values as they are added."""
        return np.concatenate([self.q @ self.k.T * _SCALE, self.v @ self.o], 1)

    def attend(self, t: np.ndarray, first: int = 0) -> tuple[np.ndarray, ...]:
        """For a batch of windows: embeddings, queries, values, attention and its sums, and what it adds from position `first` on.

        Attention is left as it is before division by its row sums.
        """
        x = np.take(self.embed, t, axis=0)
        x += self.place
        qv = (x.reshape(-1, DIM) @ self.folded()).reshape(len(t), WINDOW, 2 * DIM)
        q, v = qv[:, first:, :DIM], qv[:, :, DIM:]
        a = q @ np.ascontiguousarray(x.transpose(0, 2, 1))  # products of small matrices are faster with the right one in rows
        np.exp(cut(a), out=a)
        a *= self.mask[first:]
        sums = a.reshape(-1, WINDOW) @ _ONES[:WINDOW]
        o = (a @ v).reshape(-1, DIM)
        o /= sums
        return x, q, v, a, sums, o

    def dense(self, flat: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, ...]:
        """Class activations of single positions, and what led to them."""
        h = flat + o
        u = shift(h @ self.up, self.up_b, True)
        g = u @ self.down
        g += h
        return cut(shift(g @ self.out, self.out_b)), h, u, g

    def gradient(self, t: np.ndarray, nxt: np.ndarray, real: np.ndarray, told: bool = True) -> tuple[list[np.ndarray], np.ndarray, float]:
        """Gradients of all weights but the embeddings, that of each position's embedding, and the loss if it is to be told."""
        x, q, v, a, sums, o = self.attend(t)
        flat = x.reshape(-1, DIM)
        z, h, u, g = self.dense(flat, o)
        n, total = len(t), max(1, int(real.sum()))
        want = np.take(self.cls, nxt).reshape(-1) + np.arange(0, n * WINDOW * CLASSES, CLASSES)
        hit = np.take(z, want) if told else z[:, 0]
        d = np.exp(z, out=z)
        norm = d @ _ONES[:CLASSES]
        weight = real.reshape(-1, 1).astype(np.float32) / np.float32(total)
        loss = float(((np.log(norm[:, 0]) - hit) * weight[:, 0]).sum()) if told else np.nan
        d *= weight / norm
        d.reshape(-1)[want] -= weight[:, 0]
        dg = d @ self.out.T
        du = dg @ self.down.T
        du *= u > 0  # a product, as a choice by element waits for each guess of a branch
        dh = du @ self.up.T
        dh += dg
        back = dh / sums
        ds = back.reshape(n, WINDOW, DIM) @ np.ascontiguousarray(v.transpose(0, 2, 1))
        ds -= ((back * o) @ _ONES[:DIM]).reshape(n, WINDOW, 1)  # takes away what the division brings in
        ds *= a
        dqv = np.empty((n, WINDOW, 2 * DIM), np.float32)
        np.matmul(ds, x, out=dqv[:, :, :DIM])
        np.matmul(a.transpose(0, 2, 1), back.reshape(n, WINDOW, DIM), out=dqv[:, :, DIM:])
        dqv = dqv.reshape(-1, 2 * DIM)
        dx = dqv @ self.folded().T
        dx += dh
        dx += (ds.transpose(0, 2, 1) @ q).reshape(-1, DIM)  # as keys
        into = crossed(flat, dqv)
        meet, add = into[:, :DIM] * _SCALE, into[:, DIM:]
        parts = [meet @ self.k, meet.T @ self.q, add @ self.o.T, self.v.T @ add]
        one = np.ones((1, n * WINDOW), np.float32)
        grads = [dx.reshape(n, -1).sum(0).reshape(WINDOW, DIM), *parts, crossed(h, du), (one @ du)[0], crossed(u, dg), crossed(g, d), (one @ d)[0]]
        return grads, dx, loss

    def fit(self, chunks: Iterator[tuple[np.ndarray, np.ndarray]], passes: int = 1, batch: int = 256, rate: float = RATE, seed: int = 5) -> tuple[int, np.ndarray]:
        """Adam over all windows of every chunk (flat ids, bounds) in random order; windows seen, and how often each id was."""
        one_blas_thread()
        r = np.random.default_rng(seed)
        now = self.packed()
        self.unpack(now)
        first, second = np.zeros_like(now), np.zeros_like(now)
        squares = np.full(len(self.embed), 1e-8, np.float32)  # of embeddings, by row
        uses, seen, step = np.zeros(len(self.embed), np.int64), 0, 0
        kind = id_type(len(self.embed))
        for flat, bounds in chunks:
            t, nxt, real, _, _ = windows(flat, bounds, self.end, WINDOW)
            order = np.concatenate([r.permutation(len(t)) for _ in range(passes)])
            for rows in (order[lo : lo + batch] for lo in range(0, len(order), batch)):
                step += 1
                own = np.take(t, rows, axis=0)
                grads, dx, _ = self.gradient(own, np.take(nxt, rows, axis=0), np.take(real, rows, axis=0), False)
                g = np.concatenate([x.reshape(-1, DIM) for x in grads])
                first += np.float32(0.1) * (g - first)
                second += np.float32(0.01) * (g * g - second)
                now -= np.float32(rate / (1 - 0.9**step)) * first / (np.sqrt(second * np.float32(1 / (1 - 0.99**step))) + np.float32(1e-8))
                used = own.reshape(-1).astype(kind)
                by_id = np.argsort(used, kind="stable")  # two bytes each: sorted by their digits
                used = used[by_id]
                head = np.flatnonzero(np.concatenate([[True], used[1:] != used[:-1]]))
                ids, size = used[head], np.diff(np.append(head, len(used)))
                g = np.add.reduceat(np.take(dx, by_id, axis=0), head, axis=0)
                squares[ids] += (g * g) @ _ONES[:DIM, 0] / np.float32(DIM)
                g *= (np.float32(8 * rate) / np.sqrt(squares[ids]))[:, None]
                self.embed[ids] = np.take(self.embed, ids, axis=0) - g
                uses[ids] += size
                seen += len(rows)
        return seen, uses

    def score(self, flat: np.ndarray, bounds: np.ndarray, batch: int = 256) -> np.ndarray:
        """log10 probability of each row: its ids and the end."""
        t, nxt, real, fresh, row = windows(flat, bounds, self.end)
        sums = np.zeros(len(t))  # of windows
        opens = fresh[:, 0]
        for first, some in ((0, np.flatnonzero(opens)), (WINDOW - STEP, np.flatnonzero(~opens))):  # only what is scored here attends
            for rows in (some[lo : lo + batch] for lo in range(0, len(some), batch)):
                x, *_, o = self.attend(np.take(t, rows, axis=0), first)
                z = self.dense(x[:, first:].reshape(-1, DIM), o)[0]
                target = np.take(nxt, rows, axis=0)[:, first:].reshape(-1)
                hit = np.take(z, np.take(self.cls, target) + np.arange(0, z.size, CLASSES))
                p = hit + np.take(self.share, target) - np.log((np.exp(z, out=z) @ _ONES[:CLASSES])[:, 0])
                p *= np.take(real, rows, axis=0)[:, first:].reshape(-1)
                sums[rows] = p.reshape(len(rows), -1).sum(1)
        return np.bincount(row, sums, len(bounds) - 1) / np.log(10)


def windows(flat: np.ndarray, bounds: np.ndarray, end: int, step: int = STEP) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Windows over end + ids + end of each row: ids, next ids, which are real, which are scored here, and the row."""
    size = np.diff(bounds) + 1  # predictions of a row
    rows = len(size)
    seq = np.full(int(size.sum()) + rows + WINDOW, end, np.int32)  # the last windows may reach beyond the rows
    starts = bounds[:-1] + 2 * np.arange(rows)
    seq[np.arange(len(flat)) + np.repeat(starts + 1 - bounds[:-1], np.diff(bounds))] = flat
    count = 1 + -(-np.maximum(size - WINDOW, 0) // step)
    row = np.repeat(np.arange(rows), count)
    k = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    both = np.lib.stride_tricks.sliding_window_view(seq, WINDOW + 1)[starts[row] + k * step]
    left = size[row] - k * step  # predictions from each window's first position on
    real = np.ones((len(row), WINDOW), bool)
    part = np.flatnonzero(left < WINDOW)  # these repeat the row's last position
    real[part] = np.arange(WINDOW) < left[part][:, None]
    last = np.minimum(np.arange(WINDOW), left[part][:, None] - 1) + (starts[row] + k * step)[part][:, None]
    t, nxt = np.ascontiguousarray(both[:, :-1]), np.ascontiguousarray(both[:, 1:])
    t[part], nxt[part] = np.take(seq, last), np.take(seq, last + 1)
    fresh = (k[:, None] == 0) | (np.arange(WINDOW) >= WINDOW - step)
    return t, nxt, real, fresh, row


def cut(a: np.ndarray) -> np.ndarray:
    """Cuts activations at TOP in place. Most have none above, and looking for it is faster than cutting."""
    return np.minimum(a, TOP, out=a) if a.size and a.max() > TOP else a


def shift(x: np.ndarray, b: np.ndarray, positive: bool = False) -> np.ndarray:
    """Adds b to each row in place, and brings what is below 0 to it. Done on lines of 64 rows, for speed."""
    n = len(x) & ~63
    for part, times in ((x[:n].reshape(-1, 64 * len(b)), 64), (x[n:], 1)):
        part += np.tile(b, times)
        if positive:
            np.maximum(part, _ZEROS[: part.shape[1]], out=part)
    return x


def crossed(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a.T @ b, which is faster in pieces of a few hundred rows."""
    n = len(a) // ROWS * ROWS
    out = (a[:n].reshape(-1, ROWS, a.shape[1]).transpose(0, 2, 1) @ b[:n].reshape(-1, ROWS, b.shape[1])).sum(0)
    return out + a[n:].T @ b[n:] if n < len(a) else out


def trim() -> None:
    """Give memory that earlier tasks of this worker have freed, or kept of words, back to the system."""
    _kept.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def id_type(size: int) -> np.dtype:
    return np.dtype(np.uint16 if size <= 1 << 16 else np.int32)


def encode(batches: Iterator[pa.RecordBatch], bpe: Bpe, tallied: bool = False) -> Iterator[pa.RecordBatch]:
    """(doc_id, held_out, text, ids): the subword ids of whole texts, two bytes each if the vocabulary allows, or four.

    With `tallied`, rows have (tally, word, n) too, and after them come rows of the tally alone: words of training
    texts, ends included, by hash, and how often a task met them.
    """
    kind, coder, tally = id_type(bpe.size), subwords(bpe), Tally()
    for batch in batches:
        data, offsets = utf8(batch.column(2))
        for a, b in slices(offsets, SLICE):
            flat, bounds = coder(LOWER[data[offsets[a] : offsets[b]]], offsets[a : b + 1] - offsets[a])
            ids = pa.Array.from_buffers(pa.binary(), b - a, [None, pa.py_buffer((bounds * kind.itemsize).astype(np.int32)), pa.py_buffer(flat.astype(kind))])
            own, use, first = coder.met
            rows = [batch.column(0).slice(a, b - a).cast(pa.int64()), *(c.slice(a, b - a) for c in batch.columns[1:]), ids]
            if not tallied:
                yield pa.RecordBatch.from_arrays(rows, names=["doc_id", "held_out", "text", "ids"])
                continue
            rows[2] = rows[2].cast(pa.string())
            yield pa.RecordBatch.from_arrays([*rows, pa.array(np.zeros(b - a, bool)), *(pa.nulls(b - a, x.type) for x in list(_TALLY)[5:])], schema=_TALLY)
            learnt = ~np.asarray(batch.column(1).slice(a, b - a).fill_null(True))
            n = np.append(np.bincount(use[np.repeat(learnt, np.diff(first))], minlength=len(own)), learnt.sum())
            yield from tally.add(np.append(own.view(np.int64), END_WORD)[n > 0], n[n > 0])
    yield from tally.close()


_TALLY = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("text", pa.string()), ("ids", pa.binary()), ("tally", pa.bool_()), ("word", pa.list_(pa.int64())), ("n", pa.list_(pa.int64()))])


class Tally:
    """Counts of words from many slices, summed as far as KEPT distinct words go, then given out in rows of ROW words."""

    ROW = 1 << 13

    def __init__(self):
        self.parts: list[tuple[np.ndarray, np.ndarray]] = []
        self.size, self.most = 0, KEPT

    def add(self, word: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.parts.append((word, n))
        self.size += len(word)
        if self.size > self.most:
            self.sum()
            self.most = max(KEPT, 2 * self.size)
            if self.size > KEPT:
                yield from self.close()

    def sum(self) -> None:
        word, n = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        order = np.argsort(word)
        word, n = word[order], n[order]
        head = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
        self.parts = [(word[head], np.add.reduceat(n, head))]
        self.size = len(head)

    def close(self) -> Iterator[pa.RecordBatch]:
        """What is left, as rows; nothing is afterwards."""
        if not self.size:
            return
        self.sum()
        ((word, n),) = self.parts
        cut = pa.array(np.append(np.arange(0, len(word), self.ROW), len(word)).astype(np.int32))
        lists = [pa.ListArray.from_arrays(cut, pa.array(x)) for x in (word, n)]
        yield pa.RecordBatch.from_arrays([*(pa.nulls(len(cut) - 1, x.type) for x in list(_TALLY)[:4]), pa.array(np.ones(len(cut) - 1, bool)), *lists], schema=_TALLY)
        self.parts, self.size, self.most = [], 0, KEPT


def decode(column: pa.Array, kind: np.dtype, limit: int = SLICE // 2) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Slices of rows of a column of ids: first and last row, flat ids, and each row's first one."""
    offsets = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = column.buffers()[2]
    ids = np.frombuffer(raw, np.uint8)[offsets[0] : offsets[-1]] if raw is not None and raw.size else np.empty(0, np.uint8)
    offsets = offsets - offsets[0]
    for a, b in slices(offsets, limit):
        yield a, b, np.frombuffer(ids[offsets[a] : offsets[b]].tobytes(), kind).astype(np.int64), (offsets[a : b + 1] - offsets[a]) // kind.itemsize


def count_ids(batches: Iterator[pa.RecordBatch], size: int, end: int) -> Iterator[pa.RecordBatch]:
    """(id, n) over all rows of a task, ends included."""
    counts = np.zeros(size, np.int64)
    for batch in batches:
        for a, b, flat, _ in decode(batch.column(0), id_type(size)):
            counts += np.bincount(flat, minlength=size)
            counts[end] += b - a
    (ids,) = np.nonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(counts[ids])], names=["id", "n"])


def kinds(counts: np.ndarray) -> np.ndarray:
    """The kind of each id: one for each of the most frequent ids, and the others dealt into the rest by their numbers."""
    kind = OWN_KIND + np.arange(len(counts)) % (KINDS - OWN_KIND)
    kind[np.argsort(-counts, kind="stable")[:OWN_KIND]] = np.arange(min(OWN_KIND, len(counts)))
    return kind


def count_after(batches: Iterator[pa.RecordBatch], kind: np.ndarray, end: int) -> Iterator[pa.RecordBatch]:
    """(pair, n) over all rows of a task: pair is id * KINDS + the kind of the id before; rows begin and close with an end."""
    counts = np.zeros(len(kind) * KINDS, np.int64)
    for batch in batches:
        for _, _, flat, bounds in decode(batch.column(0), id_type(len(kind)), CHUNK):
            seq = np.insert(flat, bounds, end)
            np.add.at(counts, seq[1:] * KINDS + kind[seq[:-1]], 1)
    (pair,) = np.nonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(pair), pa.array(counts[pair])], names=["pair", "n"])


def learn(batches: Iterator[pa.RecordBatch], model: Attention, passes: int, rate: float, seed: int) -> Iterator[pa.RecordBatch]:
    """(key, uses, d0, d1, ...): what a task changes in each row of DIM weights, times its uses; ids first, then the rest."""
    trim()
    start, old = model.embed, model.packed()
    model.embed = start.copy()
    for name in model.NAMES:
        setattr(model, name, getattr(model, name).copy())
    seen, uses = model.fit(((flat, bounds) for batch in batches for _, _, flat, bounds in decode(batch.column(0), id_type(len(start)), CHUNK)), passes, rate=rate, seed=seed)
    (ids,) = np.nonzero(uses)
    change = np.concatenate([model.embed[ids] - start[ids], model.packed() - old]).astype(float)
    weight = np.concatenate([uses[ids], np.full(len(old), seen)])
    key = np.concatenate([ids, len(start) + np.arange(len(old))])[weight > 0]
    change, weight = np.rint(change * weight[:, None] * UNIT).astype(np.int64)[weight > 0], weight[weight > 0]
    yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(weight), *(pa.array(c) for c in change.T)], names=["key", "uses", *_CHANGES])


_CHANGES = [f"d{i}" for i in range(DIM)]


def fit(ids: DataFrame, size: int, end: int) -> Attention:
    """A model of all ids of all rows of a table with a column ids."""
    model = Attention(size, end)
    context = ids.sparkSession.sparkContext
    rows = ids.mapInArrow(lambda it: count_ids(it, size, end), "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).toArrow()  # at most size rows
    counts = np.zeros(size)
    counts[np.asarray(rows.column("id"), np.int64)] = np.asarray(rows.column("n"))
    if not counts.sum():
        return model
    kind = kinds(counts)
    rows = ids.mapInArrow(lambda it: count_after(it, kind, end), "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).toArrow()  # at most size * KINDS rows
    after = np.zeros(size * KINDS)
    after[np.asarray(rows.column("pair"), np.int64)] = np.asarray(rows.column("n"))
    model.set_classes(counts, after.reshape(size, KINDS))
    passes = int(min(MOST_PASSES, max(1, -(-FEW // counts.sum()))))
    for k in range(ROUNDS):
        shared, rate = context.broadcast(model), RATE * (1 - k / ROUNDS)

        def run(batches: Iterator[pa.RecordBatch], shared=shared, rate=rate, k=k) -> Iterator[pa.RecordBatch]:
            return learn(batches, copy.copy(shared.value), passes, rate, TaskContext.get().partitionId() * ROUNDS + k)

        some = ids.where(F.pmod(F.xxhash64("ids"), F.lit(ROUNDS)) == k)
        changed = some.mapInArrow(run, ", ".join(f"{c} long" for c in ("key", "uses", *_CHANGES)))
        rows = changed.groupBy("key").agg(F.sum("uses").alias("uses"), *(F.sum(c).alias(c) for c in _CHANGES)).toArrow()  # a row for each DIM weights
        key = np.asarray(rows.column("key"), np.int64)
        change = np.stack([np.asarray(rows.column(c), float) for c in _CHANGES], 1) / UNIT / np.asarray(rows.column("uses"), float)[:, None]
        own = key < size
        model.embed[key[own]] += change[own].astype(np.float32)
        rest = model.packed()
        rest[key[~own] - size] += change[~own].astype(np.float32)
        model.unpack(rest)
        shared.unpersist()
    return model


_SCHEMA = "row long, doc_id long, held_out boolean, n_tokens long, known long, logs double, score double, word array<long>, times array<int>"


def score(docs: DataFrame, file: str | None = None) -> DataFrame:
    """All columns of the contract, from (doc_id, held_out, text)."""
    spark = docs.sparkSession
    bpe = Bpe(file or default_file())
    coder = spark.sparkContext.broadcast(bpe)
    docs = docs.select("doc_id", "held_out", "text").mapInArrow(lambda it: encode(it, coder.value, True), "doc_id long, held_out boolean, text string, ids binary, tally boolean, word array<long>, n array<long>")
    encoded = materialise(docs, "scoring-ids")
    docs = encoded.where(~F.col("tally"))
    training = docs.where(~F.col("held_out"))
    model = fit(training.select("ids"), bpe.size, bpe.added.get("<|endoftext|>", 0))
    counts = materialise(encoded.where("tally").select(F.inline(F.arrays_zip("word", "n"))).groupBy("word").agg(F.sum("n").alias("n")), "scoring-counts")
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    top = counts.where(F.col("n") >= F.lit(head_bound(counts, HEAD))).toArrow()  # at most HEAD rows
    head_word, head_n = (np.asarray(top.column(c), np.int64) for c in ("word", "n"))
    shared = spark.sparkContext.broadcast((model, Places(head_word), np.log10(head_n + 1.0)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, heads, logs = shared.value
        one_blas_thread()
        trim()
        next_row = TaskContext.get().partitionId() << 36
        for batch in batches:
            data, offsets = utf8(batch.column(2))
            for a, b, flat, bounds in decode(batch.column(3), id_type(len(model.embed))):
                hashes, first = word_hashes(LOWER[data[offsets[a] : offsets[b]]], offsets[a : b + 1] - offsets[a])
                n = b - a
                size = np.diff(first)
                word = np.append(hashes.view(np.int64), np.full(n, END_WORD))
                row = np.append(np.repeat(np.arange(n), size), np.arange(n))
                at = heads(word)
                hit = at >= 0
                known = np.bincount(row[hit], minlength=n)
                sums = np.bincount(row[hit], logs[at[hit]], n).astype(float)  # without a hit it counts
                rest = np.stack([row[~hit], word[~hit]], 1)
                rest = rest[np.lexsort((rest[:, 1], rest[:, 0]))]
                new = np.flatnonzero(np.concatenate([[True], (rest[1:] != rest[:-1]).any(1)])) if len(rest) else np.empty(0, np.int64)
                times = np.diff(np.append(new, len(rest))).astype(np.int32)
                cut = np.searchsorted(rest[new, 0], np.arange(n + 1)).astype(np.int32)
                lists = [pa.ListArray.from_arrays(pa.array(cut), pa.array(x)) for x in (rest[new, 1], times)]
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(next_row, next_row + n)), batch.column(0).slice(a, n).cast(pa.int64()), batch.column(1).slice(a, n), pa.array(size + 1), pa.array(known.astype(np.int64)), pa.array(sums), pa.array(model.score(flat, bounds)), *lists], names=[x.split()[0] for x in _SCHEMA.split(", ")])
                next_row += n

    rows = materialise(docs.select("doc_id", "held_out", "text", "ids").mapInArrow(run, _SCHEMA), "scoring-rows")
    rare = rows.select("row", F.inline(F.arrays_zip("word", "times"))).join(counts, "word")
    rare = rare.groupBy("row").agg(F.sum("times").alias("more"), F.sum(F.col("times") * F.log10(F.col("n") + 1.0)).alias("more_logs"))
    floor = float(np.log10(1.0 / (total.n + total.v + 1)))
    base = F.col("n_tokens") * F.lit(floor) + F.col("logs") + F.coalesce("more_logs", F.lit(0.0))
    out = rows.drop("word", "times").join(rare, "row", "left")
    return out.select("doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("more", F.lit(0).cast("long"))).alias("n_known"), F.lit(int(total.n)).cast("long").alias("train_tokens"), base.alias("base_score"), "score")


def op10_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = fold(table(spark, sf_dir, "documents"), 7).select("doc_id", (F.col("_fold") == 2).alias("held_out"), "text")
    return score(docs)


ORACLE_BASE = r"""
WITH d AS (
  SELECT doc_id, list_append(list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> ''), ' end') AS w, crc FROM documents_crc
), t AS (SELECT doc_id, crc % 7 = 2 AS held_out, unnest(w) AS v FROM d),
c AS (SELECT v, count(*) AS c FROM t WHERE NOT held_out GROUP BY v), tot AS (SELECT sum(c) AS n, count(*) AS k FROM c)
SELECT doc_id, any_value(held_out) AS held_out, count(*) AS n_tokens, count(c.c) AS n_known, any_value(tot.n) AS train_tokens,
  sum(log10((coalesce(c.c, 0) + 1) / (tot.n + tot.k + 1))) AS base_score
FROM t LEFT JOIN c USING (v), tot GROUP BY doc_id
"""
