"""Shared pieces of the training-data operators: table access, shared scratch space, byte-level kernels.

Kernels work on the UTF-8 bytes of an Arrow batch in slices of a few megabytes, so that memory stays bounded
whatever the batch size is. A single text longer than a slice is its own slice.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SLICE_BYTES = 1 << 20
U64 = np.uint64


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir; a local one is set only where the session names none."""
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place:
        if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
            if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="blockcascade-"))
        place = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return place.rstrip("/")


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df to the shared scratch folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def release(df: DataFrame) -> None:
    """Delete the files of a materialised table once nothing reads them any more."""
    jvm = df.sparkSession._jvm
    conf = df.sparkSession._jsc.hadoopConfiguration()
    for folder in {f.rpartition("/")[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(conf).delete(path, True)


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark's cleaner drop the shuffle files of finished jobs now instead of at some later collection of garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def fold(df: DataFrame, modulus: int) -> DataFrame:
    """crc32 of the decimal text of doc_id, modulo a number: the fold that decides who may be learned from."""
    return df.withColumn("_fold", F.crc32(F.col("doc_id").cast("string").cast("binary")) % modulus)


def in_sample(key: str, n: int, want: int) -> Column:
    """A predicate that keeps about 1.3 * want of n rows by a hash of the key, or all of them if n is not much larger.

    An ordered limit alone makes every partition send `want` rows to the driver; after this it gets about as many in all.
    """
    cut = min(1.0, 1.3 * (want + 100) / max(n, 1))
    return F.pmod(F.xxhash64(F.lit(17), key), F.lit(1 << 30)) < F.lit(int(cut * (1 << 30)))


def head_bound(counts: DataFrame, most: int) -> int:
    """The least power of two that at most `most` rows reach in column n."""
    rows = counts.groupBy(F.floor(F.log2("n")).cast("int").alias("k")).agg(F.count("*").alias("m")).collect()  # 64 rows at most
    bound, above = 1 << 62, 0
    for k, m in sorted(((r.k, r.m) for r in rows), reverse=True):
        above += m
        if above > most:
            break
        bound = 1 << k
    return bound


# ---------------------------------------------------------------- bytes of an Arrow column


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and int64 offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    if not len(column):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.empty(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(offsets: np.ndarray, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about `limit` bytes; one row at least."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


# ---------------------------------------------------------------- words and rolling hashes

_SEP = np.zeros(256, bool)
_SEP[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_Q = 0xD6E8FEB86659FD93
_FAMILY = ((0x9E3779B97F4A7C15, 0xA0761D6478BD642F), (0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3))  # odd numbers of two hash families
_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], U64)
_tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base^i and base^-i modulo 2^64 for i <= n; tables up to a few slices are kept."""
    kept = _tables.get(base)
    if kept is None or len(kept[0]) <= n:
        size = 1 << max(16, int(n + 1).bit_length())
        out = []
        for b in (base, pow(base, -1, 1 << 64)):
            p = np.ones(size, U64)
            p[1:] = U64(b)
            np.multiply.accumulate(p, out=p)
            out.append(p)
        kept = (out[0], out[1])
        if size <= 1 << 22:
            _tables[base] = kept
    return kept


def mix(h: np.ndarray) -> np.ndarray:
    """Final avalanche of 64-bit values (the well-known splitmix steps)."""
    h = h ^ (h >> U64(30))
    h *= U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h *= U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


def prefix_hash(values: np.ndarray, base: int) -> np.ndarray:
    """Running sums of values[i] * base^i; n + 1 entries."""
    out = np.zeros(len(values) + 1, U64)
    np.cumsum(values * _powers(base, len(values))[0][: len(values)], out=out[1:])
    return out


def spans_hash(prefix: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int) -> np.ndarray:
    """Hash of every span [start, end) of the sequence behind prefix, the same wherever the span stands."""
    return mix((prefix[ends] - prefix[starts]) * _powers(base, len(prefix))[1][starts] + (ends - starts).astype(U64))


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends (bytes) of the words [^\\x20\\x09-\\x0D]+ of all rows, and each row's first word (n + 1 entries)."""
    n = len(data)
    if not n:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.zeros(len(offsets), np.int64)
    solid = ~_SEP[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before, after = np.ones(n, bool), np.ones(n, bool)
    before[1:] = ~solid[:-1]
    after[:-1] = ~solid[1:]
    starts = np.flatnonzero(solid & (before | edge[:-1]))
    ends = np.flatnonzero(solid & (after | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def span_bytes_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, family: int = 0) -> np.ndarray:
    """A 64-bit hash of every byte span: a sum over its 8-byte pieces of a mixed function of the piece and its place.

    The function is no polynomial, so that no pattern of letters cancels out. Two families are independent of each
    other: both together make a key of 128 bits.
    """
    if not len(starts):
        return np.empty(0, U64)
    size = ends - starts
    pieces = (size + 7) >> 3
    head = np.cumsum(pieces) - pieces
    place = np.arange(int(pieces.sum())) - np.repeat(head, pieces)
    padded = np.append(data, np.zeros(8, np.uint8))
    lanes = np.ndarray((len(data) + 1,), np.dtype("<u8"), padded, strides=(1,))
    piece = lanes[np.repeat(starts, pieces) + 8 * place] & _MASK[np.minimum(np.repeat(size, pieces) - 8 * place, 8)]
    mixed = mix(piece * U64(_FAMILY[family][0]) ^ ((place.astype(U64) + U64(1)) * U64(_FAMILY[family][1])))
    return mix(np.add.reduceat(mixed, head) + size.astype(U64))


def word_hashes(data: np.ndarray, offsets: np.ndarray, family: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """A 64-bit hash for every word of all rows, and each row's first word (n + 1 entries)."""
    starts, ends, first = words(data, offsets)
    return span_bytes_hashes(data, starts, ends, family), first


def _run_sums(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    total = np.zeros(len(values) + 1, U64)
    np.cumsum(values, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]


def ordered_hash(word: np.ndarray, first: np.ndarray, family: int = 0) -> np.ndarray:
    """One hash for each row's words in their order; any length, no pattern of words cancels out."""
    place = (np.arange(len(word)) - np.repeat(first[:-1], np.diff(first))).astype(U64)
    salted = word ^ mix(place * U64(_FAMILY[family][1]) + U64(_FAMILY[family][0]))
    return mix(_run_sums(mix(salted), first) + np.diff(first).astype(U64))


def set_hash(flat: np.ndarray, bounds: np.ndarray, family: int = 0) -> np.ndarray:
    """One hash for each row's set of values, whatever their order."""
    return mix(_run_sums(mix(flat ^ U64(_FAMILY[family][0])), bounds) + np.diff(bounds).astype(U64))


def window_hashes(word: np.ndarray, first: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of every window of `width` words inside a row; first windows by row (n + 1 entries); each one's first word."""
    counts = np.maximum(np.diff(first) - width + 1, 0)
    bounds = np.concatenate([[0], np.cumsum(counts)])
    at = np.arange(bounds[-1]) - np.repeat(bounds[:-1], counts) + np.repeat(first[:-1], counts)
    if not len(at):
        return np.empty(0, U64), bounds, at
    return spans_hash(prefix_hash(word, _Q), at, at + width, _Q), bounds, at


def sequence_hash(word: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """One hash for each row's run of words [lo, hi)."""
    return spans_hash(prefix_hash(word, _Q), lo, hi, _Q)


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indexes start, start + 1, ... for every run, in one flat array."""
    total = int(lengths.sum())
    if not total:
        return np.empty(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total) + np.repeat(starts - (ends - lengths), lengths)


class Places:
    """Where each of some distinct 64-bit keys stands, by open addressing: faster than binary search in tables beyond a cache."""

    def __init__(self, keys: np.ndarray):
        self.keys = keys
        self.bits = max(4, (4 * len(keys)).bit_length())
        self.slots, self.at = np.zeros(1 << self.bits, keys.dtype), np.full(1 << self.bits, -1, np.int32)
        rest = np.arange(len(keys))
        slot = self._slot(keys)
        while len(rest):
            free = self.at[slot] < 0
            self.at[slot[free]] = rest[free]  # of several for one slot the last one stays
            own = self.at[slot] != rest
            self.slots[slot[~own]] = keys[rest[~own]]
            rest, slot = rest[own], (slot[own] + 1) & ((1 << self.bits) - 1)

    def __reduce__(self) -> tuple:
        return Places, (self.keys,)  # the table is made anew where it is used

    def _slot(self, values: np.ndarray) -> np.ndarray:
        return ((values.view(U64) * U64(_FAMILY[0][0])) >> U64(64 - self.bits)).astype(np.int64)

    def __call__(self, values: np.ndarray) -> np.ndarray:
        """The place of each value among the keys, or -1."""
        slot = self._slot(values)
        out = np.take(self.at, slot)
        rest = np.flatnonzero(np.take(self.slots, slot) != values)
        slot = slot[rest]
        while len(rest):
            go = out[rest] >= 0  # an empty slot ends the search
            rest, slot = rest[go], (slot[go] + 1) & ((1 << self.bits) - 1)
            out[rest] = self.at[slot]
            go = self.slots[slot] != values[rest]
            rest, slot = rest[go], slot[go]
        return out


def one_blas_thread() -> None:
    """Keep numpy's matrix products on one thread: on many small ones, more threads only wait for each other."""
    with contextlib.suppress(OSError):
        for path in {line.split()[-1] for line in open("/proc/self/maps") if "openblas" in line}:
            lib = ctypes.CDLL(path)
            for name in ("openblas_set_num_threads", "scipy_openblas_set_num_threads64_", "scipy_openblas_set_num_threads"):
                if hasattr(lib, name):
                    getattr(lib, name)(1)
