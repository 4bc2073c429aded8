"""Values of a block: numpy int64 for integers, float64 for doubles, Arrow binary arrays for strings.

Equality of doubles is equality of bits, so they are compared as int64 views.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

INT, LONG, DOUBLE, STRING = "int", "long", "double", "string"
WIDTH = {INT: 4, LONG: 8, DOUBLE: 8}
HEADER = 8
Values = np.ndarray | pa.Array


def size(v: Values) -> int:
    return len(v)


def string_bytes(v: pa.Array) -> int:
    return int(pc.sum(pc.binary_length(v)).as_py() or 0) if len(v) else 0


def raw_bytes(v: Values, kind: str) -> int:
    """Bytes in memory: fixed width, or pool and 4-byte lengths."""
    return string_bytes(v) + 4 * len(v) if kind == STRING else WIDTH[kind] * len(v)


def take(v: Values, at: np.ndarray) -> Values:
    return v.take(pa.array(at)) if isinstance(v, pa.Array) else v[at]


def bits(v: np.ndarray) -> np.ndarray:
    return v.view(np.int64) if v.dtype == np.float64 else v


def codes(v: Values) -> tuple[np.ndarray, Values]:
    """Dense codes and the distinct values in ascending order (bit order for doubles)."""
    if isinstance(v, pa.Array):
        d = v.dictionary_encode()
        order = np.asarray(pc.sort_indices(d.dictionary)) if len(d.dictionary) else np.empty(0, np.int64)
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        return place[np.asarray(d.indices, np.int64)] if len(v) else np.empty(0, np.int64), d.dictionary.take(pa.array(order.astype(np.int64)))
    b = bits(v)
    if not len(b):
        return np.empty(0, np.int64), v[:0]
    low = int(b.min())
    span = int(b.max()) - low + 1
    if span <= 4 * len(b) + 1024:
        at = b - low
        held = np.zeros(span, bool)
        held[at] = True
        entries, c = np.flatnonzero(held) + low, (np.cumsum(held) - 1)[at]
    elif len(b) < 2048 or 4 * len(np.unique(some := b[:: len(b) // 512])) > 3 * len(some):  # mostly different: sorting is faster than hashing
        entries, c = np.unique(b, return_inverse=True)
    else:
        d = pa.array(b).dictionary_encode()
        found = np.asarray(d.dictionary)
        order = np.argsort(found)
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        entries, c = found[order], place[np.asarray(d.indices)]
    return c, entries.view(np.float64) if v.dtype == np.float64 else entries


def changes(v: Values, coded=codes) -> np.ndarray:
    """Positions at which a run begins."""
    if not len(v):
        return np.empty(0, np.int64)
    key = coded(v)[0] if isinstance(v, pa.Array) else bits(v)
    return np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))


@dataclass(frozen=True)
class Stats:
    """What one pass over a block yields."""

    n: int
    n_unique: int
    n_runs: int
    top_count: int
    low: object = None
    high: object = None

    @property
    def avg_run(self) -> float:
        return self.n / self.n_runs if self.n_runs else 0.0

    @property
    def unique_share(self) -> float:
        return self.n_unique / self.n if self.n else 0.0


def stats(v: Values, kind: str, coded=codes) -> Stats:
    if not len(v):
        return Stats(0, 0, 0, 0)
    c, entries = coded(v)
    runs = 1 + int(np.count_nonzero(c[1:] != c[:-1]))
    low, high = (entries[0].as_py(), entries[-1].as_py()) if kind == STRING else (v.min().item(), v.max().item())
    return Stats(len(v), len(entries), runs, int(np.bincount(c).max()), low, high)
