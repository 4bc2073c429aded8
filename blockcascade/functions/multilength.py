"""Frequency codes of several lengths: the commonest values take the shortest codes.

Two bits name the class of a code; 1, 3, 6 or 16 bits follow, so that the 2 commonest values take 3 bits, the next 8
take 5, the next 64 take 8, and up to 65,536 more take 18. The entries stand before the codes in order of frequency.
"""

from __future__ import annotations

import numpy as np

from .values import Values, codes, take

PAYLOAD = np.array([1, 3, 6, 16])
FIRST = np.array([0, 2, 10, 74])  # rank of the first value of each class
MOST = int(FIRST[-1]) + (1 << 16)


def ranks(v: Values) -> tuple[np.ndarray, Values]:
    """Each value's rank by falling frequency, and the distinct values in that order (ties: the lesser code first)."""
    c, entries = codes(v)
    order = np.argsort(-np.bincount(c, minlength=len(entries)), kind="stable")
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    return place[c], take(entries, order)


def encode(rank: np.ndarray) -> bytes:
    """Bits of all codes, the first one in the highest bit of the first byte."""
    if len(rank) and rank.max() >= MOST:
        raise ValueError(f"more than {MOST} distinct values")
    kind = np.searchsorted(FIRST, rank, "right") - 1
    size = 2 + PAYLOAD[kind]
    word = (kind << PAYLOAD[kind]) | (rank - FIRST[kind])
    ends = np.cumsum(size)
    bits = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint8)
    for k in range(int(size.max()) if len(size) else 0):  # the k-th bit from the end of every code that has it
        some = size > k
        bits[ends[some] - 1 - k] = (word[some] >> k) & 1
    return np.packbits(bits).tobytes()


def decode(raw: bytes, n: int) -> np.ndarray:
    """Ranks of n codes: every bit position is read as if a code began there, and the true starts are followed."""
    bits = np.unpackbits(np.frombuffer(raw, np.uint8)).astype(np.int64)
    bits = np.concatenate([bits, np.zeros(20, np.int64)])
    kind = bits[:-1] << 1 | bits[1:]
    step, at, spots = (2 + PAYLOAD[kind]).tolist(), 0, np.empty(n, np.int64)
    for i in range(n):
        spots[i] = at
        at += step[at]
    kind = kind[spots]
    word = np.zeros(n, np.int64)
    for k in range(16):
        some = PAYLOAD[kind] > k
        word[some] = word[some] << 1 | bits[spots[some] + 2 + k]
    return FIRST[kind] + word
