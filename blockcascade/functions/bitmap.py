"""Positions inside a block: a sorted list, dense bits or runs, whichever is smallest (for at most 65,536 rows)."""

from __future__ import annotations

import numpy as np

HEAD = 8
LIST, DENSE, RUNS = 0, 1, 2


def runs_of(positions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last position of every run of neighbours."""
    if not len(positions):
        return positions, positions
    cut = np.flatnonzero(np.diff(positions) > 1)
    return positions[np.concatenate([[0], cut + 1])], positions[np.concatenate([cut, [len(positions) - 1]])]


def size(card: int, runs: int, n: int) -> int:
    """Bytes of the smallest form."""
    return HEAD + min(2 * card, -(-n // 8), 2 + 4 * runs)


def encode(positions: np.ndarray, n: int) -> bytes:
    first, last = runs_of(positions)
    options = [2 * len(positions), -(-n // 8), 2 + 4 * len(first)]
    kind = int(np.argmin(options))
    if kind == LIST:
        body = positions.astype("<u2").tobytes()
    elif kind == DENSE:
        flags = np.zeros(n, np.uint8)
        flags[positions] = 1
        body = np.packbits(flags, bitorder="little").tobytes()
    else:
        body = len(first).to_bytes(2, "little") + np.stack([first, last - first], 1).astype("<u2").tobytes()
    return bytes([kind, 0]) + len(positions).to_bytes(3, "little") + len(body).to_bytes(3, "little") + body


def decode(buf: np.ndarray, n: int, at: int = 0) -> tuple[np.ndarray, int]:
    """Sorted positions, and the end of what was read."""
    kind, long = int(buf[at]), int.from_bytes(buf[at + 5 : at + 8].tobytes(), "little")
    body, end = buf[at + HEAD : at + HEAD + long], at + HEAD + long
    if kind == LIST:
        return np.frombuffer(body.tobytes(), "<u2").astype(np.int64), end
    if kind == DENSE:
        return np.flatnonzero(np.unpackbits(body, bitorder="little")[:n]), end
    pairs = np.frombuffer(body[2:].tobytes(), "<u2").reshape(-1, 2).astype(np.int64)
    size_ = pairs[:, 1] + 1
    ends = np.cumsum(size_)
    return np.arange(int(size_.sum())) + np.repeat(pairs[:, 0] - (ends - size_), size_), end
