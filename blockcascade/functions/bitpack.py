"""Integers in pages of 128: frame of reference, bit-packing with one width a page, and patched bit-packing.

A page packed at width w takes 16 w bytes, whatever w is; the last page is padded.
"""

from __future__ import annotations

import numpy as np

PAGE = 128
U64 = np.uint64


def bit_width(v: np.ndarray) -> np.ndarray:
    """Bits of unsigned values (0 for 0), exactly."""
    v = v.astype(U64, copy=False)
    if v.size and v.max() < 1 << 53:
        return np.frexp(v.astype(np.float64))[1].astype(np.int64)
    low = np.frexp((v & U64(0xFFFFFFFF)).astype(np.float64))[1].astype(np.int64)  # halves of 32 bits are exact as doubles
    high = v >> U64(32)
    return np.where(high > 0, np.frexp(high.astype(np.float64))[1] + 32, low) if high.any() else low


def pages(v: np.ndarray, page: int = PAGE) -> np.ndarray:
    """Unsigned values padded with zeros to whole pages."""
    n = -(-len(v) // page) if len(v) else 0
    out = np.zeros(n * page, U64)
    out[: len(v)] = v
    return out.reshape(n, page)


def pack(v: np.ndarray, w: int) -> np.ndarray:
    """Rows of values, each at w bits, as rows of bytes."""
    if not w:
        return np.empty((len(v), 0), np.uint8)
    whole = np.ascontiguousarray(np.ascontiguousarray(v).view(np.uint8).reshape(*v.shape, 8)[:, :, : -(-w // 8)])
    if not w % 8:
        return whole.reshape(len(v), -1)
    each = np.unpackbits(whole, axis=2, bitorder="little", count=w)
    return np.packbits(each.reshape(len(v), -1), axis=1, bitorder="little")


def unpack(raw: np.ndarray, w: int, page: int = PAGE) -> np.ndarray:
    """The inverse of pack."""
    if not w:
        return np.zeros((len(raw), page), U64)
    each = np.unpackbits(raw, axis=1, bitorder="little").reshape(len(raw), page, w)
    out = np.zeros((len(raw), page, 8), np.uint8)
    whole = -(-w // 8)
    padded = np.zeros((len(raw), page, whole * 8), np.uint8)
    padded[:, :, :w] = each
    out[:, :, :whole] = np.packbits(padded, axis=2, bitorder="little")
    return out.view(U64)[:, :, 0]


def unpack_scalar(raw: bytes, w: int, page: int = PAGE) -> list[int]:
    """The same, value by value."""
    whole, mask = int.from_bytes(raw, "little"), (1 << w) - 1
    return [(whole >> (i * w)) & mask for i in range(page)]


def bp_encode(deltas: np.ndarray, page: int = PAGE) -> bytes:
    """Pages as width byte and packed values."""
    p = pages(deltas, page)
    w = bit_width(p.max(1)) if len(p) else np.empty(0, np.int64)
    starts, out = _places(1 + _packed_bytes(w, page))
    out[starts] = w
    _put_pages(out, starts + 1, p, w, page)
    return out.tobytes()


def _packed_bytes(w: np.ndarray, page: int) -> np.ndarray:
    return -(-page * w // 8)


def _places(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where parts of these sizes begin, and room for all."""
    ends = np.cumsum(sizes)
    return ends - sizes, np.empty(int(ends[-1]) if len(ends) else 0, np.uint8)


def _put_pages(out: np.ndarray, starts: np.ndarray, p: np.ndarray, w: np.ndarray, page: int) -> None:
    for width in np.unique(w).tolist():
        if width:
            at = np.flatnonzero(w == width)
            out[starts[at][:, None] + np.arange(-(-page * width // 8))] = pack(p[at], width)


def _layout(buf: np.ndarray, count: int, at: int, page: int, head: int) -> tuple[list[int], list[int]]:
    places, widths = [], []
    step = page // 8
    for _ in range(count):
        places.append(at)
        widths.append(int(buf[at]))
        at += head + step * int(buf[at])
    places.append(at)
    return places, widths


def bp_decode(buf: np.ndarray, n: int, at: int = 0, page: int = PAGE, scalar: bool = False) -> tuple[np.ndarray, int]:
    """Unsigned values and the end of what was read."""
    count = -(-n // page)
    places, widths = _layout(buf, count, at, page, 1)
    if scalar:
        flat = [x for a, b, w in zip(places, places[1:], widths, strict=False) for x in unpack_scalar(buf[a + 1 : b].tobytes(), w, page)]
        return np.array(flat[:n], U64), places[-1]
    out = np.zeros((count, page), U64)
    w = np.array(widths)
    start = np.array(places[:-1], np.int64)
    for width in set(widths) - {0}:
        rows = np.flatnonzero(w == width)
        out[rows] = unpack(buf[start[rows][:, None] + 1 + np.arange(page // 8 * width)], width, page)
    return out.reshape(-1)[:n], places[-1]


def pfor_plan(deltas: np.ndarray, page: int = PAGE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per page: the width that makes it smallest (the least of equals), the largest width, and the bytes."""
    return _plan(bit_width(pages(deltas, page)), page)


def _plan(w: np.ndarray, page: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The plan from the widths of each page's values."""
    top = w.max(1) if len(w) else np.empty(0, np.int64)
    k = np.arange(int(top.max()) + 1 if len(w) else 1)
    held = np.bincount((np.arange(len(w))[:, None] * len(k) + w).reshape(-1), minlength=len(k) * len(w)).reshape(-1, len(k))
    counts = page - np.cumsum(held, 1)  # values of more than k bits
    cost = 3 + page // 8 * k + counts * (1 + -(-np.maximum(top[:, None] - k, 0) // 8))
    cost = np.where(k <= top[:, None], cost, 1 << 40)
    best = cost.argmin(1) if len(w) else top
    return best, top, cost[np.arange(len(w)), best] if len(w) else top


def pfor_encode(deltas: np.ndarray, page: int = PAGE) -> bytes:
    """Pages as width, number of exceptions, high bytes of each, low bits, then the exceptions' places and high parts."""
    p = pages(deltas, page)
    w = bit_width(p)
    best, top, _ = _plan(w, page)
    low = np.where(best[:, None] < 64, p & ((U64(1) << np.minimum(best, 63).astype(U64)) - U64(1))[:, None], p) if len(p) else p
    over = w > best[:, None]
    count = over.sum(1)
    high = np.where(count > 0, -(-(top - best) // 8), 0)
    body = _packed_bytes(best, page)
    starts, out = _places(3 + body + count * (1 + high))
    out[starts], out[starts + 1], out[starts + 2] = best, count, high
    _put_pages(out, starts + 3, low, best, page)
    row, col = np.nonzero(over)
    at = (starts + 3 + body)[row] + (np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)) * (1 + high[row])
    rest, tall = p[row, col] >> best[row].astype(U64), high[row]
    out[at] = col
    for j in range(int(high.max()) if len(high) else 0):
        some = tall > j
        out[at[some] + 1 + j] = (rest[some] >> U64(8 * j)) & U64(255)
    return out.tobytes()


def pfor_decode(buf: np.ndarray, n: int, at: int = 0, page: int = PAGE, scalar: bool = False) -> tuple[np.ndarray, int]:
    """Unsigned values and the end of what was read."""
    count = -(-n // page)
    step = page // 8
    heads = []
    for _ in range(count):
        k, e, high = int(buf[at]), int(buf[at + 1]), int(buf[at + 2])
        heads.append((at + 3, k, e, high))
        at += 3 + step * k + e * (1 + high)
    out = np.zeros((count, page), U64)
    w = np.array([h[1] for h in heads])
    start = np.array([h[0] for h in heads], np.int64)
    for width in set(w.tolist()) - {0}:
        rows = np.flatnonzero(w == width)
        if scalar:
            for r in rows.tolist():
                out[r] = unpack_scalar(buf[start[r] : start[r] + step * width].tobytes(), width, page)
        else:
            out[rows] = unpack(buf[start[rows][:, None] + np.arange(step * width)], width, page)
    for r, (place, k, e, high) in enumerate(heads):
        if e:
            cells = buf[place + step * k : place + step * k + e * (1 + high)].reshape(e, 1 + high)
            part = np.zeros((e, 8), np.uint8)
            part[:, :high] = cells[:, 1:]
            out[r, cells[:, 0]] |= part.view(U64)[:, 0] << U64(k)
    return out.reshape(-1)[:n], at
