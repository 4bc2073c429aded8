"""Published XOR-based codecs for doubles, as baselines: FPC, Gorilla, Chimp and Chimp128.

Bits go into one stream; values are 64-bit patterns. The stream begins with the first value as it is.
"""

from __future__ import annotations

import numpy as np

_M = (1 << 64) - 1


class Bits:
    """A growing bit stream, most significant bit first."""

    def __init__(self):
        self.out, self.acc, self.n = bytearray(), 0, 0

    def put(self, value: int, bits: int) -> None:
        self.acc, self.n = (self.acc << bits) | value, self.n + bits
        if self.n >= 512:
            keep = self.n % 8
            self.out += (self.acc >> keep).to_bytes((self.n - keep) // 8, "big")
            self.acc, self.n = self.acc & ((1 << keep) - 1), keep

    def done(self) -> bytes:
        pad = -self.n % 8
        return bytes(self.out) + ((self.acc << pad).to_bytes((self.n + pad) // 8, "big") if self.n else b"")


class Reader:
    def __init__(self, raw: bytes):
        self.raw, self.at = raw, 0

    def get(self, bits: int) -> int:
        if not bits:
            return 0
        a, b = self.at >> 3, (self.at + bits + 7) >> 3
        word = int.from_bytes(self.raw[a:b], "big") >> (8 * b - self.at - bits)
        self.at += bits
        return word & ((1 << bits) - 1)


def _words(v: np.ndarray) -> list[int]:
    return v.view(np.uint64).tolist()


def _doubles(w: list[int]) -> np.ndarray:
    return np.array(w, np.uint64).view(np.float64)


def _lead(x: int) -> int:
    return 64 - x.bit_length()


def _trail(x: int) -> int:
    return (x & -x).bit_length() - 1


# ---------------------------------------------------------------- Gorilla


def gorilla_encode(v: np.ndarray) -> bytes:
    out, last, lead, size = Bits(), 0, -1, 0
    for i, w in enumerate(_words(v)):
        x, last = w ^ last, w
        if not i:
            out.put(w, 64)
        elif not x:
            out.put(0, 1)
        else:
            a, b = min(_lead(x), 31), _trail(x)
            if lead >= 0 and a >= lead and b >= 64 - lead - size:  # fits the window in use
                out.put(0b10, 2)
                out.put(x >> (64 - lead - size), size)
            else:
                lead, size = a, 64 - a - b
                out.put(0b11, 2)
                out.put(lead, 5)
                out.put(size & 63, 6)  # 64 is written as 0
                out.put(x >> b, size)
    return out.done()


def gorilla_decode(raw: bytes, n: int) -> np.ndarray:
    r, out, lead, size = Reader(raw), [], 0, 0
    for i in range(n):
        if not i:
            out.append(r.get(64))
        elif not r.get(1):
            out.append(out[-1])
        else:
            if r.get(1):
                lead, size = r.get(5), r.get(6) or 64
            out.append(out[-1] ^ (r.get(size) << (64 - lead - size)))
    return _doubles(out)


# ---------------------------------------------------------------- Chimp and Chimp128

_STEPS = (0, 8, 12, 16, 18, 20, 22, 24)  # fixed values: classes of leading zeros


def _class(lead: int) -> int:
    return max(i for i, s in enumerate(_STEPS) if s <= lead)


def _chimp_put(out: Bits, x: int, held: int) -> int:
    """Writes an XOR (flags 00 are the caller's when it is 0); returns the class of leading zeros in use."""
    c = _class(_lead(x))
    if _trail(x) > 6:
        size = 64 - _STEPS[c] - _trail(x)
        out.put(0b01, 2)
        out.put(c, 3)
        out.put(size, 6)
        out.put(x >> _trail(x), size)
        return -1
    if c == held:
        out.put(0b10, 2)
    else:
        out.put(0b11, 2)
        out.put(c, 3)
    out.put(x, 64 - _STEPS[c])
    return c


def chimp_encode(v: np.ndarray) -> bytes:
    out, last, held = Bits(), 0, -1
    for i, w in enumerate(_words(v)):
        x, last = w ^ last, w
        if not i:
            out.put(w, 64)
        elif not x:
            out.put(0b00, 2)
            held = -1
        else:
            held = _chimp_put(out, x, held)
    return out.done()


def chimp_decode(raw: bytes, n: int) -> np.ndarray:
    r, out, held = Reader(raw), [], 0
    for i in range(n):
        if not i:
            out.append(r.get(64))
            continue
        flag = r.get(2)
        if flag == 0b00:
            out.append(out[-1])
        elif flag == 0b01:
            lead, size = _STEPS[r.get(3)], r.get(6)
            out.append(out[-1] ^ (r.get(size) << (64 - lead - size)))
        else:
            held = r.get(3) if flag == 0b11 else held
            out.append(out[-1] ^ r.get(64 - _STEPS[held]))
    return _doubles(out)


_BACK, _KEY = 128, (1 << 14) - 1


def chimp128_encode(v: np.ndarray) -> bytes:
    out, held = Bits(), -1
    words, seen = _words(v), {}
    for i, w in enumerate(words):
        if not i:
            out.put(w, 64)
        else:
            at = seen.get(w & _KEY, -1)
            far = w ^ words[at] if at >= 0 and i - at <= _BACK else None
            if far == 0:
                out.put(0b00, 2)
                out.put(i - at - 1, 7)
                held = -1
            elif far is not None and _trail(far) > 13:
                c = _class(_lead(far))
                size = 64 - _STEPS[c] - _trail(far)
                out.put(0b01, 2)
                out.put(i - at - 1, 7)
                out.put(c, 3)
                out.put(size, 6)
                out.put(far >> _trail(far), size)
                held = -1
            else:
                x = w ^ words[i - 1]
                c = _class(_lead(x)) if x else 7
                if c == held:
                    out.put(0b10, 2)
                else:
                    out.put(0b11, 2)
                    out.put(c, 3)
                out.put(x, 64 - _STEPS[c])
                held = c
        seen[w & _KEY] = i
    return out.done()


def chimp128_decode(raw: bytes, n: int) -> np.ndarray:
    r, out, held = Reader(raw), [], 0
    for i in range(n):
        if not i:
            out.append(r.get(64))
            continue
        flag = r.get(2)
        if flag == 0b00:
            out.append(out[i - 1 - r.get(7)])
        elif flag == 0b01:
            base, lead, size = out[i - 1 - r.get(7)], _STEPS[r.get(3)], r.get(6)
            out.append(base ^ (r.get(size) << (64 - lead - size)))
        else:
            held = r.get(3) if flag == 0b11 else held
            out.append(out[-1] ^ r.get(64 - _STEPS[held]))
    return _doubles(out)


# ---------------------------------------------------------------- FPC


class _Predictors:
    """Two tables: one by the history of values, one by the history of differences."""

    def __init__(self, table_bits: int):
        self.mask = (1 << table_bits) - 1
        self.by_value, self.by_delta = [0] * (1 << table_bits), [0] * (1 << table_bits)
        self.hv = self.hd = self.last = 0

    def guesses(self) -> tuple[int, int]:
        return self.by_value[self.hv], (self.by_delta[self.hd] + self.last) & _M

    def learn(self, w: int) -> None:
        self.by_value[self.hv] = w
        self.hv = ((self.hv << 6) ^ (w >> 48)) & self.mask
        delta = (w - self.last) & _M
        self.by_delta[self.hd] = delta
        self.hd = ((self.hd << 2) ^ (delta >> 40)) & self.mask
        self.last = w


def fpc_encode(v: np.ndarray, table_bits: int = 16) -> bytes:
    p, heads, body = _Predictors(table_bits), Bits(), bytearray()
    for w in _words(v):
        a, b = p.guesses()
        which = int((w ^ b) < (w ^ a))
        x = w ^ (b if which else a)
        zero = min(_lead(x) // 8, 8)
        zero = 3 if zero == 4 else zero
        heads.put(which, 1)
        heads.put(zero if zero < 4 else zero - 1, 3)
        body += x.to_bytes(8, "big")[zero:]
        p.learn(w)
    return heads.done() + bytes(body)


def fpc_decode(raw: bytes, n: int, table_bits: int = 16) -> np.ndarray:
    p, heads, at, out = _Predictors(table_bits), Reader(raw), (n + 1) // 2, []
    for _ in range(n):
        a, b = p.guesses()
        which, code = heads.get(1), heads.get(3)
        zero = code if code < 4 else code + 1
        x = int.from_bytes(raw[at : at + 8 - zero], "big")
        at += 8 - zero
        w = x ^ (b if which else a)
        out.append(w)
        p.learn(w)
    return _doubles(out)


CODECS = {"fpc": (fpc_encode, fpc_decode), "gorilla": (gorilla_encode, gorilla_decode), "chimp": (chimp_encode, chimp_decode), "chimp128": (chimp128_encode, chimp128_decode)}
