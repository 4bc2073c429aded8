"""Static symbol tables for strings: up to 255 symbols of 1 to 8 bytes, learned on a sample of the block.

Five rounds encode the sample by longest match, count the symbols used and the pairs of neighbours, and keep the 255
candidates with the largest gain (count times length). Code 255 stands before a literal byte. The whole block is one
stream: strings are cut apart by their lengths after decoding.
"""

from __future__ import annotations

import numpy as np

ESCAPE = 255
LONGEST = 8
SAMPLE_BYTES = 16_384
PIECE = 1 << 15
LANES_FROM = HASHED_FROM = 1 << 16
U64 = np.uint64
_MASK = np.array([(1 << (8 * k)) - 1 for k in range(9)], U64)

_SHIFT = U64(50)
_BYTES = [bytes([i]) for i in range(256)]


def _three(words: np.ndarray) -> np.ndarray:
    """16-bit hash of the first three bytes of 32-bit words."""
    return (words << np.uint32(8)) * np.uint32(0x9E3779B1) >> np.uint32(16)


class SymbolTable:
    """Symbols in code order, with lookup by length."""

    def __init__(self, symbols: list[bytes]):
        self.symbols = symbols
        self.lengths = np.array([len(s) for s in symbols], np.int64)
        own: dict[int, list[tuple[int, int]]] = {}
        self.one, self.two = np.full(256, ESCAPE, np.uint8), np.full(1 << 16, ESCAPE, np.uint8)
        self.longer = np.zeros(1 << 16, np.int16)  # for each pair of first bytes, a bit for each length of 3 and more that some symbol has
        for i, x in enumerate(symbols):
            k = len(x)
            if k == 1:
                self.one[x[0]] = i
            elif k == 2:
                self.two[x[0] | x[1] << 8] = i
            else:
                self.longer[x[0] | x[1] << 8] |= 1 << k
                own.setdefault(k, []).append((int.from_bytes(x, "little"), i))
        self.hashed = None
        self.by_length = {}
        for k, pairs in own.items():
            pairs.sort()
            self.by_length[k] = np.array([x for x, _ in pairs], U64), np.array([i for _, i in pairs], np.uint8)

    def matches(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Code and length of the longest symbol at every byte (ESCAPE and 1 where none fits), piece by piece, so that what lies between stays in cache."""
        n = len(data)
        code, length = self.one[data], np.ones(n, np.uint8)
        padded = np.concatenate([data, np.zeros(LONGEST, np.uint8)])
        match = self._match_hashed if n >= HASHED_FROM and self.by_length and self._hashes() else self._match
        for a in range(0, n - 1, PIECE):
            match(padded, a, min(a + PIECE, n - 1), n, code, length)
        return code, length

    def _match(self, padded: np.ndarray, a: int, b: int, n: int, code: np.ndarray, length: np.ndarray) -> None:
        """Symbols of two bytes and more from a to b; two bytes come from a table, longer ones are searched only where their first two bytes stand."""
        pair = padded[a:b].astype(np.int64) | padded[a + 1 : b + 1].astype(np.int64) << 8
        code, length = code[a:b], length[a:b]
        two = self.two[pair]
        hit = two != ESCAPE
        np.copyto(code, two, where=hit)
        length += hit
        lengths = self.longer[pair]
        left = np.flatnonzero(lengths)
        if not len(left):
            return
        ahead = np.ndarray((n,), np.dtype("<u8"), padded, strides=(1,))[a:b][left]
        lengths = lengths[left]
        for k in sorted(self.by_length, reverse=True):
            some = np.flatnonzero(lengths & (1 << k))
            if b > n - k:
                some = some[left[some] <= n - k - a]
            keys, ids = self.by_length[k]
            word = ahead[some] & _MASK[k]
            at = np.minimum(np.searchsorted(keys, word), len(keys) - 1)
            hit = keys[at] == word
            found = some[hit]
            code[left[found]], length[left[found]] = ids[at[hit]], k
            lengths[found] = 0

    def _hashes(self) -> tuple[np.ndarray, list[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.uint64]]] | bool:
        """For long data: lengths by hash of the first three bytes, and (length, keys, codes, key at each slot, factor) with no two keys in a slot; False if no factor does that."""
        if self.hashed is None:
            lengths, tables = np.zeros(1 << 16, np.int16), []
            for k in sorted(self.by_length, reverse=True):
                keys, ids = self.by_length[k]
                np.bitwise_or.at(lengths, _three(keys.astype(np.uint32)), 1 << k)
                odd = (U64(pow(0x9E3779B97F4A7C15, i, 1 << 64)) for i in range(1, 200))
                factor = next((f for f in odd if len(np.unique(keys * f >> _SHIFT)) == len(keys)), None)
                if factor is None:
                    self.hashed = False
                    return self.hashed
                slots = keys * factor >> _SHIFT
                table = np.zeros(1 << (64 - int(_SHIFT)), np.uint8)
                table[slots] = np.arange(len(keys))
                tables.append((k, keys, ids, table, factor))
            self.hashed = lengths, tables
        return self.hashed

    def _match_hashed(self, padded: np.ndarray, a: int, b: int, n: int, code: np.ndarray, length: np.ndarray) -> None:
        """The same as _match."""
        longer, tables = self._hashes()
        code, length = code[a:b], length[a:b]
        four = np.ndarray((n,), np.dtype("<u4"), padded, strides=(1,))[a:b].copy()
        two = self.two[four & np.uint32(0xFFFF)]
        hit = two != ESCAPE
        np.copyto(code, two, where=hit)
        length += hit
        lengths = longer[_three(four)]
        left = np.flatnonzero(lengths)
        ahead = np.ndarray((n,), np.dtype("<u8"), padded, strides=(1,))[a:b][left]
        lengths = lengths[left]
        for k, keys, ids, table, factor in tables:
            some = np.flatnonzero(lengths & (1 << k))
            if b > n - k:
                some = some[left[some] <= n - k - a]
            word = ahead[some] & _MASK[k]
            at = table[word * factor >> _SHIFT]
            hit = keys[at] == word
            found = some[hit]
            code[left[found]], length[left[found]] = ids[at[hit]], k
            lengths[found] = 0

    def parse(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions of the greedy parse and the codes there."""
        code, length = self.matches(data)
        if not len(self.symbols):
            return np.arange(len(data)), code
        spots = walk(length)
        return spots, code[spots]

    def encode(self, data: np.ndarray) -> bytes:
        spots, code = self.parse(data)
        lit = code == ESCAPE
        out = np.repeat(code, lit + 1)
        at = np.flatnonzero(lit)
        out[at + np.arange(1, len(at) + 1)] = data[spots[at]]
        return out.tobytes()

    def decode(self, raw: np.ndarray, scalar: bool = False) -> np.ndarray:
        """All bytes of the stream."""
        if scalar:
            out, i, flat = [], 0, raw.tolist()
            while i < len(flat):
                if flat[i] == ESCAPE:
                    out.append(bytes([flat[i + 1]]))
                    i += 2
                else:
                    out.append(self.symbols[flat[i]])
                    i += 1
            return np.frombuffer(b"".join(out), np.uint8)
        if not len(raw):
            return np.empty(0, np.uint8)
        esc = raw == ESCAPE
        if esc.any():  # an escape's literal may look like an escape: in a row of them every other one is a code
            at = np.flatnonzero(esc)
            new = np.concatenate([[True], np.diff(at) > 1])
            head = at[np.maximum.accumulate(np.where(new, np.arange(len(at)), 0))]
            mark = at[(at - head) % 2 == 0]
            literal = np.zeros(len(raw), bool)
            literal[mark + 1] = True
        else:
            mark, literal = np.empty(0, np.int64), np.zeros(len(raw), bool)
        size = np.zeros(256, np.int64)
        size[: len(self.lengths)] = self.lengths
        long = size[raw]
        long[mark] = 0
        long[literal] = 1
        pool = np.frombuffer(b"".join(self.symbols), np.uint8)
        starts = np.zeros(256, np.int64)
        starts[: len(self.lengths)] = np.cumsum(self.lengths) - self.lengths
        ends = np.cumsum(long)
        total = int(ends[-1])
        is_lit = np.repeat(literal, long)
        at = np.arange(total) + np.repeat(starts[raw] - (ends - long), long)
        out = pool[np.minimum(at, max(0, len(pool) - 1))] if len(pool) else np.zeros(total, np.uint8)
        out[is_lit] = raw[literal]
        return out

    def decode_each(self, raw: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """The same bytes, string by string: the form that whole-block decoding is compared with."""
        flat, i, out, held = raw.tolist(), 0, [], b""  # a symbol may cross the end of a string: the rest begins the next one
        for size in lengths.tolist():
            while len(held) < size:
                if flat[i] == ESCAPE:
                    held += bytes([flat[i + 1]])
                    i += 2
                else:
                    held += self.symbols[flat[i]]
                    i += 1
            out.append(held[:size])
            held = held[size:]
        return np.frombuffer(b"".join(out), np.uint8)

    def to_bytes(self) -> bytes:
        return bytes([len(self.symbols)]) + bytes(map(len, self.symbols)) + b"".join(self.symbols)

    @classmethod
    def from_bytes(cls, buf: np.ndarray, at: int) -> tuple[SymbolTable, int]:
        count = int(buf[at])
        sizes = buf[at + 1 : at + 1 + count].tolist()
        at, out = at + 1 + count, []
        for k in sizes:
            out.append(buf[at : at + k].tobytes())
            at += k
        return cls(out), at


def train(data: np.ndarray, rounds: int = 5) -> SymbolTable:
    """A table for bytes like these; at most SAMPLE_BYTES of them are looked at, in 16 even pieces."""
    if len(data) > SAMPLE_BYTES:
        piece = SAMPLE_BYTES // 16
        data = np.concatenate([data[a : a + piece] for a in np.linspace(0, len(data) - piece, 16).astype(int)])
    table = SymbolTable([])
    if not len(data):
        return table
    for _ in range(rounds):
        spots, code = table.parse(data)
        ids = np.where(code == ESCAPE, 256 + data[spots].astype(np.int64), code)
        parts = [*table.symbols, *[b""] * (256 - len(table.symbols)), *_BYTES]
        size = np.array([*map(len, parts)])
        gain: dict[bytes, float] = {}
        held = np.bincount(ids, minlength=512)
        for i in np.flatnonzero(held).tolist():
            gain[parts[i]] = int(held[i]) * (len(parts[i]) + (len(parts[i]) == 1) * 0.5)
        pairs, held = np.unique((ids[:-1] << 9 | ids[1:])[size[ids[:-1]] + size[ids[1:]] <= LONGEST], return_counts=True)
        for i, c in zip(pairs.tolist(), held.tolist(), strict=True):
            both = parts[i >> 9] + parts[i & 511]
            gain[both] = gain.get(both, 0) + c * len(both)
        best = sorted(gain.items(), key=lambda x: (-x[1], x[0]))[:ESCAPE]
        table = SymbolTable([s for s, _ in best])
    return table


def _steps(step: list[int], at: int, end: int) -> list[int]:
    spots = []
    while at < end:
        spots.append(at)
        at += step[at]
    return spots


def walk(step: np.ndarray) -> np.ndarray:
    """Positions reached from 0 by going on by step[position], to the end.

    Long arrays are cut into lanes that are walked all at once, each from its own beginning. Then each lane is entered
    where the one before it was left, until the walk meets positions of the lane's own; most lanes are left at the same
    place as before. From the first one that isn't, lanes entered elsewhere than thought are walked once more, in order.
    """
    n = len(step)
    if n < LANES_FROM:
        return np.array(_steps(step.tolist(), 0, n), np.int64)
    long = min(1024, max(64, int(n**0.5) // 4))
    start = np.arange(0, n, long)
    end = np.minimum(start + long, n)
    seen = np.zeros(n, bool)

    def go(at: np.ndarray, lane: np.ndarray, meet: bool) -> tuple[np.ndarray, list, list]:
        left, spots, lanes = at.copy(), [], []
        at, stop, mine = at[lane], end[lane], lane
        while len(mine):
            on = at < stop
            if meet:
                on[on] = ~seen[at[on]]
            if not on.all():
                left[mine[~on]] = at[~on]
                at, stop, mine = at[on], stop[on], mine[on]
            if meet:
                spots.append(at)
                lanes.append(mine)
            else:
                seen[at] = True
            at = at + step[at]
        return left, spots, lanes

    own, _, _ = go(start, np.arange(len(start)), False)
    entry = np.concatenate([[0], own[:-1]])
    met, spots, lanes = go(entry, np.arange(1, len(start)), True)
    spots, lanes = np.concatenate(spots), np.concatenate(lanes)
    left = np.where(met < end, own, met)
    if (left != own).any():
        again, extra = np.zeros(len(start), bool), []
        first = int((left != own).argmax()) + 1
        at = int(left[first - 1])
        for i in range(first, len(start)):
            if at != entry[i]:
                a, b = int(start[i]), int(end[i])
                again[i], mine, marks, steps = True, [], seen[a:b].tolist(), step[a:b].tolist()
                while at < b and not marks[at - a]:
                    mine.append(at)
                    at += steps[at - a]
                met[i], left[i] = at, int(own[i]) if at < b else at
                extra += mine
            at = int(left[i])
        spots = np.concatenate([spots[~again[lanes]], np.array(extra, np.int64)])
    for i in np.flatnonzero(met > start).tolist():
        seen[start[i] : min(met[i], end[i])] = False
    seen[spots] = True
    return np.flatnonzero(seen)
