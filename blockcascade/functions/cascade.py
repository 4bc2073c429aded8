"""Encoded nodes, the scheme pool, selection by sampling and its alternatives, cascading encode and decode.

A node is `scheme u8 | kind u8 | n u32 | 2 spare bytes`, its own data, then its child nodes. Every node tells its own
length, so children need no length table, and decoding needs no knowledge of the choices made.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from . import bitmap, bitpack, decimals, symbols
from .values import DOUBLE, HEADER, INT, LONG, STRING, WIDTH, Stats, Values, bits, changes, codes, raw_bytes, stats, take

KINDS = (INT, LONG, DOUBLE, STRING)
#: From cheap to costly in decoding; equal estimates go to the earlier one. The place is also the node's scheme code.
SCHEMES = ("one_value", "raw", "bp", "pfor", "rle", "dict", "frequency", "pde", "fsst")
POOLS = {
    INT: frozenset({"one_value", "raw", "bp", "pfor", "rle", "dict", "frequency"}),
    LONG: frozenset({"one_value", "raw", "bp", "pfor", "rle", "dict", "frequency"}),
    DOUBLE: frozenset({"one_value", "raw", "rle", "dict", "frequency", "pde"}),
    STRING: frozenset({"one_value", "raw", "rle", "dict", "frequency", "fsst"}),
}


@dataclass(frozen=True)
class Scheme:
    """A scheme of one's own: a code from 64 to 255, the kinds it serves, its filter on statistics, and both directions.

    encode(encoder, values, kind, depth, path) gives the body; children go through `encoder.encode`. decode(decoder,
    buffer, position, kind, n) gives the values and the position after them.
    """

    name: str
    code: int
    kinds: frozenset[str]
    viable: Callable[[Stats, Options], bool]
    encode: Callable[[Encoder, Values, str, int, str], bytes]
    decode: Callable[[Decoder, np.ndarray, int, str, int], tuple[Values, int]]


EXTRA: dict[str, Scheme] = {}


def register(scheme: Scheme) -> None:
    """Make a scheme known to this process; pools take it by `Options.adding`. Executors register it in the module that they import."""
    if scheme.name in SCHEMES or not 64 <= scheme.code < 256 or any(x.code == scheme.code and x.name != scheme.name for x in EXTRA.values()):
        raise ValueError(f"name or code of {scheme.name} is taken")
    EXTRA[scheme.name] = scheme


@dataclass(frozen=True)
class Options:
    """Thresholds and defaults; each can be varied."""

    max_depth: int = 3
    rle_min_avg_run: float = 2.0
    freq_max_unique: float = 0.5
    pde_min_unique: float = 0.10
    pde_max_patches: float = 0.50
    reconstruct: str = "multiply"
    fuse_min_run: float = 3.0
    page: int = 128
    pools: dict[str, frozenset[str]] = field(default_factory=lambda: dict(POOLS))

    def only(self, *names: str) -> Options:
        return replace(self, pools={k: (v & {*names}) | {"raw"} for k, v in POOLS.items()})

    def adding(self, *names: str) -> Options:
        return replace(self, pools={k: v | {n for n in names if k in EXTRA[n].kinds} for k, v in self.pools.items()})

    def without(self, *names: str) -> Options:
        return replace(self, pools={k: v - {*names} for k, v in self.pools.items()})


@dataclass(frozen=True)
class SampleSpec:
    """`runs` stretches of `length` values, one at a random place of each of `runs` equal parts (or another strategy)."""

    runs: int = 10
    length: int = 64
    strategy: str = "parts"  # parts, prefix
    seed: int = 42

    def starts(self, n: int, block: int = 0, file_no: int = 0) -> np.ndarray | None:
        """First positions of the stretches; None if the whole block is the sample."""
        if self.strategy == "prefix":
            return np.array([0]) if n > self.runs * self.length else None
        part = n // self.runs
        if part < self.length:
            return None
        m, p = 2147483647, np.arange(self.runs, dtype=np.int64)
        h1 = (self.seed * 1000003 + file_no % m * 15485863 + block % m * 7919 + p * 104729) % m
        h3 = (h1 * h1 % m * 48271 + 11) % m
        return p * part + h3 % (part - self.length + 1)

    def positions(self, n: int, block: int = 0, file_no: int = 0) -> np.ndarray:
        starts = self.starts(n, block, file_no)
        if starts is None:
            return np.arange(n)
        long = self.runs * self.length if self.strategy == "prefix" else self.length
        return (starts[:, None] + np.arange(long)).reshape(-1)


@dataclass(frozen=True)
class Choice:
    scheme: str
    ratio: float
    code: bytes | None = None  # the node itself, where choosing has made it


# ---------------------------------------------------------------- viability


def viable(kind: str, s: Stats, o: Options) -> list[str]:
    """Schemes of the pool that the block's statistics don't rule out, cheap ones first."""
    keep = []
    for name in SCHEMES:
        if name not in o.pools[kind]:
            continue
        ok = {
            "one_value": s.n_unique == 1,
            "rle": s.avg_run >= o.rle_min_avg_run,
            "dict": s.n_unique < s.n,
            "frequency": s.unique_share < o.freq_max_unique,
            "pde": s.unique_share >= o.pde_min_unique,
        }.get(name, True)
        if ok and s.n:
            keep.append(name)
    keep += [x.name for x in EXTRA.values() if x.name in o.pools[kind] and s.n and x.viable(s, o)]
    return keep or ["raw"]


# ---------------------------------------------------------------- encoding


class Held:
    """What one encoder has found and asks for again, in choosing as in encoding: facts of a few arrays, and symbols of short strings."""

    def __init__(self):
        self.facts: list[tuple[Values, str, tuple]] = []
        self.symbols: dict[bytes, tuple[bytes, bytes]] = {}

    def once(self, v: Values, what: str, f: Callable[[], tuple]) -> tuple:
        for x, name, got in reversed(self.facts):
            if x is v and name == what:
                return got
        got = f()
        self.facts.append((v, what, got))
        del self.facts[:-8]
        return got

    def coded(self, pool: np.ndarray) -> tuple[bytes, bytes]:
        """A symbol table for these bytes, and the bytes by it."""
        key = pool.tobytes() if len(pool) <= symbols.SAMPLE_BYTES else b""
        got = self.symbols.get(key)
        if got is None:
            table = symbols.train(pool)
            got = table.to_bytes(), table.encode(pool)
            if key and len(self.symbols) < 64:
                self.symbols[key] = got
        return got


class Encoder:
    """Encodes one block; `select` picks the scheme of each node."""

    def __init__(self, select: Callable[[Values, str, int, Encoder], Choice], options: Options = Options(), block: int = 0, file_no: int = 0, trace: list | None = None):
        self.select, self.o, self.block, self.file_no, self.trace = select, options, block, file_no, trace
        self.select_ns = 0
        self.held = Held()
        self.won: set[str] | None = None  # a set here takes all schemes that any choice fell on, in samples and below too

    def encode(self, v: Values, kind: str, depth: int | None = None, path: str = "") -> bytes:
        depth = self.o.max_depth if depth is None else depth
        began = time.perf_counter_ns()
        choice = self.select(v, kind, depth, self) if depth and len(v) else Choice("raw", 1.0)
        chosen = time.perf_counter_ns()
        if not path:
            self.select_ns += chosen - began
        if self.won is not None:
            self.won.add(choice.scheme)
        out = choice.code if choice.code is not None and self.trace is None else self.encode_as(choice.scheme, v, kind, depth, path)
        if self.trace is not None:
            self.trace.append({"path": path or "root", "depth": self.o.max_depth - depth, "scheme": choice.scheme, "kind": kind, "n": len(v), "raw_bytes": raw_bytes(v, kind), "enc_bytes": len(out), "est_ratio": choice.ratio, "select_ns": chosen - began, "total_ns": time.perf_counter_ns() - began})
        return out

    def codes(self, v: Values) -> tuple[np.ndarray, Values]:
        return self.held.once(v, "codes", lambda: codes(v))

    def decimals(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.held.once(v, "decimals", lambda: decimals.search(v, self.o.reconstruct))

    def encode_as(self, scheme: str, v: Values, kind: str, depth: int, path: str = "") -> bytes:
        own = EXTRA.get(scheme)
        head = bytes([own.code if own else SCHEMES.index(scheme), KINDS.index(kind)]) + len(v).to_bytes(4, "little") + b"\0\0"
        return head + (own.encode(self, v, kind, depth - 1, path) if own else getattr(self, "_" + scheme)(v, kind, depth - 1, path))

    def _raw(self, v: Values, kind: str, depth: int, path: str) -> bytes:
        if kind == STRING:
            return np.asarray(pc.binary_length(v), "<i4").tobytes() + _pool(v).tobytes()
        return v.astype("<i4").tobytes() if kind == INT else v.tobytes()

    def _one_value(self, v: Values, kind: str, depth: int, path: str) -> bytes:
        return self._raw(v[:1], kind, depth, path)

    def _rle(self, v: Values, kind: str, depth: int, path: str) -> bytes:
        at = changes(v, self.codes)
        lengths = np.diff(np.append(at, len(v)))
        return self.encode(take(v, at), kind, depth, path + "/values") + self.encode(lengths, INT, depth, path + "/lengths")

    def _dict(self, v: Values, kind: str, depth: int, path: str) -> bytes:
        c, entries = self.codes(v)
        body = self.encode(entries, STRING, depth, path + "/entries") if kind == STRING else self.encode_as("raw", entries, kind, 0)
        return self.encode(c, INT, depth, path + "/codes") + body

    def _frequency(self, v: Values, kind: str, depth: int, path: str) -> bytes:
        c, entries = self.codes(v)
        top = int(np.bincount(c).argmax())
        hit = c == top
        few = np.flatnonzero(~hit) if hit.mean() > 0.5 else np.flatnonzero(hit)  # the smaller side
        side = bytes([int(hit.mean() > 0.5)])
        return self._raw(take(entries, np.array([top])), kind, depth, path) + side + bitmap.encode(few, len(v)) + self.encode(take(v, np.flatnonzero(~hit)), kind, depth, path + "/exceptions")

    def _bp(self, v: np.ndarray, kind: str, depth: int, path: str) -> bytes:
        return self._base(v, kind) + bitpack.bp_encode(_deltas(v), self.o.page)

    def _pfor(self, v: np.ndarray, kind: str, depth: int, path: str) -> bytes:
        return self._base(v, kind) + bitpack.pfor_encode(_deltas(v), self.o.page)

    @staticmethod
    def _base(v: np.ndarray, kind: str) -> bytes:
        return int(v.min()).to_bytes(WIDTH[kind], "little", signed=True)

    def _pde(self, v: np.ndarray, kind: str, depth: int, path: str) -> bytes:
        digits, exps = self.decimals(v)
        patch = exps == decimals.PATCH
        return bytes([int(self.o.reconstruct == "divide")]) + self.encode(digits[~patch], INT, depth, path + "/digits") + self.encode(exps[~patch], INT, depth, path + "/exps") + bitmap.encode(np.flatnonzero(patch), len(v)) + self.encode(v[patch], DOUBLE, depth, path + "/patches")

    def _fsst(self, v: pa.Array, kind: str, depth: int, path: str) -> bytes:
        pool = _pool(v)
        table, code = self.held.coded(pool)
        return table + len(code).to_bytes(4, "little") + code + self.encode(np.asarray(pc.binary_length(v), np.int64), INT, depth, path + "/lengths")


def _deltas(v: np.ndarray) -> np.ndarray:
    return v.view(np.uint64) - v.min().view(np.uint64)


def _pool(v: pa.Array) -> np.ndarray:
    if not len(v):
        return np.empty(0, np.uint8)
    off = np.frombuffer(v.buffers()[1], np.int32)[v.offset : v.offset + len(v) + 1]
    raw = v.buffers()[2]
    return np.frombuffer(raw, np.uint8)[off[0] : off[-1]] if raw is not None and raw.size else np.empty(0, np.uint8)


# ---------------------------------------------------------------- selection


class SamplingSelector:
    """Each viable scheme encodes the sample, children included; the best ratio wins."""

    def __init__(self, sample: SampleSpec | None = SampleSpec()):
        self.sample = sample  # None: the whole block

    def __call__(self, v: Values, kind: str, depth: int, e: Encoder) -> Choice:
        names = viable(kind, stats(v, kind, e.codes), e.o)
        if names[0] == "one_value":
            return Choice("one_value", raw_bytes(v, kind) / (HEADER + raw_bytes(v[:1], kind)))
        part = v if self.sample is None or len(v) <= self.sample.runs * self.sample.length else take(v, self.sample.positions(len(v), e.block, e.file_no))
        best = self.best(part, kind, depth, names, e.o, e.won, e.held)
        return best if len(part) == len(v) else replace(best, code=None)  # children are no longer than v, so they are samples of their own too

    def best(self, part: Values, kind: str, depth: int, names: list[str], o: Options, won: set[str] | None = None, held: Held | None = None) -> Choice:
        raw = raw_bytes(part, kind)
        inner = Encoder(SamplingSelector(None), o)
        inner.won = won
        inner.held = held or inner.held
        best = Choice("raw", 1.0)
        found = False
        for name in names:
            code = None
            if name == "raw":
                ratio = 1.0
            else:
                if name == "pde" and len(part) and (inner.decimals(part)[1] == decimals.PATCH).mean() > o.pde_max_patches:
                    continue
                code = inner.encode_as(name, part, kind, depth)
                ratio = raw / max(1, len(code) - HEADER)
            if ratio > best.ratio or not found and name == "raw":
                best, found = Choice(name, ratio, code), True
        return best


class ExhaustiveSelector(SamplingSelector):
    """Every viable scheme encodes the whole block: the optimum."""

    def __init__(self):
        super().__init__(None)


class StaticSelector:
    """Fixed rules by type: strings to dictionaries, integers to bit-packing, dictionaries only while small."""

    def __call__(self, v: Values, kind: str, depth: int, e: Encoder) -> Choice:
        s = stats(v, kind)
        if kind in (INT, LONG):
            return Choice("bp" if "bp" in e.o.pools[kind] else "raw", 0.0)
        return Choice("dict" if s.n_unique * 2 <= s.n and "dict" in e.o.pools[kind] else "raw", 0.0)


class StatsSelector:
    """Least, largest and distinct values alone choose among single value, dictionary and frame of reference."""

    def __call__(self, v: Values, kind: str, depth: int, e: Encoder) -> Choice:
        s = stats(v, kind)
        if s.n_unique == 1:
            return Choice("one_value", 0.0)
        code_bits = max(1, (s.n_unique - 1).bit_length())
        if kind in (INT, LONG):
            direct = int(s.high - s.low).bit_length()
            return Choice("dict" if code_bits * s.n + s.n_unique * 8 * WIDTH[kind] < direct * s.n else "bp", 0.0)
        return Choice("dict" if s.n_unique * 2 <= s.n else "raw", 0.0)


class CostModelSelector:
    """Closed-form sizes of two levels at most, from statistics of the whole block."""

    def __call__(self, v: Values, kind: str, depth: int, e: Encoder) -> Choice:
        s = stats(v, kind)
        names = viable(kind, s, e.o)
        if names[0] == "one_value":
            return Choice("one_value", 0.0)
        raw = raw_bytes(v, kind)
        each = raw / s.n
        code_bits = max(1, (s.n_unique - 1).bit_length())
        cost = {"raw": raw, "dict": s.n_unique * each + s.n * code_bits / 8, "rle": s.n_runs * (each + 2), "frequency": s.n / 8 + (s.n - s.top_count) * min(each, code_bits / 8 + each * s.n_unique / max(1, s.n))}
        if kind in (INT, LONG):
            cost["bp"] = s.n * int(s.high - s.low).bit_length() / 8
            cost["pfor"] = float(bitpack.pfor_plan(_deltas(v), e.o.page)[2].sum())
        if "pde" in names:
            digits, exps = decimals.search(v, e.o.reconstruct)
            bad = float((exps == decimals.PATCH).mean())
            if bad <= e.o.pde_max_patches:
                cost["pde"] = s.n * (int(np.abs(digits).max()).bit_length() + 1 + 5) / 8 + bad * s.n * 8
        if "fsst" in names:
            cost["fsst"] = raw / 2
        name = min((n for n in names if n in cost), key=lambda n: cost[n])
        return Choice(name, raw / max(1.0, cost[name]))


class FixedSelector:
    """A given scheme at the root and given ones below, as in fixed two-level comparisons."""

    def __init__(self, root: str, below: dict[str, str] | None = None):
        self.root, self.below = root, below or {INT: "bp", LONG: "bp"}

    def __call__(self, v: Values, kind: str, depth: int, e: Encoder) -> Choice:
        name = self.root if depth == e.o.max_depth else self.below.get(kind, "raw")
        return Choice(name, 0.0)


# ---------------------------------------------------------------- decoding


class Decoder:
    """Decodes nodes.

    mode: `vector`, `scalar` (value by value), or `vector` without one of its techniques: `nofuse` (no fused run
    dictionary), `copy` (dictionary strings are copied one by one), `per_string` (symbol tables decode string by
    string).
    """

    def __init__(self, mode: str = "vector", options: Options = Options()):
        self.scalar, self.fuse, self.copy, self.per_string, self.o = mode == "scalar", mode not in ("scalar", "nofuse"), mode in ("scalar", "copy"), mode == "per_string", options

    def decode(self, buf: np.ndarray, at: int = 0) -> tuple[Values, int]:
        scheme, kind, n = self.head(buf, at)
        own = EXTRA.get(scheme)
        return own.decode(self, buf, at + HEADER, kind, n) if own else getattr(self, "_" + scheme)(buf, at + HEADER, kind, n)

    @staticmethod
    def head(buf: np.ndarray, at: int) -> tuple[str, str, int]:
        code = int(buf[at])
        name = SCHEMES[code] if code < len(SCHEMES) else next(x.name for x in EXTRA.values() if x.code == code)
        return name, KINDS[buf[at + 1]], int.from_bytes(buf[at + 2 : at + 6].tobytes(), "little")

    def _raw(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        if kind == STRING:
            lengths = np.frombuffer(buf[at : at + 4 * n].tobytes(), "<i4")
            end = at + 4 * n + int(lengths.sum())
            return strings(lengths, buf[at + 4 * n : end]), end
        end = at + WIDTH[kind] * n
        raw = buf[at:end].tobytes()
        return (np.frombuffer(raw, "<i4").astype(np.int64) if kind == INT else np.frombuffer(raw, np.int64 if kind == LONG else np.float64)), end

    def _one_value(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        one, end = self._raw(buf, at, kind, min(n, 1))
        return (one.take(pa.array(np.zeros(n, np.int32))) if kind == STRING else np.repeat(one, n)), end

    def _rle(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        v, at = self.decode(buf, at)
        lengths, at = self.decode(buf, at)
        return self.expand(v, lengths), at

    def expand(self, v: Values, lengths: np.ndarray) -> Values:
        if self.scalar:
            at = np.array([i for i, k in enumerate(lengths.tolist()) for _ in range(k)], np.int64)
            return take(v, at)
        return v.take(pa.array(np.repeat(np.arange(len(lengths)), lengths))) if isinstance(v, pa.Array) else np.repeat(v, lengths)

    def _dict(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        scheme, _, _ = self.head(buf, at)
        if scheme == "rle" and self.fuse:  # look up once for each run
            run_codes, mid = self.decode(buf, at + HEADER)
            lengths, mid = self.decode(buf, mid)
            entries, end = self.decode(buf, mid)
            if n > self.o.fuse_min_run * max(1, len(lengths)):
                return self.expand(take(entries, run_codes), lengths), end
            c = np.repeat(run_codes, lengths)
        else:
            c, mid = self.decode(buf, at)
            entries, end = self.decode(buf, mid)
        if self.copy if kind == STRING else self.scalar:
            items = entries.to_pylist() if kind == STRING else entries.tolist()
            out = [items[i] for i in c.tolist()]
            return (pa.array(out, pa.binary()) if kind == STRING else np.array(out, entries.dtype)), end
        return (entries.take(pa.array(c)) if kind == STRING else entries[c]), end

    def _frequency(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        top, at = self._raw(buf, at, kind, 1)
        rare = bool(buf[at])
        few, at = bitmap.decode(buf, n, at + 1)
        exceptions, end = self.decode(buf, at)
        is_exc = np.zeros(n, bool)
        is_exc[few] = True
        if not rare:
            is_exc = ~is_exc
        if kind == STRING:
            place = np.zeros(n, np.int64)
            place[is_exc] = 1 + np.arange(len(exceptions))
            return pa.concat_arrays([top, exceptions]).take(pa.array(place)), end
        out = np.repeat(top, n)
        out[is_exc] = exceptions
        return out, end

    def _bp(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        base = np.int64(int.from_bytes(buf[at : at + WIDTH[kind]].tobytes(), "little", signed=True))
        v, end = bitpack.bp_decode(buf, n, at + WIDTH[kind], self.o.page, self.scalar)
        return (v + base.view(np.uint64)).view(np.int64), end

    def _pfor(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        base = np.int64(int.from_bytes(buf[at : at + WIDTH[kind]].tobytes(), "little", signed=True))
        v, end = bitpack.pfor_decode(buf, n, at + WIDTH[kind], self.o.page, self.scalar)
        return (v + base.view(np.uint64)).view(np.int64), end

    def _pde(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        how = "divide" if buf[at] else "multiply"
        digits, at = self.decode(buf, at + 1)
        exps, at = self.decode(buf, at)
        spots, at = bitmap.decode(buf, n, at)
        patches, end = self.decode(buf, at)
        return decimals.restore(digits, exps, patches, spots, n, how, self.scalar), end

    def _fsst(self, buf: np.ndarray, at: int, kind: str, n: int) -> tuple[Values, int]:
        table, at = symbols.SymbolTable.from_bytes(buf, at)
        long = int.from_bytes(buf[at : at + 4].tobytes(), "little")
        code = buf[at + 4 : at + 4 + long]
        lengths, end = self.decode(buf, at + 4 + long)
        return strings(lengths, table.decode_each(code, lengths) if self.per_string else table.decode(code, self.scalar)), end


def strings(lengths: np.ndarray, pool: np.ndarray) -> pa.Array:
    """A binary array from lengths and bytes; nothing is copied but the offsets."""
    offsets = np.zeros(len(lengths) + 1, np.int32)
    np.cumsum(lengths, out=offsets[1:])
    return pa.Array.from_buffers(pa.binary(), len(lengths), [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(pool))])


def describe(raw: bytes, options: Options = Options()) -> list[dict]:
    """(path, scheme, kind, n, bytes) of all nodes of an encoded block, root first."""
    buf, out, decoder = np.frombuffer(raw, np.uint8), [], Decoder(options=options)
    names = {"rle": ("values", "lengths"), "dict": ("codes", "entries"), "frequency": ("exceptions",), "pde": ("digits", "exps", "patches"), "fsst": ("lengths",)}

    def walk(at: int, path: str) -> int:
        scheme, kind, n = decoder.head(buf, at)
        row = {"path": path or "root", "scheme": scheme, "kind": kind, "n": n, "bytes": 0}
        out.append(row)
        begin, at, kids = at, at + HEADER, names.get(scheme, ())
        if not kids:
            row["bytes"] = decoder.decode(buf, begin)[1] - begin
            return begin + row["bytes"]
        if scheme == "frequency":
            at = bitmap.decode(buf, n, decoder._raw(buf, at, kind, 1)[1] + 1)[1]
        elif scheme == "pde":
            at += 1
        elif scheme == "fsst":
            _, at = symbols.SymbolTable.from_bytes(buf, at)
            at += 4 + int.from_bytes(buf[at : at + 4].tobytes(), "little")
        for k in kids:
            if k == "patches":
                at = bitmap.decode(buf, n, at)[1]
            at = walk(at, f"{path}/{k}")
        row["bytes"] = at - begin
        return at

    walk(0, "")
    return out


def encode(v: Values, kind: str, selector=None, options: Options = Options(), block: int = 0, file_no: int = 0, trace: list | None = None) -> bytes:
    return Encoder(selector or SamplingSelector(), options, block, file_no, trace).encode(v, kind)


def decode(raw: bytes, mode: str = "vector", options: Options = Options()) -> Values:
    return Decoder(mode, options=options).decode(np.frombuffer(raw, np.uint8))[0]


def same(a: Values, b: Values) -> bool:
    """Equality to the bit."""
    if isinstance(a, pa.Array):
        return a.cast(pa.binary()).equals(b.cast(pa.binary()))
    return np.array_equal(bits(a), bits(b))
