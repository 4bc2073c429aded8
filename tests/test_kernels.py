"""Golden values, round trips and invariants of the block kernels."""

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from blockcascade.functions import bitmap, bitpack, cascade, decimals, multilength, symbols, xor
from blockcascade.functions.cascade import Options, SampleSpec, decode, describe, encode, same
from blockcascade.functions.codec import decode_cell, encode_cell
from blockcascade.functions.values import DOUBLE, HEADER, INT, LONG, STRING, Stats, raw_bytes

SPECIAL = np.array([0.0, -0.0, np.inf, -np.inf, np.nan, 5.5e-42, 5e-324, 1.7976931348623157e308, 3.25, -0.5])


def texts(*x):
    return pa.array([s.encode() if isinstance(s, str) else s for s in x], pa.binary())


def test_runs_of_one_value():
    raw = encode(np.array([42, 42, 42]), INT, cascade.FixedSelector("rle", {INT: "raw"}))
    rows = describe(raw)
    assert [r["scheme"] for r in rows] == ["rle", "raw", "raw"] and rows[1]["n"] == 1
    assert decode(raw).tolist() == [42, 42, 42]


def test_worked_cascade_of_doubles():
    v = np.array([3.5, 3.5, 18, 18, 3.5, 3.5])

    class Pick:
        def __call__(self, x, kind, depth, e):
            root = depth == e.o.max_depth
            return cascade.Choice("rle" if root else "dict" if kind == DOUBLE else "one_value" if len(set(x.tolist())) == 1 else "bp", 0.0)

    raw = encode(v, DOUBLE, Pick())
    got = {r["path"]: r["scheme"] for r in describe(raw)}
    assert got["root"] == "rle" and got["/lengths"] == "one_value" and got["/values"] == "dict" and got["/values/codes"] == "bp"
    assert same(decode(raw), v)


def test_frame_of_reference_widths():
    assert int(bitpack.bit_width(np.array([105, 101, 113]) - 100).max()) == 4
    v = np.full(128, 3, np.int64)
    v[5] = 18
    best, top, size = bitpack.pfor_plan(v.view(np.uint64))
    assert (best[0], top[0]) == (2, 5) and size[0] == 3 + 32 + 2


@pytest.mark.parametrize("x,want", [(3.25, (325, 2)), (0.99, (99, 2)), (0.0, (0, 0)), (-0.5, (-5, 1)), (2147483647.0, (2147483647, 0)), (2147483648.0, None), (21474836.47, (2147483647, 2)), (21474836.48, None), (1e-22, (1, 22)), (1e-23, None), (0.1 + 0.2, (3, 1)), (1234567.89, None), (-0.0, None), (np.inf, None), (np.nan, None), (5.5e-42, None)])
def test_decimal_parts(x, want):
    d, e = decimals.search(np.array([x]))
    assert (e[0] == decimals.PATCH) if want is None else (int(d[0]), int(e[0])) == want


def test_decimal_division_needs_fewer_patches():
    assert decimals.search(np.array([1234567.89]), "divide")[1][0] == 2


def test_decimal_histogram():
    import pyarrow.parquet as pq

    x = np.asarray(pq.read_table("/root/testdata/sf0.01/lineitem.parquet", columns=["l_extendedprice"])["l_extendedprice"])
    assert dict(zip(*map(list, np.unique(decimals.search(x)[1], return_counts=True)), strict=True)) == {0: 600, 1: 3314, 2: 48050, 6: 94, 23: 7942}
    assert dict(zip(*map(list, np.unique(decimals.search(x, "divide")[1], return_counts=True)), strict=True)) == {0: 600, 1: 5322, 2: 54078}


def test_viability_edges():
    o = Options()
    has = lambda kind, **k: set(cascade.viable(kind, Stats(**({"n": 10000, "n_unique": 10, "n_runs": 10000, "top_count": 1} | k)), o))
    assert "rle" in has(INT, n_runs=5000) and "rle" not in has(INT, n_runs=5001)
    assert "frequency" in has(INT, n_unique=4999) and "frequency" not in has(INT, n_unique=5000)
    assert "pde" in has(DOUBLE, n_unique=1000) and "pde" not in has(DOUBLE, n_unique=999)


def test_decimals_rejected_beyond_half_patches():
    r = np.random.default_rng(1)
    v = r.normal(size=5000)
    assert describe(encode(v, DOUBLE))[0]["scheme"] == "raw"


def test_depth_zero_is_raw():
    assert describe(encode(np.arange(1000) % 3, INT, options=Options(max_depth=0)))[0]["scheme"] == "raw"


BLOCKS = {
    "runs": (np.repeat(np.arange(50), 40), INT), "wide": (np.arange(3000) * 10**12 - 7, LONG), "outliers": (np.append(np.arange(128), [2**40]), LONG), "special": (np.tile(SPECIAL, 30), DOUBLE), "prices": (np.round(np.random.default_rng(2).uniform(0, 9e4, 2000), 2), DOUBLE),
    "extremes": (np.array([-(2**63), 2**63 - 1, 0]), LONG), "words": (texts(*["alpha", "beta", "", "Ünïcode", "x" * 255] * 60), STRING), "urls": (texts(*[f"https://example.com/page/{i}?q={i * 7}" for i in range(400)]), STRING), "bytes": (texts(bytes(range(256)), b"\xff" * 9, b"\0\0"), STRING),
}


@pytest.mark.parametrize("name", BLOCKS)
def test_round_trip_of_every_scheme_and_mode(name):
    v, kind = BLOCKS[name]
    for scheme in cascade.POOLS[kind]:
        if scheme == "one_value":
            continue
        for below in ("raw", "bp"):
            raw = encode(v, kind, cascade.FixedSelector(scheme, {INT: below}))
            for mode in ("vector", "nofuse", "scalar"):
                assert same(decode(raw, mode), v), (scheme, below, mode)
    for depth in range(5):
        raw = encode(v, kind, options=Options(max_depth=depth))
        assert same(decode(raw), v)
    best = len(encode(v, kind, cascade.ExhaustiveSelector()))
    assert best <= HEADER + raw_bytes(v, kind)


@pytest.mark.parametrize("n", [0, 1, 127, 128, 129, 639, 640, 641, 1000])
def test_sizes_at_the_edges(n):
    r = np.random.default_rng(n)
    for v, kind in ((r.integers(0, 50, n), INT), (np.round(r.uniform(0, 10, n), 1), DOUBLE), (texts(*[f"k{i % 7}" for i in range(n)]), STRING)):
        assert same(decode(encode(v, kind)), v)


def test_bytes_follow_the_size_model():
    v = np.random.default_rng(3).integers(0, 5000, 1000)
    w = bitpack.bit_width(bitpack.pages((v - v.min()).view(np.uint64)).max(1))
    assert len(encode(v, INT, cascade.FixedSelector("bp"))) == HEADER + 4 + int((1 + 16 * w).sum())
    assert len(encode(v, INT, cascade.FixedSelector("pfor"))) == HEADER + 4 + int(bitpack.pfor_plan((v - v.min()).view(np.uint64))[2].sum())
    assert len(encode(v, INT, options=Options(max_depth=0))) == HEADER + 4000


@given(st.lists(st.integers(0, 4999), unique=True), st.integers(5000, 6000))
@settings(max_examples=50, deadline=None)
def test_bitmap_round_trip_and_size(pos, n):
    p = np.array(sorted(pos), np.int64)
    raw = bitmap.encode(p, n)
    assert len(raw) == bitmap.size(len(p), len(bitmap.runs_of(p)[0]), n)
    assert bitmap.decode(np.frombuffer(raw, np.uint8), n)[0].tolist() == p.tolist()


@given(st.lists(st.floats(allow_nan=True, width=64), max_size=60))
@settings(max_examples=60, deadline=None)
def test_xor_codecs_round_trip(x):
    v = np.array(x, np.float64)
    for enc, dec in xor.CODECS.values():
        assert same(dec(enc(v), len(v)), v)


@given(st.lists(st.binary(max_size=40), max_size=40))
@settings(max_examples=40, deadline=None)
def test_symbol_tables_round_trip(x):
    data = np.frombuffer(b"".join(x), np.uint8)
    t = symbols.train(data)
    code = np.frombuffer(t.encode(data), np.uint8)
    for scalar in (False, True):
        assert t.decode(code, scalar).tobytes() == data.tobytes()
    assert len(code) <= 2 * len(data)


@given(st.lists(st.one_of(st.none(), st.integers(-(2**40), 2**40)), max_size=300))
@settings(max_examples=40, deadline=None)
def test_cells_keep_nulls(x):
    a = pa.array(x, pa.int64())
    assert decode_cell(encode_cell(a), a.type).equals(a)


def test_nested_cells():
    for a in (pa.array([[1.5, 2.0], None, [], [3.0]], pa.list_(pa.float32())), pa.array([{"a": 1, "b": "x"}, None, {"a": None, "b": "y"}]), pa.array([], pa.string()), pa.array([None, None], pa.string())):
        assert decode_cell(encode_cell(a), a.type).equals(a)


def test_damage_is_noticed():
    raw = bytearray(encode_cell(pa.array([1, 2, 3])))
    raw[-1] ^= 1
    with pytest.raises(ValueError):
        decode_cell(bytes(raw), pa.int64())


def test_sample_runs():
    p = SampleSpec().positions(64000, 3)
    assert len(p) == 640 and (np.diff(p.reshape(10, 64), axis=1) == 1).all() and len(set((p // 6400).tolist())) == 10
    assert len(SampleSpec().positions(600)) == 600
    assert SampleSpec(seed=1).positions(64000).tolist() != p.tolist()


def test_fused_decoding_threshold():
    for per, n in ((3, 300), (4, 400)):
        v = np.repeat(np.arange(n // per) % 5, per)
        raw = encode(v, INT, cascade.FixedSelector("dict", {INT: "rle"}), Options(max_depth=2))
        assert same(decode(raw), v) and same(decode(raw, "nofuse"), v)


def test_same_seed_same_bytes():
    v = np.random.default_rng(5).integers(0, 10**6, 20000)
    assert encode(v, INT) == encode(v, INT)


def test_symbols_find_the_longest_match():
    r = np.random.default_rng(5)
    data = r.integers(97, 101, 3000).astype(np.uint8)
    table = symbols.train(data)
    code, length = table.matches(data)
    raw = data.tobytes()
    for i in range(0, len(raw) - symbols.LONGEST, 7):
        best = max((len(s) for s in table.symbols if raw.startswith(s, i)), default=1)
        assert length[i] == best and (code[i] == symbols.ESCAPE or table.symbols[code[i]] == raw[i : i + best])


@pytest.mark.parametrize("mode", ["vector", "nofuse", "copy", "per_string", "scalar"])
def test_modes_decode_alike(mode):
    v = texts(*(["red", "green", "blue", "blue"] * 60), "é漢", "", *(f"path/to/file-{i}.txt" for i in range(200)))
    for root in ("dict", "fsst", "rle", "frequency"):
        assert same(decode(encode(v, STRING, cascade.FixedSelector(root, {INT: "bp", STRING: "fsst"})), mode), v)


@given(st.lists(st.integers(0, 400), max_size=400))
@settings(max_examples=60, deadline=None)
def test_frequency_code_of_several_lengths(xs):
    v = np.array(xs, np.int64)
    rank, entries = multilength.ranks(v)
    raw = multilength.encode(rank)
    bits = sum(2 + (1 if k < 2 else 3 if k < 10 else 6 if k < 74 else 16) for k in rank.tolist())
    assert len(raw) == -(-bits // 8) and entries[multilength.decode(raw, len(v))].tolist() == xs


def test_registered_scheme_joins_the_pool():
    """A scheme from outside: an arithmetic row kept as first value and step."""

    def fits(s, o):
        return s.n > 1 and s.n_unique == s.n and not isinstance(s.low, bytes)

    def enc(e, v, kind, depth, path):
        assert len(set((v[1:] - v[:-1]).tolist())) == 1
        return int(v[0]).to_bytes(8, "little", signed=True) + int(v[1] - v[0]).to_bytes(8, "little", signed=True)

    def dec(d, buf, at, kind, n):
        first, step = (int.from_bytes(buf[at + k : at + k + 8].tobytes(), "little", signed=True) for k in (0, 8))
        return first + step * np.arange(n), at + 16

    cascade.register(cascade.Scheme("steps", 64, frozenset({LONG}), fits, enc, dec))
    try:
        v = np.arange(5, 5 + 3 * 4000, 3)
        raw = encode(v, LONG, cascade.ExhaustiveSelector(), Options().adding("steps"))
        assert describe(raw)[0]["scheme"] == "steps" and len(raw) == HEADER + 16 and decode(raw).tolist() == v.tolist()
        assert describe(encode(v, LONG))[0]["scheme"] != "steps"
        with pytest.raises(ValueError):
            cascade.register(cascade.Scheme("other", 64, frozenset({LONG}), fits, enc, dec))
    finally:
        cascade.EXTRA.clear()
