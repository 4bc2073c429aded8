"""What the timed experiments save without leaving anything out."""

import time

import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__ as entry
from blockcascade.functions import cascade, symbols
from blockcascade.functions.bitpack import bit_width
from blockcascade.functions.values import INT, STRING, bits, codes
from blockcascade.plans import measures


def texts(n: int) -> pa.Array:
    return pa.array([f"text {i * 7919 % 10007} of {i}".encode() for i in range(n)], pa.binary())


def trained(monkeypatch, v, selector) -> int:
    """How many symbol tables encoding v learns."""
    calls, own = [], symbols.train
    monkeypatch.setattr(symbols, "train", lambda data, *a: calls.append(1) or own(data, *a))
    raw = cascade.encode(v, STRING, selector)
    monkeypatch.undo()
    assert cascade.same(cascade.decode(raw), v)
    return len(calls)


def test_a_block_no_larger_than_its_sample_is_encoded_once(monkeypatch):
    assert trained(monkeypatch, texts(400), cascade.SamplingSelector()) == 1


def test_widths_are_exact():
    v = np.array([0, *(x for k in range(64) for x in ((1 << k) - 1, 1 << k, (1 << k) + 1)), (1 << 64) - 1], np.uint64)
    assert bit_width(v).tolist() == [int(x).bit_length() for x in v]


def test_the_optimum_encodes_the_block_once(monkeypatch):
    assert trained(monkeypatch, texts(3000), cascade.ExhaustiveSelector()) == 1


def test_symbols_of_the_same_short_strings_are_learned_once(monkeypatch):
    """Dictionaries under runs, frequencies and the root hold the same few strings; before, each of them learned its own table."""
    v, seen, own = pa.array([x for i in range(900) for x in [(b"ab", b"cde", b"f")[i * i % 7 % 3]] * 3], pa.binary()), [], symbols.train
    monkeypatch.setattr(symbols, "train", lambda data, *a: seen.append(data.tobytes()) or own(data, *a))
    raw = cascade.encode(v, STRING, cascade.ExhaustiveSelector())
    monkeypatch.undo()
    assert cascade.same(cascade.decode(raw), v) and len(seen) == len(set(seen))


def plain_steps(step: np.ndarray) -> list[int]:
    out, at = [], 0
    while at < len(step):
        out.append(at)
        at += int(step[at])
    return out


@pytest.mark.parametrize("step", [np.random.default_rng(1).integers(1, 9, 200_000), np.full(200_000, 7), np.resize([3, 3, 3, 1, 8, 8], 150_001), np.concatenate([np.full(70_000, 5), np.random.default_rng(2).integers(1, 9, 70_000), np.full(70_000, 8)])])
def test_walking_in_lanes_is_walking(step):
    """Also where lanes never fall into step with the one before."""
    own = step.astype(np.uint8)
    own = np.minimum(own, np.arange(len(own), 0, -1)).astype(np.uint8)
    assert symbols.walk(own).tolist() == plain_steps(own)


def test_hashed_symbols_are_the_searched_ones():
    data = np.frombuffer(b"".join(f"text {i * 7919 % 10007} of {i} /path/{i % 31}/\xff".encode("latin-1") for i in range(9000)), np.uint8)
    table = symbols.train(data)
    assert len(data) > symbols.HASHED_FROM and table._hashes()
    code, length = table.matches(data)
    table.hashed = False  # from here on as if no factor kept the keys apart
    plain_code, plain_length = table.matches(data)
    assert np.array_equal(code, plain_code) and np.array_equal(length, plain_length)
    assert table.decode(np.frombuffer(table.encode(data), np.uint8)).tobytes() == data.tobytes()


@pytest.mark.parametrize("v", [np.array([], np.int64), np.array([5, -3, 5]), np.random.default_rng(3).integers(-9, 9, 5000) * 10**15, np.array([-(2**63), 2**63 - 1] * 2000), np.random.default_rng(4).integers(0, 2**60, 5000), np.resize([0.0, -0.0, np.nan, 1.5], 5000)])
def test_codes_are_those_of_sorted_values(v):
    c, entries = codes(v)
    want, inverse = np.unique(bits(v), return_inverse=True)
    assert np.array_equal(bits(entries), want) and np.array_equal(c, inverse) and entries.dtype == v.dtype


@pytest.mark.parametrize("kind, v", [(INT, np.arange(5000) // 9 % 300), (INT, np.arange(3000) ** 2 % 1009), (STRING, texts(900)), (STRING, pa.array([b"ab", b"cde", b"ab"] * 700, pa.binary()))])
def test_schemes_that_never_won_change_nothing_by_absence(kind, v):
    e = cascade.Encoder(cascade.SamplingSelector())
    e.won = set()
    whole = e.encode(v, kind)
    left = [n for n in cascade.SCHEMES if n in cascade.POOLS[kind] - e.won - {"raw"}]
    assert left and all(cascade.encode(v, kind, options=cascade.Options().without(n)) == whole for n in left)


def test_denormalised_has_no_fixed_number_of_tasks(spark, sf):
    plan = entry.queries()["w_denormalised"](spark, sf)._jdf.queryExecution().toString()
    assert "Repartition" in plan and "REPARTITION_BY_NUM" not in plan


def test_task_seconds_add_up(spark):
    def wait(batches):
        time.sleep(0.5)
        yield from batches

    took = measures.task_seconds(spark, lambda: measures.drain(spark.range(0, 8, 1, 4).mapInArrow(wait, "id long")))
    assert 2.0 <= took < 20
