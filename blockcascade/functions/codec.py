"""Arrow columns to payload cells and back: NULL positions, physical values, nested children.

Cell = version u8 | crc32 u32 | body. Body of a flat column = n u32 | bytes of NULL bitmap u32 | bitmap | node. A list
column's body holds its lengths (a flat integer column, NULL kept) and then its child's cell; a struct's its
validity and then a cell for each field.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from . import bitmap
from .cascade import Decoder, Encoder, Options, SamplingSelector, describe
from .values import DOUBLE, INT, LONG, STRING, Values, raw_bytes, stats

VERSION = 1


def kind_of(t: pa.DataType) -> str:
    """Physical kind of a flat Arrow type."""
    if pa.types.is_boolean(t) or pa.types.is_date32(t) or pa.types.is_integer(t) and t.bit_width <= 32:
        return INT
    if pa.types.is_integer(t) or pa.types.is_timestamp(t) or pa.types.is_duration(t) or pa.types.is_decimal(t):
        return LONG
    if pa.types.is_floating(t):
        return DOUBLE
    if pa.types.is_string(t) or pa.types.is_large_string(t) or pa.types.is_binary(t) or pa.types.is_large_binary(t):
        return STRING
    raise TypeError(f"no physical kind for {t}")


def to_physical(a: pa.Array) -> Values:
    """Values of an array without NULLs."""
    t = a.type
    kind = kind_of(t)
    if kind == STRING:
        return a.cast(pa.binary())
    if pa.types.is_decimal(t):
        if t.precision > 18:
            raise TypeError("decimals of more than 18 digits have no physical kind")
        return np.array([int(x.as_py().scaleb(t.scale)) for x in a], np.int64)
    if pa.types.is_timestamp(t) or pa.types.is_duration(t):
        a = a.cast(pa.int64())
    elif pa.types.is_date32(t):
        a = a.cast(pa.int32())
    elif pa.types.is_boolean(t):
        a = a.cast(pa.int8())
    v = np.asarray(a)
    return v.astype(np.float64 if kind == DOUBLE else np.int64)


def from_physical(v: Values, t: pa.DataType) -> pa.Array:
    if isinstance(v, pa.Array):
        return v.cast(t)
    if pa.types.is_decimal(t):
        from decimal import Decimal

        return pa.array([Decimal(int(x)).scaleb(-t.scale) for x in v], t)
    if pa.types.is_boolean(t):
        return pa.array(v.astype(bool))
    if pa.types.is_date32(t):
        return pa.array(v.astype(np.int32)).cast(t)
    if pa.types.is_timestamp(t) or pa.types.is_duration(t):
        return pa.array(v, pa.int64()).cast(t)
    return pa.array(v.astype(t.to_pandas_dtype()), t)


def encode_cell(a: pa.Array, selector=None, options: Options = Options(), block: int = 0, trace: list | None = None) -> bytes:
    body = _body(a, selector, options, block, trace)
    return bytes([VERSION]) + zlib.crc32(body).to_bytes(4, "little") + body


def _body(a: pa.Array, selector, options: Options, block: int, trace: list | None) -> bytes:
    if pa.types.is_list(a.type) or pa.types.is_large_list(a.type):
        lengths = pc.list_value_length(a).cast(pa.int32())
        inner = _body(lengths, selector, options, block, None)
        return len(inner).to_bytes(4, "little") + inner + encode_cell(a.flatten(), selector, options, block, trace)
    if pa.types.is_struct(a.type):
        valid = _body(pc.is_valid(a), selector, options, block, None)
        parts = [encode_cell(a.field(i), selector, options, block, trace) for i in range(a.type.num_fields)]
        return len(valid).to_bytes(4, "little") + valid + b"".join(len(p).to_bytes(4, "little") + p for p in parts)
    nulls = b""
    n = len(a)
    if a.null_count:
        nulls = bitmap.encode(np.flatnonzero(np.asarray(a.is_null())), n) if n <= 65_536 else np.packbits(np.asarray(a.is_null())).tobytes()
        a = a.drop_null()
    e = Encoder(selector or SamplingSelector(), options, block, 0, trace)
    return n.to_bytes(4, "little") + len(nulls).to_bytes(4, "little") + nulls + e.encode(to_physical(a), kind_of(a.type))


def decode_cell(raw: bytes, t: pa.DataType, mode: str = "vector", options: Options = Options(), check: bool = True) -> pa.Array:
    if raw[0] != VERSION or check and zlib.crc32(raw[5:]) != int.from_bytes(raw[1:5], "little"):
        raise ValueError("damaged block cell")
    return _from_body(raw[5:], t, mode, options)


def _from_body(body: bytes, t: pa.DataType, mode: str, options: Options) -> pa.Array:
    if pa.types.is_list(t) or pa.types.is_large_list(t):
        long = int.from_bytes(body[:4], "little")
        lengths = _from_body(body[4 : 4 + long], pa.int32(), mode, options)
        child = decode_cell(body[4 + long :], t.value_type, mode, options)
        own = np.asarray(lengths.fill_null(0), np.int64)
        offsets = np.concatenate([[0], np.cumsum(own)]).astype(np.int32)
        mask = lengths.is_null() if lengths.null_count else None
        return pa.ListArray.from_arrays(pa.array(offsets), child, mask=mask) if mask is not None else pa.ListArray.from_arrays(pa.array(offsets), child)
    if pa.types.is_struct(t):
        long, at = int.from_bytes(body[:4], "little"), 4
        valid = _from_body(body[at : at + long], pa.bool_(), mode, options)
        at += long
        parts = []
        for i in range(t.num_fields):
            size = int.from_bytes(body[at : at + 4], "little")
            parts.append(decode_cell(body[at + 4 : at + 4 + size], t.field(i).type, mode, options))
            at += 4 + size
        return pa.StructArray.from_arrays(parts, fields=list(t), mask=pc.invert(valid))
    n, long = int.from_bytes(body[:4], "little"), int.from_bytes(body[4:8], "little")
    v, _ = Decoder(mode, options=options).decode(np.frombuffer(body, np.uint8), 8 + long)
    out = from_physical(v, t)
    if long:
        buf = np.frombuffer(body, np.uint8)[8 : 8 + long]
        null = np.zeros(n, bool)
        if n <= 65_536:
            null[bitmap.decode(buf, n)[0]] = True
        else:
            null = np.unpackbits(buf)[:n].astype(bool)
        place = np.cumsum(~null) - 1
        out = out.take(pa.array(np.where(null, 0, place), mask=null)) if len(out) else pa.nulls(n, t)
    return out


def explain_cell(raw: bytes) -> list[dict]:
    """Nodes of a flat column's cell."""
    long = int.from_bytes(raw[9:13], "little")
    return describe(raw[13 + long :])


def cell_stats(a: pa.Array, raw: bytes) -> dict:
    """What the manifest keeps of a cell."""
    out = {"n": len(a), "n_null": a.null_count, "n_unique": None, "n_runs": None, "min_num": None, "max_num": None, "min_str": None, "max_str": None, "scheme": None, "raw_bytes": None, "enc_bytes": len(raw)}
    if pa.types.is_nested(a.type):
        return out | {"scheme": "nested", "raw_bytes": a.nbytes}
    kind, v = kind_of(a.type), to_physical(a.drop_null())
    s = stats(v, kind)
    out |= {"n_unique": s.n_unique, "n_runs": s.n_runs, "scheme": explain_cell(raw)[0]["scheme"], "raw_bytes": raw_bytes(v, kind)}
    if s.n and kind == STRING:
        low, high = (x[:64].decode("utf-8", "ignore") if i == 0 else x.decode("utf-8", "replace") if len(x) <= 64 else None for i, x in enumerate((s.low, s.high)))
        out |= {"min_str": low, "max_str": high}  # a cut lower bound is still one; a cut upper bound is none
    elif s.n and not (kind == DOUBLE and np.isnan(v).any()):
        lo, hi = float(s.low), float(s.high)
        out |= {"min_num": np.nextafter(lo, -np.inf) if kind == LONG and abs(s.low) > 2**53 else lo, "max_num": np.nextafter(hi, np.inf) if kind == LONG and abs(s.high) > 2**53 else hi}
    return out
