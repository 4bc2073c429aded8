"""Functions for SQL: bit views of doubles, decimal parts, and what a block cell holds."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import cascade, decimals
from .codec import explain_cell
from .values import DOUBLE


@F.pandas_udf("long")
def f64_bits(x: pd.Series) -> pd.Series:
    return pd.Series(x.to_numpy(np.float64, na_value=np.nan).view(np.int64))


@F.pandas_udf("double")
def f64_from_bits(x: pd.Series) -> pd.Series:
    return pd.Series(x.to_numpy(np.int64).view(np.float64))


@F.pandas_udf("int")
def pde_exp(x: pd.Series) -> pd.Series:
    return pd.Series(decimals.search(x.to_numpy(np.float64, na_value=np.nan))[1].astype(np.int32))


@F.pandas_udf("long")
def pde_digits(x: pd.Series) -> pd.Series:
    return pd.Series(decimals.search(x.to_numpy(np.float64, na_value=np.nan))[0])


@F.pandas_udf("double")
def estimate_ratio(x: pd.Series) -> float:
    """Estimated ratio of the best scheme for a group of doubles."""
    v = x.dropna().to_numpy(np.float64)
    e = cascade.Encoder(cascade.SamplingSelector())
    return float(cascade.SamplingSelector()(v, DOUBLE, 3, e).ratio) if len(v) else 1.0


@F.udtf(returnType="path string, scheme string, kind string, n long, bytes long")
class ExplainBlock:
    """Nodes of a flat column's cell, root first."""

    def eval(self, payload: bytes) -> Iterator[tuple]:
        for x in explain_cell(bytes(payload)):
            yield x["path"], x["scheme"], x["kind"], x["n"], x["bytes"]


@F.udtf(returnType="pos long, value string")
class DecodeBlock:
    """Values of a flat column's cell without its NULLs, as text."""

    def eval(self, payload: bytes) -> Iterator[tuple]:
        raw = bytes(payload)
        v = cascade.decode(raw[13 + int.from_bytes(raw[9:13], "little") :])
        for i, x in enumerate(v.to_pylist() if hasattr(v, "to_pylist") else v.tolist()):
            yield i, x.decode("utf-8", "replace") if isinstance(x, bytes) else str(x)


def register_functions(spark: SparkSession) -> None:
    for name, f in (("f64_bits", f64_bits), ("f64_from_bits", f64_from_bits), ("pde_exp", pde_exp), ("pde_digits", pde_digits), ("estimate_ratio", estimate_ratio)):
        spark.udf.register(name, f)
    spark.udtf.register("explain_block", ExplainBlock)
    spark.udtf.register("decode_block", DecodeBlock)
