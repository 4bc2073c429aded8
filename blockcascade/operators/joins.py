"""Joins that Spark has no operator for, as compositions of its own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: tuple[str, str], on: tuple[str, str], take: list[str]) -> DataFrame:
    """Each left row with the columns `take` of the last right row of its key that is not later (ties: the largest `take`).

    One shuffle by key of both sides together, one sort, and a running last value; no pair is ever built. A key's
    rows meet in one task, so keys should be many; a hot key can be cut by adding a coarse time to `by` on both sides.
    """
    names = left.columns
    a = left.select(F.col(by[0]).alias("_key"), F.col(on[0]).alias("_at"), F.lit(1).alias("_side"), F.struct(*names).alias("_row"), F.lit(None).cast(right.select(F.struct(*take)).schema[0].dataType).alias("_found"))
    b = right.where(F.col(by[1]).isNotNull() & F.col(on[1]).isNotNull()).select(F.col(by[1]).alias("_key"), F.col(on[1]).alias("_at"), F.lit(0).alias("_side"), F.lit(None).cast(left.select(F.struct(*names)).schema[0].dataType).alias("_row"), F.struct(*take).alias("_found"))
    w = W.partitionBy("_key").orderBy("_at", "_side", "_found").rowsBetween(W.unboundedPreceding, W.currentRow)
    both = a.unionByName(b).withColumn("_last", F.last("_found", ignorenulls=True).over(w)).where("_side = 1")
    return both.select("_row.*", *(F.when(F.col("_key").isNotNull() & F.col("_at").isNotNull(), F.col(f"_last.{c}")).alias(c) for c in take))


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """Points with every range [low, high] that holds their value: an equi-join on cells of `width`, then the exact test.

    A range goes to each cell that it touches, so `width` should be about the width of a usual range.
    """
    cell = lambda c: F.floor(F.col(c) / width)
    dealt = ranges.where(F.col(low) <= F.col(high)).withColumn("_cell", F.explode(F.sequence(cell(low), cell(high))))
    met: Column = (F.col(value) >= F.col(low)) & (F.col(value) <= F.col(high))
    return points.withColumn("_cell", cell(value)).join(dealt, "_cell").where(met).drop("_cell")
