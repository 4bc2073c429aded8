"""The block store: one Parquet row group for each block, one binary cell for each column, statistics in a table of their own.

Blocks are cut from the rows of each task in order: at most `BlockSpec.rows` rows, fewer where a block would pass
`max_bytes`. No shuffle is needed to encode or decode. The manifest holds each column block's least and largest
value, so that a read decides which blocks to fetch before it touches any cell: the ranges of kept blocks become
filters on (file_key, block_id), by which Parquet leaves out the row groups of all others.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from blockcascade.functions.cascade import Options, SamplingSelector
from blockcascade.functions.codec import cell_stats, decode_cell, encode_cell


@dataclass(frozen=True)
class BlockSpec:
    rows: int = 64_000
    max_bytes: int = 16 << 20


STATS = "column string, n long, n_null long, n_unique long, n_runs long, min_num double, max_num double, min_str string, max_str string, scheme string, raw_bytes long, enc_bytes long"
_STATS_ARROW = pa.struct([(x.split()[0], {"string": pa.string(), "long": pa.int64(), "double": pa.float64()}[x.split()[1]]) for x in STATS.split(", ")])
TRACE = "file_key long, block_id long, column string, path string, depth int, scheme string, kind string, n long, raw_bytes long, enc_bytes long, est_ratio double, select_ns long, total_ns long"


def rechunk(batches: Iterator[pa.RecordBatch], spec: BlockSpec) -> Iterator[pa.Table]:
    """Blocks of consecutive rows, whatever the batches' sizes."""
    held: list[pa.RecordBatch] = []
    rows = size = 0
    for batch in batches:
        while batch.num_rows:
            each = max(1, batch.nbytes // batch.num_rows)
            room = min(spec.rows - rows, max(1, (spec.max_bytes - size) // each))
            part = batch.slice(0, room)
            held.append(part)
            rows, size, batch = rows + part.num_rows, size + each * part.num_rows, batch.slice(part.num_rows)
            if rows >= spec.rows or size + each > spec.max_bytes:
                yield pa.Table.from_batches(held)
                held, rows, size = [], 0, 0
    if rows:
        yield pa.Table.from_batches(held)


def placed(df: DataFrame, rows: int) -> DataFrame:
    """A table with positions (`catalog.load`), its rows dealt out so that each task holds whole blocks of `rows` positions, in order."""
    return df.withColumn("block_id", F.floor(F.col("pos") / rows).cast("long")).repartition("block_id").sortWithinPartitions("block_id", "pos").drop("file_key", "pos")


def placed_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    """(block_id, its rows without that column) of what `placed` dealt out."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        ids = batch.column("block_id").to_numpy()
        cuts = [0, *(np.flatnonzero(ids[1:] != ids[:-1]) + 1).tolist(), len(ids)]
        for a, b in zip(cuts, cuts[1:], strict=False):
            if a == b:
                continue
            if held and ids[a] != last:
                yield last, pa.Table.from_batches(held).drop_columns("block_id")
                held = []
            held.append(batch.slice(a, b - a))
            last = int(ids[a])
    if held:
        yield last, pa.Table.from_batches(held).drop_columns("block_id")


def _quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def encode_blocks(df: DataFrame, spec: BlockSpec = BlockSpec(), selector=None, options: Options = Options(), by_position: bool = False) -> DataFrame:
    """(file_key, block_id, n_rows, cols, stats): the encoded form of df.

    by_position takes a table with positions and shuffles it, so that blocks are `spec.rows` rows of the whole table,
    whatever their bytes, and don't depend on how it is read.
    """
    names = [c for c in df.columns if not by_position or c not in ("file_key", "pos")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = TaskContext.get().partitionId() if TaskContext.get() and not by_position else 0
        for block, table in placed_blocks(batches) if by_position else enumerate(rechunk(batches, spec)):
            cells, facts = [], []
            for name in names:
                a = table.column(name).combine_chunks()
                cell = encode_cell(a, selector, options, block)
                cells.append(pa.array([cell], pa.binary()))
                facts.append({"column": name} | cell_stats(a, cell))
            yield pa.RecordBatch.from_arrays(
                [pa.array([key], pa.int64()), pa.array([block], pa.int64()), pa.array([table.num_rows], pa.int32()), pa.StructArray.from_arrays(cells, names=names), pa.array([facts], pa.list_(_STATS_ARROW))],
                names=["file_key", "block_id", "n_rows", "cols", "stats"],
            )

    cols = ", ".join(f"{_quoted(c)}: binary" for c in names)
    facts = STATS.replace(" ", ": ").replace(",: ", ", ")
    return (placed(df, spec.rows) if by_position else df).mapInArrow(run, f"file_key long, block_id long, n_rows int, cols struct<{cols}>, stats array<struct<{facts}>>")


def encode_trace(df: DataFrame, spec: BlockSpec = BlockSpec(), selector=None, options: Options = Options()) -> DataFrame:
    """One row for each node of each block: scheme, sizes, estimate and time."""
    names = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = TaskContext.get().partitionId() if TaskContext.get() else 0
        for block, table in enumerate(rechunk(batches, spec)):
            rows: list[dict] = []
            for name in names:
                own: list[dict] = []
                encode_cell(table.column(name).combine_chunks(), selector or SamplingSelector(), options, block, own)
                rows += [{"file_key": key, "block_id": block, "column": name} | x for x in own]
            yield from pa.Table.from_pylist(rows, _arrow(TRACE)).to_batches()

    return df.mapInArrow(run, TRACE)


def _arrow(ddl: str) -> pa.Schema:
    kinds = {"string": pa.string(), "long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "boolean": pa.bool_()}
    return pa.schema([(n, kinds[k]) for n, k in (x.split() for x in ddl.split(", "))])


def encode_table(df: DataFrame, path: str, spec: BlockSpec = BlockSpec(), selector=None, options: Options = Options(), layout: str = "block_row", cluster_by: list[str] | None = None, by_position: bool = False) -> None:
    """Write df as blocks (path/blocks) with manifest (path/manifest) and schema (path/schema).

    layout `per_column` writes (column, file_key, block_id, n_rows, payload, fact) partitioned by column instead: one
    folder a column, so that a column is read alone. by_position: see `encode_blocks`; the positions aren't stored.
    """
    if cluster_by:
        df = df.repartitionByRange(*cluster_by).sortWithinPartitions(*cluster_by)
    spark = df.sparkSession
    blocks = encode_blocks(df, spec, selector, options, by_position)
    df = df.drop("file_key", "pos") if by_position else df
    plain = {"compression": "uncompressed", "parquet.enable.dictionary": "false", "parquet.block.row.count.limit": "1"}
    if layout == "per_column":
        each = F.inline(F.array(*(F.struct(F.lit(c).alias("column"), F.col(f"cols.{_quoted(c)}").alias("payload"), F.get("stats", F.lit(i)).alias("fact")) for i, c in enumerate(df.columns))))
        blocks.select("file_key", "block_id", "n_rows", each).write.partitionBy("column").options(**plain).parquet(f"{path}/columns")
        facts = spark.read.parquet(f"{path}/columns").select("file_key", "block_id", "n_rows", "fact.*")
    else:
        blocks.write.options(**plain).parquet(f"{path}/blocks")
        facts = spark.read.parquet(f"{path}/blocks").select("file_key", "block_id", "n_rows", F.inline("stats"))
    facts.write.parquet(f"{path}/manifest")
    spark.createDataFrame([(df.schema.json(), layout)], "schema string, layout string").coalesce(1).write.parquet(f"{path}/schema")


def manifest(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/manifest")


def table_schema(spark: SparkSession, path: str) -> tuple[T.StructType, str]:
    row = spark.read.parquet(f"{path}/schema").first()
    return T.StructType.fromJson(json.loads(row.schema)), row.layout


_NEVER = {"=": ("<=", ">="), "<": ("<", None), "<=": ("<=", None), ">": (None, ">"), ">=": (None, ">=")}
FETCHED, RANGES = 4096, 64  # kept blocks whose ids go into filters, and ranges of them; beyond that a semi-join alone decides
Predicate = tuple[str, str, object]  # column, operator, value


def _can_hold(op: str, value: object) -> Column:
    """Whether a block with these statistics can hold a row for which the predicate is true."""
    some = F.col("n") > F.col("n_null")
    if op == "is null" or op == "<=>" and value is None:
        return F.col("n_null") > 0
    if op == "is not null":
        return some
    if op == "in":
        return reduce(lambda x, y: x | y, (_can_hold("=", v) for v in value), F.lit(False))
    if op == "between":
        return _can_hold(">=", value[0]) & _can_hold("<=", value[1])
    if op == "like":
        prefix = re.split(r"[%_\\]", value, maxsplit=1)[0]
        low = F.coalesce(F.substring("min_str", 1, len(prefix)) <= prefix, F.lit(True))
        return some & low & F.coalesce(F.col("max_str") >= prefix, F.lit(True)) if prefix else some
    kind = "str" if isinstance(value, str) else "num"
    low, high = _NEVER["=" if op == "<=>" else op]
    ok = some
    if low:
        ok = ok & F.coalesce(F.expr(f"min_{kind} {low} {_literal(value)}"), F.lit(True))
    if high:
        ok = ok & F.coalesce(F.expr(f"max_{kind} {high} {_literal(value)}"), F.lit(True))
    return ok


def _holds(own: Column, op: str, value: object) -> Column:
    if op in ("is null", "is not null"):
        return own.isNull() if op == "is null" else own.isNotNull()
    if op == "in":
        return own.isin(list(value))
    if op == "between":
        return own.between(*value)
    if op == "like":
        return own.like(value)
    return {"=": own == value, "<": own < value, "<=": own <= value, ">": own > value, ">=": own >= value}[op] if op != "<=>" else own.eqNullSafe(F.lit(value))


def pruned_blocks(facts: DataFrame, where: list[Predicate]) -> DataFrame:
    """(file_key, block_id) of blocks that can hold a row for which all of (column, operator, value) are true.

    Operators: = < <= > >= <=> in between like, is null, is not null.
    """
    out = None
    for column, op, value in where:
        some = facts.where((F.col("column") == column) & _can_hold(op, value)).select("file_key", "block_id")
        out = some if out is None else out.join(some, ["file_key", "block_id"], "left_semi")
    return out if out is not None else facts.select("file_key", "block_id").distinct()


def _literal(value: object) -> str:
    return "'" + value.replace("\\", "\\\\").replace("'", "\\'") + "'" if isinstance(value, str) else f"{float(value)!r}D"


def _only(cells: DataFrame, kept: DataFrame) -> DataFrame:
    """The cells of kept blocks: by ranges of ids that reach the Parquet scan while they are few, and a semi-join."""
    rows = sorted((r.file_key, r.block_id) for r in kept.limit(FETCHED + 1).collect())  # bounded
    if len(rows) > FETCHED:
        return cells.join(kept, ["file_key", "block_id"], "left_semi")
    ranges: list[list[int]] = []
    for key, block in rows:
        if ranges and ranges[-1][0] == key and ranges[-1][2] == block - 1:
            ranges[-1][2] = block
        else:
            ranges.append([key, block, block])
    if len(ranges) > RANGES:
        cells = cells.where(F.col("file_key").between(rows[0][0], rows[-1][0]))
        return cells.join(F.broadcast(kept), ["file_key", "block_id"], "left_semi")
    return cells.where(reduce(lambda x, y: x | y, ((F.col("file_key") == k) & (F.col("block_id") >= a) & (F.col("block_id") <= b) for k, a, b in ranges), F.lit(False)))


def decode_table(spark: SparkSession, path: str, columns: list[str] | None = None, where: list[Predicate] | None = None, mode: str = "vector", options: Options = Options()) -> DataFrame:
    """The table's rows, or those columns of them; blocks that `where` rules out are not fetched, and its rows are filtered.

    Timestamps in `where` are given in microseconds. In the per_column layout a single column is read without a
    shuffle; several meet by block, so that their compressed cells are shuffled.
    """
    schema, layout = table_schema(spark, path)
    columns = columns or schema.names
    needed = list(dict.fromkeys([*columns, *(c for c, _, _ in where or [])]))
    part = T.StructType([schema[c] for c in needed])
    arrow = to_arrow_schema(part)
    if layout == "per_column":
        stored = spark.read.parquet(f"{path}/columns").where(F.col("column").isin(needed)).select("column", "file_key", "block_id", "payload")
    else:
        stored = spark.read.parquet(f"{path}/blocks")
    if where:
        stored = _only(stored, pruned_blocks(manifest(spark, path), where))
    if layout != "per_column":
        cells = stored.select(*(F.col(f"cols.{_quoted(c)}").alias(f"c{i}") for i, c in enumerate(needed)))
    elif len(needed) == 1:
        cells = stored.select(F.col("payload").alias("c0"))
    else:
        cells = stored.groupBy("file_key", "block_id").agg(*(F.first(F.when(F.col("column") == c, F.col("payload")), ignorenulls=True).alias(f"c{i}") for i, c in enumerate(needed)))
    cells = cells.select(*(f"c{i}" for i in range(len(needed))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                yield pa.RecordBatch.from_arrays([decode_cell(batch.column(i)[row].as_py(), f.type, mode, options) for i, f in enumerate(arrow)], schema=arrow)

    out = cells.mapInArrow(run, part)
    for column, op, value in where or []:
        own = F.unix_micros(_ltz(F.col(_quoted(column)), schema[column].dataType)) if isinstance(schema[column].dataType, T.TimestampType | T.TimestampNTZType) else F.col(_quoted(column))
        out = out.where(_holds(own, op, value))
    return out.select(*map(_quoted, columns))


def _ltz(c: Column, t: T.DataType) -> Column:
    return c if isinstance(t, T.TimestampType) else c.cast("timestamp")
