"""`spark.read.format("blockcascade")` and `df.write.format("blockcascade")`: the block store as a data source.

Options: path; columns (names, comma-separated: only their cells are read); block_rows for writing. Filters reach the
manifest, and each partition gets the ids of its own file's kept blocks alone. Writing encodes in the tasks, one file a
task; the commit writes manifest and schema. Paths are local or mounted, read through pyarrow's file systems;
`sources.store` reads and writes the same layout through Spark's own readers wherever Spark reaches.
"""

from __future__ import annotations

import json
import os
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual, WriterCommitMessage
from pyspark.sql.pandas.types import to_arrow_schema

from blockcascade.functions.codec import cell_stats, decode_cell, encode_cell
from blockcascade.sources import store


def _plain(path: str) -> str:
    return path.removeprefix("file://").removeprefix("file:")


class BlocksPartition(InputPartition):
    def __init__(self, fragment: str, keep: list[tuple[int, int]] | None):
        self.fragment, self.keep = fragment, keep


class BlocksReader(DataSourceReader):
    def __init__(self, path: str, schema: T.StructType):
        self.path, self.schema = _plain(path), schema
        self.wanted: list[tuple[str, str, object]] = []

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        ops = {EqualTo: "=", GreaterThan: ">", GreaterThanOrEqual: ">=", LessThan: "<", LessThanOrEqual: "<="}
        for f in filters:
            if type(f) in ops and len(f.attribute) == 1 and isinstance(f.value, int | float | str) and not isinstance(f.value, bool):
                self.wanted.append((f.attribute[0], ops[type(f)], f.value))
            yield f  # Spark filters rows again: blocks are only left out when none can match

    def _kept(self) -> set[tuple[int, int]] | None:
        if not self.wanted:
            return None
        facts = ds.dataset(f"{self.path}/manifest", format="parquet")
        keep: set[tuple[int, int]] | None = None
        for column, op, value in self.wanted:
            kind = "str" if isinstance(value, str) else "num"
            low, high = ds.field(f"min_{kind}"), ds.field(f"max_{kind}")
            tests = {"=": [(low, "<="), (high, ">=")], "<": [(low, "<")], "<=": [(low, "<=")], ">": [(high, ">")], ">=": [(high, ">=")]}[op]
            cond = (ds.field("column") == column) & (ds.field("n") > ds.field("n_null"))
            for f, o in tests:
                cond = cond & (f.is_null() | {"<": f < value, "<=": f <= value, ">": f > value, ">=": f >= value}[o])
            t = facts.to_table(columns=["file_key", "block_id"], filter=cond)
            own = set(zip(t["file_key"].to_pylist(), t["block_id"].to_pylist(), strict=True))
            keep = own if keep is None else keep & own
        return keep

    def partitions(self) -> list[InputPartition]:
        """A partition for each file that holds a kept block; a file's blocks share its file_key, which its footer tells."""
        keep = self._kept()
        out = []
        for f in ds.dataset(f"{self.path}/blocks", format="parquet").files:
            if keep is None:
                out.append(BlocksPartition(f, None))
                continue
            footer = pq.read_metadata(f)
            at = [footer.schema.column(i).path for i in range(footer.num_columns)].index("file_key")
            keys = {x.min for x in (footer.row_group(g).column(at).statistics for g in range(footer.num_row_groups)) if x is not None}
            own = sorted(k for k in keep if k[0] in keys)
            if own:
                out.append(BlocksPartition(f, own))
        return out or [BlocksPartition("", [])]

    def read(self, partition: BlocksPartition) -> Iterator[pa.RecordBatch]:
        if not partition.fragment:
            return
        arrow = to_arrow_schema(self.schema)
        keep = set(map(tuple, partition.keep)) if partition.keep is not None else None
        ids = {"file_key": ds.field("file_key"), "block_id": ds.field("block_id")}
        for group in ds.dataset(partition.fragment, format="parquet").get_fragments():
            for own in group.split_by_row_group():
                one = own.to_table(columns=["file_key", "block_id"])  # ids first: cells of other blocks are never fetched
                if keep is not None and not any(k in keep for k in zip(one["file_key"].to_pylist(), one["block_id"].to_pylist(), strict=True)):
                    continue
                t = own.to_table(columns=ids | {f"c{i}": ds.field("cols", f.name) for i, f in enumerate(arrow)})
                for r in t.to_pylist():
                    if keep is None or (r["file_key"], r["block_id"]) in keep:
                        yield pa.RecordBatch.from_arrays([decode_cell(r[f"c{i}"], f.type) for i, f in enumerate(arrow)], schema=arrow)


@dataclass
class Written(WriterCommitMessage):
    file: str
    facts: list[dict]


class BlocksWriter(DataSourceArrowWriter):
    def __init__(self, path: str, schema: T.StructType, overwrite: bool, rows: int):
        self.path, self.schema, self.overwrite, self.spec = _plain(path), schema, overwrite, store.BlockSpec(rows)
        self.job = uuid.uuid4().hex

    def write(self, iterator: Iterator[pa.RecordBatch]) -> Written:
        """One file of this task's blocks under a name that nothing reads before the commit."""
        key = TaskContext.get().partitionId()
        os.makedirs(f"{self.path}/_writing-{self.job}", exist_ok=True)
        name, facts, writer = f"part-{key:05d}-{self.job}-{TaskContext.get().attemptNumber()}.parquet", [], None
        for block, t in enumerate(store.rechunk(iterator, self.spec)):
            cells = [encode_cell(t.column(c).combine_chunks(), None, block=block) for c in self.schema.names]
            facts += [{"file_key": key, "block_id": block, "n_rows": t.num_rows, "column": c} | cell_stats(t.column(c).combine_chunks(), cell) for c, cell in zip(self.schema.names, cells, strict=True)]
            row = pa.table({"file_key": pa.array([key], pa.int64()), "block_id": pa.array([block], pa.int64()), "n_rows": pa.array([t.num_rows], pa.int32()), "cols": pa.StructArray.from_arrays([pa.array([x], pa.binary()) for x in cells], names=self.schema.names)})
            writer = writer or pq.ParquetWriter(f"{self.path}/_writing-{self.job}/{name}", row.schema, compression="none", use_dictionary=False)
            writer.write_table(row)
        if writer:
            writer.close()
        return Written(name if writer else "", facts)

    def commit(self, messages: list[Written | None]) -> None:
        import shutil

        done = [m for m in messages if m is not None]
        for part in ("blocks", "manifest", "schema"):
            if os.path.isdir(f"{self.path}/{part}"):
                if not self.overwrite:
                    raise FileExistsError(f"{self.path} holds a table; use mode('overwrite')")
                shutil.rmtree(f"{self.path}/{part}")
            os.makedirs(f"{self.path}/{part}")
        for m in done:
            if m.file:
                os.rename(f"{self.path}/_writing-{self.job}/{m.file}", f"{self.path}/blocks/{m.file}")
        kinds = {"string": pa.string(), "long": pa.int64(), "double": pa.float64()}
        facts = pa.schema([("file_key", pa.int64()), ("block_id", pa.int64()), ("n_rows", pa.int32()), *((n, kinds[k]) for n, k in (x.split() for x in store.STATS.split(", ")))])
        pq.write_table(pa.Table.from_pylist([f for m in done for f in m.facts], facts), f"{self.path}/manifest/part-0.parquet")
        pq.write_table(pa.table({"schema": [self.schema.json()], "layout": ["block_row"]}), f"{self.path}/schema/part-0.parquet")
        shutil.rmtree(f"{self.path}/_writing-{self.job}", ignore_errors=True)

    def abort(self, messages: list[Written | None]) -> None:
        import shutil

        shutil.rmtree(f"{self.path}/_writing-{self.job}", ignore_errors=True)


class BlockCascadeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "blockcascade"

    def schema(self) -> T.StructType:
        table = ds.dataset(f"{_plain(self.options['path'])}/schema", format="parquet").to_table()
        whole = T.StructType.fromJson(json.loads(table["schema"][0].as_py()))
        some = [c.strip() for c in self.options.get("columns", "").split(",") if c.strip()]
        return T.StructType([whole[c] for c in some]) if some else whole

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return BlocksReader(self.options["path"], schema)

    def writer(self, schema: T.StructType, overwrite: bool) -> DataSourceArrowWriter:
        return BlocksWriter(self.options["path"], schema, overwrite, int(self.options.get("block_rows", "64000")))


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(BlockCascadeSource)
