"""Encodings, statistics, viability and sizes as DataFrame expressions, keyed by (file_key, block_id).

Input tables carry file_key and pos (`catalog.load(positions=True)`, where pos counts over all files and file_key is 0);
a block is pos div rows. Statistics need the rows of a block together, so these forms shuffle once by block; the
production path (`sources.store`) doesn't, and these serve to state, check and explain it.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from blockcascade.functions.cascade import SampleSpec

BLOCK = ["file_key", "block_id"]


def assign_blocks(df: DataFrame, rows: int = 64_000) -> DataFrame:
    return df.withColumn("block_id", F.floor(F.col("pos") / rows).cast("long")).withColumn("in_block", F.pmod("pos", F.lit(rows)).cast("long"))


def in_order() -> W:
    return W.partitionBy(*BLOCK).orderBy("pos")


def same(a: Column, b: Column) -> Column:
    """Equality that tells 0.0 from -0.0 and takes NULLs for equal."""
    return a.cast("string").eqNullSafe(b.cast("string"))


def run_starts(df: DataFrame, columns: list[str]) -> DataFrame:
    """Adds new_<column>: 1 where a run begins. One window serves all columns."""
    w = in_order()
    first = F.row_number().over(w) == 1
    return df.select("*", *(F.when(first | ~F.col(c).eqNullSafe(F.lag(c).over(w)), 1).otherwise(0).alias(f"new_{c}") for c in columns))


def block_stats(df: DataFrame, columns: list[str], rows: int = 64_000, approx: bool = False) -> DataFrame:
    """(column_name, file_key, block_id, n, n_null, n_unique, n_runs, min_num, max_num) for each column of each block."""
    blocks = run_starts(assign_blocks(df, rows), columns)
    kinds = dict(df.dtypes)

    def distinct(c: str) -> Column:
        """Sets of a block's values are bounded by its rows; several count(DISTINCT) would copy each row once for each of them."""
        if approx:
            return F.approx_count_distinct(c)
        return F.size(F.collect_set(F.col(c) + F.lit(0.0) if kinds[c] in ("double", "float") else F.col(c))).cast("long")

    def number(c: str) -> Column:
        t = kinds[c]
        if t.startswith("timestamp"):
            return F.unix_micros(F.col(c).cast("timestamp")).cast("double")
        return F.col(c).cast("double") if t in ("int", "bigint", "double", "float", "smallint", "tinyint") else F.lit(None).cast("double")

    aggs = [F.count("*").alias("n")]
    for c in columns:
        aggs += [F.count(c).alias(f"{c}__k"), distinct(c).alias(f"{c}__u"), F.sum(f"new_{c}").alias(f"{c}__r"), F.min(number(c)).alias(f"{c}__lo"), F.max(number(c)).alias(f"{c}__hi")]
    wide = blocks.groupBy(*BLOCK).agg(*aggs)
    each = F.inline(F.array(*(F.struct(F.lit(c).alias("column_name"), (F.col("n") - F.col(f"{c}__k")).alias("n_null"), F.col(f"{c}__u").alias("n_unique"), F.col(f"{c}__r").alias("n_runs"), F.col(f"{c}__lo").alias("min_num"), F.col(f"{c}__hi").alias("max_num")) for c in columns)))
    return wide.select(*BLOCK, "n", each).withColumn("avg_run", F.round(F.col("n") / F.col("n_runs"), 6))


def viability(stats: DataFrame) -> DataFrame:
    """Which schemes the statistics leave, from the fixed thresholds."""
    share = F.col("n_unique") / F.col("n")
    return stats.select("column_name", *BLOCK, (F.col("n_unique") == 1).alias("one_value"), (F.col("n") >= 2 * F.col("n_runs")).alias("rle"), (2 * F.col("n_unique") < F.col("n")).alias("frequency"), (F.col("n_unique") < F.col("n")).alias("dictionary"), (share >= F.lit(1) / F.lit(10)).alias("decimals"))


# ---------------------------------------------------------------- samples


def sample_positions(blocks: DataFrame, spec: SampleSpec, rows: int) -> DataFrame:
    """Rows of the sample: a predicate on the position in the block, no shuffle of the rows themselves.

    blocks has in_block, block_id and n (rows of the block).
    """
    n = F.col("n")
    if spec.strategy == "prefix":
        return blocks.where((F.col("in_block") < spec.runs * spec.length))
    part = F.floor(n / spec.runs)
    m = 2147483647
    p = F.least(F.floor(F.col("in_block") / F.greatest(part, F.lit(1))), F.lit(spec.runs - 1))
    h1 = (F.lit(spec.seed * 1000003) + (F.col("block_id") % m) * 7919 + p * 104729) % m
    h3 = (h1 * h1 % m * 48271 + 11) % m
    start = p * part + h3 % F.greatest(part - spec.length + 1, F.lit(1))
    inside = (F.col("in_block") >= start) & (F.col("in_block") < start + spec.length)
    return blocks.withColumn("part", p.cast("long")).where((part < spec.length) | inside)


def with_block_size(df: DataFrame, rows: int) -> DataFrame:
    """Adds n, the rows of each block: all but each file's last one have `rows`."""
    blocks = assign_blocks(df, rows)
    last = blocks.groupBy("file_key").agg((F.max("pos") + 1).alias("file_rows"))
    return blocks.join(last, "file_key").withColumn("n", F.least(F.lit(rows).cast("long"), F.col("file_rows") - F.col("block_id") * rows)).drop("file_rows")


# ---------------------------------------------------------------- run length, single value


def rle_runs(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """(file_key, block_id, run_no, value, run_length)."""
    starts = run_starts(assign_blocks(df, rows), [column])
    numbered = starts.withColumn("run_no", F.sum(f"new_{column}").over(in_order()))
    return numbered.groupBy(*BLOCK, "run_no").agg(F.first(column).alias("value"), F.count("*").alias("run_length"))


def rle_expand(runs: DataFrame) -> DataFrame:
    """(file_key, block_id, in_block, value) from runs: each run knows where it ends from the running sum."""
    w = W.partitionBy(*BLOCK).orderBy("run_no").rowsBetween(W.unboundedPreceding, W.currentRow)
    end = F.sum("run_length").over(w)
    return runs.withColumn("_end", end).select(*BLOCK, "value", F.explode(F.sequence(F.col("_end") - F.col("run_length"), F.col("_end") - 1)).alias("in_block"))


def count_runs(df: DataFrame, order: list[str], columns: tuple[str, ...]) -> DataFrame:
    """One row: n, and for each column the number of its runs over all rows in this order (NULLs are equal).

    Rows are dealt out in ranges of the order; each task counts the runs of its range, and neighbouring ranges are then
    joined by the values at their ends, one row a range.
    """
    df = df.select(*dict.fromkeys((*order, *columns)))
    kinds = df.schema
    fields = [T.StructField("n", T.LongType())] + [T.StructField(f"at_{c}", kinds[c].dataType) for c in order]
    fields += [x for c in columns for x in (T.StructField(f"runs_{c}", T.LongType()), T.StructField(f"first_{c}", kinds[c].dataType), T.StructField(f"last_{c}", kinds[c].dataType))]
    schema = T.StructType(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: dict = {}
        for b in batches:
            if not b.num_rows:
                continue
            if not out:
                out = {"n": 0} | {f"at_{c}": b.column(c)[0].as_py() for c in order} | {f"runs_{c}": 1 for c in columns} | {f"first_{c}": b.column(c)[0].as_py() for c in columns}
                out |= {f"last_{c}": out[f"first_{c}"] for c in columns}
            out["n"] += b.num_rows
            for c in columns:
                v = b.column(c)
                a, z = v.slice(1), v.slice(0, len(v) - 1)
                alike = pc.or_(pc.equal(a, z).fill_null(False), pc.and_(a.is_null(), z.is_null()))
                out[f"runs_{c}"] += len(a) - (pc.sum(alike).as_py() or 0) + (v[0].as_py() != out[f"last_{c}"])
                out[f"last_{c}"] = v[-1].as_py()
        if out:
            yield pa.RecordBatch.from_pylist([out], to_arrow_schema(schema))

    ends = df.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(run, schema)
    w = W.orderBy(*(f"at_{c}" for c in order))  # one row a range
    joined = [(F.lag("n").over(w).isNotNull() & F.lag(f"last_{c}").over(w).eqNullSafe(F.col(f"first_{c}"))).cast("long").alias(f"joined_{c}") for c in columns]
    return ends.select("*", *joined).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), *(F.sum(F.col(f"runs_{c}") - F.col(f"joined_{c}")).alias(c) for c in columns))


def constant_blocks(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """(file_key, block_id, value, n) of blocks with one value."""
    g = assign_blocks(df, rows).groupBy(*BLOCK).agg(F.min(column).alias("value"), F.max(column).alias("_hi"), F.count("*").alias("n"), F.count(column).alias("_k"))
    return g.where((F.col("value") == F.col("_hi")) & (F.col("n") == F.col("_k"))).select(*BLOCK, "value", "n")


# ---------------------------------------------------------------- dictionary, frequency


def dict_entries(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """(file_key, block_id, value, code): distinct values of each block in ascending order."""
    d = assign_blocks(df, rows).where(F.col(column).isNotNull()).select(*BLOCK, F.col(column).alias("value")).distinct()
    return d.withColumn("code", (F.row_number().over(W.partitionBy(*BLOCK).orderBy("value")) - 1).cast("long"))


def dict_codes(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """The rows with their code."""
    return assign_blocks(df, rows).withColumn("value", F.col(column)).join(dict_entries(df, column, rows), [*BLOCK, "value"])


def dict_size(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """Bytes of codes at fixed width and of the entries as pool and lengths."""
    g = dict_entries(df, column, rows).groupBy(*BLOCK).agg(F.count("*").alias("n_entries"), F.sum(F.octet_length("value") + 4).alias("entry_bytes"))
    n = assign_blocks(df, rows).groupBy(*BLOCK).agg(F.count(column).alias("n"))
    w = F.greatest(F.lit(1), F.length(F.bin(F.col("n_entries") - 1))).cast("long")
    w = F.when(F.col("n_entries") == 1, F.lit(0)).otherwise(w)
    return g.join(n, BLOCK).withColumn("code_bytes", (F.ceil(F.col("n") / 128) * (1 + 16 * w)).cast("long"))


def frequency_split(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """(file_key, block_id, top_value, n, n_top, n_exceptions): the commonest value of each block, the least of equals."""
    counts = assign_blocks(df, rows).groupBy(*BLOCK, F.col(column).alias("value")).agg(F.count("*").alias("c"))
    g = counts.groupBy(*BLOCK).agg(F.sum("c").alias("n"), F.min(F.struct((-F.col("c")).alias("k"), "value")).alias("t"))
    return g.select(*BLOCK, F.col("t.value").alias("top_value"), "n", (-F.col("t.k")).alias("n_top"), (F.col("n") + F.col("t.k")).alias("n_exceptions"))


def freq_multi_bits(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """Bits of the code of several lengths: 1 for the two commonest, 3 for the next eight, 6 for 64 more, then 16; 2 tag bits each."""
    counts = assign_blocks(df, rows).groupBy(*BLOCK, F.col(column).alias("value")).agg(F.count("*").alias("c"))
    rank = F.row_number().over(W.partitionBy(*BLOCK).orderBy(F.desc("c"), "value"))
    bits = F.when(rank <= 2, 1).when(rank <= 10, 3).when(rank <= 74, 6).otherwise(16)
    return counts.withColumn("b", bits + 2).groupBy(*BLOCK).agg(F.sum(F.col("b") * F.col("c")).cast("long").alias("total_bits"), F.count("*").alias("n_values"))


# ---------------------------------------------------------------- frame of reference, bit-packing, patches


def for_deltas(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """Each value less its block's least."""
    low = F.min(column).over(W.partitionBy(*BLOCK))
    return assign_blocks(df, rows).withColumn("base", low).withColumn("delta", F.col(column) - F.col("base"))


def width(c: Column) -> Column:
    """Bits of a non-negative integer, 0 for 0, exactly."""
    return F.when(c == 0, F.lit(0)).otherwise(F.length(F.bin(c))).cast("long")


def bp_widths(df: DataFrame, column: str, rows: int = 64_000, page: int = 128) -> DataFrame:
    """(file_key, block_id, page, width): bits of the largest delta of each page."""
    d = for_deltas(df, column, rows).withColumn("page", F.floor(F.col("in_block") / page).cast("long"))
    return d.groupBy(*BLOCK, "page").agg(width(F.max("delta")).alias("width"))


def bp_bytes(df: DataFrame, column: str, rows: int = 64_000, base_bytes: int = 8, page: int = 128) -> DataFrame:
    """Bytes of the bit-packed node of each block."""
    g = bp_widths(df, column, rows, page).groupBy(*BLOCK).agg(F.sum(1 + F.lit(page // 8) * F.col("width")).alias("b"))
    return g.select(*BLOCK, (F.col("b") + 8 + base_bytes).cast("long").alias("bytes"))


def pfor_plan(df: DataFrame, column: str, rows: int = 64_000, page: int = 128) -> DataFrame:
    """(file_key, block_id, page, width, top_width, n_exceptions, page_bytes): the width that makes each page smallest."""
    d = for_deltas(df, column, rows).select(*BLOCK, F.floor(F.col("in_block") / page).cast("long").alias("page"), width(F.col("delta")).alias("w"))
    hist = d.groupBy(*BLOCK, "page", "w").agg(F.count("*").alias("c"))
    pages = hist.groupBy(*BLOCK, "page").agg(F.collect_list(F.struct("w", "c")).alias("h"), F.max("w").alias("top_width"))
    over = lambda k: F.aggregate("h", F.lit(0).cast("long"), lambda a, x: a + F.when(x["w"] > k, x["c"]).otherwise(F.lit(0).cast("long")))
    cost = lambda k: F.struct((3 + F.lit(page // 8) * k + over(k) * (1 + F.ceil((F.col("top_width") - k) / 8))).cast("long").alias("b"), k.alias("k"), over(k).alias("e"))
    best = F.array_min(F.transform(F.sequence(F.lit(0).cast("long"), F.col("top_width")), cost))
    return pages.withColumn("m", best).select(*BLOCK, "page", F.col("m.k").alias("width"), "top_width", F.col("m.e").alias("n_exceptions"), F.col("m.b").alias("page_bytes"))


# ---------------------------------------------------------------- decimals

FRACTIONS = [f"double('1e-{e}')" for e in range(23)]
POWERS = [f"double('1e{e}')" for e in range(23)]


def decimal_exponent(column: str, reconstruct: str = "multiply") -> Column:
    """First exponent (0 to 22) whose decoding gives the value back, 23 for a patch: one expression, no Python."""
    x = f"abs({column})"
    if reconstruct == "multiply":
        test = f"round({x} / f, 0) <= 2147483647D and round({x} / f, 0) * f = {x}"
        table = ", ".join(f"struct({e} as e, {f} as f)" for e, f in enumerate(FRACTIONS))
    else:
        test = f"round({x} * f, 0) <= 2147483647D and round({x} * f, 0) / f = {x}"
        table = ", ".join(f"struct({e} as e, {f} as f)" for e, f in enumerate(POWERS))
    test = test.replace(" f", " t.f")
    special = f"{column} is null or isnan({column}) or {x} = double('Infinity') or ({column} = 0D and cast({column} as string) like '-%')"
    return F.expr(f"case when {special} then 23 else coalesce(get(filter(array({table}), t -> {test}), 0).e, 23) end")


def decimal_split(df: DataFrame, column: str, reconstruct: str = "multiply") -> DataFrame:
    """Adds exponent, digits (NULL at patches) and is_patch."""
    df = df.withColumn("exponent", decimal_exponent(column, reconstruct))
    tables = {"multiply": FRACTIONS, "divide": POWERS}[reconstruct]
    f = F.get(F.expr(f"array({', '.join(tables)})"), F.col("exponent"))
    scaled = F.round(F.abs(column) / f, 0) if reconstruct == "multiply" else F.round(F.abs(column) * f, 0)
    digits = F.when(F.col("exponent") < 23, (F.when(F.col(column) < 0, -scaled).otherwise(scaled)).cast("long"))
    return df.withColumn("digits", digits).withColumn("is_patch", F.col("exponent") == 23)


def decimal_restore(df: DataFrame, column: str, reconstruct: str = "multiply") -> DataFrame:
    """Adds restored: the double that the parts decode to (patches come from the column itself)."""
    tables = {"multiply": FRACTIONS, "divide": POWERS}[reconstruct]
    f = F.get(F.expr(f"array({', '.join(tables)})"), F.col("exponent"))
    back = F.col("digits").cast("double") * f if reconstruct == "multiply" else F.col("digits").cast("double") / f
    return df.withColumn("restored", F.when(F.col("is_patch"), F.col(column)).otherwise(back))


# ---------------------------------------------------------------- NULLs and bitmaps


def null_positions(df: DataFrame, column: str, rows: int = 64_000) -> DataFrame:
    """(file_key, block_id, in_block) of NULLs."""
    return assign_blocks(df, rows).where(F.col(column).isNull()).select(*BLOCK, "in_block")


def bitmap_bytes(positions: DataFrame, sizes: DataFrame) -> DataFrame:
    """Form and bytes of each block's bitmap, from positions and (file_key, block_id, n)."""
    w = W.partitionBy(*BLOCK).orderBy("in_block")
    new = F.when(F.coalesce(F.col("in_block") - F.lag("in_block").over(w), F.lit(2)) > 1, 1).otherwise(0)
    g = positions.withColumn("_new", new).groupBy(*BLOCK).agg(F.count("*").alias("card"), F.sum("_new").alias("runs"))
    j = sizes.join(g, BLOCK, "left").withColumn("card", F.coalesce("card", F.lit(0).cast("long"))).withColumn("runs", F.coalesce("runs", F.lit(0).cast("long")))
    a, b, c = 2 * F.col("card"), F.ceil(F.col("n") / 8), 2 + 4 * F.col("runs")
    form = F.when((a <= b) & (a <= c), "list").when(b <= c, "dense").otherwise("runs")
    return j.select(*BLOCK, "n", "card", "runs", form.alias("form"), (8 + F.least(a, b, c)).cast("long").alias("bytes"))
