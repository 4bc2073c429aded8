"""Experiments over column blocks of all tables, long texts included.

`measure` reads each column alone (Parquet fetches no other), cuts it into blocks inside the task and applies a function
to every block there: nothing is shuffled but sums. Times are taken inside the tasks.
"""

from __future__ import annotations

import bz2
import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from blockcascade import catalog
from blockcascade.functions import cascade, decimals, xor
from blockcascade.functions.cascade import Options, SampleSpec
from blockcascade.functions.codec import kind_of, to_physical
from blockcascade.functions.values import DOUBLE, INT, LONG, STRING, Values, raw_bytes
from blockcascade.plans import measures
from blockcascade.sources import formats, store
from blockcascade.sources.scratch import scratch

Result = tuple[str, str, float]  # config, metric, value
_MEASURED = "table_name string, column_name string, block_id long, kind string, raw_bytes long, config string, metric string, value double"


def columns_of(spark: SparkSession, sf_dir: str, tables: tuple[str, ...]) -> list[tuple[str, str, DataFrame]]:
    """(table, column, one-column frame) of all flat columns."""
    out = []
    for name in tables:
        df = catalog.load(spark, sf_dir, name) if name in catalog.TABLES else catalog.derived(spark, sf_dir, name)
        out += [(name, c, df.select(c)) for c, t in df.dtypes if not t.startswith(("array", "struct", "map")) and c not in ("file_key", "pos")]
    return out


def measure(spark: SparkSession, sf_dir: str, tables: tuple[str, ...], f: Callable[[Values, str, int], list[Result]], rows: int = 64_000, first_only: bool = False, only: set[str] | None = None, kinds: set[str] | None = None, by_position: bool = False) -> DataFrame:
    """(table_name, column_name, block_id, kind, raw_bytes, config, metric, value): f over each block's values (NULLs left out).

    first_only takes the first block of each task, where the published experiment takes first blocks. by_position
    shuffles each column by its rows' places in the whole table, so that block_id doesn't depend on how it is read.
    """
    out = None
    for table, column, df in columns_of(spark, sf_dir, tables):
        arrow = to_arrow_schema(df.schema)[0].type
        if only is not None and column not in only or kinds is not None and kind_of(arrow) not in kinds:
            continue

        def run(batches: Iterator[pa.RecordBatch], table=table, column=column, arrow=arrow) -> Iterator[pa.RecordBatch]:
            for block, part in store.placed_blocks(batches) if by_position else enumerate(store.rechunk(batches, store.BlockSpec(rows))):
                if first_only and block:
                    continue
                v, kind = to_physical(part.column(0).combine_chunks().drop_null()), kind_of(arrow)
                got = [(table, column, block, kind, raw_bytes(v, kind), *r) for r in f(v, kind, block)]
                cols = list(zip(*got, strict=True)) or [()] * 8
                types = [pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(x, y) for x, y in zip(cols, types, strict=True)], names=[x.split()[0] for x in _MEASURED.split(", ")])

        if by_position:
            df = store.placed(catalog.load(spark, sf_dir, table, positions=True).select("file_key", "pos", column), rows)
        one = df.mapInArrow(run, _MEASURED)
        out = one if out is None else out.unionByName(one)
    return out


def encoded(v: Values, kind: str, block: int, selector=None, options: Options = Options()) -> bytes:
    return cascade.encode(v, kind, selector, options, block)


def timed(f: Callable[[], object]) -> float:
    began = time.perf_counter()
    f()
    return time.perf_counter() - began


EVERY = catalog.TABLES

# ---------------------------------------------------------------- selection


def w_sampling_strategies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of right choices (within 2 % of the best) by sampling strategy, 640 values each."""
    grid = {"640x1": (640, 1), "80x8": (80, 8), "40x16": (40, 16), "20x32": (20, 32), "10x64": (10, 64), "5x128": (5, 128), "2x320": (2, 320), "1x640": (1, 640)}
    specs = {k: SampleSpec(*v) for k, v in grid.items()} | {"prefix": SampleSpec(10, 64, "prefix")}

    def f(v: Values, kind: str, block: int) -> list[Result]:
        best = len(encoded(v, kind, block, cascade.ExhaustiveSelector()))
        return [(k, "right", float(len(encoded(v, kind, block, cascade.SamplingSelector(s))) <= 1.02 * best)) for k, s in specs.items()]

    got = measure(spark, sf_dir, EVERY, f, first_only=True)
    return got.groupBy("config").agg(F.count("*").alias("n_blocks"), F.round(F.avg("value"), 4).alias("share_right"))


def w_sample_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loss against the optimum and time of selection by sample size, 10 runs each."""
    sizes = (8, 16, 32, 64, 128, 256, 512)

    def f(v: Values, kind: str, block: int) -> list[Result]:
        best = len(encoded(v, kind, block, cascade.ExhaustiveSelector()))
        out = [("optimum", "bytes", float(best)), ("all", "bytes", float(best))]  # the whole block as sample is the optimum's own selector
        for s in sizes:
            took = []
            out.append((f"10x{s}", "bytes", float(len(_timed_encode(v, kind, block, SampleSpec(10, s), took)))))
            out += [(f"10x{s}", "select_s", took[0]), (f"10x{s}", "encode_s", took[1])]
        return out

    # texts lie in few tasks, each of them long: the last tables come first, so that no such task begins when all else is done
    g = measure(spark, sf_dir, EVERY[::-1], f).groupBy("config").pivot("metric", ["bytes", "select_s", "encode_s"]).agg(F.sum("value"))
    best = g.where("config = 'optimum'").select(F.col("bytes").alias("best"))
    return g.join(F.broadcast(best), F.lit(True)).select("config", F.col("bytes").cast("long").alias("bytes"), F.round(F.col("bytes") / F.col("best") - 1, 5).alias("loss"), F.round(F.col("select_s") / F.col("encode_s"), 4).alias("select_share"))


def _timed_encode(v: Values, kind: str, block: int, spec: SampleSpec, took: list[float]) -> bytes:
    began = time.perf_counter()
    e = cascade.Encoder(cascade.SamplingSelector(spec), block=block)
    out = e.encode(v, kind)
    took += [e.select_ns / 1e9, time.perf_counter() - began]
    return out


def w_default_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three figures of the default sample: right choices, loss, share of encoding time spent on choosing."""

    def f(v: Values, kind: str, block: int) -> list[Result]:
        took: list[float] = []
        got = len(_timed_encode(v, kind, block, SampleSpec(), took))
        best = len(encoded(v, kind, block, cascade.ExhaustiveSelector()))
        return [("10x64", "right", float(got <= 1.02 * best)), ("10x64", "bytes", float(got)), ("10x64", "best", float(best)), ("10x64", "select_s", took[0]), ("10x64", "encode_s", took[1])]

    g = measure(spark, sf_dir, EVERY, f).groupBy("config").pivot("metric", ["right", "bytes", "best", "select_s", "encode_s"]).agg(F.sum("value"), F.count("value"))
    cols = {c.split("_sum(")[0]: c for c in g.columns if "_sum(" in c}
    n = F.col([c for c in g.columns if c.startswith("right_count(")][0])
    return g.select("config", n.alias("n_blocks"), F.round(F.col(f"`{cols['right']}`") / n, 4).alias("share_right"), F.round(F.col(f"`{cols['bytes']}`") / F.col(f"`{cols['best']}`") - 1, 5).alias("loss"), F.round(F.col(f"`{cols['select_s']}`") / F.col(f"`{cols['encode_s']}`"), 4).alias("select_share"))


def w_selectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Total bytes and encoding time by selector."""
    selectors = {"static": cascade.StaticSelector(), "stats": cascade.StatsSelector(), "cost_model": cascade.CostModelSelector(), "sampling": cascade.SamplingSelector(), "exhaustive": cascade.ExhaustiveSelector()}

    def f(v: Values, kind: str, block: int) -> list[Result]:
        out = []
        for name, s in selectors.items():
            began = time.perf_counter()
            size = len(encoded(v, kind, block, s))
            out += [(name, "bytes", float(size)), (name, "seconds", time.perf_counter() - began)]
        return out

    g = measure(spark, sf_dir, EVERY, f)
    return _ratios(g, "bytes", "seconds")


def _ratios(g: DataFrame, size: str, *more: str, by: tuple[str, ...] = ()) -> DataFrame:
    p = g.groupBy(*by, "config").agg(F.sum(F.when(F.col("metric") == size, F.col("raw_bytes"))).alias("raw_bytes"), F.sum(F.when(F.col("metric") == size, F.col("value"))).cast("long").alias("enc_bytes"), *(F.round(F.sum(F.when(F.col("metric") == m, F.col("value"))), 5).alias(m) for m in more))
    return p.withColumn("ratio", F.round(F.col("raw_bytes") / F.col("enc_bytes"), 4))


def w_depth_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio by cascade depth 0 to 4."""
    return _ratios(measure(spark, sf_dir, EVERY, lambda v, k, b: [(str(d), "bytes", float(len(encoded(v, k, b, options=Options(max_depth=d))))) for d in range(5)]), "bytes")


def w_block_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio by rows of a block."""
    out = None
    for rows in (1_000, 4_000, 16_000, 64_000):
        g = _ratios(measure(spark, sf_dir, EVERY, lambda v, k, b, r=rows: [(str(r), "bytes", float(len(encoded(v, k, b))))], rows), "bytes")
        out = g if out is None else out.unionByName(g)
    return out


def w_pool_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio and decoding speed as schemes join the pool one by one, by kind."""
    orders = {INT: ("one_value", "rle", "dict", "frequency", "bp", "pfor"), DOUBLE: ("one_value", "rle", "dict", "frequency", "pde"), STRING: ("one_value", "rle", "dict", "frequency", "fsst")}

    def f(v: Values, kind: str, block: int) -> list[Result]:
        out, have = [], []
        for name in ("raw", *orders[INT if kind == LONG else kind]):
            have.append(name)
            o = Options().only(*have, *(("bp",) if kind in (DOUBLE, STRING) and name != "raw" else ()))
            raw = encoded(v, kind, block, options=o)
            out += [(f"{len(have) - 1}+{name}", "bytes", float(len(raw))), (f"{len(have) - 1}+{name}", "decode_s", timed(lambda: cascade.decode(raw)))]
        return out

    g = measure(spark, sf_dir, EVERY, f).withColumn("kind", F.when(F.col("kind") == LONG, INT).otherwise(F.col("kind")))
    out = _ratios(g, "bytes", "decode_s", by=("kind",))
    return out.withColumn("gb_per_s", F.round(F.col("raw_bytes") / 1e9 / F.col("decode_s"), 4))


def w_pool_audit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Columns by how far a heavy general compressor beats the pool."""

    def f(v: Values, kind: str, block: int) -> list[Result]:
        plain = cascade.encode(v, kind, options=Options().only("raw"))
        return [("ours", "bytes", float(len(encoded(v, kind, block)))), ("bz2", "bytes", float(len(bz2.compress(plain))))]

    g = measure(spark, sf_dir, EVERY, f).groupBy("table_name", "column_name").pivot("config", ["ours", "bz2"]).agg(F.sum("value"))
    return g.select("table_name", "column_name", F.round(F.col("ours") / F.col("bz2"), 4).alias("heavy_gain")).orderBy(F.desc("heavy_gain"))


# ---------------------------------------------------------------- doubles


DOUBLES = ("lineitem", "orders", "customer", "supplier", "part", "events", "net_price", "sparse_charge", "emb_values")


def _doubles(spark: SparkSession, sf_dir: str, f: Callable[[Values, str, int], list[Result]]) -> DataFrame:
    """f over all blocks of all double columns."""
    return measure(spark, sf_dir, DOUBLES, f, kinds={DOUBLE})


def w_double_codecs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio of the XOR codecs and of decimals with bit-packing, over all blocks of each double column."""
    fixed = Options(max_depth=2, pde_max_patches=1.0)

    def f(v: Values, kind: str, block: int) -> list[Result]:
        out = [(name, "bytes", float(len(enc(v)))) for name, (enc, _) in xor.CODECS.items()]
        return [*out, ("pde", "bytes", float(len(encoded(v, kind, block, cascade.FixedSelector("pde"), fixed))))]

    return _ratios(_doubles(spark, sf_dir, f), "bytes", by=("table_name", "column_name"))


def w_fixed_two_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio of decimals, dictionary, runs, each over bit-packing, and of bit-packed bit patterns."""

    def f(v: Values, kind: str, block: int) -> list[Result]:
        out = [(n, "bytes", float(len(encoded(v, kind, block, cascade.FixedSelector(n), Options(max_depth=2))))) for n in ("pde", "dict", "rle")]
        return [*out, ("bp", "bytes", float(len(encoded(v.view(np.int64), LONG, block, cascade.FixedSelector("bp"), Options(max_depth=1)))))]

    return _ratios(_doubles(spark, sf_dir, f), "bytes", by=("table_name", "column_name"))


def w_reconstruct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patch share by the direction of reconstruction."""
    f = lambda v, k, b: [(h, "patches", float((decimals.search(v, h)[1] == decimals.PATCH).mean())) for h in ("multiply", "divide")]
    weighted = F.sum(F.col("value") * F.col("raw_bytes")) / F.sum("raw_bytes")
    return _doubles(spark, sf_dir, f).groupBy("table_name", "column_name", "config").agg(F.round(weighted, 5).alias("patch_share"))


# ---------------------------------------------------------------- decoding


def w_scalar_vs_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Decoding seconds by mode over all blocks."""

    def f(v: Values, kind: str, block: int) -> list[Result]:
        raw = encoded(v, kind, block)
        return [(m, "decode_s", timed(lambda: cascade.decode(raw, m))) for m in ("vector", "nofuse", "scalar")] + [("vector", "bytes", float(len(raw)))]

    g = measure(spark, sf_dir, EVERY, f)
    return g.where("metric = 'decode_s'").groupBy("config").agg(F.round(F.sum("value"), 5).alias("seconds"), F.round(F.sum("raw_bytes") / 1e9 / F.sum("value"), 4).alias("gb_per_s"))


def w_decode_tricks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each decoding technique gains, by kind and by the schemes that a block's cascade holds.

    Against the vector decoder: all values one by one, no fused run dictionary, copied strings, symbols string by string.
    """
    modes = ("vector", "nofuse", "copy", "per_string", "scalar")

    def f(v: Values, kind: str, block: int) -> list[Result]:
        raw = encoded(v, kind, block)
        held = sorted({x["scheme"] for x in cascade.describe(raw)})
        times = {m: timed(lambda: cascade.decode(raw, m)) for m in modes}
        return [(f"{kind}/{s}", m, t) for s in held for m, t in times.items()]

    g = measure(spark, sf_dir, EVERY, f).groupBy("config").pivot("metric", list(modes)).agg(F.sum("value"))
    gain = lambda m: F.round(F.col(m) / F.col("vector") - 1, 4)
    return g.select(F.col("config").alias("scheme"), gain("scalar").alias("vector_gain"), gain("nofuse").alias("fusion_gain"), gain("copy").alias("no_copy_gain"), gain("per_string").alias("whole_block_gain"))


# ---------------------------------------------------------------- whole tables and formats


def _written(spark: SparkSession, sf_dir: str, table: str, variants: tuple[str, ...]) -> dict[str, tuple[str, str]]:
    df = catalog.load(spark, sf_dir, table)
    out = {}
    for v in variants:
        fmt, codec = formats.VARIANTS[v]
        path = scratch(spark, f"{table}-{v}")
        formats.write(df, fmt, codec, path)
        out[v] = fmt, path
    return out


def _ours(spark: SparkSession, sf_dir: str, table: str) -> str:
    path = scratch(spark, f"{table}-ours")
    store.encode_table(catalog.load(spark, sf_dir, table), path)
    return path


def _facts(spark: SparkSession, path: str) -> tuple[int, int]:
    """(raw, encoded) bytes from the manifest."""
    r = store.manifest(spark, path).agg(F.sum("raw_bytes"), F.sum("enc_bytes")).first()
    return r[0], r[1]


def tidy(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(a, b, c, float(d)) for a, b, c, d in rows], "dataset string, config string, metric string, value double")


def w_format_ratio(spark: SparkSession, sf_dir: str, tables: tuple[str, ...] = catalog.TABLES) -> DataFrame:
    """Ratio by format and table; closed stores and missing codecs are listed as not available (NaN)."""
    rows = []
    for t in tables:
        raw, enc = _facts(spark, _ours(spark, sf_dir, t))
        rows.append((t, "ours", "ratio", raw / enc))
        rows += [(t, v, "ratio", raw / formats.size(spark, p)) for v, (_, p) in _written(spark, sf_dir, t, tuple(formats.VARIANTS)).items()]
    rows += [("-", name, "ratio", float("nan")) for name in formats.UNAVAILABLE]
    return tidy(spark, rows)


def w_full_scan(spark: SparkSession, sf_dir: str, tables: tuple[str, ...] = catalog.TOP5, variants: tuple[str, ...] = ("parquet_none", "parquet_snappy", "parquet_zstd"), repeats: int = 2) -> DataFrame:
    """Whole-table reads: throughput by raw and by compressed size, dollars, and dollars against ours."""
    total: dict[str, list[float]] = {}
    for t in tables:
        path = _ours(spark, sf_dir, t)
        raw, enc = _facts(spark, path)
        runs = {"ours": (enc, lambda p=path: measures.drain(store.decode_table(spark, p)))}
        for v, (fmt, p) in _written(spark, sf_dir, t, variants).items():
            runs[v] = formats.size(spark, p), lambda f=fmt, p=p: measures.drain(formats.read(spark, f, p))
        for name, (size, run) in runs.items():
            s = measures.seconds_of(run, repeats)
            acc = total.setdefault(name, [0.0, 0.0, 0.0])
            acc[0], acc[1], acc[2] = acc[0] + raw, acc[1] + size, acc[2] + s
    rows, own = [], None
    for name, (raw, size, s) in total.items():
        cost = measures.scan_cost(s, measures.requests_for(size))
        own = own or cost
        rows += [("top", name, "t_u_gb_s", measures.throughput_u(raw, s)), ("top", name, "t_c_gbit_s", measures.throughput_c(size, s)), ("top", name, "network_bound", float(measures.is_network_bound(measures.throughput_c(size, s)))), ("top", name, "dollars", cost), ("top", name, "normalised", cost / own), ("top", name, "ratio", raw / size)]
    return tidy(spark, rows)


def w_decode_bandwidth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio against decoding bandwidth by group and format, ORC included."""
    variants = ("parquet_none", "parquet_snappy", "parquet_lz4", "parquet_zstd", "parquet_gzip", "orc_none", "orc_snappy", "orc_lz4", "orc_zstd")
    star = w_full_scan(spark, sf_dir, catalog.STAR, variants, 1).withColumn("dataset", F.lit("star"))
    real = w_full_scan(spark, sf_dir, catalog.REAL, variants, 1).withColumn("dataset", F.lit("real"))
    return star.unionByName(real).where("metric in ('t_u_gb_s', 'ratio')")


def w_full_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeated loads of whole tables: the means behind the published table's columns."""
    return w_full_scan(spark, sf_dir, repeats=5).where("metric <> 'ratio'")


def _column_sizes(spark: SparkSession, sf_dir: str, table: str, variants: tuple[str, ...]) -> list[tuple[str, str, str, int, int, dict[str, int]]]:
    """(table, column, kind, raw, ours, sizes by format) of each flat column; Parquet's from the footers of the whole table's files."""
    df = catalog.load(spark, sf_dir, table)
    facts = {r.column: r for r in store.manifest(spark, _ours(spark, sf_dir, table)).groupBy("column").agg(F.sum("raw_bytes").alias("raw"), F.sum("enc_bytes").alias("enc")).collect()}
    held = {v: formats.column_bytes(spark, path) for v, (_, path) in _written(spark, sf_dir, table, variants).items()}
    flat = [(c, t) for c, t in df.dtypes if not t.startswith(("array", "struct", "map"))]
    return [(table, c, t if t in ("string", "double") else "integer", facts[c].raw, facts[c].enc, {v: held[v][c] for v in variants}) for c, t in flat]


def w_type_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of bytes and ratio by kind and group, all kinds together and the mean of the formats, ours against Parquet's column chunks."""
    variants = ("parquet_none", "parquet_lz4", "parquet_snappy", "parquet_zstd")
    rows = []
    for group, tables in (("star", catalog.STAR), ("real", catalog.REAL)):
        for t in tables:
            for _, _, kind, raw, ours, sizes in _column_sizes(spark, sf_dir, t, variants):
                rows += [(group, v, kind, float(size)) for v, size in {"raw": raw, "ours": ours, **sizes}.items()]
    df = tidy(spark, rows).groupBy("dataset", "config", F.col("metric").alias("kind")).agg(F.sum("value").alias("bytes"))
    whole = df.groupBy("dataset", "config").agg(F.sum("bytes").alias("bytes")).withColumn("kind", F.lit("combined"))
    shares = measures.type_share(df, ["dataset", "config"]).unionByName(whole.withColumn("share", F.lit(100.0)))
    raw = shares.where("config = 'raw'").select("dataset", "kind", F.col("bytes").alias("raw"))
    out = shares.join(raw, ["dataset", "kind"]).select("dataset", "config", "kind", F.col("bytes").cast("long").alias("bytes"), F.round("share", 2).alias("share"), (F.col("raw") / F.col("bytes")).alias("ratio"))
    mean = out.groupBy("dataset", "kind").agg(F.avg("ratio").alias("ratio")).select("dataset", F.lit("average").alias("config"), "kind", F.lit(None).cast("long").alias("bytes"), F.lit(None).cast("double").alias("share"), "ratio")
    return out.unionByName(mean).withColumn("ratio", F.round("ratio", 3))


def w_encode_speed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Megabytes a second of encoding on one thread, from CSV and from rows in memory, and the factor; ours and Parquet with two codecs.

    Each task is one thread and the tasks run side by side: the time is the sum of all tasks' own.
    """
    df = catalog.load(spark, sf_dir, "lineitem")
    csv = scratch(spark, "lineitem-csv")
    df.write.csv(csv)
    held = df.persist()
    raw, enc = _facts(spark, _ours(spark, sf_dir, "lineitem"))
    mb = held.count() and raw / 1e6
    rows = [("memory", "ours", "factor", raw / enc)]
    for source, frame in (("csv", spark.read.schema(df.schema).csv(csv)), ("memory", held)):
        rows.append((source, "ours", "mb_s", mb / measures.task_seconds(spark, lambda f=frame: measures.drain(store.encode_blocks(f)))))
        for v in ("parquet_snappy", "parquet_zstd"):
            paths: list[str] = []
            rows.append((source, v, "mb_s", mb / measures.task_seconds(spark, lambda f=frame, v=v, p=paths: p.append(scratch(spark, v)) or formats.write(f, *formats.VARIANTS[v], p[-1]))))
            if source == "memory":
                rows.append((source, v, "factor", raw / formats.size(spark, paths[-1])))
    held.unpersist()
    return tidy(spark, rows)


def w_column_table(spark: SparkSession, sf_dir: str, n: int = 19, seed: int = 42) -> DataFrame:
    """Size, ratio, speed, root scheme and first values of columns drawn by a seeded hash, beside Parquet with Zstd."""

    def f(v: Values, kind: str, block: int) -> list[Result]:
        raw = encoded(v, kind, block)
        root = cascade.describe(raw)[0]["scheme"] if not block else ""  # the scheme of the first block, as published
        head = str((v.slice(0, 20) if isinstance(v, pa.Array) else v[:20]).tolist())
        return [(root, "bytes", float(len(raw))), (root, "decode_s", timed(lambda: cascade.decode(raw))), (head[:160] if not block else "", "head", float(block))]

    r = np.random.default_rng(seed)
    every = [(t, c) for t, c, _ in columns_of(spark, sf_dir, catalog.TABLES)]
    drawn = [every[i] for i in sorted(r.choice(len(every), min(n, len(every)), replace=False).tolist())]
    got = zstd = None
    for t in dict.fromkeys(t for t, _ in drawn):
        one = measure(spark, sf_dir, (t,), f, only={c for x, c in drawn if x == t})
        got = one if got is None else got.unionByName(one)
    rows = []
    for t, c in drawn:
        formats.write(catalog.load(spark, sf_dir, t).select(c), "parquet", "zstd", path := scratch(spark, f"{t}-{c}"))
        rows.append((t, c, formats.size(spark, path), measures.seconds_of(lambda p=path: measures.drain(spark.read.parquet(p)), 1)))
    zstd = spark.createDataFrame(rows, "table_name string, column_name string, zstd_bytes long, zstd_s double")
    at = lambda m: F.when(F.col("metric") == m, F.col("value"))
    g = got.groupBy("table_name", "column_name", "kind").agg(F.max(F.when(F.col("metric") == "bytes", F.col("config"))).alias("root_scheme"), F.sum(F.when(F.col("metric") == "bytes", F.col("raw_bytes"))).alias("raw_bytes"), F.sum(at("bytes")).alias("b"), F.sum(at("decode_s")).alias("s"), F.max(F.when(F.col("metric") == "head", F.col("config"))).alias("first_values"))
    both = g.join(F.broadcast(zstd), ["table_name", "column_name"])
    return both.select("table_name", "column_name", "kind", "raw_bytes", "root_scheme", F.round(F.col("raw_bytes") / F.col("b"), 3).alias("ratio"), F.round(F.col("raw_bytes") / 1e9 / F.col("s"), 4).alias("gb_per_s"), F.round(F.col("raw_bytes") / F.col("zstd_bytes"), 3).alias("zstd_ratio"), F.round(F.col("raw_bytes") / 1e9 / F.col("zstd_s"), 4).alias("zstd_gb_per_s"), "first_values")


_VARIANTS = ("parquet_none", "parquet_snappy", "parquet_zstd")


def _projections(spark: SparkSession, sf_dir: str, wanted: dict[str, list[tuple[str, list[str]]]]) -> DataFrame:
    """Bytes, requests, seconds and dollars of reading only some columns, ours against Parquet's column chunks.

    A Parquet column costs three dependent requests and its chunks; ours one for the manifest and 16 MB chunks of each
    column. Seconds are those of the reads run here; the same columns of a table are read once.
    """
    tables = sorted({t for v in wanted.values() for t, _ in v})
    ours = {t: _ours(spark, sf_dir, t) for t in tables}
    files = {t: _written(spark, sf_dir, t, _VARIANTS) for t in tables}
    sizes = {(t, c): {"ours": enc} | own for t in tables for _, c, _, _, enc, own in _column_sizes(spark, sf_dir, t, _VARIANTS)}
    rows, known = [], {}

    def seconds_of(config: str, t: str, cs: list[str]) -> float:
        key = config, t, tuple(sorted(cs))
        if key not in known:
            run = (lambda: store.decode_table(spark, ours[t], cs)) if config == "ours" else (lambda: formats.read(spark, *files[t][config], cs))
            known[key] = measures.seconds_of(lambda: measures.drain(run()), 1, 0)
        return known[key]

    for name, parts in wanted.items():
        held = [(t, [c for c in cs if (t, c) in sizes]) for t, cs in parts]
        held = [(t, cs) for t, cs in held if cs]
        for config in ("ours", *_VARIANTS):
            size = sum(sizes[t, c][config] for t, cs in held for c in cs)
            chunks = sum(measures.requests_for(sizes[t, c][config]) for t, cs in held for c in cs)
            requests = chunks + len(held) if config == "ours" else chunks + 2 * sum(len(cs) for _, cs in held)
            seconds = sum(seconds_of(config, t, cs) for t, cs in held)
            rows += [(name, config, "bytes", size), (name, config, "requests", requests), (name, config, "request_dollars", requests * measures.DOLLARS_PER_1000 / 1000), (name, config, "seconds", seconds), (name, config, "dollars", measures.scan_cost(seconds, requests))]
    return tidy(spark, rows)


def random_projections(spark: SparkSession, sf_dir: str, n: int = 20, seed: int = 42) -> dict[str, list[tuple[str, list[str]]]]:
    r = np.random.default_rng(seed)
    columns = {t: catalog.load(spark, sf_dir, t).columns for t in catalog.TOP5}
    wanted = {}
    for i in range(n):
        t = catalog.TOP5[int(r.integers(len(columns)))]
        wanted[f"r{i}"] = [(t, sorted(r.choice(columns[t], int(r.integers(1, len(columns[t]))), replace=False).tolist()))]
    return wanted


def w_random_projection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seeded column subsets of the five largest tables."""
    return _projections(spark, sf_dir, random_projections(spark, sf_dir))


#: Columns that the public queries fetch; columns and tables that don't exist here are left out.
TPCH_COLUMNS = {
    "1": "l_returnflag l_linestatus l_quantity l_extendedprice l_discount l_tax l_shipdate", "2": "p_partkey p_size p_type s_suppkey s_name s_acctbal s_nationkey n_nationkey n_name n_regionkey r_regionkey r_name",
    "3": "c_custkey c_mktsegment o_orderkey o_custkey o_orderdate l_orderkey l_extendedprice l_discount l_shipdate", "4": "o_orderkey o_orderdate o_orderpriority l_orderkey",
    "5": "c_custkey c_nationkey o_orderkey o_custkey o_orderdate l_orderkey l_suppkey l_extendedprice l_discount s_suppkey s_nationkey n_nationkey n_name n_regionkey r_regionkey r_name", "6": "l_shipdate l_discount l_quantity l_extendedprice",
    "7": "s_suppkey s_nationkey l_suppkey l_orderkey l_shipdate l_extendedprice l_discount o_orderkey o_custkey c_custkey c_nationkey n_nationkey n_name", "8": "p_partkey p_type s_suppkey s_nationkey l_partkey l_suppkey l_orderkey l_extendedprice l_discount o_orderkey o_custkey o_orderdate c_custkey c_nationkey n_nationkey n_name n_regionkey r_regionkey r_name",
    "9": "p_partkey p_name s_suppkey s_nationkey l_orderkey l_partkey l_suppkey l_quantity l_extendedprice l_discount o_orderkey o_orderdate n_nationkey n_name", "10": "c_custkey c_name c_acctbal c_nationkey o_orderkey o_custkey o_orderdate l_orderkey l_returnflag l_extendedprice l_discount n_nationkey n_name",
    "11": "s_suppkey s_nationkey n_nationkey n_name", "12": "o_orderkey o_orderpriority l_orderkey", "13": "c_custkey o_orderkey o_custkey", "14": "l_partkey l_shipdate l_extendedprice l_discount p_partkey p_type", "15": "l_suppkey l_shipdate l_extendedprice l_discount s_suppkey s_name",
    "16": "p_partkey p_brand p_type p_size s_suppkey", "17": "l_partkey l_quantity l_extendedprice p_partkey p_brand", "18": "c_custkey c_name o_orderkey o_custkey o_orderdate o_totalprice l_orderkey l_quantity", "19": "l_partkey l_quantity l_extendedprice l_discount p_partkey p_brand p_size",
    "20": "s_suppkey s_name s_nationkey n_nationkey n_name p_partkey p_name l_partkey l_suppkey l_quantity l_shipdate", "21": "s_suppkey s_name s_nationkey l_orderkey l_suppkey o_orderkey o_orderstatus n_nationkey n_name", "22": "c_custkey c_acctbal o_custkey",
}
_PREFIX = {"l": "lineitem", "o": "orders", "c": "customer", "s": "supplier", "p": "part", "n": "nation", "r": "region"}


def w_tpch_projection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Columns of the 22 public queries."""
    wanted = {}
    for q, names in TPCH_COLUMNS.items():
        by: dict[str, list[str]] = {}
        for c in names.split():
            by.setdefault(_PREFIX[c[0]], []).append(c)
        wanted[f"q{q}"] = list(by.items())
    return _projections(spark, sf_dir, wanted)


def w_request_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests to read the first columns of each of the five largest tables: length, metadata and chunks of each column in a
    single file, against the manifest and 16 MB chunks of each column here, from the sizes as written."""
    rows = []
    for t in catalog.TOP5:
        sizes = _column_sizes(spark, sf_dir, t, ("parquet_zstd",))
        for k in range(1, len(sizes) + 1):
            rows.append((t, "single_file", f"requests_{k}", sum(2 + measures.requests_for(x[5]["parquet_zstd"]) for x in sizes[:k])))
            rows.append((t, "block_store", f"requests_{k}", 1 + sum(measures.requests_for(x[4]) for x in sizes[:k])))
    return tidy(spark, rows)


def w_denormalised(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio of the denormalised view sorted by order and in hashed order."""
    wide = catalog.derived(spark, sf_dir, "wide_sales").select("l_orderkey", "pos", "o_orderstatus", "o_orderpriority", "c_mktsegment", "c_name", "n_name", "r_name")
    out = None
    for name, df in (("sorted", wide.repartitionByRange("l_orderkey").sortWithinPartitions("l_orderkey", "pos")), ("hashed", wide.repartition("pos"))):
        blocks = store.encode_blocks(df.drop("pos"), store.BlockSpec(16_384)).select(F.inline("stats"))
        g = blocks.groupBy("column").agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("enc_bytes").alias("enc_bytes"), F.mode("scheme").alias("scheme"))
        g = g.select(F.lit(name).alias("row_order"), F.col("column").alias("column_name"), "scheme", F.round(F.col("raw_bytes") / F.col("enc_bytes"), 3).alias("ratio"))
        out = g if out is None else out.unionByName(g)
    return out


def w_pool_tuning(spark: SparkSession, sf_dir: str, least: float = 0.001) -> DataFrame:
    """Schemes that earn their place: bytes of all columns by kind with the whole pool and without each scheme in turn; a scheme
    whose absence costs less than `least` may go, and the audit's heavy gains show where one is missing."""

    def f(v: Values, kind: str, block: int) -> list[Result]:
        e = cascade.Encoder(cascade.SamplingSelector(), block=block)
        e.won = set()
        whole = float(len(e.encode(v, kind)))
        # a scheme that no choice fell on, in samples either, changes nothing by its absence
        return [("all", "bytes", whole), *((n, "bytes", float(len(encoded(v, kind, block, options=Options().without(n)))) if n in e.won else whole) for n in cascade.SCHEMES if n in Options().pools[kind] and n != "raw")]

    g = measure(spark, sf_dir, EVERY, f).groupBy("kind", "config").agg(F.sum("value").cast("long").alias("bytes"))
    whole = g.where("config = 'all'").select("kind", F.col("bytes").alias("whole"))
    cost = F.col("bytes") / F.col("whole") - 1
    return g.where("config <> 'all'").join(F.broadcast(whole), "kind").select("kind", F.col("config").alias("scheme"), F.round(cost, 5).alias("cost_of_absence"), (cost >= least).alias("keep"))


WORKLOADS = {name: f for name, f in list(globals().items()) if name.startswith("w_")}
