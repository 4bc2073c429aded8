"""Joins, sets, windows, conditionals, JSON and subqueries over the tables, each with its SQL: what users put around the methods."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from blockcascade.catalog import load
from blockcascade.functions import multilength
from blockcascade.functions.codec import to_physical
from blockcascade.operators import joins
from blockcascade.operators import relational as R

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
K = 4_096


def query(name: str, sql: str):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name], ORACLES[name] = f, sql
        return f

    return add


# ---------------------------------------------------------------- JSON, conditionals, maps


@query("q_props_shredded", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def q_props_shredded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A JSON leaf as an integer column, ready for the integer schemes."""
    return load(spark, sf_dir, "events").select("event_id", F.from_json("props", "k long").getField("k").alias("k"))


@query("q_conditionals", "SELECT c_custkey, nullif(c_nationkey, 0) AS nation, CASE WHEN c_nationkey = 0 THEN NULL ELSE c_acctbal / c_nationkey END AS per_nation, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS segment, greatest(c_acctbal, 0) AS positive, try_cast(substr(c_name, 10) AS BIGINT) AS number FROM customer")
def q_conditionals(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "customer")
    number = F.expr("try_cast(substr(c_name, 10) as bigint)")
    return c.select("c_custkey", F.nullif("c_nationkey", F.lit(0)).alias("nation"), F.try_divide("c_acctbal", "c_nationkey").alias("per_nation"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("none")).alias("segment"), F.greatest("c_acctbal", F.lit(0.0)).alias("positive"), number.alias("number"))


@query("q_map_of_counts", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'error') AS errors, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def q_map_of_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts by type as a map of each user, read by key."""
    each = load(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = each.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    at = lambda k: F.coalesce(F.try_element_at("m", F.lit(k)), F.lit(0).cast("long"))
    return maps.select("user_id", at("click").alias("clicks"), at("error").alias("errors"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


# ---------------------------------------------------------------- joins


@query("q_asof_events", "SELECT conv.conv_id, conv.turn, (SELECT e.event_id FROM events e WHERE e.user_id = conv.conv_id % 150 AND e.event_id <= conv.turn * 1000 ORDER BY e.event_id DESC LIMIT 1) AS event_id FROM conversations conv")
def q_asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last event of a user that is not later than a point of each turn."""
    turns = load(spark, sf_dir, "conversations").select("conv_id", "turn", (F.col("conv_id") % 150).alias("_user"), (F.col("turn") * 1000).alias("_until"))
    found = joins.asof_join(turns, load(spark, sf_dir, "events").select("user_id", "event_id"), ("_user", "user_id"), ("_until", "event_id"), ["event_id"])
    return found.select("conv_id", "turn", "event_id")


@query("q_range_probe", f"SELECT s_suppkey, block_id FROM supplier JOIN (SELECT p // {K} AS block_id, min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM (SELECT *, row_number() OVER () - 1 AS p FROM orders) GROUP BY p // {K}) ON s_acctbal BETWEEN lo AND hi")
def q_range_probe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks whose least and largest value enclose a probe."""
    blocks = R.assign_blocks(load(spark, sf_dir, "orders", positions=True), K).groupBy(*R.BLOCK).agg(F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"))
    return joins.range_join(load(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal"), blocks, "s_acctbal", "lo", "hi", 100_000.0).select("s_suppkey", "block_id")


@query("q_full_outer", "SELECT coalesce(user_id, o_custkey) AS id, coalesce(n_events, 0) AS n_events, coalesce(n_orders, 0) AS n_orders FROM (SELECT user_id, count(*) AS n_events FROM events GROUP BY user_id) FULL JOIN (SELECT o_custkey, count(*) AS n_orders FROM orders GROUP BY o_custkey) ON user_id = o_custkey")
def q_full_outer(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = load(spark, sf_dir, "events").groupBy("user_id").agg(F.count("*").alias("n_events"))
    b = load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n_orders"))
    zero = F.lit(0).cast("long")
    return a.join(b, F.col("user_id") == F.col("o_custkey"), "full").select(F.coalesce("user_id", "o_custkey").alias("id"), F.coalesce("n_events", zero).alias("n_events"), F.coalesce("n_orders", zero).alias("n_orders"))


@query("q_anti_customers", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def q_anti_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").join(load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti").select("c_custkey")


_HINTED = "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"


def _hinted(hint: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        c = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment").hint(hint)
        both = load(spark, sf_dir, "orders").select("o_custkey", "o_totalprice").join(c, F.col("o_custkey") == F.col("c_custkey"))
        return both.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))

    return run


query("q_merge_join", _HINTED)(_hinted("merge"))
query("q_shuffled_hash_join", _HINTED)(_hinted("shuffle_hash"))

# ---------------------------------------------------------------- sets, windows, aggregates


@query("q_set_operations", """SELECT 'both' AS kind, id, 1 AS n FROM (SELECT user_id AS id FROM events INTERSECT SELECT c_custkey FROM customer)
UNION ALL SELECT 'events only', id, 1 FROM (SELECT user_id AS id FROM events EXCEPT SELECT c_custkey FROM customer)
UNION ALL SELECT 'all but once', id, count(*) FROM (SELECT user_id AS id FROM events EXCEPT ALL SELECT c_custkey FROM customer) GROUP BY id""")
def q_set_operations(spark: SparkSession, sf_dir: str) -> DataFrame:
    e, c = load(spark, sf_dir, "events").select(F.col("user_id").alias("id")), load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"))
    one = F.lit(1).cast("long").alias("n")
    parts = [e.intersect(c).select(F.lit("both").alias("kind"), "id", one), e.subtract(c).select(F.lit("events only").alias("kind"), "id", one), e.exceptAll(c).groupBy("id").agg(F.count("*").alias("n")).select(F.lit("all but once").alias("kind"), "id", "n")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query("q_unpivot", "SELECT l_returnflag, 'quantity' AS measure, round(sum(l_quantity), 2) AS value FROM lineitem GROUP BY ALL UNION ALL SELECT l_returnflag, 'price', round(sum(l_extendedprice), 2) FROM lineitem GROUP BY ALL UNION ALL SELECT l_returnflag, 'tax', round(avg(l_tax), 6) FROM lineitem GROUP BY ALL")
def q_unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.sum("l_quantity"), 2).alias("quantity"), F.round(F.sum("l_extendedprice"), 2).alias("price"), F.round(F.avg("l_tax"), 6).alias("tax"))
    return wide.unpivot("l_returnflag", ["quantity", "price", "tax"], "measure", "value")


@query("q_picked_values", """SELECT event_type, max(top) AS max_event, max(low) AS min_event, bit_or(user_id) AS users_or, count(*) FILTER (value < 100) AS h0, count(*) FILTER (value >= 100 AND value < 1000) AS h1, count(*) FILTER (value >= 1000) AS h2
FROM (SELECT *, CASE WHEN row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id DESC) = 1 THEN event_id END AS top, CASE WHEN row_number() OVER (PARTITION BY event_type ORDER BY value, event_id) = 1 THEN event_id END AS low FROM events) GROUP BY event_type""")
def q_picked_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    """max_by, min_by, bit_or and a histogram by fixed bounds."""
    order = F.struct("value", "event_id")
    bin_ = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    v = F.col("value")
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.max_by("event_id", order).alias("max_event"), F.min_by("event_id", order).alias("min_event"), F.bit_or("user_id").alias("users_or"), bin_(v < 100).alias("h0"), bin_((v >= 100) & (v < 1000)).alias("h1"), bin_(v >= 1000).alias("h2"))


_OVER = "OVER (PARTITION BY c_nationkey ORDER BY c_custkey)"
_TIED = "OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment)"


@query("q_windows", f"SELECT c_custkey, rank() {_TIED} AS r, dense_rank() {_TIED} AS d, ntile(4) {_OVER} AS quarter, round(percent_rank() {_TIED}, 6) AS share, lead(c_custkey) {_OVER} AS following, first_value(c_custkey) {_OVER} AS head, last_value(c_custkey) OVER (PARTITION BY c_nationkey ORDER BY c_custkey ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM customer")
def q_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    over, tied = W.partitionBy("c_nationkey").orderBy("c_custkey"), W.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return load(spark, sf_dir, "customer").select("c_custkey", F.rank().over(tied).cast("long").alias("r"), F.dense_rank().over(tied).cast("long").alias("d"), F.ntile(4).over(over).cast("long").alias("quarter"), F.round(F.percent_rank().over(tied), 6).alias("share"), F.lead("c_custkey").over(over).alias("following"), F.first("c_custkey").over(over).alias("head"), F.last("c_custkey").over(over.rowsBetween(-2, 2)).alias("near"))


_SUBQUERY = "WITH spent AS (SELECT o_custkey, sum(o_totalprice) AS t, count(*) AS n FROM orders GROUP BY o_custkey) SELECT c_custkey, (SELECT max(n) FROM spent WHERE o_custkey = c_custkey) AS n_orders FROM customer WHERE EXISTS (SELECT 1 FROM spent WHERE o_custkey = c_custkey AND t > (SELECT avg(t) FROM spent))"


@query("q_subqueries", _SUBQUERY)
def q_subqueries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A common table expression, a correlated EXISTS and scalar subqueries in Spark SQL."""
    return spark.sql(_SUBQUERY.replace("FROM orders", "FROM {orders}").replace("FROM customer", "FROM {customer}"), orders=load(spark, sf_dir, "orders"), customer=load(spark, sf_dir, "customer"))


# ---------------------------------------------------------------- frequency code of several lengths


def multilength_blocks(df: DataFrame, column: str, rows: int = K) -> DataFrame:
    """(file_key, block_id, n, n_values, bytes, lossless): each block encoded and decoded in one grouped Arrow call."""

    def run(t: pa.Table) -> pa.Table:
        v = to_physical(t.sort_by("in_block").column("v").combine_chunks().drop_null())
        rank, entries = multilength.ranks(v)
        raw = multilength.encode(rank)
        ok = (multilength.decode(raw, len(rank)) == rank).all()
        return pa.table({"file_key": t.column("file_key")[:1], "block_id": t.column("block_id")[:1], "n": [len(rank)], "n_values": [len(entries)], "bytes": [len(raw)], "lossless": [bool(ok)]})

    blocks = R.assign_blocks(df, rows).select(*R.BLOCK, "in_block", F.col(column).alias("v"))
    return blocks.groupBy(*R.BLOCK).applyInArrow(run, "file_key long, block_id long, n long, n_values long, bytes long, lossless boolean")


_BITS = """SELECT block_id, CAST(sum(c) AS BIGINT) AS n, count(*) AS n_values, CAST((sum(c * (2 + CASE WHEN r <= 2 THEN 1 WHEN r <= 10 THEN 3 WHEN r <= 74 THEN 6 ELSE 16 END)) + 7) // 8 AS BIGINT) AS bytes, true AS lossless FROM (
  SELECT block_id, count(*) AS c, row_number() OVER (PARTITION BY block_id ORDER BY count(*) DESC, {c}) AS r FROM (SELECT *, p // {k} AS block_id FROM (SELECT *, row_number() OVER () - 1 AS p FROM {t})) GROUP BY block_id, {c}) GROUP BY block_id"""
for _t, _c in (("documents", "lang"), ("events", "user_id")):
    query(f"q_freq_multi_code_{_c}", _BITS.format(c=_c, t=_t, k=K))(lambda s, d, t=_t, c=_c: multilength_blocks(load(s, d, t, positions=True), c).drop("file_key"))
