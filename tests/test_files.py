"""Tables of several files and row groups: blocks run on from one file, or task, to the next, as in SQL."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from test_store import rows

#: Rows of the files that a table is cut into, the last one takes the rest; names as in SQL order.
CUTS = {"documents": (70, 90), "labels": (20, 33), "conversations": (11, 30), "orders": (400, 700)}


@pytest.fixture(scope="module")
def cut(tmp_path_factory, sf):
    """The tables with documents, labels, conversations and orders in three files each, and a connection over the same files."""
    place, con = tmp_path_factory.mktemp("cut"), duckdb.connect()
    for f in os.listdir(sf):
        name, source = f[:-8], f"read_parquet('{sf}/{f}')"
        if name in CUTS:
            (place / f).mkdir()
            at = 0
            for i, n in enumerate((*CUTS[name], 1 << 40)):
                con.execute(f"copy (select * exclude p from (select *, row_number() over () - 1 as p from {source}) where p >= {at} and p < {at + n} order by p) to '{place}/{f}/part-{i:04}.parquet'")
                at += n
            source = f"read_parquet('{place}/{f}/*.parquet')"
        else:
            os.symlink(f"{sf}/{f}", place / f)
        con.execute(f"create view {name} as select * from {source}")
    return str(place), con


NAMES = (
    "q_block_stats_conversations",
    "q_block_stats_labels",
    "q_bp_bytes_n_chars",
    "q_bp_widths_n_chars",
    "q_freq_multi_bits_lang",
    "q_freq_multi_code_lang",
    "q_frequency_split",
    "q_pfor_plan",
    "q_rle_roundtrip",
    "q_rle_runs",
    "q_manifest",
    "q_viability",
)


@pytest.mark.parametrize("name", NAMES)
def test_blocks_run_on_over_files(spark, cut, name):
    a, b = entry.queries()[name](spark, cut[0]).toPandas(), cut[1].execute(entry.oracle_sql()[name]).df()
    assert sorted(a.columns) == sorted(b.columns) and rows(a) == rows(b)


def test_wide_runs_beyond_a_million_rows(spark, tmp_path):
    con = duckdb.connect()
    parts = {
        "lineitem": "select (i * 7 % 10)::bigint as l_orderkey from range(1_100_000) t(i)",
        "orders": "select i::bigint as o_orderkey, i::bigint as o_custkey, ['F', 'O', 'P'][i % 3 + 1] as o_orderstatus from range(10) t(i)",
        "customer": "select i::bigint as c_custkey, (i % 4)::int as c_nationkey, ['A', 'B'][i % 2 + 1] as c_mktsegment from range(10) t(i)",
        "nation": "select i::int as n_nationkey, 'n' || i as n_name, (i % 2)::int as n_regionkey from range(4) t(i)",
        "region": "select i::int as r_regionkey, 'r' || i as r_name from range(2) t(i)",
    }
    for name, q in parts.items():
        con.execute(f"copy ({q}) to '{tmp_path}/{name}.parquet'")
        con.execute(f"create view {name} as select * from read_parquet('{tmp_path}/{name}.parquet')")
    name = "q_wide_sales_runs"
    assert rows(entry.queries()[name](spark, str(tmp_path)).toPandas()) == rows(con.execute(entry.oracle_sql()[name]).df())


def test_wide_runs_of_the_whole_view_in_both_orders(spark, tmp_path):
    """Runs go on over any bounds of keys and tasks; ties, NULLs and sparse keys count the same however rows are dealt out."""
    con = duckdb.connect()
    parts = {
        "lineitem": "select ((i * 7 % 40) * 900 + 10)::bigint as l_orderkey from range(4000) t(i)",
        "orders": "select (i % 40 * 900 + 10)::bigint as o_orderkey, (i % 10)::bigint as o_custkey, if(i % 40 < 10, null, ['F', 'O'][i // 41 + 1]) as o_orderstatus from range(45) t(i)",
        "customer": "select i::bigint as c_custkey, (i % 4)::int as c_nationkey, if(i < 9, 'A', 'B') as c_mktsegment from range(10) t(i)",
        "nation": "select i::int as n_nationkey, 'n' || i // 2 as n_name, 0 as n_regionkey from range(4) t(i)",
        "region": "select 0 as r_regionkey, 'r' as r_name",
    }
    for name, q in parts.items():
        con.execute(f"copy ({q}) to '{tmp_path}/{name}.parquet'")
        con.execute(f"create view {name} as select * from read_parquet('{tmp_path}/{name}.parquet')")
    name = "q_wide_sales_runs"
    coalesce = "spark.sql.adaptive.coalescePartitions.enabled"
    spark.conf.set(coalesce, "false")  # several ranges, so that runs go on from one task to the next
    try:
        got = entry.queries()[name](spark, str(tmp_path)).toPandas()
    finally:
        spark.conf.unset(coalesce)
    assert rows(got) == rows(con.execute(entry.oracle_sql()[name]).df())
    own = got.set_index("column_name")
    assert own.n_runs["r_name"] == own.n_runs_unsorted["r_name"] == 1 and own.avg_run["r_name"] == own.n["r_name"] == 4500
    joined = con.execute("select l_orderkey from (select *, row_number() over () as p from lineitem) join orders on l_orderkey = o_orderkey order by p").fetchall()
    assert own.n_runs["l_orderkey"] == 40 and own.n_runs_unsorted["l_orderkey"] == 1 + sum(a != b for a, b in zip(joined, joined[1:]))


def test_picks_of_blocks_that_span_files(spark, sf, tmp_path):
    con = duckdb.connect()
    (tmp_path / "labels.parquet").mkdir()
    for i, (a, b) in enumerate(((0, 3000), (3000, 5000))):
        con.execute(f"copy (select i::bigint as doc_id, (i % 2)::int as quality, (i // 4096)::int as toxic from range({a}, {b}) t(i)) to '{tmp_path}/labels.parquet/part-{i}.parquet'")
    con.execute(f"create view labels as select * from read_parquet('{tmp_path}/labels.parquet/*.parquet')")
    for f in ("lineitem", "conversations"):
        os.symlink(f"{sf}/{f}.parquet", tmp_path / f"{f}.parquet")
        con.execute(f"create view {f} as select * from read_parquet('{sf}/{f}.parquet')")
    got, want = entry.queries()["q_pick_by_model"](spark, str(tmp_path)).toPandas(), con.execute(entry.oracle_sql()["q_pick_by_model"]).df()
    assert (want.table_name == "labels").sum() == 6 and rows(got) == rows(want)


@pytest.mark.parametrize("name", ("q_pde_specials", "q_scan_cost"))
def test_reads_a_given_table(spark, sf, name):
    df = entry.queries()[name](spark, sf)
    assert df.inputFiles() and df.count() > 17
