"""Headline timings: one JSON line. BENCH_SF_DIR names the tables, BENCH_CPUS the cores."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = f"{HERE}:{os.environ.get('PYTHONPATH', '')}"

#: One query of each kind: whole-table round trips (long texts too), pruned scans, analytical queries on decoded tables, relational forms.
#: The workloads run over all tables and take minutes each at this scale, so they are not among them.
HEADLINE = (
    "q_roundtrip_lineitem", "q_roundtrip_orders", "q_roundtrip_events", "q_pruned_scan", "q_tpch_1", "q_tpch_6", "q_tpch_3", "q_block_stats_lineitem", "q_pde_split_lineitem", "q_rle_runs", "q_dict_codes",
    "q_bp_bytes_l_orderkey", "q_pfor_plan", "q_roundtrip_documents", "q_roundtrip_pages", "q_predicates",
)


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from blockcascade.queries import QUERIES

    took = {}
    spark.range(1000).mapInPandas(lambda it: it, "id long").count()  # start the workers
    for name in HEADLINE:
        began = time.perf_counter()
        QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "total wall time of the headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
