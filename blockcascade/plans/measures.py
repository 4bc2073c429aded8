"""Measures: ratio, throughput, scan cost, choice accuracy, loss against the optimum."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from statistics import median

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Published rates and defaults.
DOLLARS_AN_HOUR, DOLLARS_PER_1000, CHUNK_BYTES, LINE_GBIT, TOLERANCE = 3.89, 0.0004, 16e6, 100.0, 0.02


def ratio(raw: Column, encoded: Column) -> Column:
    """Volume-weighted compression ratio of a group."""
    return F.sum(raw) / F.sum(encoded)


def requests_for(size: Column | float, chunk: float = CHUNK_BYTES):
    return F.ceil(size / chunk) if isinstance(size, Column) else -(-size // chunk)


def scan_cost(seconds, requests, rate: float = DOLLARS_AN_HOUR, per_1000: float = DOLLARS_PER_1000):
    """Dollars of a scan: instance time and requests; Columns or numbers."""
    return seconds * rate / 3600 + requests * per_1000 / 1000


def throughput_u(raw_bytes: float, seconds: float) -> float:
    """Gigabytes of uncompressed data a second."""
    return raw_bytes / 1e9 / seconds


def throughput_c(encoded_bytes: float, seconds: float) -> float:
    """Gigabits of compressed data a second: what the network must bring."""
    return encoded_bytes * 8 / 1e9 / seconds


def is_network_bound(t_c: float, line: float = LINE_GBIT) -> bool:
    return t_c >= line


def choice_accuracy(chosen: DataFrame, best: DataFrame, keys: list[str], tolerance: float = TOLERANCE) -> DataFrame:
    """Share of blocks whose chosen size is within the tolerance of the best, and the loss in bytes."""
    j = chosen.select(*keys, F.col("enc_bytes").alias("c")).join(best.select(*keys, F.col("enc_bytes").alias("b")), keys)
    return j.agg(F.count("*").alias("n"), F.avg((F.col("c") <= (1 + tolerance) * F.col("b")).cast("double")).alias("share_correct"), (F.sum("c") / F.sum("b") - 1).alias("loss"))


def type_share(sizes: DataFrame, group: list[str]) -> DataFrame:
    """Percentage of each kind in the bytes of its group."""
    from pyspark.sql import Window as W

    g = sizes.groupBy(*group, "kind").agg(F.sum("bytes").alias("bytes"))
    return g.withColumn("share", 100 * F.col("bytes") / F.sum("bytes").over(W.partitionBy(*group)))


def seconds_of(run: Callable[[], object], repeats: int = 3, warmup: int = 1) -> float:
    """Median wall time of repeated runs after a warm-up."""
    for _ in range(warmup):
        run()
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        run()
        took.append(time.perf_counter() - began)
    return median(took)


def task_seconds(spark: SparkSession, run: Callable[[], object]) -> float:
    """Seconds that the tasks of what `run` starts ran, summed: the time that one thread after another would need."""
    run()  # warm-up
    sc, group = spark.sparkContext, f"seconds-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "timed")
    try:
        run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
        sc.setLocalProperty("spark.job.description", None)
    scala = sc._jsc.sc()
    scala.listenerBus().waitUntilEmpty()
    tracker, ms = sc.statusTracker(), 0
    for job in tracker.getJobIdsForGroup(group):
        for stage in tracker.getJobInfo(job).stageIds:
            ms += scala.statusStore().lastStageAttempt(stage).executorRunTime()
    return max(ms, 1) / 1000


def drain(df: DataFrame) -> None:
    """Produce all rows and keep none."""
    df.write.format("noop").mode("overwrite").save()
