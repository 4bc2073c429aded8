"""Shared scratch space for intermediate tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import SparkSession


def scratch(spark: SparkSession, tag: str) -> str:
    """A new path under spark.checkpoint.dir; a local folder is set only where the session names none."""
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place:
        if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
            if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="blockcascade-"))
        place = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return f"{place.rstrip('/')}/{tag}-{uuid.uuid4().hex}"
