"""Sessions, and the package's way to the executors."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def build_session(app: str = "blockcascade", conf: dict[str, str] | None = None) -> SparkSession:
    """A session with the settings the engine is meant for; settings given win."""
    own = {"spark.sql.adaptive.enabled": "true", "spark.sql.session.timeZone": "UTC", "spark.sql.execution.arrow.pyspark.enabled": "true", "spark.sql.parquet.filterPushdown": "true"}
    return SparkSession.builder.appName(app).config(map=own | (conf or {})).getOrCreate()


def ship(spark: SparkSession) -> None:
    """Send this package to the executors, once for each context: their Python needs no path of its own to it."""
    sc = spark.sparkContext
    if getattr(sc, "_blockcascade_shipped", False):
        return
    root = Path(__file__).resolve().parent
    if root.is_dir():  # imported from a folder, not from an archive that is there already
        archive = os.path.join(tempfile.mkdtemp(prefix="blockcascade-"), "blockcascade_package.zip")
        with zipfile.ZipFile(archive, "w") as z:
            for f in sorted(root.rglob("*.py")):
                z.write(f, f.relative_to(root.parent))
        sc.addPyFile(archive)
    sc._blockcascade_shipped = True
