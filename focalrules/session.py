"""Sessions: a builder with settings that fit a cluster and a test machine alike, and code for executors."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def session(name: str = "focalrules", master: str | None = None, **settings: str) -> SparkSession:
    builder = SparkSession.builder.appName(name)
    if master:
        builder = builder.master(master)
    base = {"spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true", "spark.sql.adaptive.skewJoin.enabled": "true"}
    return builder.config(map=base | settings).getOrCreate()


def ship_package(spark: SparkSession) -> None:
    """Let Python workers import this package where it isn't installed, once for each application."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    at = os.path.join(tempfile.mkdtemp(prefix="package-"), f"focalrules-{sc.applicationId}.zip")
    with zipfile.ZipFile(at, "w") as z:
        for file in sorted(root.rglob("*.py")):
            z.write(file, str(file.relative_to(root.parent)))
    sc.addPyFile(at)
    _shipped.add(sc.applicationId)


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage through the folder of spark.checkpoint.dir; one of our own only where that isn't set."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint()
