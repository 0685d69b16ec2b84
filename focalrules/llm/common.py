"""Helpers that several text operators share."""

from __future__ import annotations

import tempfile

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage through the folder of spark.checkpoint.dir, which executors and driver share.

    Only where that setting is absent (as in tests on one machine) a folder of our own is set.
    """
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        shared = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text: Column) -> Column:
    """Lower-cased runs of letters and digits (any script); null and empty texts have none."""
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")


def running_offsets(counts: DataFrame, keys: list[str], bucket: str, amounts: dict[str, str]) -> DataFrame:
    """For each bucket of each key: the sum of the buckets before it (amounts: column -> name of its offset) and the key's total (name_total).

    counts has one row per key and bucket, so this is small against the rows behind it.
    """
    from pyspark.sql import Window

    whole = Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))
    before = whole.orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    out = [*keys, bucket]
    for amount, name in amounts.items():
        out.append(F.coalesce(F.sum(amount).over(before), F.lit(0)).cast("long").alias(name))
        out.append(F.sum(amount).over(whole).cast("long").alias(f"{name}_total"))
    return counts.select(*out)


def batches_of(batch, step: int):
    """Slices of an Arrow batch, so that long texts are not all turned into Python objects at once."""
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)
