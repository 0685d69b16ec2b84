"""Upkeep of cells from a stream: counts are additive, so new records only add to cells; sets that newly pass the primary support need a rebuild.

Given timestamps have no zone; they are cast, for watermarks need an instant. Rows later than the watermark are dropped by the window state.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def stream_of(spark: SparkSession, sf_dir: str, table: str, files_at_once: int = 1) -> DataFrame:
    """A table of the given data as a stream of its files."""
    path = f"{sf_dir}/{table}.parquet"
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_at_once).option("pathGlobFilter", "*.parquet").parquet(path if _is_folder(spark, path) else sf_dir + f"/{table}*.parquet")


def _is_folder(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory()


def timed(df: DataFrame, late: str = "1 day") -> DataFrame:
    return df.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def windowed(df: DataFrame, keys: list[str], width: str, slide: str | None = None) -> DataFrame:
    """Counts of keys in tumbling or sliding windows; a span of time is one more attribute to pick focal records by."""
    at = F.window("ts", width, slide) if slide else F.window("ts", width)
    out = df.groupBy(at.alias("w"), *keys).agg(F.count("*").alias("cnt"))
    return out.select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), *keys, "cnt")


def sessions(df: DataFrame, key: str, gap: str) -> DataFrame:
    out = df.groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count("*").alias("cnt"))
    return out.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), key, "cnt")


def add_cells(store: DataFrame, batch: DataFrame, attrs: list[str]) -> DataFrame:
    """The store with a batch's cells added."""
    return store.select(*attrs, "cnt").unionByName(batch.select(*attrs, "cnt")).groupBy(*attrs).agg(F.sum("cnt").cast("long").alias("cnt"))


def add_counts(boxes: DataFrame, batch_cells: DataFrame, attrs: list[str]) -> DataFrame:
    """Stored sets with their counts in a batch added (itemset columns, cnt)."""
    from focalrules.operators.count import by_grouping

    grown = by_grouping(boxes, batch_cells, attrs)
    return boxes.select(*attrs, "cnt").unionByName(grown).groupBy(*attrs).agg(F.sum("cnt").cast("long").alias("cnt"))


def _folder(spark: SparkSession, name: str) -> str:
    """A new folder below the one that executors and driver share."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or tempfile.mkdtemp(prefix="streams-")
    return f"{shared}/{name}-{uuid.uuid4().hex}"


def run_once(df: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """All that is there now, through the streaming engine: each batch's state replaces the former one as Parquet, nothing goes to the driver."""
    at = _folder(df.sparkSession, name)
    write = lambda batch, number: batch.write.mode("overwrite").parquet(f"{at}/state")
    df.writeStream.foreachBatch(write).option("checkpointLocation", f"{at}/log").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.read.parquet(f"{at}/state")


def upkeep(rows: DataFrame, attrs: list[str], folder: str) -> None:
    """Keep a store of cells up from a stream of records (attribute columns): each batch's cells are added to the last version's.

    Versions are numbered by batch, so a batch that runs again after a failure writes the same version from the same one before it.
    """
    spark = rows.sparkSession

    def add(batch: DataFrame, number: int) -> None:
        new = batch.groupBy(*attrs).agg(F.count("*").alias("cnt"))
        if number > 0:
            new = add_cells(spark.read.parquet(f"{folder}/cells/{number - 1}"), new, attrs)
        new.write.mode("overwrite").parquet(f"{folder}/cells/{number}")

    rows.writeStream.foreachBatch(add).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start().awaitTermination()


def latest(spark: SparkSession, folder: str) -> DataFrame:
    """The last version of the cells."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/cells")
    found = at.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(at)
    return spark.read.parquet(f"{folder}/cells/{max(int(x.getPath().getName()) for x in found)}")


def running_counts(items: DataFrame) -> DataFrame:
    """item, cnt of a stream of items, in state of our own: one long for each item."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def add(key, frames, state):
        import pandas as pd

        n = (state.get[0] if state.exists else 0) + sum(len(x) for x in frames)
        state.update((n,))
        yield pd.DataFrame({"item": [key[0]], "cnt": [n]})

    return items.groupBy("item").applyInPandasWithState(add, "item string, cnt long", "n long", "update", GroupStateTimeout.NoTimeout)
