"""A corpus pipeline of five stages over the documents table.

Quality filter, near-duplicate removal, benchmark decontamination, mixing of sources to target weights, sharding. Every stage takes all that
its predecessor kept, is written as Parquet and read again by the next. The first four return the columns of documents; the last returns the
place of every row: doc_id, source, size, text_crc32, shard, slot. A document that the mix reads twice is two rows from then on.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from focalrules.llm import decontaminate, mixing, order_minhash, quality, sharding
from focalrules.llm.common import table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]

#: No SQL: the stages learn weights, hash k-mers and follow seeded orders.
ORACLE_SQL = None


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that the quality classifier predicts as 0."""
    scored = quality.classify_quality(docs.select(*COLUMNS), table(spark, sf_dir, "labels"), keep=COLUMNS)
    return scored.filter("predicted = 1").select(*COLUMNS)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each near-duplicate class."""
    return order_minhash.without_duplicates(docs.select(*COLUMNS))


def no_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold a benchmark item."""
    return decontaminate.without_leaks(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Take documents until every source has its target, some twice."""
    return mixing.mixed_documents(docs.select(*COLUMNS))


def sharded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Place every row in one of 40 shards that match the mixture."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", "source", (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).cast("long").alias("text_crc32"), F.xxhash64("text").alias("_text"))
    placed = sharding.interleave(sharding.checkpointed(rows), "source", ("doc_id", "_text"), 40)
    return placed.select("doc_id", "source", "size", "text_crc32", F.col("_shard").alias("shard"), F.col("_slot").alias("slot"))


STAGES = [
    ("quality", keep_good),
    ("near_dedup", one_of_each),
    ("decontamination", no_leaks),
    ("mixing", mixed),
    ("sharding", sharded),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order, each written to the shared folder (that of the checkpoints) and read again."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or tempfile.mkdtemp(prefix="pipeline-")
    at = f"{shared}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{at}/{name}")
        docs = spark.read.parquet(f"{at}/{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
