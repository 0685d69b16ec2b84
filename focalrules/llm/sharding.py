"""Shards that each match the mixture of sources: proportional stratified interleaving.

Rows are ranked in a seeded order within their source; a row's fractional rank is (rank + 1/2) / rows of the source; all rows are sorted by
it and cut into shards of equal row counts. So shard i holds the rows between the i-th and (i+1)-th part of every source at once. Ranks
come from counts of hash buckets and positions inside them, and so do the positions in the order of fractional ranks, which are spread
evenly by construction: no source and no part of the order meets in one task.

Cases: null sources are a source of their own; a null text has no bytes and the checksum of the empty text; equal rows are interchangeable;
with fewer rows than shards some shards are empty; an empty table gives an empty result; columns other than those named are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from focalrules.llm.common import checkpointed, running_offsets


def interleave(rows: DataFrame, strata: str, order_by: tuple[str, ...], shards: int, seed: int = 23, bucket_rows: int = 20_000) -> DataFrame:
    """The input's columns with _shard and _slot (gapless from 0 in each shard). order_by: columns that tell rows apart.

    bucket_rows: rows of the largest stratum that share a hash bucket, and of the order that share a piece, about; rows are counted for it.
    """
    buckets = max(64, -(-rows.count() // bucket_rows))
    hashed = rows.withColumn("_hash", F.xxhash64(F.lit(seed), *order_by)).withColumn("_bucket", F.pmod(F.shiftrightunsigned("_hash", 24), F.lit(buckets)).cast("int"))
    hashed = hashed.withColumn("_stratum", F.struct(F.col(strata).isNull().alias("none"), F.coalesce(F.col(strata).cast("string"), F.lit("")).alias("name")))
    offsets = running_offsets(hashed.groupBy("_stratum", "_bucket").agg(F.count("*").alias("_n")), ["_stratum"], "_bucket", {"_n": "_before"})
    inside = Window.partitionBy("_stratum", "_bucket").orderBy("_hash", *order_by)
    ranked = hashed.join(offsets.hint("shuffle_merge"), ["_stratum", "_bucket"]).withColumn("_rank", F.col("_before") + F.row_number().over(inside) - 1)
    ranked = ranked.withColumn("_part", (F.col("_rank") + 0.5) / F.col("_before_total")).drop("_bucket", "_before", "_before_total", "_hash")
    parts = ranked.withColumn("_piece", F.floor(F.col("_part") * buckets).cast("int"))
    starts = running_offsets(parts.groupBy("_piece").agg(F.count("*").alias("_m")), [], "_piece", {"_m": "_start"})
    within = Window.partitionBy("_piece").orderBy("_part", "_stratum", "_rank")
    placed = parts.join(F.broadcast(starts), "_piece").withColumn("_at", F.col("_start") + F.row_number().over(within) - 1)
    first = lambda shard: F.ceil(shard * F.col("_start_total") / shards)
    placed = placed.withColumn("_shard", F.floor(F.col("_at") * shards / F.col("_start_total")).cast("int"))
    placed = placed.withColumn("_slot", (F.col("_at") - first(F.col("_shard"))).cast("long"))
    return placed.drop("_stratum", "_rank", "_part", "_piece", "_start", "_start_total", "_at")


def shard_documents(docs: DataFrame, shards: int = 40, seed: int = 23) -> DataFrame:
    """Digest of the shards of a documents table: doc_id, size (UTF-8 bytes + 16), text_crc32, law, shard, slot, grown_shard."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", "source", (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).cast("long").alias("text_crc32"), F.xxhash64("text").alias("_text"))
    placed = interleave(checkpointed(rows), "source", ("doc_id", "_text"), shards, seed)  # texts are read once
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), F.col("_shard").alias("shard"), F.col("_slot").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, shards: int = 40, seed: int = 23) -> None:
    """The documents themselves as Parquet, one folder `shard=i` for each shard, ordered by slot."""
    placed = interleave(docs, "source", ("doc_id", "text"), shards, seed)
    placed = placed.withColumnsRenamed({"_shard": "shard", "_slot": "slot"})
    placed.repartition(shards, "shard").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
