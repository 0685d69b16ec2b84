"""Bounded samples of labelled texts, for operators that learn from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def remainder(id_col: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % modulus


def labelled_sample(docs: DataFrame, labels: DataFrame, label_col: str, held_out: Column, rows: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(text, label) of at most `rows` labelled documents that aren't held out: those of least hash of the id, in that order, in one partition.

    A document with several labels has the larger; labels other than 0 and 1, null ids and labels of no document are passed over.
    """
    known = labels.filter(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull() & ~held_out)
    known = known.groupBy(F.col(id_col).alias("_id")).agg(F.max(label_col).cast("int").alias("label"))
    known = known.withColumn("_order", F.xxhash64("_id")).orderBy("_order", "_id").limit(rows)
    texts = docs.select(F.col(id_col).alias("_doc"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    found = texts.join(F.broadcast(known), F.col("_doc") == F.col("_id"))
    one = found.groupBy("_order", "_id", "label").agg(F.min("text").alias("text"))
    return one.orderBy("_order", "_id").limit(rows).select("text", "label")


def within_bytes(batches, most: int):
    """(text, label) rows of Arrow batches in order, until their texts have `most` characters together; at least one row."""
    held = 0
    for batch in batches:
        for at in range(0, batch.num_rows, 64):
            if held >= most:
                return
            part = batch.slice(at, 64)
            for text, label in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                if held and held + len(text) > most:
                    return
                held += len(text)
                yield text, label
