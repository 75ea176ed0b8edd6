"""A bounded sample of labelled rows to learn from."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def held_out(mod: int, rest: int) -> Column:
    """Whether the row is kept from training: by the checksum of its doc_id as text.  A null id is held out."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % mod == rest, F.lit(True))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, out: Column, bound: int) -> DataFrame:
    """(doc_id, text, y): at most ``bound`` labelled documents outside the held-out part, the first by a hash of the id.

    Ids with several labels take the largest; ids without a document give nothing.
    """
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).where(F.col("doc_id").isNotNull() & F.col("y").isin(0, 1))
    chosen = known.where(~out).groupBy("doc_id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.join(F.broadcast(chosen), "doc_id")  # at most ``bound`` rows of two numbers
