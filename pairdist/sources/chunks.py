"""Cutting a collection of texts into chunks of a fixed number of characters.

The texts are thought of as joined by line feeds in the order of their ids. Offsets come
from sums of at most ``BUCKETS`` id ranges, and from windows within a range, so no task
sees all rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BUCKETS = 1024


def offsets(docs: DataFrame, text: str = "text", order: str = "doc_id") -> DataFrame:
    """``docs`` with ``offset``, the characters before each text. Null texts count as empty."""
    low, high = docs.agg(F.min(order), F.max(order)).first()
    width = max(1, -(-((high or 0) - (low or 0) + 1) // BUCKETS))
    rows = docs.withColumns({"_range": F.floor((F.col(order) - F.lit(low or 0)) / width).cast("int"), "_size": F.length(F.coalesce(text, F.lit(""))) + 1})
    sums = rows.groupBy("_range").agg(F.sum("_size").alias("_sum"))
    before = F.coalesce(F.sum("_sum").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    within = F.coalesce(F.sum("_size").over(Window.partitionBy("_range").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    shift = sums.select("_range", before.alias("_before"))  # at most BUCKETS rows
    return rows.withColumn("_within", within).join(F.broadcast(shift), "_range").withColumn("offset", F.col("_before") + F.col("_within")).drop("_range", "_size", "_before", "_within")


def word_chunk(docs: DataFrame, kb: int, text: str = "text", order: str = "doc_id") -> DataFrame:
    """The first ``kb`` thousand characters: the texts before the cut and the begin of the one it crosses."""
    limit = kb * 1000
    return offsets(docs, text, order).where(F.col("offset") < limit).withColumn(text, F.substring(F.col(text), F.lit(1), (F.lit(limit) - F.col("offset")).cast("int"))).drop("offset")


def cut_chunks(docs: DataFrame, kb: int, text: str = "text", order: str = "doc_id") -> DataFrame:
    """(chunk_id, text): every text in the pieces that chunk borders cut it into."""
    size = kb * 1000
    rows = offsets(docs, text, order).where(F.length(text) > 0)
    last = F.col("offset") + F.length(text) - 1
    rows = rows.withColumn("chunk_id", F.explode(F.sequence(F.floor(F.col("offset") / size), F.floor(last / size))))
    begin = F.greatest(F.col("chunk_id") * size - F.col("offset"), F.lit(0))
    end = F.least((F.col("chunk_id") + 1) * size - F.col("offset"), F.length(text))
    return rows.select(F.col("chunk_id").cast("bigint").alias("chunk_id"), F.substring(F.col(text), (begin + 1).cast("int"), (end - begin).cast("int")).alias("text"))


def assign_chunks(docs: DataFrame, kb: int, text: str = "text", order: str = "doc_id") -> DataFrame:
    """``docs`` with the chunk in which each whole text begins."""
    return offsets(docs, text, order).withColumn("chunk_id", F.floor(F.col("offset") / (kb * 1000)).cast("bigint")).drop("offset")
