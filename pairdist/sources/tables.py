"""Scans and sinks."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, directory: str, name: str, columns: Sequence[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{directory}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, kind: str, path: str, schema: str) -> DataFrame:
    """csv, json, orc or parquet with a given schema: nothing is inferred."""
    reader = spark.read.format(kind).schema(schema)
    return (reader.option("header", True) if kind == "csv" else reader).load(path)


def text_files(spark: SparkSession, path: str, whole: bool = True) -> DataFrame:
    """(document, text): one row for each file, or for each line."""
    return spark.read.text(path, wholetext=whole).select(F.col("_metadata.file_path").alias("document"), F.col("value").alias("text"))


def where_lang(docs: DataFrame, *langs: str) -> DataFrame:
    return docs.where(F.col("lang").isin(*langs))


def page_text(pages: DataFrame) -> DataFrame:
    """Pages with markup, scripts and styles taken out by patterns; enough for vocabulary."""
    text = F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1\s*>", " ")
    text = F.regexp_replace(F.regexp_replace(text, r"(?s)<!--.*?-->|<[^>]*>", " "), r"&#?\w+;", " ")
    return pages.withColumn("text", F.trim(F.regexp_replace(text, r"\s+", " "))).drop("html")


def write(df: DataFrame, kind: str, path: str) -> None:
    writer = df.write.mode("overwrite").format(kind)
    (writer.option("header", True) if kind == "csv" else writer).save(path)


def write_pairs(pairs: DataFrame, path: str, buckets: int = 16, rows_a_file: int = 5_000_000) -> None:
    """Results by hashed scope, so that a scope is found without reading the others."""
    out = pairs.withColumn("bucket", F.pmod(F.xxhash64("scope"), F.lit(buckets)).cast("int"))
    out.write.mode("overwrite").option("maxRecordsPerFile", rows_a_file).option("compression", "zstd").partitionBy("bucket").parquet(path)


def drain(df: DataFrame) -> None:
    """Compute everything, keep nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def append_runs(runs: DataFrame, path: str) -> None:
    runs.write.mode("append").parquet(path)
