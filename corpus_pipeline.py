"""A corpus from raw documents to packed sequences, in five stages.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame that is written as
Parquet and read again as the next one's ``docs``. All but the last return the
columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pairdist.llm import decontaminate, near_dup, packing, quality_rules, queries, secrets
from pairdist.session import materialise, small_batches


def accept(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Quality rules: documents that they reject go. The model learns from the labelled rows of ``docs``."""
    small_batches(spark)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality_rules.accepted(docs, quality_rules.fit(docs, labels))


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """MinHash near-dedup: of each group linked at a similarity of 0.8 the least id stays."""
    small_batches(spark)
    return near_dup.deduplicated(docs, share=80)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Benchmark decontamination: documents with a copy of a test item go."""
    small_batches(spark)
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def redacted(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secret scans: spans are replaced in the text, and ``n_chars`` follows."""
    small_batches(spark)
    return secrets.redact(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Best-fit packing: every piece with its sequence and offset."""
    small_batches(spark)
    return packing.pack(docs, queries.tokenizer())


STAGES = [
    ("quality rules", accept),
    ("near duplicates", deduplicate),
    ("benchmark decontamination", decontaminated),
    ("secret scans", redacted),
    ("best-fit packing", packed),
]

#: Learned weights and searches are no SQL; tests compare the operators that the stages call with plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
