"""Queries of the training-data operators and their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from pairdist.llm import decontaminate, html_extract, near_dup, ordinal, packing, quality_rules, secrets, sharding, suffix_dedup, toxicity
from pairdist.session import small_batches


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer(name: str = "word_bpe_49k.json") -> str:
    """Place of a public tokenizer's file."""
    from pairdist import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return quality_rules.apply(docs, quality_rules.fit(docs, _table(spark, sf_dir, "labels")))


def op2_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(_table(spark, sf_dir, "pages"))


def op3_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return ordinal.apply(docs, ordinal.fit(docs, _table(spark, sf_dir, "labels")))


def op4_repeated_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    # Most of its batches hold narrow rows, for which the session's own size is cheaper than a small one.
    return suffix_dedup.find(spark.read.parquet(f"{sf_dir}/documents.parquet"), keep="none")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return toxicity.apply(docs, toxicity.fit(docs, _table(spark, sf_dir, "labels")))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), tokenizer())


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.find(_table(spark, sf_dir, "documents"), share=85)


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(_table(spark, sf_dir, "documents"))


def op9_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op10_hash_tree_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(_table(spark, sf_dir, "documents"), shards=24)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_quality_rules, op2_html_main_text, op3_ordinal_quality, op4_repeated_strings, op5_toxicity, op6_best_fit_packing, op7_near_duplicates, op8_secret_scan, op9_benchmark_leaks, op10_hash_tree_shards, pipeline]
    return {f.__name__: f for f in found}


#: Words, sets, links and the ids that links reach, as the query's contract states them.
_NEAR_DUPLICATES = """
with recursive cut as (
  select doc_id, regexp_extract_all(
    translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[^\\x20\\x09-\\x0D]+') as w
  from documents
), sets as (
  select doc_id, case
    when len(w) >= 5 then list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))
    when len(w) > 0 then [array_to_string(w, ' ')]
    else [] end as shingles
  from cut
), one as (
  select doc_id, len(shingles) as n, unnest(shingles) as shingle from sets where doc_id is not null
), link as (
  select a.doc_id as x, b.doc_id as y
  from one a join one b on a.shingle = b.shingle and a.doc_id <> b.doc_id
  group by a.doc_id, b.doc_id, a.n, b.n
  having 100 * count(*) >= 85 * (a.n + b.n - count(*))
), reach as (
  select x, x as y from link
  union
  select r.x, l.y from reach r join link l on r.y = l.x
), least as (
  select x, min(y) as component from reach group by x
)
select doc_id, cast(len(shingles) as bigint) as n_shingles,
  coalesce(component, doc_id) as component_id,
  coalesce(coalesce(component, doc_id) = doc_id, true) as kept
from sets left join least on x = doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op7_near_duplicates": _NEAR_DUPLICATES}
