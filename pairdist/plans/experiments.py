"""The experiment workloads: which method, which parameters, which sizes."""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairdist import schemas
from pairdist.operators import methods, strings as S, tiling
from pairdist.plans import cost
from pairdist.sources import chunks, tables

#: File sizes of the comparison, in thousands of characters.
SIZES = (10, 20, 30, 40, 50, 60, 70, 80, 90, 100)

Build = Callable[[DataFrame], DataFrame]


def words(spark: SparkSession, directory: str, kb: int, lang: str = "en") -> DataFrame:
    """Distinct words of the first ``kb`` thousand characters of one language's texts."""
    docs = tables.where_lang(tables.table(spark, directory, "documents", ["doc_id", "text", "lang"]), lang)
    return S.distinct_strings(chunks.word_chunk(docs, kb))


def run_record(spark: SparkSession, rows: Iterable[dict]) -> DataFrame:
    names = [p.strip().split()[0] for p in schemas.RUN.split(",")]
    return spark.createDataFrame([tuple(r.get(n) for n in names) for r in rows], schemas.RUN)


def measured(workload: str, method: str, kb: int, strings: DataFrame, build: Build, repeats: int = 1, p: int | None = None, reducers: int | None = None, mappers: int | None = None) -> list[dict]:
    """One record for each repeat: seconds, and what the method had to compute."""
    strings = strings.cache()
    stats = cost.string_stats(strings).agg(F.sum("strings"), F.sum("pairs"), F.sum("full_cells")).first()
    cells, groups, largest = stats[2], None, None
    if method == "prefix":
        cells = cost.memo_cells_closed(strings, p).agg(F.sum("memo_cells")).first()[0]
        groups, largest = cost.group_profile(strings, p).agg(F.sum("groups"), F.max("largest_group")).first()
    elif method == "round_robin":
        counted = methods.round_robin_pairs(strings, reducers, stats=True).agg(F.sum("misses"), F.count(F.lit(1)), F.max("pairs")).first()
        cells, groups, largest = counted
    elif method == "tiled":
        cells = None
    out = [
        {"workload": workload, "method": method, "kb": kb, "prefix_length": p, "reducers": reducers, "mappers": mappers, "repeat": k, "seconds": s, "strings": stats[0], "pairs": stats[1], "full_cells": stats[2], "memo_cells": cells, "groups": groups, "largest_group": largest}
        for k, s in enumerate(cost.timed(lambda: build(strings), repeats))
    ]
    strings.unpersist()
    return out


def method_comparison(spark: SparkSession, directory: str, sizes: Iterable[int] = SIZES, repeats: int = 1) -> DataFrame:
    """Sequential, round-robin and prefix method at every size, with plain pairs and tiles beside them."""
    rows: list[dict] = []
    for kb in sizes:
        strings = words(spark, directory, kb)
        rows += measured("comparison", "sequential", kb, strings, methods.sequential_pairs, repeats)
        rows += measured("comparison", "round_robin", kb, strings, lambda s: methods.round_robin_pairs(s, 4, 2), repeats, reducers=4, mappers=2)
        rows += measured("comparison", "prefix", kb, strings, lambda s: methods.prefix_pairs(s, 1, 4, 2), repeats, p=1, reducers=4, mappers=2)
        rows += measured("comparison", "native", kb, strings, methods.native_pairs, repeats)
        rows += measured("comparison", "tiled", kb, strings, lambda s: tiling.tiled_pairs(s, sink="histogram", blocks=4), repeats)
    return run_record(spark, rows)


def prefix_sweep(spark: SparkSession, directory: str, sizes: Iterable[int] = SIZES, lengths: Iterable[int] = (1, 2, 3, 4), repeats: int = 1) -> DataFrame:
    """Prefix lengths with one reducer and two mappers."""
    lengths = list(lengths)
    return run_record(spark, [r for kb in sizes for p in lengths for r in measured("prefix_length", "prefix", kb, words(spark, directory, kb), lambda s, p=p: methods.prefix_pairs(s, p, 1, 2), repeats, p, 1, 2)])


def reducer_sweep(spark: SparkSession, directory: str, prefix_length: int, sizes: Iterable[int] = SIZES, reducers: Iterable[int] = (1, 2, 4), repeats: int = 1) -> DataFrame:
    reducers, p = list(reducers), prefix_length
    return run_record(spark, [r for kb in sizes for n in reducers for r in measured(f"reducers_p{p}", "prefix", kb, words(spark, directory, kb), lambda s, n=n: methods.prefix_pairs(s, p, n), repeats, p, n)])


def mapper_sweep(spark: SparkSession, directory: str, sizes: Iterable[int] = SIZES, mappers: Iterable[int] = (2, 4, 8), repeats: int = 1) -> DataFrame:
    mappers = list(mappers)
    return run_record(spark, [r for kb in sizes for m in mappers for r in measured("mappers", "prefix", kb, words(spark, directory, kb), lambda s, m=m: methods.prefix_pairs(s, 1, 4, m), repeats, 1, 4, m)])


def chunk_strings(spark: SparkSession, directory: str, kb: int, lang: str = "en", most: int | None = None) -> DataFrame:
    """Distinct words of every chunk of the full text, under the chunk's number."""
    docs = tables.where_lang(tables.table(spark, directory, "documents", ["doc_id", "text", "lang"]), lang)
    pieces = chunks.cut_chunks(docs, kb)
    return S.distinct_strings(pieces.where(F.col("chunk_id") < most) if most is not None else pieces, scope="chunk_id")


def full_text(spark: SparkSession, directory: str, method: str, kb: int, most: int | None = None) -> DataFrame:
    """All pairs within each chunk of the full text."""
    strings = chunk_strings(spark, directory, kb, most=most)
    build = {
        "sequential": methods.sequential_pairs,
        "prefix": lambda s: methods.prefix_pairs(s, 2, 4, 2),
        "round_robin": lambda s: methods.round_robin_pairs(s, 4, 2),
        "native": methods.native_pairs,
        "tiled": lambda s: tiling.tiled_pairs(s, blocks=2),
    }[method]
    return build(strings).select("scope", "s", "t", "distance")


def full_text_histogram(spark: SparkSession, directory: str, method: str, kb: int) -> DataFrame:
    """(scope, distance, n) of all pairs within each chunk of the full text; no pair leaves its task."""
    strings = chunk_strings(spark, directory, kb)
    if method == "native":
        return methods.native_histogram(strings)
    return methods.prefix_histogram(strings, 2) if method == "prefix" else tiling.histogram(strings)


def beyond(spark: SparkSession, directory: str, sizes: Iterable[int] = (200, 500, 1000)) -> DataFrame:
    """Sizes above the comparison's, by tiles, summed up."""
    return run_record(spark, [r for kb in sizes for r in measured("beyond", "tiled", kb, words(spark, directory, kb), lambda s: tiling.tiled_pairs(s, sink="histogram"))])


def datasets(spark: SparkSession, directory: str) -> dict[str, DataFrame]:
    """String columns of the other tables, as sets."""
    t = lambda name: tables.table(spark, directory, name)
    return {
        "customer_names": S.distinct_strings(t("customer"), "c_name", tokenizer="value"),
        "part_names": S.distinct_strings(t("part"), "p_name", tokenizer="value"),
        "page_urls": S.distinct_strings(t("pages"), "url", tokenizer="value"),
        "benchmark_words": S.distinct_strings(t("benchmark")),
        "conversation_words": S.distinct_strings(t("conversations")),
        "french_words": S.distinct_strings(tables.where_lang(t("documents"), "fr"), tokenizer="letters"),
    }


def dataset_sweep(spark: SparkSession, directory: str, p: int = 1) -> DataFrame:
    """Strings, pairs, cells and reuse of the prefix method on each data set."""
    out = None
    for name, strings in datasets(spark, directory).items():
        one = cost.string_stats(strings).join(cost.memo_cells_closed(strings, p), "scope").select(F.lit(name).alias("dataset"), "strings", "pairs", "full_cells", "memo_cells", (1 - F.col("memo_cells") / F.col("full_cells")).alias("reuse"))
        out = one if out is None else out.unionByName(one)
    return out


def sweep_results(strings: DataFrame, over: str, values: Iterable[int], p: int) -> DataFrame:
    """What the prefix method returns at each value of a parameter that must not change it: pairs, groups, distances."""
    out = None
    for n in values:
        rows = methods.prefix_pairs(strings, p, n if over == "reducers" else 4, n if over == "mappers" else 2)
        one = rows.agg(F.count(F.lit(1)).cast("bigint").alias("pairs"), F.count_distinct("s_prefix", "t_prefix").cast("bigint").alias("groups"), F.sum("distance").cast("bigint").alias("total")).withColumn(over, F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out


def best_config(runs: DataFrame) -> DataFrame:
    """The fastest configuration at each size."""
    key = F.struct("seconds", "method", "prefix_length", "reducers", "mappers")
    return runs.groupBy("workload", "kb").agg(F.min(key).alias("b")).select("workload", "kb", "b.*")


def pivot(runs: DataFrame, over: str, values: list, measure: str = "seconds") -> DataFrame:
    """One row for each size, one column for each value of a parameter."""
    return runs.groupBy("kb").pivot(over, values).agg(F.avg(measure))


def rollup(pairs: DataFrame) -> DataFrame:
    """Pairs by length of s and distance, with subtotals."""
    return pairs.rollup(F.length("s").alias("length_s"), "distance").agg(F.count(F.lit(1)).cast("bigint").alias("n"), F.grouping_id().cast("bigint").alias("level"))


def cube(pairs: DataFrame) -> DataFrame:
    return pairs.cube(F.length("s").alias("length_s"), F.length("t").alias("length_t")).agg(F.count(F.lit(1)).cast("bigint").alias("n"), F.sum("distance").cast("bigint").alias("total"), F.grouping_id().cast("bigint").alias("level"))


#: Literal rows: the worked examples, and edge cases of our own.
EXAMPLES = [
    ("tea", "pet"), ("leven", "meilen"), ("leven", "meilens"), ("levens", "meilen"), ("levens", "meilens"), ("levenshtein", "meilenstein"),
    ("mango", "gate"), ("mad", "laughter"), ("madness", "laugh"), ("", ""), ("", "word"), ("word", ""), ("same", "same"), ("a", "b"), ("ab", "ba"),
]


def worked_examples(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(EXAMPLES, "s string, t string")
