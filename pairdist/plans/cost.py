"""Countable measures of the methods' work, beside elapsed time."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairdist.functions import columns
from pairdist.operators import pairs as P
from pairdist.sources.tables import drain


def timed(plan: Callable[[], DataFrame], repeats: int = 1) -> list[float]:
    """Seconds of each of ``repeats`` whole runs, results thrown away."""
    out = []
    for _ in range(repeats):
        began = time.perf_counter()
        drain(plan())
        out.append(time.perf_counter() - began)
    return out


def summarise(runs: DataFrame) -> DataFrame:
    """Mean and sample deviation of the repeats of each configuration."""
    keys = ["workload", "method", "kb", "prefix_length", "reducers", "mappers"]
    return runs.groupBy(*keys).agg(F.avg("seconds").alias("mean_seconds"), F.stddev_samp("seconds").alias("sd_seconds"), F.count(F.lit(1)).alias("runs"))


def speedup(runs: DataFrame, base: str = "sequential", measure: str = "seconds") -> DataFrame:
    """Each run's ratio to the base method's mean at the same size."""
    of_base = runs.where(F.col("method") == base).groupBy("workload", "kb").agg(F.avg(measure).alias("base"))
    return runs.join(of_base, ["workload", "kb"], "left").withColumn("speedup", F.col("base") / F.col(measure)).drop("base")


def scaling(runs: DataFrame, over: str, measure: str = "seconds") -> DataFrame:
    """Relative change of a measure from one value of a parameter to the next."""
    rest = [k for k in ("workload", "method", "kb", "prefix_length", "reducers", "mappers") if k != over]
    before = F.lag(measure).over(Window.partitionBy(*rest).orderBy(over))
    return runs.withColumn("change", F.col(measure) / before - 1)


def string_stats(strings: DataFrame) -> DataFrame:
    """Per scope: number and mean length of strings, pairs, and cells without any reuse."""
    n, size = F.count(F.lit(1)).cast("bigint"), F.length("s").cast("bigint")
    total = F.sum(size)
    return strings.groupBy("scope").agg(
        n.alias("strings"),
        F.avg(size).alias("mean_length"),
        F.expr("count(1) * (count(1) - 1) div 2").cast("bigint").alias("pairs"),
        ((total * total - F.sum(size * size)) / 2).cast("bigint").alias("full_cells"),
    )


def pair_count(strings: DataFrame) -> DataFrame:
    return string_stats(strings).select("scope", "pairs")


def full_cells(strings: DataFrame) -> DataFrame:
    return string_stats(strings).select("scope", "full_cells")


def _prefixes(s: str) -> Column:
    return F.transform(F.sequence(F.lit(1), F.length(s)), lambda k: F.substring(F.col(s), F.lit(1), k))


def memo_cells_enumerated(pairs: DataFrame, keys: list[str]) -> DataFrame:
    """Distinct (group, prefix of s, prefix of t), counted outright: for small sets."""
    sides = pairs.where("length(s) > 0 and length(t) > 0").select(*keys, "s", F.explode(_prefixes("t")).alias("v")).distinct()
    both = sides.select(*keys, "v", F.explode(_prefixes("s")).alias("u"))
    return both.distinct().agg(F.count(F.lit(1)).cast("bigint").alias("memo_cells"))


def trie_nodes(strings: DataFrame, p: int) -> DataFrame:
    """(scope, block, u, low, high): non-empty prefixes of each block of equal leading ``p`` symbols."""
    block = columns.prefix(F.col("s"), p)
    nodes = strings.select("scope", block.alias("block"), "s", F.explode(_prefixes("s")).alias("u"))
    return nodes.groupBy("scope", "block", "u").agg(F.min("s").alias("low"), F.max("s").alias("high"))


def memo_cells_closed(strings: DataFrame, p: int) -> DataFrame:
    """Cells the prefix method computes, without forming pairs.

    Two different blocks compute the product of their prefixes. Within a block a cell (u, v)
    is computed if the least string under u is below the greatest under v: a count of
    smaller values, by one sort of each block.
    """
    nodes = trie_nodes(strings.where("length(s) > 0"), p)
    sizes = nodes.groupBy("scope", "block").agg(F.count(F.lit(1)).alias("n"))
    across = sizes.groupBy("scope").agg(F.expr("(sum(n) * sum(n) - sum(n * n)) div 2").alias("cells"))
    ends = nodes.select("scope", "block", F.col("low").alias("at"), F.lit(1).alias("side")).unionAll(nodes.select("scope", "block", F.col("high").alias("at"), F.lit(0).alias("side")))
    lows = F.coalesce(F.sum("side").over(Window.partitionBy("scope", "block").orderBy("at", "side").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    within = ends.withColumn("below", lows).where("side = 0").groupBy("scope").agg(F.sum("below").alias("cells"))
    return across.unionByName(within).groupBy("scope").agg(F.sum("cells").cast("bigint").alias("memo_cells"))


def memo_cells(strings: DataFrame, prefix_length: int | None = None, num_reducers: int | None = None, mode: str = "closed") -> DataFrame:
    if num_reducers is not None:
        grouped = P.indexed_pairs(strings).withColumn("group_id", F.pmod("pair_index", F.lit(num_reducers)))
        return memo_cells_enumerated(grouped, ["scope", "group_id"])
    if mode == "closed":
        return memo_cells_closed(strings, prefix_length)
    return memo_cells_enumerated(P.all_pairs(strings).select("*", *P.prefix_key(prefix_length)), ["scope", "s_prefix", "t_prefix"])


def reuse_ratio(strings: DataFrame, lengths: tuple[int, ...] = (0, 1, 2, 3, 4)) -> DataFrame:
    """1 - cells computed / cells without reuse, for each prefix length."""
    full, out = string_stats(strings).select("scope", "full_cells"), None
    for p in lengths:
        one = memo_cells_closed(strings, p).join(full, "scope").select("scope", F.lit(p).alias("prefix_length"), "memo_cells", "full_cells")
        out = one if out is None else out.unionByName(one)
    return out.withColumn("reuse", 1 - F.col("memo_cells") / F.col("full_cells"))


def group_profile(strings: DataFrame, p: int) -> DataFrame:
    """Groups, pairs of the largest and its share, from block sizes alone: no pair is formed."""
    sizes = strings.select("scope", columns.prefix(F.col("s"), p).alias("a")).groupBy("scope", "a").agg(F.count(F.lit(1)).alias("n"))
    other = sizes.select("scope", F.col("a").alias("b"), F.col("n").alias("m"))
    groups = sizes.join(other, "scope").where("a <= b").select("scope", F.when(F.col("a") == F.col("b"), F.expr("n * (n - 1) div 2")).otherwise(F.col("n") * F.col("m")).alias("pairs")).where("pairs > 0")
    return groups.groupBy("scope").agg(
        F.count(F.lit(1)).cast("bigint").alias("groups"), F.sum("pairs").cast("bigint").alias("pairs"), F.max("pairs").cast("bigint").alias("largest_group"), (F.max("pairs") / F.sum("pairs")).alias("largest_share")
    )


def block_profile(blocks: DataFrame) -> DataFrame:
    """Pairs of all groups and of the largest, where a group is a pair of ``blocks`` (block, p, n) or a block with itself.

    The largest group is one of the two largest blocks, or the largest with itself, so no group is formed.
    """
    n = F.col("n").cast("decimal(38,0)")
    sums = blocks.agg(F.sum(n).alias("a"))
    top = blocks.orderBy(F.desc("n")).limit(2).agg(F.sort_array(F.collect_list("n"), asc=False).alias("top"))
    first, second = F.get("top", F.lit(0)), F.coalesce(F.get("top", F.lit(1)), F.lit(0))
    return sums.crossJoin(top).select(
        F.coalesce(((F.col("a") * F.col("a") - F.col("a")) / 2).cast("bigint"), F.lit(0)).alias("pairs"),
        F.greatest(first * second, F.expr("get(top, 0) * (get(top, 0) - 1) div 2")).cast("bigint").alias("largest_group"),
    )


def shuffle_volume(strings: DataFrame, blocks: int) -> DataFrame:
    """Rows that pairs, and that tiles, would move."""
    return string_stats(strings).select("scope", F.col("pairs").alias("pair_rows"), (F.col("strings") * blocks).alias("tile_rows"))


def mismatches(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs that only one side has or that differ in distance."""
    other = b.select("scope", "s", "t", F.col("distance").alias("other"))
    joined = a.select("scope", "s", "t", "distance").join(other, ["scope", "s", "t"], "full")
    return joined.where(~F.equal_null("distance", "other")).agg(F.count(F.lit(1)).cast("bigint").alias("mismatches"))
