"""Pairs of strings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairdist.functions import columns

#: Blocks that a scope's strings are dealt to by hash; each pair of blocks is one join key.
BLOCKS = 8


def all_pairs(strings: DataFrame, blocks: int = BLOCKS, include_self: bool = False, ordered: bool = False, orientation: str = "canonical") -> DataFrame:
    """(scope, s, t): all pairs of distinct strings of each scope, each once.

    Strings are dealt to blocks, and a pair meets under the key of its two blocks, so the
    join is an equi-join that spreads even where one scope holds everything. ``canonical``
    orders a pair by bytes, ``source`` by the column ``seen``.
    """
    extra = ["seen"] if orientation == "source" else []
    dealt = strings.select("scope", "s", *extra, F.pmod(F.xxhash64("s"), F.lit(blocks)).cast("int").alias("own"))
    left = dealt.select("scope", F.col("own").alias("i"), F.explode(F.sequence(F.col("own"), F.lit(blocks - 1))).alias("j"), F.struct("s", *extra).alias("a"))
    right = dealt.select("scope", F.explode(F.sequence(F.lit(0), F.col("own"))).alias("i"), F.col("own").alias("j"), F.struct("s", *extra).alias("b"))
    apart = (F.col("i") < F.col("j")) | (F.col("a.s") <= F.col("b.s") if include_self else F.col("a.s") < F.col("b.s"))
    met = left.join(right, ["scope", "i", "j"]).where(apart)
    first = F.col("a.seen") <= F.col("b.seen") if orientation == "source" else F.col("a.s") <= F.col("b.s")
    out = met.select("scope", F.when(first, F.col("a.s")).otherwise(F.col("b.s")).alias("s"), F.when(first, F.col("b.s")).otherwise(F.col("a.s")).alias("t"))
    return out.unionByName(out.where("s <> t").select("scope", F.col("t").alias("s"), F.col("s").alias("t"))) if ordered else out


def between(a: DataFrame, b: DataFrame, blocks: int = BLOCKS) -> DataFrame:
    """Every (s, t) with ``s`` from ``a`` and ``t`` from ``b``: each pair of blocks of the two sides is one join key."""
    every = F.sequence(F.lit(0), F.lit(blocks - 1))
    own = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks)).cast("int")
    left = a.select("s", own("s").alias("i"), F.explode(every).alias("j"))
    right = b.select(F.col("s").alias("t"), own("s").alias("j")).select("t", F.explode(every).alias("i"), "j")
    return left.join(right, ["i", "j"]).select("s", "t")


def ranked(strings: DataFrame) -> DataFrame:
    """``strings`` with ``rank``, from 0, in byte order within the scope, and ``size``, the scope's number.

    Ranks come from counts of first-symbol groups and windows within them, so that a large
    scope is not numbered by one task alone.
    """
    lead = strings.withColumn("_lead", F.substring("s", 1, 2))
    counts = lead.groupBy("scope", "_lead").agg(F.count(F.lit(1)).alias("_n"))
    before = F.sum("_n").over(Window.partitionBy("scope").orderBy("_lead").rowsBetween(Window.unboundedPreceding, -1))
    shift = counts.select("scope", "_lead", F.coalesce(before, F.lit(0)).alias("_before"), F.sum("_n").over(Window.partitionBy("scope")).alias("size"))
    within = F.row_number().over(Window.partitionBy("scope", "_lead").orderBy("s")) - 1
    return lead.withColumn("_within", within).join(shift, ["scope", "_lead"]).withColumn("rank", F.col("_before") + F.col("_within")).drop("_lead", "_within", "_before")


def indexed_pairs(strings: DataFrame, blocks: int = BLOCKS) -> DataFrame:
    """(scope, s, t, pair_index): the running number, from 1, that a loop over all pairs would give.

    With 0-based ranks i < j among n strings it is i(2n - i - 1)/2 + j - i, so no task counts.
    """
    r = ranked(strings)
    met = all_pairs(strings, blocks).join(r.select("scope", "s", "size", F.col("rank").alias("i")), ["scope", "s"]).join(r.select("scope", F.col("s").alias("t"), F.col("rank").alias("j")), ["scope", "t"])
    index = F.expr("(i * (2 * size - i - 1)) div 2 + j - i")
    return met.select("scope", "s", "t", index.cast("bigint").alias("pair_index"))


def prefix_key(p: int) -> list[Column]:
    return [columns.prefix(F.col("s"), p).alias("s_prefix"), columns.prefix(F.col("t"), p).alias("t_prefix")]


def group(strings: DataFrame, s_prefix: str, t_prefix: str) -> DataFrame:
    """All pairs of one prefix group; both filters reach the scan of the strings."""
    a = strings.where(F.startswith("s", F.lit(s_prefix)))
    b = strings.where(F.startswith("s", F.lit(t_prefix))).select("scope", F.col("s").alias("t"))
    # Both sides are dealt to blocks, so that one scope does not meet in one task.
    every = F.sequence(F.lit(0), F.lit(BLOCKS - 1))
    a = a.withColumn("i", F.pmod(F.xxhash64("s"), F.lit(BLOCKS)).cast("int")).withColumn("j", F.explode(every))
    b = b.withColumn("j", F.pmod(F.xxhash64("t"), F.lit(BLOCKS)).cast("int")).withColumn("i", F.explode(every))
    return a.join(b, ["scope", "i", "j"]).where("s < t").select("scope", "s", "t")


def length_band_pairs(strings: DataFrame, k: int) -> DataFrame:
    """Pairs whose lengths differ by at most ``k``: equi-join on a band of lengths and its neighbours."""
    width = max(k, 1)
    banded = strings.withColumn("band", F.floor(F.length("s") / width))
    near = banded.withColumn("near", F.explode(F.array(F.col("band") - 1, F.col("band"), F.col("band") + 1)))
    right = banded.select("scope", F.col("s").alias("t"), F.col("band").alias("near"))
    return near.join(right, ["scope", "near"]).where((F.col("s") < F.col("t")) & (F.abs(F.length("s") - F.length("t")) <= k)).select("scope", "s", "t")
