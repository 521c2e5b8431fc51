"""Choosing a plan before Catalyst sees it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairdist.operators import methods, tiling
from pairdist.plans import cost
from pairdist.session import spread_evenly

#: Pairs whose rows may be asked for; beyond it results must be summed up or bounded.
MAX_PAIRS = 10_000_000_000
#: Pairs up to which the engine's own function on plain pairs is used.
SMALL_PAIRS = 2_000_000


class PairBudgetExceeded(RuntimeError):
    pass


def approx_vocab(strings: DataFrame) -> DataFrame:
    return strings.agg(F.approx_count_distinct("s").alias("strings"))


def estimate(strings: DataFrame, prefix_length: int = 1, max_pairs: int = MAX_PAIRS, sink: str = "rows") -> dict:
    """Pairs, cells with and without reuse and groups; refuses what no cluster should return row by row."""
    stats = strings.transform(cost.string_stats).agg(F.sum("strings"), F.sum("pairs"), F.sum("full_cells")).first()
    if sink == "rows" and (stats[1] or 0) > max_pairs:
        raise PairBudgetExceeded(f"{stats[1]} pairs; at most {max_pairs} are returned as rows")
    cells = cost.memo_cells_closed(strings, prefix_length).agg(F.sum("memo_cells")).first()[0]
    groups = cost.group_profile(strings, prefix_length).agg(F.sum("groups"), F.max("largest_share")).first()
    return {"strings": stats[0] or 0, "pairs": stats[1] or 0, "full_cells": stats[2] or 0, "memo_cells": cells or 0, "groups": groups[0] or 0, "largest_share": groups[1] or 0.0}


def prefix_blocks(strings: DataFrame, max_strings: int) -> DataFrame:
    """(block, p, n): leading parts, lengthened only where more than ``max_strings`` strings share one.

    All leading parts are counted at once, in one aggregate; a part is a block if few strings
    share it, or none is longer, and many share the part that is one symbol shorter.
    """
    each = spread_evenly(strings).select("s", F.explode(F.sequence(F.lit(1), F.length("s") + 1)).alias("p"))
    sizes = each.groupBy("p", F.expr("substring(s, 1, p)").alias("block")).agg(F.count(F.lit(1)).alias("n"), F.max(F.length("s")).alias("longest"))
    sizes = sizes.withColumn("done", (F.col("n") <= max_strings) | (F.col("longest") <= F.col("p")))
    heavy = sizes.where(~F.col("done")).select((F.col("p") + 1).alias("p"), F.col("block").alias("lead"))
    light = sizes.where("done").withColumn("lead", F.expr("substring(block, 1, p - 1)"))
    first = light.where("p = 1").select("block", "p", "n")
    return first.unionByName(light.join(heavy, ["p", "lead"], "left_semi").select("block", "p", "n"))


def all_distances(strings: DataFrame, sink: str = "rows", k: int = 0) -> DataFrame:
    """Plain pairs for small sets, tiles for large ones; refuses row results beyond the budget."""
    found = estimate(strings, sink=sink)
    if sink == "rows" and found["pairs"] <= SMALL_PAIRS:
        return methods.native_pairs(strings)
    return tiling.tiled_pairs(strings, sink=sink, k=k)
