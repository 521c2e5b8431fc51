"""Joins that broadcast a side only behind a check of its size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Most rows of a side that is broadcast; rows here are a few numbers wide, so this is under 50 MB.
BROADCAST_ROWS = 1_000_000


def join_counted(big: DataFrame, small: DataFrame, on: str | list[str], how: str = "inner", bound: int = BROADCAST_ROWS) -> DataFrame:
    """``big`` joined with the narrow table ``small``, whose rows are counted first.

    Up to ``bound`` rows it is broadcast and ``big`` does not move; beyond that both
    sides are shuffled. The result is the same.
    """
    return big.join(F.broadcast(small) if small.count() <= bound else small, on, how)
