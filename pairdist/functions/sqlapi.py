"""Functions for SQL."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairdist.functions import kernels

# Types as objects: type strings need a session, and this module is imported before there is one.
_INT, _TEXT = T.IntegerType(), T.StringType()
CELL = T.StructType().add("i", _INT).add("j", _INT).add("s_prefix", _TEXT).add("t_prefix", _TEXT).add("distance", _INT)
STEP = T.StructType().add("op", _TEXT).add("pos_s", _INT).add("pos_t", _INT).add("from", _TEXT).add("to", _TEXT)


@F.udtf(returnType=CELL)
class EditCells:
    """All cells of the table of one pair, for LATERAL."""

    def eval(self, s: str, t: str) -> Iterator[tuple]:
        if s is not None and t is not None:
            yield from kernels.distance_table(s, t)


@F.udtf(returnType=T.StructType([T.StructField("step", _INT), *STEP.fields]))
class EditScriptRows:
    def eval(self, s: str, t: str) -> Iterator[tuple]:
        if s is not None and t is not None:
            for k, x in enumerate(kernels.edit_script(s, t)):
                yield k, x["op"], x["pos_s"], x["pos_t"], x["from"], x["to"]


@F.udtf(returnType=T.StructType().add("s", _TEXT).add("t", _TEXT).add("distance", _INT))
class AllPairsIn:
    """All pairs of column ``s`` of a partition of a table argument, with one memo for the partition."""

    def __init__(self) -> None:
        self.seen: list[str] = []

    def eval(self, row) -> None:
        if row["s"] is not None:
            self.seen.append(row["s"])

    def terminate(self) -> Iterator[tuple]:
        memo, known = kernels.Memo(), sorted(set(self.seen))
        for i, s in enumerate(known):
            for t in known[i + 1 :]:
                yield s, t, memo.distance(s, t)


@F.udf(T.ArrayType(STEP))
def edit_script(s: str, t: str):
    return None if s is None or t is None else kernels.edit_script(s, t)


@F.udf(_INT, useArrow=True)
def memo_distance_udf(s: str, t: str) -> int:
    return None if s is None or t is None else kernels.memo_distance(s, t)


@F.arrow_udf(_INT)
def distance_arrow(s: pa.Array, t: pa.Array) -> pa.Array:
    """Distance with one memo for a batch of rows."""
    memo = kernels.Memo(5_000_000)
    return pa.array([None if a is None or b is None else memo.distance(a, b) for a, b in zip(s.to_pylist(), t.to_pylist(), strict=True)], pa.int32())


@F.arrow_udf(_TEXT)
def medoid_of(s: pa.Array) -> str:
    """Grouped aggregate: the string with the least total distance to the others of its group."""
    known, memo = sorted(x for x in s.to_pylist() if x is not None), kernels.Memo()
    totals = [(sum(memo.distance(a, b) for b in known), a) for a in known]
    return min(totals)[1] if totals else None


def register(spark: SparkSession) -> None:
    spark.udtf.register("edit_cells", EditCells)
    spark.udtf.register("edit_script_rows", EditScriptRows)
    spark.udtf.register("all_pairs_in", AllPairsIn)
    spark.udf.register("memo_distance", memo_distance_udf)
    spark.udf.register("edit_script", edit_script)
    for text in (
        "edit_distance(s string, t string) returns int return levenshtein(s, t)",
        "edit_distance_le(s string, t string, k int) returns int return case when levenshtein(s, t) <= k then levenshtein(s, t) else -1 end",
        "prefix_pair_key(s string, t string, p int) returns struct<s_prefix: string, t_prefix: string> return named_struct('s_prefix', substring(s, 1, p), 't_prefix', substring(t, 1, p))",
    ):
        spark.sql(f"create or replace temporary function {text}")
