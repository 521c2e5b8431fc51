"""Schemas of the tables that operators exchange."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

STRINGS = "scope bigint, s string"
RESULT = "scope bigint, s string, t string, distance int"
COUNTERS = "pairs bigint, calls bigint, hits bigint, base bigint, misses bigint"
RUN = (
    "workload string, method string, kb int, prefix_length int, reducers int, mappers int, repeat int, seconds double, "
    "strings bigint, pairs bigint, full_cells bigint, memo_cells bigint, groups bigint, largest_group bigint"
)


def need_string(df: DataFrame, column: str) -> None:
    """Refuse columns that are missing, no strings, or compared otherwise than byte by byte."""
    kind = df.schema[column].dataType
    if not isinstance(kind, T.StringType):
        raise TypeError(f"{column} is {kind.simpleString()}, not string")
    if getattr(kind, "collation", None) not in (None, "UTF8_BINARY"):
        raise TypeError(f"{column} has collation {kind.collation}; normalise it first")
