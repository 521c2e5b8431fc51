"""From texts to sets of distinct strings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairdist import schemas

#: Tokenizers: pattern of a string, and whether the text is lower-cased first.
TOKENIZERS = {"alpha": ("[a-z]+", True), "letters": (r"\p{L}+", False), "whitespace": (r"\S+", False), "line": (r"[^\n]+", False)}


def tokens(text: Column, tokenizer: str = "alpha") -> Column:
    """All strings of a text, in order, as an array."""
    if tokenizer == "value":
        return F.array(text)
    pattern, lower = TOKENIZERS[tokenizer]
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(pattern), F.lit(0))


def normalise(s: Column, steps: tuple[str, ...] = ("lower", "trim")) -> Column:
    for step in steps:
        s = {"lower": F.lower, "trim": F.trim, "spaces": lambda x: F.regexp_replace(x, r"\s+", " ")}[step](s)
    return s


def distinct_strings(df: DataFrame, column: str = "text", scope: str | None = None, tokenizer: str = "alpha", drop_empty: bool = True) -> DataFrame:
    """(scope, s): the distinct strings of each scope, or of the whole table under scope 0. Nulls go."""
    schemas.need_string(df, column)
    of = F.col(scope).cast("bigint") if scope else F.lit(0).cast("bigint")
    found = df.where(F.col(column).isNotNull()).select(of.alias("scope"), F.explode(tokens(F.col(column), tokenizer)).alias("s"))
    return (found.where("s <> ''") if drop_empty else found).distinct()


def first_seen(df: DataFrame, column: str = "text", order: str = "doc_id", tokenizer: str = "alpha") -> DataFrame:
    """(scope, s, seen): distinct strings with the place where each first appears."""
    places = df.where(F.col(column).isNotNull()).select(F.col(order).alias("o"), F.posexplode(tokens(F.col(column), tokenizer)).alias("k", "s"))
    return places.groupBy("s").agg(F.min(F.struct("o", "k")).alias("seen")).select(F.lit(0).cast("bigint").alias("scope"), "s", "seen")


def length_between(strings: DataFrame, low: int, high: int) -> DataFrame:
    return strings.where(F.length("s").between(low, high))


def common(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("s").intersect(b.select("s"))


def new_in(later: DataFrame, known: DataFrame) -> DataFrame:
    return later.select("s").exceptAll(known.select("s"))
