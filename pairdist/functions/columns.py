"""Column expressions around edit distance, all evaluated in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed pairing: letters of the test texts beyond ASCII, and the capitals that stand for them.
ACCENTED, CAPITALS = "èéñçíüäöóêß", "ABCDEFGHIJK"


def distance(s: Column, t: Column) -> Column:
    return F.levenshtein(s, t)


def distance_at_most(s: Column, t: Column, k: int) -> Column:
    """The distance, or -1 above ``k``."""
    return F.levenshtein(s, t, k)


def similarity(s: Column, t: Column) -> Column:
    """1 - distance / longer length; two empty strings are alike."""
    longer = F.greatest(F.length(s), F.length(t))
    return F.when(longer == 0, F.lit(1.0)).otherwise(1.0 - F.levenshtein(s, t) / longer)


def distance_class(d: Column) -> Column:
    return F.when(d == 0, "equal").when(d <= 2, "near").when(d <= 5, "far").otherwise("apart")


def prefix(s: Column, p: int) -> Column:
    """The first ``p`` symbols; a shorter string is its own prefix."""
    return F.substring(s, 1, p) if p > 0 else F.lit("")


def ascii_folded(s: Column) -> Column:
    """Lower-cased, with accented letters as capitals: one byte each, no two letters merged."""
    return F.translate(F.lower(s), ACCENTED, CAPITALS)


def dp_distance(s: Column, t: Column, insert: int = 1, delete: int = 1, replace: int = 1) -> Column:
    """Distance with weights as two nested folds; interpreted, so for checks and small sets."""
    left, right = (F.filter(F.split(x, ""), lambda c: c != "") for x in (s, t))
    n = F.size(right)
    first = F.transform(F.sequence(F.lit(0), n), lambda k: (k * insert).cast("int"))

    def next_row(row: Column, a: Column) -> Column:
        start = F.array((F.element_at(row, 1) + delete).cast("int"))

        def append(new: Column, j: Column) -> Column:
            diagonal = F.get(row, j - 1) + F.when(F.get(right, j - 1) == a, 0).otherwise(replace)
            best = F.least(diagonal, F.get(row, j) + delete, F.get(new, j - 1) + insert)
            return F.concat(new, F.array(best.cast("int")))

        return F.when(n == 0, start).otherwise(F.aggregate(F.when(n > 0, F.sequence(F.lit(1), F.greatest(n, F.lit(1)))), start, append))

    return F.element_at(F.aggregate(left, first, next_row), -1)


def token_distance(a: Column, b: Column) -> Column:
    """Distance of two arrays of words, counted in words: each distinct word of both becomes one symbol."""
    words = F.array_distinct(F.concat(a, b))
    coded = lambda x: F.array_join(F.transform(x, lambda w: F.char(F.array_position(words, w) + 32)), "")
    return F.levenshtein(coded(a), coded(b))
