"""Searching among strings by distance."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairdist import schemas
from pairdist.functions.kernels import block_nearest
from pairdist.operators import pairs as P, tiling
from pairdist.session import spread_evenly


def length_filter(k: int) -> Column:
    return F.abs(F.length("s") - F.length("t")) <= k


def _pieces(length: Column, k: int) -> Column:
    """Begin (0-based) and size of k + 1 pieces of a string of the given length."""
    parts = k + 1
    return F.transform(F.sequence(F.lit(0), F.lit(k)), lambda i: F.struct(i.alias("piece"), F.floor(length * i / parts).cast("int").alias("at"), (F.floor(length * (i + 1) / parts) - F.floor(length * i / parts)).cast("int").alias("size")))


def threshold_pairs(strings: DataFrame, k: int) -> DataFrame:
    """(scope, s, t, distance) within ``k``, by an equi-join on pieces.

    A string cut into k + 1 pieces keeps one whole under k edits, moved by at most k places.
    Each string gives its pieces, and for every length up to k longer the substrings that
    such pieces of a shorter string could be.
    """
    size = F.length("s")
    index = strings.select("scope", F.col("s").alias("short"), size.alias("n"), F.explode(_pieces(size, k)).alias("x")).select("scope", "short", "n", F.col("x.piece").alias("piece"), F.substring("short", F.col("x.at") + 1, F.col("x.size")).alias("part"))
    probe = strings.select("scope", F.col("s").alias("long"), F.explode(F.sequence(F.greatest(size - k, F.lit(0)), size)).alias("n"))
    probe = probe.select("*", F.explode(_pieces(F.col("n"), k)).alias("x")).select("scope", "long", "n", "x.*")
    probe = probe.select("*", F.explode(F.sequence(F.greatest(F.col("at") - k, F.lit(0)), F.greatest(F.least(F.col("at") + k, F.length("long") - F.col("size")), F.lit(0)))).alias("from"))
    probe = probe.select("scope", "long", "n", "piece", F.substring("long", F.col("from") + 1, F.col("size")).alias("part")).distinct()
    met = probe.join(index, ["scope", "n", "piece", "part"]).where("short <> long").select("scope", F.least("short", "long").alias("s"), F.greatest("short", "long").alias("t")).distinct()
    return met.withColumn("distance", F.levenshtein("s", "t", k)).where("distance >= 0")


def banded_pairs(strings: DataFrame, k: int) -> DataFrame:
    """The same result by an equi-join on bands of lengths alone."""
    return P.length_band_pairs(strings, k).withColumn("distance", F.levenshtein("s", "t", k)).where("distance >= 0")


def _both_ways(pairs: DataFrame) -> DataFrame:
    return pairs.select("scope", "s", "t", "distance").unionAll(pairs.select("scope", F.col("t").alias("s"), F.col("s").alias("t"), "distance"))


def nearest(pairs: DataFrame, k: int = 1) -> DataFrame:
    """The ``k`` nearest strings of each string; ties by byte order."""
    both = _both_ways(pairs)
    if k == 1:
        best = both.groupBy("scope", "s").agg(F.min(F.struct("distance", "t")).alias("b"))
        return best.select("scope", "s", F.col("b.t").alias("t"), F.col("b.distance").alias("distance"), F.lit(1).alias("place"))
    place = F.row_number().over(Window.partitionBy("scope", "s").orderBy("distance", "t"))
    return both.withColumn("place", place).where(F.col("place") <= k)


def _without_one(strings: DataFrame) -> DataFrame:
    """(scope, s, at, part): every string without its symbol ``at``."""
    each = spread_evenly(strings).where("s <> ''").select("scope", "s", F.explode(F.sequence(F.lit(1), F.length("s"))).alias("at"))
    return each.select("scope", "s", "at", F.expr("concat(left(s, at - 1), substring(s, at + 1))").alias("part"))


def one_apart(strings: DataFrame, most: int) -> DataFrame:
    """(scope, s, t) at distance 1, both ways, with at least the ``most`` least t of each s.

    Strings that lose the same place and are then equal differ in one symbol; a string that is
    another without one symbol is one deletion away. Of a group of replacements each string
    needs only the first few, so that no group is squared.
    """
    parts = _without_one(strings)
    groups = parts.groupBy("scope", "at", "part").agg(F.array_sort(F.collect_list("s")).alias("g")).where(F.size("g") > 1)
    first = F.slice("g", 1, most + 1)
    replaced = groups.select("scope", F.explode("g").alias("s"), first.alias("few")).select("scope", "s", F.explode("few").alias("t")).where("s <> t")
    deleted = parts.select("scope", "s", F.col("part").alias("t")).distinct().join(strings.select("scope", F.col("s").alias("t")), ["scope", "t"]).select("scope", "s", "t")
    return replaced.unionAll(deleted).unionAll(deleted.select("scope", F.col("t").alias("s"), F.col("s").alias("t")))


def nearest_among(strings: DataFrame, k: int = 1, block: int = tiling.BLOCK_STRINGS) -> DataFrame:
    """The result of ``nearest`` on all pairs of distinct ``strings``, without forming them.

    A string with ``k`` others at distance 1 needs no further pair. The rest meets all strings of
    its scope in tiles, which keep ``k`` rows of each.
    """
    known = strings.select("scope", "s").where("scope is not null")
    close = one_apart(known, k).groupBy("scope", "s").agg(F.array_sort(F.collect_set("t")).alias("ts")).where(F.size("ts") >= k)
    near = close.select("scope", "s", F.posexplode(F.slice("ts", 1, k)).alias("place", "t"))
    near = near.select("scope", "s", "t", F.lit(1).alias("distance"), (F.col("place") + 1).alias("place"))
    rest = known.join(close.select("scope", "s"), ["scope", "s"], "left_anti")
    tasks = int(strings.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        queries: tuple = None, []
        for (scope, i, j, side), found in tiling.adjacent(batches, ("scope", "i", "j", "side")):
            if side == 0:
                queries = (scope, i, j), found
            elif queries[0] == (scope, i, j):
                rows = list(block_nearest(queries[1], found, k))
                if rows:
                    s, t, distance = zip(*rows, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array([scope] * len(s), pa.int64()), pa.array(s), pa.array(t), pa.array(distance, pa.int32())], ["scope", "s", "t", "distance"])

    blocks = lambda df, name: df.groupBy("scope").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias(name))
    sizes = blocks(rest, "a").join(blocks(known, "b"), "scope")
    own = lambda name: F.pmod(F.xxhash64("s"), F.col(name)).cast("int")
    every = lambda name: F.explode(F.sequence(F.lit(0), F.col(name) - 1))
    asked = rest.join(sizes, "scope").select("scope", "s", own("a").alias("i"), every("b").alias("j"), F.lit(0).alias("side"))
    others = known.join(sizes, "scope").select("scope", "s", own("b").alias("j"), every("a").alias("i"), F.lit(1).alias("side"))
    met = asked.unionByName(others).repartition(tasks, "scope", "i", "j").sortWithinPartitions("scope", "i", "j", "side", "s")
    place = F.row_number().over(Window.partitionBy("scope", "s").orderBy("distance", "t"))
    far = met.mapInArrow(run, schemas.RESULT).withColumn("place", place).where(F.col("place") <= k)
    return near.unionByName(far)


def ranked_neighbours(pairs: DataFrame) -> DataFrame:
    w = Window.partitionBy("scope", "s").orderBy("distance")
    return _both_ways(pairs).select("scope", "s", "t", "distance", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense_rank"), F.percent_rank().over(w).alias("percent_rank"), F.cume_dist().over(w).alias("cume_dist"))


def match(queries: DataFrame, dictionary: DataFrame, k: int, keep_unmatched: bool = False) -> DataFrame:
    """(q, s, distance): a stated set of queries against a dictionary, within ``k``."""
    near = within(queries.select("q").distinct(), dictionary.select("s").distinct(), k)
    found = queries.select("q").join(near, "q", "left" if keep_unmatched else "inner")
    return found.select("q", "s", "distance")


def within(queries: DataFrame, dictionary: DataFrame, k: int) -> DataFrame:
    """(q, s, distance) of distinct ``q`` and ``s`` within ``k``, by an equi-join on pieces of ``s``."""
    size = F.length("q")
    index = dictionary.select("s", F.length("s").alias("n"), F.explode(_pieces(F.length("s"), k)).alias("x")).select("s", "n", F.col("x.piece").alias("piece"), F.substring("s", F.col("x.at") + 1, F.col("x.size")).alias("part"))
    probe = queries.select("q", F.explode(F.sequence(F.greatest(size - k, F.lit(0)), size + k)).alias("n")).select("q", "n", F.explode(_pieces(F.col("n"), k)).alias("x")).select("q", "n", "x.*")
    last = F.greatest(F.least(F.col("at") + k, F.length("q") - F.col("size")), F.lit(0))
    probe = probe.select("*", F.explode(F.sequence(F.least(F.greatest(F.col("at") - k, F.lit(0)), last), last)).alias("from"))
    probe = probe.select("q", "n", "piece", F.substring("q", F.col("from") + 1, F.col("size")).alias("part")).distinct()
    met = probe.join(index, ["n", "piece", "part"]).select("q", "s").distinct()
    return met.withColumn("distance", F.levenshtein("q", "s", k)).where("distance >= 0")


def has_neighbour(strings: DataFrame, k: int) -> DataFrame:
    near = _both_ways(threshold_pairs(strings, k))
    return strings.join(near, ["scope", "s"], "left_semi")


def isolated(strings: DataFrame, k: int) -> DataFrame:
    near = _both_ways(threshold_pairs(strings, k))
    return strings.join(near, ["scope", "s"], "left_anti")


def histogram(pairs: DataFrame, *keys: str) -> DataFrame:
    return pairs.groupBy(*keys, "distance").agg(F.count(F.lit(1)).cast("bigint").alias("n"))


def summary(pairs: DataFrame) -> DataFrame:
    d = F.col("distance")
    return pairs.groupBy("scope").agg(F.min(d).alias("least"), F.avg(d).alias("mean"), F.max(d).alias("greatest"), F.expr("percentile(distance, 0.5)").alias("median"), F.count(F.lit(1)).cast("bigint").alias("pairs"))


#: Longest and shortest strings whose distances give the first bound of ``extremes``.
ENDS = 64


def extremes(strings: DataFrame) -> DataFrame:
    """(scope, least, greatest, pairs) of all pairs of the distinct ``strings`` of one scope, exact without forming all.

    No distance exceeds the longer length, so beyond the greatest distance of a few long and short
    strings only pairs with a longer string can lie; these all are compared. Distinct
    strings are at least 1 apart, so all pairs are needed for the least only where no two are.
    """
    known = strings.select("scope", "s")
    ends = [known.orderBy(*order, "s").limit(ENDS) for order in ((F.desc(F.length("s")),), (F.length("s"),))]
    greatest = F.max(F.levenshtein("s", "t"))
    bound = ends[0].crossJoin(ends[1].select(F.col("s").alias("t"))).where("s <> t").agg(greatest).first()[0]
    if bound is None:
        return known.limit(0).select("scope", F.lit(0).alias("least"), F.lit(0).alias("greatest"), F.lit(0).cast("bigint").alias("pairs"))
    beyond = P.between(known.where(F.length("s") > bound), known).agg(F.greatest(greatest, F.lit(bound)).alias("greatest"))
    if one_apart(known, 1).head(1):
        least = known.sparkSession.range(1).select(F.lit(1).alias("least"))
    else:
        least = tiling.histogram(known).agg(F.min("distance").alias("least"))
    counted = known.groupBy("scope").agg(F.expr("count(1) * (count(1) - 1) div 2").cast("bigint").alias("pairs"))
    return counted.crossJoin(beyond).crossJoin(least).select("scope", "least", "greatest", "pairs")


def medoid(pairs: DataFrame, p: int = 1) -> DataFrame:
    """Of the strings that share a leading part, the one with the least total distance to the others."""
    within = _both_ways(pairs).where(F.substring("s", 1, p) == F.substring("t", 1, p))
    total = within.groupBy("scope", "s").agg(F.sum("distance").cast("bigint").alias("total"))
    best = total.groupBy("scope", F.substring("s", 1, p).alias("prefix")).agg(F.min(F.struct("total", "s")).alias("b"))
    return best.select("scope", "prefix", F.col("b.s").alias("s"), F.col("b.total").alias("total"))


def top_pairs(pairs: DataFrame, k: int, closest: bool = True) -> DataFrame:
    return pairs.orderBy(F.col("distance") if closest else F.desc("distance"), "s", "t").limit(k)


def page(pairs: DataFrame, offset: int, size: int) -> DataFrame:
    return pairs.orderBy("distance", "s", "t").offset(offset).limit(size)


def top_patterns(patterns: DataFrame, k: int) -> DataFrame:
    return patterns.orderBy(F.desc("weight"), F.desc(F.length("pattern")), "pattern").limit(k)


def pattern_dictionary(patterns: DataFrame, max_distance: int, min_weight: int = 1) -> DataFrame:
    """Frequent patterns that no better one is close to.

    ``patterns`` is (pattern, weight). A pattern goes if another within ``max_distance`` edits, or one
    that contains it, weighs at least as much and is longer, or equal in both and earlier.
    """
    kept = patterns.where(F.col("weight") >= min_weight)
    strings = kept.select(F.lit(0).cast("bigint").alias("scope"), F.col("pattern").alias("s"))
    near = _both_ways(threshold_pairs(strings, max_distance)).select(F.col("s").alias("pattern"), F.col("t").alias("better"))
    parts = kept.select(F.col("pattern").alias("better"), F.explode(F.sequence(F.lit(1), F.length("pattern"))).alias("k"))
    parts = parts.select("better", F.explode(F.transform(F.sequence(F.lit(1), F.length("better") - F.col("k") + 1), lambda i: F.substring(F.col("better"), i, F.col("k")))).alias("pattern")).where("better <> pattern").distinct()
    rivals = near.unionByName(parts.select("pattern", "better")).distinct()
    other = kept.select(F.col("pattern").alias("better"), F.col("weight").alias("other"))
    rank = lambda w, p: F.struct(w, F.length(p), p)
    beaten = rivals.join(kept, "pattern").join(other, "better").where(
        (F.col("other") >= F.col("weight")) & (rank(F.col("other"), F.col("better")) > rank(F.col("weight"), F.col("pattern")))
    )
    return kept.join(beaten, "pattern", "left_anti")
