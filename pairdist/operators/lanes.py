"""Histograms of all pairs inside the JVM: several strings side by side in one whole number.

Strings of a-z with equal length are packed into 62 bits, each with one bit in front of
its symbols (the empty prefix). A string of at most ``SHORT`` symbols runs over a pack as a fixed
chain of projections, one for each symbol, of bitwise operations in generated code: the
table's column as two bit vectors, the places where the distance rises and falls by one.
What does not fit is left to the engine's own function.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Symbols of a string that runs, five bits each in one whole number with its length above them.
SHORT = 12
#: Bits of a pack: the sum of two packs is no overflow.
BITS = 62
#: Symbols of a string that fits into a pack: no distance exceeds it, so 16 counters of four bits hold a pack's distances.
WIDEST = 15
#: Row of a symbol before the begin of a shorter string: it changes nothing.
PAD = 26
#: Strings whose distances to a pack are summed in counters of 16 bits: ``ROWS`` * ``MOST`` is under 2^15.
ROWS = 2048
#: Strings of a pack.
MOST = 12


def _any(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a.bitwiseOR(b), parts)


def _code(s: str) -> Column:
    """Symbols of a short string, aligned at the end of the chain, and its length."""
    padded = F.lpad(s, SHORT, chr(ord("a") + PAD))
    symbols = [F.shiftleft((F.ascii(F.substring(padded, k + 1, 1)) - ord("a")).cast("long"), 5 * k) for k in range(SHORT)]
    return _any([*symbols, F.shiftleft(F.length(s).cast("long"), 5 * SHORT)])


def _by_length(fitting: DataFrame) -> DataFrame:
    """(scope, lists): of each scope its lengths in order, with the strings, their codes and the number of shorter strings."""
    code = F.when(F.col("size") <= SHORT, _code("s")).otherwise(F.lit(0).cast("long"))
    lists = fitting.select("scope", "size", F.struct("s", code.alias("code")).alias("one")).groupBy("scope", "size").agg(F.collect_list("one").alias("ones"))
    each = lists.groupBy("scope").agg(F.sort_array(F.collect_list(F.struct("size", "ones"))).alias("lists"))
    shorter = "aggregate(slice(lists, 1, i), 0, (n, y) -> n + size(y.ones))"
    return each.select("scope", F.expr(f"transform(lists, (x, i) -> named_struct('size', x.size, 'ones', x.ones, 'shorter', {shorter}))").alias("lists"))


def _packs(by_length: DataFrame) -> DataFrame:
    """(scope, size, begin, filled, places): packs of strings, and for each symbol its places in them."""
    each = by_length.select("scope", F.explode("lists").alias("x")).select("scope", "x.size", "x.shorter", F.posexplode("x.ones.s").alias("at", "s"))
    fits = F.expr(f"least({MOST}, {BITS} div (size + 1))").cast("int")
    each = each.select("scope", "size", (F.col("at") - F.col("at") % fits + F.col("shorter")).alias("begin"), (F.col("at") % fits).alias("lane"), "s")
    symbols = each.select("scope", "size", "begin", "lane", F.posexplode(F.split("s", "")).alias("k", "symbol"))
    place = F.expr("shiftleft(1L, lane * (size + 1) + 1 + k)")
    rows = symbols.select("scope", "size", "begin", "lane", (F.ascii("symbol") - ord("a")).alias("row"), place.alias("place"))
    none = F.lit(0).cast("long")
    of = [F.bit_or(F.when(F.col("row") == c, F.col("place")).otherwise(none)).alias(f"c{c}") for c in range(PAD)]
    found = rows.groupBy("scope", "size", "begin").agg((F.max("lane") + 1).alias("filled"), *of)
    fronts = F.expr("aggregate(sequence(0, filled - 1), 0L, (x, lane) -> x | shiftleft(1L, lane * (size + 1)))")
    return found.select("scope", "size", "begin", "filled", F.array(*[F.coalesce(f"c{c}", none) for c in range(PAD)], fronts).alias("places"))


def _run(met: DataFrame) -> DataFrame:
    """``met`` (code, places) with ``up`` and ``down``: the last column of each table of the pack."""
    kept = [c for c in met.columns if c != "places"]
    c = F.col
    rows = met.select(*kept, "places", c("symbols").alias("up"), F.lit(0).cast("long").alias("down"))
    for k in range(SHORT):
        row = F.shiftright("code", 5 * k).bitwiseAND(F.lit(31)).cast("int")
        e = F.coalesce(c("places")[row], F.lit(0).cast("long"))
        v = e.bitwiseOR(c("down"))
        x = (e.bitwiseAND(c("up")) + c("up")).bitwiseXOR(c("up")).bitwiseAND(c("symbols")).bitwiseOR(e)
        h = F.shiftleft(c("down").bitwiseOR(F.bitwise_not(x.bitwiseOR(c("up")))), 1)
        n = F.shiftleft(c("up").bitwiseAND(x), 1)
        up = n.bitwiseOR(F.bitwise_not(v.bitwiseOR(h))).bitwiseAND(c("symbols"))
        rows = rows.select(*kept, "places", up.alias("up"), h.bitwiseAND(v).bitwiseAND(c("symbols")).alias("down"))
    return rows


def _packed(fitting: DataFrame) -> DataFrame:
    """(scope, distance, n) of the pairs of strings of at most ``WIDEST`` symbols a-z of which one has at most ``SHORT``."""
    by_length = _by_length(fitting)
    codes = by_length.select("scope", F.expr(f"flatten(transform(filter(lists, x -> x.size <= {SHORT}), x -> x.ones.code))").alias("codes"))
    met = _packs(by_length).join(codes.hint("merge"), "scope")
    # Shorter strings, those of earlier packs of the same length, and those of the pack itself.
    before = met.select("scope", "size", "begin", "filled", "places", F.posexplode(F.expr("slice(codes, 1, begin + filled)")).alias("at", "code"))
    # Nothing below is null; said to the engine, it keeps the chain's generated method under the 8,000 bytes that the JVM compiles.
    sure = {"size": "size", "filled": "filled", "first": "greatest(0, at - begin + 1)", "part": f"at div {ROWS}", "symbols": "shiftleft(1L, filled * (size + 1)) - 1 - places[26]", "code": "code"}
    run = _run(before.select("scope", "begin", "places", *[F.coalesce(F.expr(e).cast(kind), F.lit(0).cast(kind)).alias(name) for name, e in sure.items() for kind in ["long" if name in ("symbols", "code") else "int"]]))
    rows = run.select("scope", "begin", "part", "first", "filled", "up", "down", (F.col("size") + 1).alias("width"), F.expr("shiftleft(1L, size + 1) - 1").alias("ones"), F.shiftrightunsigned("code", 5 * SHORT).cast("int").alias("length"))
    lane = lambda k: f"if({k} >= first and {k} < filled, shiftleft(1L, 4 * (length + bit_count(shiftright(up, {k} * width) & ones) - bit_count(shiftright(down, {k} * width) & ones))), 0L)"
    # Inside the aggregate, which is a generated method of its own: with the chain it would be one too large to be compiled well.
    counts = F.expr(" + ".join(lane(k) for k in range(MOST)))
    # Four counters of 16 bits in each of four sums, for a pack and at most ``ROWS`` strings that run over it; then sixteen sums.
    four = [F.sum(F.shiftrightunsigned(counts, 4 * k).bitwiseAND(F.lit(0x000F000F000F000F))).alias(f"q{k}") for k in range(4)]
    quarters = rows.groupBy("scope", "begin", "part").agg(*four)
    sums = quarters.groupBy("scope").agg(*[F.sum(F.shiftrightunsigned(f"q{d % 4}", d // 4 * 16).bitwiseAND(F.lit(0xFFFF).cast("long"))).alias(f"n{d}") for d in range(WIDEST + 1)])
    each = sums.select("scope", F.posexplode(F.array(*[f"n{d}" for d in range(WIDEST + 1)])).alias("distance", "n"))
    return each.where("n > 0")


def _alone(a: DataFrame, b: DataFrame, apart: str = "true") -> DataFrame:
    """(scope, distance, n) of single pairs."""
    met = a.join(b.select("scope", F.col("s").alias("t")), "scope").where(apart)
    return met.select("scope", F.levenshtein("s", "t").alias("distance")).groupBy("scope", "distance").agg(F.count(F.lit(1)).alias("n"))


def histogram(strings: DataFrame) -> DataFrame:
    """(scope, distance, n) of all pairs of distinct ``strings`` of every scope. A scope is one task's, so it is for many scopes."""
    tasks = int(strings.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    known = strings.where("scope is not null and s is not null").select("scope", "s").repartition(tasks, "scope")
    known = known.withColumns({"size": F.length("s"), "fits": F.col("s").rlike(f"^[a-z]{{1,{WIDEST}}}\\z")})
    fitting, others, wide = known.where("fits"), known.where("not fits"), known.where(f"fits and size > {SHORT}")
    found = [_packed(fitting.select("scope", "s", "size")), _alone(wide, wide, "s < t"), _alone(others, others, "s < t"), _alone(others, fitting)]
    return reduce(DataFrame.unionByName, found).groupBy("scope", "distance").agg(F.sum("n").cast("bigint").alias("n"))
