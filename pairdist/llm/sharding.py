"""Sharding by a hierarchical weighted hash tree, in DataFrame functions only.

A tree has regions, racks and shards, each with a weight (a node's is the sum of
its shards'). A key descends the levels; at each it goes to the child with the
least ``-ln(u) / weight``, u being a hash of the key and of the child's own label.
Draws of siblings are independent, so a changed weight moves keys only into or out
of that child's subtree. A shard beyond the base layout opens a region of its own,
so that growing by one shard moves keys into the new shard and nowhere else.

Null ids hash as a value of their own; null texts have no bytes; repeated rows are
each placed and get slots of their own; an empty table gives an empty result.
Columns besides ``doc_id`` and ``text`` are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Groups of rows of a shard that are numbered apart, so that no task numbers a whole shard.
SLOT_BUCKETS = 512

Tree = Sequence[Sequence[Sequence[float]]]


def layout(shards: int, regions: int = 2, racks: int = 3, per_rack: int = 4) -> list[list[list[float]]]:
    """Equal weights: the base tree first, then one region for each further shard."""
    tree: list[list[list[float]]] = []
    base = regions * racks * per_rack
    for s in range(shards):
        if s >= base or s % (racks * per_rack) == 0:
            tree.append([])
        if s >= base or s % per_rack == 0:
            tree[-1].append([])
        tree[-1][-1].append(1.0)
    return tree


def _pick(df: DataFrame, key: list[Column], level: str, path: list[Column], weights: Column, out: str) -> DataFrame:
    """``df`` with the number of the child that has the least draw; children without a weight get none."""

    def draw(weight: Column, child: Column) -> Column:
        h = F.xxhash64(*key, F.lit(level), *path, child)
        u = (F.shiftrightunsigned(h, 11).cast("double") + F.lit(0.5)) * F.lit(2.0**-53)
        return F.when(weight > 0, -F.log(u) / weight)

    draws = f"{out}_draws"
    df = df.withColumn(draws, F.transform(weights, draw))
    return df.withColumn(out, (F.array_position(draws, F.array_min(draws)) - 1).cast("int")).drop(draws)


def _table(rows: list) -> Column:
    return F.array(*[_table(x) if isinstance(x, list) else F.lit(x) for x in rows])


def place(df: DataFrame, key: Sequence[Column], tree: Tree, out: str) -> DataFrame:
    """``df`` with the shard number of each key; shards are numbered in the order of the tree.

    One draw for each child of the three nodes on the way down, so the cost of a row
    follows the fan-outs, not the number of shards.
    """
    key, leaves = list(key), [[list(map(float, rack)) for rack in region] for region in tree]
    racks = [[float(sum(rack)) for rack in region] for region in leaves]
    regions = [float(sum(region)) for region in racks]
    if not sum(regions) > 0:
        raise ValueError("no shard has a weight")
    first, numbers = 0, []
    for region in leaves:
        numbers.append([])
        for rack in region:
            numbers[-1].append(first)
            first += len(rack)
    r, k, s = f"_region_{out}", f"_rack_{out}", f"_shard_{out}"
    df = _pick(df, key, "region", [], _table(regions), r)
    df = _pick(df, key, "rack", [F.col(r)], F.get(_table(racks), F.col(r)), k)
    df = _pick(df, key, "shard", [F.col(r), F.col(k)], F.get(F.get(_table(leaves), F.col(r)), F.col(k)), s)
    return df.withColumn(out, (F.get(F.get(_table(numbers), F.col(r)), F.col(k)) + F.col(s)).cast("int")).drop(r, k, s)


def numbered(df: DataFrame, group: str, order: Sequence[str], out: str, buckets: int = SLOT_BUCKETS) -> DataFrame:
    """Gapless numbers from 0 within a group that may hold any share of the rows.

    Rows are spread over buckets by hash, numbered within (group, bucket), and shifted
    by the counts of the buckets before. The table of counts has at most groups times
    buckets rows; groups must be few.
    """
    spread = df.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(buckets)).cast("int"))
    counts = spread.groupBy(group, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    shift = counts.select(group, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    within = Window.partitionBy(group, "_bucket").orderBy(*order)
    return (
        spread.withColumn("_row", F.row_number().over(within) - 1)
        .join(F.broadcast(shift), [group, "_bucket"])
        .withColumn(out, F.col("_shift") + F.col("_row"))
        .drop("_bucket", "_row", "_shift")
    )


def shard(docs: DataFrame, shards: int = 24) -> DataFrame:
    """Shard, slot and, with one more shard, the shard of every row."""
    text = F.coalesce(F.col("text"), F.lit(""))
    key = [F.col("doc_id")]
    sized = docs.select(
        "doc_id",
        (F.octet_length(text) + F.lit(8)).cast("long").alias("size"),
        F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"),
        F.lit("key").alias("law"),
    )
    placed = place(place(sized, key, layout(shards), "shard"), key, layout(shards + 1), "grown_shard")
    out = numbered(placed, "shard", ["doc_id", "text_crc32", "size"], "slot")
    return out.select("doc_id", "size", "text_crc32", "law", "shard", F.col("slot").cast("long").alias("slot"), "grown_shard")
