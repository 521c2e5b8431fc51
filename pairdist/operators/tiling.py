"""All pairs by tiles of sorted blocks, each filled by one kernel call.

Strings, not pairs, are shuffled: a string goes to the tiles of its block, G of them. The
blocks are ranges between split points taken from a bounded sample of the strings; the
split points decide only the balance, never the result.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairdist.functions.kernels import Trie, block_histogram, trie_block

#: Strings of a block: with words a tile then has some 10^8 cells.
BLOCK_STRINGS = 4096
#: Sampled strings for each block.
SAMPLED = 64


def split_points(strings: DataFrame, blocks: int) -> list[str]:
    """At most ``blocks`` - 1 ascending strings, from a sample of at most ``blocks`` * SAMPLED by hash."""
    if blocks <= 1:
        return []
    rows = strings.select("s").distinct().orderBy(F.xxhash64("s"), "s").limit(blocks * SAMPLED).collect()
    known = sorted(r["s"] for r in rows)
    return sorted({known[len(known) * k // blocks] for k in range(1, blocks)} if known else set())


def assign_tiles(strings: DataFrame, splits: list[str]) -> DataFrame:
    """(scope, i, j, block, s): every string once for each tile (i <= j) of its block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            block = np.array([bisect.bisect_right(splits, s) for s in batch.column("s").to_pylist()], np.int32)
            yield pa.RecordBatch.from_arrays([batch.column("scope"), batch.column("s"), pa.array(block)], ["scope", "s", "block"])

    placed = strings.select("scope", "s").mapInArrow(run, "scope bigint, s string, block int")
    other = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(len(splits)))))
    return other.select("scope", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "s")


def _tile(key_batches: Iterator[pa.RecordBatch], sink: str, k: int) -> Iterator[pa.RecordBatch]:
    held: dict[str, list] = {}
    current: tuple | None = None

    def close() -> Iterator[pa.RecordBatch]:
        scope, i, j = current
        left = [s for b, s in held["rows"] if b == i]
        right = [s for b, s in held["rows"] if b == j]
        if not left or not right:
            return
        distance = trie_block(Trie(left), Trie(right))
        if i == j:
            keep = np.array(left, object)[:, None] < np.array(right, object)[None, :]
        else:
            keep = np.ones(distance.shape, bool)
        if sink == "histogram":
            n = np.bincount(distance[keep].ravel())
            some = np.flatnonzero(n)
            yield pa.RecordBatch.from_pydict({"scope": [scope] * len(some), "distance": pa.array(some, pa.int32()), "n": pa.array(n[some], pa.int64())})
            return
        if sink == "threshold":
            keep &= distance <= k
        a, b = np.nonzero(keep)
        for p in range(0, len(a), 65_536):
            x, y = a[p : p + 65_536], b[p : p + 65_536]
            yield pa.RecordBatch.from_pydict(
                {"scope": [scope] * len(x), "s": [left[q] for q in x], "t": [right[q] for q in y], "distance": pa.array(distance[x, y].astype(np.int32))}
            )

    for batch in key_batches:
        for row in zip(*[batch.column(c).to_pylist() for c in ("scope", "i", "j", "block", "s")], strict=True):
            if row[:3] != current:
                if current is not None:
                    yield from close()
                current, held = row[:3], {"rows": []}
            held["rows"].append(row[3:])
    if current is not None:
        yield from close()


def tiled_pairs(strings: DataFrame, blocks: int | None = None, sink: str = "rows", k: int = 0) -> DataFrame:
    """All pairs (``rows``), their counts by distance (``histogram``), or those within ``k`` (``threshold``)."""
    if sink not in ("rows", "histogram", "threshold"):
        raise ValueError(f"no such sink: {sink}")
    blocks = blocks or max(1, -(-strings.count() // BLOCK_STRINGS))
    tiles = assign_tiles(strings, split_points(strings, blocks))
    near = tiles.repartition("scope", "i", "j").sortWithinPartitions("scope", "i", "j", "block", "s")
    schema = "scope bigint, distance int, n bigint" if sink == "histogram" else "scope bigint, s string, t string, distance int"
    out = near.mapInArrow(lambda batches: _tile(batches, sink, k), schema)
    return out.groupBy("scope", "distance").agg(F.sum("n").cast("bigint").alias("n")) if sink == "histogram" else out


def spread(strings: DataFrame, key: Column | None = None, block: int = BLOCK_STRINGS) -> DataFrame:
    """(scope, i, j, block, s): a scope of at most ``block`` strings is one tile, a larger one as many blocks as it takes.

    Blocks are dealt by a hash of ``key``, the string itself unless given, so that strings with
    equal keys keep together. Only the numbers of scopes above ``block`` are broadcast.
    """
    known = strings.where("scope is not null")
    large = known.groupBy("scope").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > block)
    placed = known.join(F.broadcast(large.select("scope", F.ceil(F.col("n") / block).cast("int").alias("blocks"))), "scope", "left")
    blocks = F.coalesce("blocks", F.lit(1))
    own = F.pmod(F.xxhash64(F.col("s") if key is None else key), blocks).cast("int")
    each = placed.select("scope", "s", own.alias("block"), F.explode(F.sequence(F.lit(0), blocks - 1)).alias("other"))
    return each.select("scope", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "s")


def adjacent(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...], column: str = "s") -> Iterator[tuple[tuple, list[str]]]:
    """Runs of rows with equal ``keys``, across batches, with their strings."""
    current, held = None, []
    for batch in batches:
        if not len(batch):
            continue
        values = [batch.column(k).to_numpy() for k in keys]
        changes = np.flatnonzero(np.any([v[1:] != v[:-1] for v in values], axis=0)) + 1
        strings = batch.column(column).to_pylist()
        for begin, end in zip([0, *changes.tolist()], [*changes.tolist(), len(strings)], strict=True):
            key = tuple(v[begin].item() for v in values)
            if key != current:
                if current is not None:
                    yield current, held
                current, held = key, []
            held += strings[begin:end]
    if current is not None:
        yield current, held


def tiles(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[str], list[str] | None]]:
    """(scope, left, right) of every tile of ``spread`` rows in order; no right side on the diagonal."""
    waiting = None
    for (scope, i, j, block), strings in adjacent(batches, ("scope", "i", "j", "block")):
        if i == j:
            yield scope, strings, None
        elif block == i:
            waiting = (scope, i, j), strings
        elif waiting and waiting[0] == (scope, i, j):
            yield scope, waiting[1], strings
            waiting = None


def in_tiles(tiled: DataFrame) -> DataFrame:
    """Tiles side by side. A stated number of tasks, since few bytes of strings are much work and would be merged into one task."""
    tasks = int(tiled.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return tiled.repartition(tasks, "scope", "i", "j").sortWithinPartitions("scope", "i", "j", "block", "s")


def histogram(strings: DataFrame, lead: int = 0, key: Column | None = None, block: int = BLOCK_STRINGS) -> DataFrame:
    """(scope, distance, n) of all pairs of every scope: strings are moved once for each tile, pairs never.

    A tile is filled along the trie of one side, in slices that end where the leading ``lead`` symbols change.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        for scope, left, right in tiles(batches):
            found = block_histogram(left, right, lead)
            out += [(scope, int(d), int(found[d])) for d in np.flatnonzero(found)]
            if len(out) >= 10_000:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)
                out = []
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)

    kinds, names = (pa.int64(), pa.int32(), pa.int64()), ["scope", "distance", "n"]
    return in_tiles(spread(strings, key, block)).mapInArrow(run, "scope bigint, distance int, n bigint").groupBy("scope", "distance").agg(F.sum("n").cast("bigint").alias("n"))
