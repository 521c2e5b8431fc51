"""The methods: all pairs of strings with their distance."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairdist import schemas
from pairdist.functions.kernels import Memo
from pairdist.operators import lanes, pairs as P, tiling

#: Cells after which a group's memo starts anew: about 2 GB of Python objects.
MAX_MEMO_CELLS = 20_000_000


def native_pairs(strings: DataFrame, blocks: int = P.BLOCKS) -> DataFrame:
    """Every pair computed alone by the engine's own function: nothing is shared, nothing leaves the JVM."""
    return P.all_pairs(strings, blocks).withColumn("distance", F.levenshtein("s", "t"))


def native_histogram(strings: DataFrame) -> DataFrame:
    """(scope, distance, n) of ``native_pairs`` without its rows: every pair alone and in the JVM, several in one whole number."""
    return lanes.histogram(strings)


def run_groups(keys: Sequence[str], fresh: bool = False, stats: bool = False, max_cells: int | None = MAX_MEMO_CELLS):
    """An Arrow function over batches in which rows with equal ``keys`` are adjacent.

    A memo lives as long as its key, across batches; with ``fresh`` as long as its pair.
    Yields the rows with their distance, or with ``stats`` the keys with their counters.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo, key, done = Memo(max_cells), None, {k: 0 for k in ("pairs", "calls", "hits", "base", "misses")}
        closed: list[tuple] = []
        kinds: list[pa.DataType] = []

        def close() -> None:
            if key is not None:
                closed.append((*key, *((n + memo.counters()[c]) for c, n in done.items())))

        for batch in batches:
            kinds = [batch.schema.field(k).type for k in keys] + [pa.int64()] * len(done)
            ids = list(zip(*[batch.column(k).to_pylist() for k in keys], strict=True)) if keys else [()] * len(batch)
            out = []
            for k, s, t in zip(ids, batch.column("s").to_pylist(), batch.column("t").to_pylist(), strict=True):
                if k != key:
                    close()
                    memo, key, done = Memo(max_cells), k, dict.fromkeys(done, 0)
                elif fresh:
                    done = {c: n + memo.counters()[c] for c, n in done.items()}
                    memo = Memo(max_cells)
                out.append(memo.distance(s, t))
            if not stats:
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.int32())], [*batch.schema.names, "distance"])
        close()
        if stats and closed:
            columns = [pa.array(c, kind) for c, kind in zip(zip(*closed, strict=True), kinds, strict=True)]
            yield pa.RecordBatch.from_arrays(columns, [*keys, *done])

    return run


def _grouped(rows: DataFrame, keys: list[str], reducers: int | None, fresh: bool, stats: bool, max_cells: int | None) -> DataFrame:
    dealt = rows.repartition(reducers, *keys) if reducers else rows.repartition(*keys)
    near = dealt.sortWithinPartitions(*keys, "s", "t")
    kinds = {f.name: f.dataType.simpleString() for f in rows.schema.fields}
    if stats:
        schema = ", ".join(f"{k} {kinds[k]}" for k in keys) + ", " + schemas.COUNTERS
    else:
        schema = ", ".join(f"{k} {v}" for k, v in kinds.items()) + ", distance int"
    return near.mapInArrow(run_groups(keys, fresh, stats, max_cells), schema)


def sequential_pairs(strings: DataFrame, orientation: str = "canonical", tasks: int = 1, stats: bool = False) -> DataFrame:
    """One machine's way: one task, and a new memo for every pair."""
    rows = P.all_pairs(strings, orientation=orientation).coalesce(tasks)
    schema = schemas.COUNTERS if stats else schemas.RESULT
    return rows.mapInArrow(run_groups([], fresh=True, stats=stats), schema)


def round_robin_pairs(strings: DataFrame, num_reducers: int, num_mappers: int | None = None, stats: bool = False, max_cells: int | None = MAX_MEMO_CELLS) -> DataFrame:
    """The k-th pair goes to group k mod ``num_reducers``; a group shares one memo."""
    rows = P.indexed_pairs(strings.repartition(num_mappers) if num_mappers else strings)
    max_cells = None if stats else max_cells  # the counters are those of the method, whatever it takes
    rows = rows.withColumn("group_id", F.pmod("pair_index", F.lit(num_reducers)).cast("int"))
    return _grouped(rows, ["scope", "group_id"], num_reducers, False, stats, max_cells)


def prefix_pairs(
    strings: DataFrame, prefix_length: int = 1, num_reducers: int | None = None, num_mappers: int | None = None, orientation: str = "canonical", stats: bool = False, max_cells: int | None = MAX_MEMO_CELLS
) -> DataFrame:
    """Pairs that agree on both leading parts form a group; a group shares one memo.

    ``num_reducers`` tasks take the groups; several small groups pass through one call.
    """
    rows = P.all_pairs(strings.repartition(num_mappers) if num_mappers else strings, orientation=orientation)
    rows = rows.select("*", *P.prefix_key(prefix_length))
    return _grouped(rows, ["scope", "s_prefix", "t_prefix"], num_reducers, False, stats, None if stats else max_cells)


def prefix_histogram(strings: DataFrame, prefix_length: int = 1) -> DataFrame:
    """(scope, distance, n) of ``prefix_pairs`` without its rows: strings are moved, not pairs.

    A scope's groups lie side by side in one task, or in tiles where it has more strings than a
    block. What a group shares is the trie of its leading part: a slice of the work holds whole
    groups, unless one is larger, and goes through the trie once.
    """
    return tiling.histogram(strings, prefix_length)


def placed(strings: DataFrame, blocks: DataFrame) -> DataFrame:
    """(block, p, scope, s): every string with its block."""
    lengths = F.broadcast(blocks.select("p").distinct())  # at most as many rows as the longest string has symbols
    return strings.select("scope", "s").join(lengths).withColumn("block", F.substring("s", F.lit(1), F.col("p"))).join(blocks.select("block", "p"), ["block", "p"])


def adaptive_pairs(strings: DataFrame, blocks: DataFrame, num_reducers: int | None = None, stats: bool = False, max_cells: int | None = MAX_MEMO_CELLS) -> DataFrame:
    """The prefix method with groups of balanced size.

    ``blocks`` (block, p, n) are leading parts as long as it takes for few strings to share
    one (``planner.prefix_blocks``). A group is a pair of blocks, so it holds at most the
    square of a block's strings, however long the parts are that all strings share.
    """
    known = placed(strings, blocks)
    own = known.select("scope", "s", F.col("block").alias("s_block"))
    other = known.select("scope", F.col("s").alias("t"), F.col("block").alias("t_block"))
    rows = P.all_pairs(strings).join(own, ["scope", "s"]).join(other, ["scope", "t"]).select("scope", "s", "t", "s_block", "t_block")
    return _grouped(rows, ["scope", "s_block", "t_block"], num_reducers, False, stats, None if stats else max_cells)


def adaptive_histogram(strings: DataFrame, blocks: DataFrame) -> DataFrame:
    """(scope, distance, n) of ``adaptive_pairs`` without its rows: whole blocks are dealt to tiles, which hold their groups."""
    return tiling.histogram(placed(strings, blocks), key=F.col("block"))


def soundex_pairs(strings: DataFrame, num_reducers: int | None = None) -> DataFrame:
    """The prefix method's grouping with another key, the sound of a string: an ablation, for equal results with less reuse."""
    rows = P.all_pairs(strings).select("*", F.soundex("s").alias("s_sound"), F.soundex("t").alias("t_sound"))
    return _grouped(rows, ["scope", "s_sound", "t_sound"], num_reducers, False, False, MAX_MEMO_CELLS)


def reference_pairs(strings: Sequence[str]) -> list[tuple[str, str, int]]:
    """The sequential method in one local loop, for small sets."""
    known = sorted(set(strings))
    return [(s, t, Memo().distance(s, t)) for i, s in enumerate(known) for t in known[i + 1 :]]
