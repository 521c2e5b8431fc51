"""Exact removal of repeated byte strings, by longest-previous-factor arrays.

A byte goes if a string of ``LENGTH`` bytes that covers it also starts elsewhere
(``keep="none"``), or starts earlier in the corpus (``keep="first"``: later copies go,
the first stays). Matches never cross texts.

The suffixes that matter are found without sorting the corpus. Among the ``ANCHOR``-byte
strings of every window of LENGTH bytes the one with the least hash is its anchor, so
equal windows have equal anchors at equal places, and about one byte in eighty is an
anchor. Anchors that stand once in the corpus are dropped. Equal contexts (the bytes
within LENGTH - ANCHOR of the anchor) are all repeated and are counted, not moved. For
each further anchor one copy of every distinct context meets the others in a task.
There the contexts are aligned at their anchors, so equal windows stand at the same
column, and the suffix order of every column, with its array of common prefixes, follows
from that of the column behind it. The longest-previous-factor array is read from both: the
longest earlier match of a suffix is with the previous or the next one in suffix order that
has a smaller position. The longest later match is found in the same way.

Anchors with more than ``CONTEXTS`` distinct contexts are cut into blocks, and each pair
of blocks meets in a task of its own.

Null and empty texts have no bytes. A null id comes before all others. Rows that repeat
both id and text are copies of each other; with ``keep="first"`` they are one row. An
empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairdist.llm import textcore as tc
from pairdist.llm.near_dup import grouped
from pairdist.llm.sized import join_counted
from pairdist.session import materialise

LENGTH, ANCHOR = 200, 40
SIDE = LENGTH - ANCHOR
#: Distinct contexts of an anchor that meet in one task.
CONTEXTS = 32_768
#: Contexts that are put in order together; a larger group of one anchor is still whole.
BATCH = 4_096

KEY = ["id", "mark"]
#: Two 64-bit hashes together stand for a context.
BOTH = ["anchor", "context"]


def anchors_of(t: tc.Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Positions of the anchors of a slice, their hashes, and prefix sums of the slice."""
    prefix = tc.sums(t.data)
    m = len(t.data) - ANCHOR + 1
    w = LENGTH - ANCHOR + 1
    none = np.zeros(0, np.int64)
    if m < w:
        return none, none.astype(np.uint64), prefix
    grams = (prefix[ANCHOR:] - prefix[:m]) * tc._power("down", m)
    grams *= tc.U64(0x9E3779B97F4A7C15)
    grams ^= grams >> tc.U64(29)
    grams *= tc.U64(0xBF58476D1CE4E5B9)
    key = (grams & tc.U64(0xFFFFFFFF00000000)) | np.arange(m, dtype=np.uint64)
    blocks = -(-m // w)
    padded = np.full(blocks * w, np.iinfo(np.uint64).max, np.uint64)
    padded[:m] = key
    padded = padded.reshape(blocks, w)
    ahead = np.minimum.accumulate(padded, 1).reshape(-1)
    behind = np.minimum.accumulate(padded[:, ::-1], 1)[:, ::-1].reshape(-1)
    n = m - w + 1
    least = np.minimum(behind[:n], ahead[w - 1 : w - 1 + n])
    within = np.zeros(n, bool)
    for a, b in zip(t.offsets[:-1].tolist(), t.offsets[1:].tolist(), strict=True):
        if b - a >= LENGTH:
            within[a : b - LENGTH + 1] = True
    at = (least[within] & tc.U64(0xFFFFFFFF)).astype(np.int64)
    if len(at):
        at = at[np.append(True, at[1:] != at[:-1])]
    return at, tc.span_hash(prefix, at, at + ANCHOR), prefix


def _anchor_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for t in tc.slices(batch.column("text")):
            at, anchor, prefix = anchors_of(t)
            text = tc.owner(t, at)
            begin, end = t.offsets[text], t.offsets[text + 1]
            left, right = np.minimum(SIDE, at - begin), np.minimum(SIDE, end - at - ANCHOR)
            context = tc.mix(tc.span_hash(prefix, at - left, at + ANCHOR + right) ^ tc.mix(left.astype(np.uint64), 3))
            take = pa.array(text + t.first)
            columns = [batch.column("id").take(take), batch.column("mark").take(take), *map(pa.array, ((at - begin).astype(np.int32), left.astype(np.int32), right.astype(np.int32), anchor.view(np.int64), context.view(np.int64)))]
            yield pa.RecordBatch.from_arrays(columns, ["id", "mark", "pos", "left", "right", "anchor", "context"])


def _context_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The bytes of the contexts that a text stands for."""
    for batch in batches:
        column = batch.column("text").cast(pa.large_string())
        _, ends, data = column.buffers()
        begin = np.frombuffer(ends, np.int64)[column.offset : column.offset + len(column)]
        data = np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8)
        wanted = batch.column("wanted")
        text = np.repeat(np.arange(len(batch)), np.asarray(wanted.value_lengths()))
        wanted = wanted.flatten()
        for a in range(0, len(wanted), 4096):
            part, own = wanted.slice(a, 4096), text[a : a + 4096]
            fields = dict(zip(("anchor", "context", "blocks", "pos", "left", "right"), part.flatten(), strict=True))
            left, right = np.asarray(fields["left"]), np.asarray(fields["right"])
            size = (left + right + ANCHOR).astype(np.int64)
            stops = np.append(0, np.cumsum(size))
            at = np.repeat(begin[own] + np.asarray(fields["pos"]) - left - stops[:-1], size) + np.arange(stops[-1])
            cells = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(part), [None, pa.py_buffer(stops), pa.py_buffer(data[at])]).cast(pa.binary())
            ids = [batch.column(n).take(pa.array(own)) for n in KEY]
            yield pa.RecordBatch.from_arrays([*(fields[n] for n in ("anchor", "context", "blocks")), *ids, fields["pos"], fields["left"], cells], ["anchor", "context", "blocks", *KEY, "pos", "left", "bytes"])


def _least_between(values: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """The least of ``values[begin:end]`` for every pair of bounds, none of them empty."""
    if not len(begin):
        return np.zeros(0, values.dtype)
    level = np.frexp((end - begin).astype(np.float32))[1] - 1  # the power of two not above the span
    table = [values]
    for k in range(int(level.max())):
        table.append(table[-1].copy())
        table[-1][: -(1 << k)] = np.minimum(table[-2][: -(1 << k)], table[-2][1 << k :])
    flat, row = np.concatenate(table), level * len(values)
    return np.minimum(flat[row + begin], flat[row + end - (1 << level.astype(np.int64))])


def suffix_orders(columns: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Suffix order and array of common prefixes at every column of aligned strings, from the last to the first.

    ``columns`` holds one string per column of the array and one byte per row; values
    above 255 stand where a string has no byte and match nothing. The order at a column is
    the one behind it, parted by the byte there. Yields the column, the strings in the
    order of what they hold from there on (ties by number), and the length that each shares
    with the one before it.
    """
    length, n = columns.shape
    order = np.arange(n)
    differ = np.full(n, length, np.int32)  # where each string first differs from the one before it
    for c in range(length - 1, -1, -1):
        byte = columns[c][order]
        turn = np.argsort(byte, kind="stable")
        byte = byte[turn]
        same = np.flatnonzero((byte[1:] == byte[:-1]) & (byte[1:] < 256))
        now = np.full(n, c, np.int32)
        now[same + 1] = _least_between(differ, turn[same] + 1, turn[same + 1] + 1)
        order, differ = order[turn], now
        yield c, order, differ - c


#: Steps for all suffixes at once, before the few that are left are done in turn.
STEPS = 48


def _smaller_before(position: np.ndarray, common: np.ndarray, least: int) -> np.ndarray:
    """Length shared with the nearest suffix before, in suffix order, that has a smaller position; 0 below ``least``."""
    low, before = common.copy(), np.arange(len(position)) - 1
    low[:1] = 0
    todo = np.flatnonzero(low >= least)
    todo = todo[position[before[todo]] > position[todo]]
    for _ in range(STEPS):
        if not len(todo):
            break
        via = before[todo]
        shared, further = np.minimum(low[todo], low[via]), before[via]
        low[todo], before[todo] = shared, further
        todo = todo[shared >= least]
        todo = todo[position[before[todo]] > position[todo]]
    if len(todo):
        held: list[tuple[int, int]] = []
        for i, (place, shared) in enumerate(zip(position.tolist(), common.tolist(), strict=True)):
            while held and held[-1][0] > place:
                shared = min(shared, held.pop()[1])
            low[i] = shared if held else 0
            held.append((place, shared))
    return np.where(low >= least, low, 0)


def longest_previous_factors(position: np.ndarray, common: np.ndarray, least: int = 1) -> np.ndarray:
    """For each suffix, in suffix order, the length of its longest match at a smaller position.

    ``common`` is the array of common prefixes (with the suffix before). The longest match is
    with the previous or with the next suffix in the order that has a smaller position.
    Lengths below ``least`` count as 0.
    """
    ahead = _smaller_before(position[::-1], np.append(0, common[:0:-1]), least)[::-1]
    return np.maximum(_smaller_before(position, common, least), ahead)


def _aligned(cells: pa.ChunkedArray, left: np.ndarray) -> np.ndarray:
    """The contexts as columns, the anchor's first byte of all in row SIDE; 256 where a context has no byte."""
    cells = cells.cast(pa.large_binary()).combine_chunks()
    _, ends, data = cells.buffers()
    ends = np.frombuffer(ends, np.int64)[cells.offset : cells.offset + len(cells) + 1]
    size = np.diff(ends)
    out = np.full((len(cells), SIDE + LENGTH), 256, np.uint16)
    row = np.arange(len(cells)) * out.shape[1] + SIDE - left
    out.reshape(-1)[np.repeat(row - ends[:-1], size) + np.arange(ends[0], ends[-1])] = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]]
    return np.ascontiguousarray(out.T)


def _compare(keep: str):
    def batch_of(tables: list[pa.Table]) -> Iterator[pa.RecordBatch]:
        table = pa.concat_tables(tables)
        # In corpus order, so that a smaller number is an earlier occurrence.
        table = table.take(pa.array(np.lexsort(tuple(table.column(c).to_numpy() for c in ("pos", "mark", "id")))))
        columns = _aligned(table.column("bytes"), table.column("left").to_numpy())
        first, last = np.full(len(table), SIDE + 1), np.full(len(table), -1)
        for c, order, common in suffix_orders(columns):
            if c > SIDE or not (common >= LENGTH).any():
                continue  # windows hold the anchor
            hit = longest_previous_factors(order, common, LENGTH) > 0
            if keep == "none":  # the first occurrence has its match later
                hit |= longest_previous_factors(-order, common, LENGTH) > 0
            first[order[hit]] = c
            last[order[hit]] = np.maximum(last[order[hit]], c)
        hit = np.flatnonzero(last >= 0)
        yield pa.RecordBatch.from_arrays(
            [*(table.column(c).combine_chunks().take(pa.array(hit)) for c in ("anchor", "context")), pa.array((first[hit] - SIDE).astype(np.int32)), pa.array((last[hit] + LENGTH - SIDE).astype(np.int32))],
            ["anchor", "context", "from", "to"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # Blocks of one anchor hold the same contexts, so a batch has an anchor once. Blocks of
        # a production size fill a batch at once, so few batches are open together.
        opened: list[list[pa.Table]] = []
        anchors: list[set[int]] = []
        rows: list[int] = []
        for (anchor, *_), table in grouped(batches, ["anchor", "low", "high"]):
            if len(table) < 2:
                continue
            k = next((k for k, seen in enumerate(anchors) if anchor not in seen), len(opened))
            if k == len(opened):
                opened.append([])
                anchors.append(set())
                rows.append(0)
            opened[k].append(table)
            anchors[k].add(anchor)
            rows[k] += len(table)
            if rows[k] >= BATCH:
                yield from batch_of(opened[k])
                del opened[k], anchors[k], rows[k]
        for tables in opened:
            yield from batch_of(tables)

    return run


def _merged(spans: list[dict]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted({(x["from"], x["to"]) for x in spans}):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _cut(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(len(batch)):
                raw = (batch.column("text")[i].as_py() or "").encode()
                spans = _merged(batch.column("spans")[i].as_py())
                rest, last = [], 0
                for a, b in spans:
                    rest.append(raw[last:a])
                    last = b
                rest = b"".join([*rest, raw[last:]])
                columns = [batch.column("id").slice(i, 1), batch.column("mark").slice(i, 1), pa.array([len(raw) - len(rest)], pa.int64()), pa.array([len(spans)], pa.int64()), pa.array([hashlib.sha256(rest).hexdigest()])]
                names = ["id", "mark", "n_removed", "n_spans", "kept_sha256"]
                if with_text:
                    columns.append(pa.array([rest], pa.binary()))
                    names.append("kept_bytes")
                yield pa.RecordBatch.from_arrays(columns, names)

    return run


def find(docs: DataFrame, keep: str = "none", with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and the hash (on request also the bytes) of what is left, for every row."""
    if keep not in ("none", "first"):
        raise ValueError("keep is 'none' or 'first'")
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text.alias("text"))
    rows = rows.select("doc_id", F.coalesce("doc_id", F.lit(-(1 << 63))).alias("id"), F.xxhash64("text").alias("mark"), "text")
    texts = rows.select(*KEY, "text")
    anchors = materialise(texts.where(F.octet_length("text") >= LENGTH).mapInArrow(_anchor_rows, "id bigint, mark bigint, pos int, left int, right int, anchor bigint, context bigint"), "anchors")
    # One row for each context: how often it stands, and where first.
    place = F.struct("id", "mark", "pos", "left", "right")
    contexts = anchors.groupBy(*BOTH).agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("rep"))
    contexts = materialise(contexts, "contexts")
    more = contexts.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1")
    wanted = contexts.join(more, "anchor").select("anchor", "context", F.ceil(F.col("kinds") / CONTEXTS).alias("blocks"), "rep.*")
    wanted = materialise(wanted.groupBy(*KEY).agg(F.collect_list(F.struct("anchor", "context", "blocks", "pos", "left", "right")).alias("wanted")), "wanted")
    holders = join_counted(texts, wanted.select(*KEY), KEY, "left_semi")
    cells = holders.dropDuplicates(KEY).join(wanted, KEY).mapInArrow(_context_rows, "anchor bigint, context bigint, blocks bigint, id bigint, mark bigint, pos int, left int, bytes binary")
    blocks = F.sequence(F.lit(0), (F.col("blocks") - 1).cast("int"))
    meeting = cells.withColumn("own", F.pmod(F.xxhash64("context"), F.col("blocks")).cast("int")).withColumn("other", F.explode(blocks))
    meeting = meeting.withColumns({"low": F.least("own", "other"), "high": F.greatest("own", "other")}).drop("own", "other", "blocks")
    met = meeting.repartition("anchor", "low", "high").sortWithinPartitions("anchor", "low", "high").mapInArrow(_compare(keep), "anchor bigint, context bigint, from int, to int")
    met = met.withColumn("but_first", F.lit(False))
    whole = contexts.where("n > 1").select(*BOTH, (-F.col("rep.left")).alias("from"), (F.col("rep.right") + ANCHOR).alias("to"), F.lit(keep == "first").alias("but_first"))
    covers = materialise(met.unionByName(whole), "covers")
    spans = join_counted(anchors.select(*KEY, "pos", *BOTH), covers, BOTH)
    if keep == "first":
        first = contexts.where("n > 1").select(*BOTH, F.struct("rep.id", "rep.mark", "rep.pos").alias("first"))
        spans = spans.join(first, BOTH, "left").where(~F.col("but_first") | (F.struct(*KEY, "pos") != F.col("first")))
    spans = spans.groupBy(*KEY).agg(F.collect_set(F.struct((F.col("pos") + F.col("from")).alias("from"), (F.col("pos") + F.col("to")).alias("to"))).alias("spans"))
    spans = materialise(spans, "spans")
    touched = join_counted(texts, spans.select(*KEY), KEY, "left_semi").dropDuplicates(KEY).join(spans, KEY)
    schema = "id bigint, mark bigint, n_removed bigint, n_spans bigint, kept_sha256 string" + ", kept_bytes binary" * with_text
    cut = touched.mapInArrow(_cut(with_text), schema).withColumnRenamed("kept_sha256", "cut_sha256")
    raw = F.encode("text", "UTF-8")
    slim = rows.select("doc_id", *KEY, F.octet_length("text").cast("long").alias("n_bytes"), F.sha2(raw, 256).alias("whole_sha256"), *([raw.alias("whole")] if with_text else []))
    none = F.lit(0).cast("long")
    return slim.join(cut, KEY, "left").select(
        "doc_id",
        "n_bytes",
        F.coalesce("n_removed", none).alias("n_removed"),
        F.coalesce("n_spans", none).alias("n_spans"),
        F.coalesce("cut_sha256", "whole_sha256").alias("kept_sha256"),
        *([F.coalesce("kept_bytes", "whole").alias("kept_bytes")] if with_text else []),
    )
