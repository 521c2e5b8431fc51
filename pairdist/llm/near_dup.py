"""Near-duplicate detection: a multi-index Hamming join of b-bit MinHash signatures.

A text's set is its distinct shingles of lower-cased words. Its signature has
``SLOTS`` minima of ``BITS`` bits, cut into chunks. Two signatures that differ in at
most ``2 * CHUNKS - 1`` slots have, by pigeonhole, a chunk with at most one differing slot; for
each chunk every place of that error is enumerated, so such a pair shares a key. At
the similarities asked for a pair misses every key with a chance under 1e-6 (0.85)
or 3e-5 (0.8).

Steps: texts with equal sets are one class from the start. Keys that gather the same
classes are used once. Within a key, signatures within ``NEAR`` differing slots are
chained, and only a spanning star of each chain leaves the task, never all pairs. The
chains make tentative clusters; the full sets of a cluster meet in one task, where
links are confirmed exactly. Clusters above a stated volume are cut into blocks, and
each pair of blocks meets in a task of its own.

Rows with a null id stand alone (null component, kept). Null and empty texts have an
empty set and are linked with nothing. Rows with equal ids are one node. Ties need no
rule: a component is named by its least id. An empty table gives an empty result.
Further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairdist.llm import textcore as tc
from pairdist.llm.components import components
from pairdist.llm.sized import join_counted
from pairdist.session import discard, materialise

SHINGLE = 5
CHUNKS, CHUNK = 8, 5
SLOTS, BITS = CHUNKS * CHUNK, 16
#: Differing slots up to which two signatures of a key are chained.
NEAR = 20
#: Members of a key that one task compares; a larger key is cut into blocks.
KEY_MEMBERS = 16_384
#: Shingles of a cluster that meet in one task; a larger cluster is cut into blocks.
CLUSTER_SHINGLES = 500_000


def shingle_sets(t: tc.Texts, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all texts of a slice, and n + 1 offsets."""
    low = t._replace(data=tc.LOWER[t.data])
    w = tc.words(low)
    word = tc.span_hash(tc.sums(low.data), w.start, w.end)
    shingle, first = tc.windows(word, w.text, size)
    text = w.text[first]
    n_words = tc.count(w.text, t.n)
    short = np.flatnonzero((n_words > 0) & (n_words < size))
    if len(short):  # the whole sequence is the one shingle
        at = np.searchsorted(w.text, short)
        whole = [tc.windows(word[a : a + n], np.zeros(n, np.int64), n, 1)[0][0] for a, n in zip(at.tolist(), n_words[short].tolist(), strict=True)]
        shingle, text = np.concatenate([shingle, np.array(whole, np.uint64)]), np.concatenate([text, short])
    order = np.lexsort((shingle, text))
    shingle, text = shingle[order], text[order]
    new = np.ones(len(shingle), bool)
    new[1:] = (shingle[1:] != shingle[:-1]) | (text[1:] != text[:-1])
    shingle, text = shingle[new], text[new]
    return shingle, np.searchsorted(text, np.arange(t.n + 1))


def signatures(shingle: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of SLOTS minima, cut to BITS bits, for each text; empty sets give zeros."""
    full = np.flatnonzero(np.diff(offsets))
    out = np.zeros((len(offsets) - 1, SLOTS), np.uint16)
    if len(full):
        rng = np.random.default_rng(7)
        for s in range(SLOTS):
            factor, plus = rng.integers(1, 1 << 63, 2, dtype=np.uint64) | tc.U64(1)
            turned = shingle * factor + plus
            turned ^= turned >> tc.U64(32)
            turned *= tc.U64(0xD6E8FEB86659FD93)
            out[full, s] = (tc.mix(np.minimum.reduceat(turned, offsets[full]), s) >> tc.U64(64 - BITS)).astype(np.uint16)
    return out


def chunk_keys(signature: np.ndarray) -> np.ndarray:
    """For each row CHUNKS * CHUNK keys: every chunk with every one of its slots left open."""
    wide = signature.astype(np.uint64)
    keys = np.zeros((len(wide), CHUNKS * CHUNK), np.uint64)
    for c in range(CHUNKS):
        for gap in range(CHUNK):
            key = np.full(len(wide), c * CHUNK + gap + 1, np.uint64)
            code = np.zeros(len(wide), np.uint64)
            for k in range(CHUNK):
                if k != gap:
                    code = (code << tc.U64(BITS)) | wide[:, c * CHUNK + k]
            keys[:, c * CHUNK + gap] = tc.mix(code ^ tc.mix(key, 17))
    return keys


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for t in tc.slices(batch.column("text")):
            shingle, offsets = shingle_sets(t)
            size = np.diff(offsets)
            sums = np.stack([np.concatenate([[tc.U64(0)], np.cumsum(tc.mix(shingle, s))]) for s in (1, 2)])
            prints = (sums[:, offsets[1:]] - sums[:, offsets[:-1]]).view(np.int64)
            rows = signatures(shingle, offsets).astype("<u2")
            flat = pa.FixedSizeBinaryArray.from_buffers(pa.binary(2 * SLOTS), t.n, [None, pa.py_buffer(rows.tobytes())]).cast(pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(t.first, t.n), pa.array(size.astype(np.int64)), pa.array(prints[0]), pa.array(prints[1]), flat], ["doc_id", "n_shingles", "p1", "p2", "signature"])


def _signature_rows(column: pa.Array) -> np.ndarray:
    column = column.cast(pa.large_binary())
    _, offsets, data = column.buffers()
    begin = np.frombuffer(offsets, np.int64)[column.offset]
    return np.frombuffer(data, "<u2", len(column) * SLOTS, begin).reshape(-1, SLOTS)


def _explode_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i in range(0, len(batch), 4096):
            part = batch.slice(i, 4096)
            keys = chunk_keys(_signature_rows(part.column("signature")))
            node = np.repeat(np.asarray(part.column("node")), keys.shape[1])
            yield pa.RecordBatch.from_arrays([pa.array(keys.reshape(-1).view(np.int64)), pa.array(node)], ["key", "node"])


def grouped(batches: Iterator[pa.RecordBatch], names: list[str]) -> Iterator[tuple[tuple, pa.Table]]:
    """Groups of rows with equal ``names`` from batches in which such rows are adjacent."""
    held: list[pa.RecordBatch] = []
    last: tuple | None = None
    for batch in batches:
        if not len(batch):
            continue
        columns = [np.asarray(batch.column(n)) for n in names]
        cut = np.ones(len(batch), bool)
        cut[1:] = np.any([c[1:] != c[:-1] for c in columns], 0)
        heads = np.append(np.flatnonzero(cut), len(batch))
        for a, b in zip(heads[:-1].tolist(), heads[1:].tolist(), strict=True):
            key = tuple(c[a].item() for c in columns)
            if key != last and held:
                yield last, pa.Table.from_batches(held)
                held = []
            last = key
            held.append(batch.slice(a, b - a))
    if held:
        yield last, pa.Table.from_batches(held)


def _chain(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Star edges of the chains of near signatures of every key (or pair of blocks of it)."""
    a_out: list[np.ndarray] = []
    b_out: list[np.ndarray] = []
    for _, table in grouped(batches, ["key", "left", "right"]):
        node = table.column("node").to_numpy()
        rows = _signature_rows(table.column("signature").combine_chunks() if table.num_rows else table.column("signature"))
        todo = np.arange(len(node))
        while len(todo) > 1:
            front, todo, root = [todo[0]], todo[1:], node[todo[0]]
            while front and len(todo):
                at = front.pop()
                near = (rows[todo] != rows[at]).sum(1) <= NEAR
                if near.any():
                    a_out.append(node[todo[near]])
                    b_out.append(np.full(int(near.sum()), root))
                    front += todo[near].tolist()
                    todo = todo[~near]
        if sum(map(len, a_out)) > 50_000:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a_out)), pa.array(np.concatenate(b_out))], ["a", "b"])
            a_out, b_out = [], []
    if a_out:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a_out)), pa.array(np.concatenate(b_out))], ["a", "b"])


def _packed_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The sets as runs of 64-bit hashes."""
    for batch in batches:
        for t in tc.slices(batch.column("text")):
            shingle, offsets = shingle_sets(t)
            cells = pa.LargeBinaryArray.from_buffers(pa.large_binary(), t.n, [None, pa.py_buffer(offsets * 8), pa.py_buffer(shingle.astype("<u8"))])
            yield pa.RecordBatch.from_arrays([batch.column("node").slice(t.first, t.n), cells.cast(pa.binary())], ["node", "shingles"])


def _unpack(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all sets and offsets."""
    cells = column.cast(pa.large_binary()).combine_chunks()
    _, ends, data = cells.buffers()
    ends = np.frombuffer(ends, np.int64)[cells.offset : cells.offset + len(cells) + 1] // 8
    return np.frombuffer(data, "<u8")[ends[0] : ends[-1]], ends - ends[0]


def linked(flat: np.ndarray, offsets: np.ndarray, share: int) -> list[np.ndarray]:
    """Components, as index arrays, of sets whose intersection is ``share`` percent of their union or more."""
    size = np.diff(offsets)
    _, code = np.unique(flat, return_inverse=True)
    mark = np.zeros(int(code.max()) + 1 if len(code) else 1, np.int32)
    todo, out = np.argsort(size, kind="stable"), []
    todo = todo[size[todo] > 0]
    while len(todo):
        group, front, todo = [todo[0]], [todo[0]], todo[1:]
        while front and len(todo):
            at = front.pop()
            own = code[offsets[at] : offsets[at + 1]]
            lo, hi = np.searchsorted(size[todo], [-(-share * size[at] // 100), 100 * size[at] // share + 1])
            some = todo[lo:hi]
            if not len(some):
                continue
            mark[own] = 1
            lengths = size[some]
            ends = np.cumsum(lengths)
            place = np.repeat(offsets[some] - np.append(0, ends[:-1]), lengths) + np.arange(ends[-1])
            common = np.add.reduceat(mark[code[place]], ends - lengths)
            mark[own] = 0
            hit = 100 * common.astype(np.int64) >= share * (size[at] + lengths - common)
            if hit.any():
                group += some[hit].tolist()
                front += some[hit].tolist()
                todo = np.concatenate([todo[:lo], some[~hit], todo[hi:]])
        out.append(np.array(group))
    return out


def _confirm(share: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a_out: list[np.ndarray] = []
        b_out: list[np.ndarray] = []
        for _, table in grouped(batches, ["cluster", "left", "right"]):
            node = table.column("node").to_numpy()
            flat, offsets = _unpack(table.column("shingles"))
            for group in linked(flat, offsets, share):
                if len(group) > 1:
                    a_out.append(node[group])
                    b_out.append(np.full(len(group), node[group].min()))
            if sum(map(len, a_out)) > 50_000:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a_out)), pa.array(np.concatenate(b_out))], ["a", "b"])
                a_out, b_out = [], []
        if a_out:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a_out)), pa.array(np.concatenate(b_out))], ["a", "b"])

    return run


def in_block_pairs(rows: DataFrame, blocks: str) -> DataFrame:
    """``rows`` once for each pair of blocks (left <= right) that its own block is in.

    ``blocks`` is the number of blocks of the row's group; with one block a row stays single.
    """
    own = rows.withColumn("_own", F.pmod(F.xxhash64("node", F.lit("block")), F.col(blocks)).cast("int"))
    other = own.withColumn("_other", F.explode(F.sequence(F.lit(0), (F.col(blocks) - 1).cast("int"))))
    return other.select("*", F.least("_own", "_other").alias("left"), F.greatest("_own", "_other").alias("right")).drop("_own", "_other", blocks)


def find(docs: DataFrame, share: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row; links need ``share`` percent similarity."""
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    sketches = materialise(rows.mapInArrow(_sketch, "doc_id bigint, n_shingles bigint, p1 bigint, p2 bigint, signature binary"), "sketches")
    known = sketches.where("doc_id is not null and n_shingles > 0")
    classes = materialise(known.groupBy("n_shingles", "p1", "p2").agg(F.min("doc_id").alias("node"), F.max("signature").alias("signature")), "classes")
    keys = materialise(classes.select("node", "signature").mapInArrow(_explode_keys, "key bigint, node bigint"), "keys")
    shared = keys.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("node")).alias("who"), F.min("node").alias("least")).where("n > 1")
    once = materialise(shared.groupBy("n", "who", "least").agg(F.min("key").alias("key")).select("key", F.ceil(F.col("n") / KEY_MEMBERS).alias("blocks")), "keys-once")
    members = join_counted(keys, once, "key").join(classes.select("node", "signature"), "node")
    members = in_block_pairs(members, "blocks").repartition("key", "left", "right").sortWithinPartitions("key", "left", "right", "node")
    tentative = components(members.select("key", "left", "right", "node", "signature").mapInArrow(_chain, "a bigint, b bigint"))
    discard(keys, once)
    tentative = materialise(tentative.select("node", F.col("component").alias("cluster")), "clusters")
    volume = tentative.join(classes.select("node", "n_shingles"), "node").groupBy("cluster").agg(F.ceil(F.sum("n_shingles") / CLUSTER_SHINGLES).alias("blocks"))
    texts = join_counted(rows.withColumnRenamed("doc_id", "node"), tentative.select("node"), "node")
    sets = texts.mapInArrow(_packed_sets, "node bigint, shingles binary").dropDuplicates(["node", "shingles"])
    meeting = in_block_pairs(sets.join(tentative.join(volume, "cluster"), "node"), "blocks")
    meeting = meeting.repartition("cluster", "left", "right").sortWithinPartitions("cluster", "left", "right", "node")
    links = components(meeting.select("cluster", "left", "right", "node", "shingles").mapInArrow(_confirm(share), "a bigint, b bigint"))
    # Rows of one class, and rows of one id, are one node.
    same = known.select("doc_id", "n_shingles", "p1", "p2").join(classes.select("n_shingles", "p1", "p2", "node"), ["n_shingles", "p1", "p2"])
    placed = same.join(links, "node", "left").select("doc_id", F.coalesce("component", "node").alias("component_id")).groupBy("doc_id").agg(F.min("component_id").alias("component_id"))
    return sketches.select("doc_id", "n_shingles").join(placed, "doc_id", "left").select(
        "doc_id",
        "n_shingles",
        F.coalesce("component_id", "doc_id").alias("component_id"),
        F.coalesce(F.coalesce("component_id", "doc_id") == F.col("doc_id"), F.lit(True)).alias("kept"),
    )


def deduplicated(docs: DataFrame, share: int = 80) -> DataFrame:
    """The rows of ``docs`` but for those whose component keeps another."""
    dropped = materialise(find(docs, share).where("not kept").select("doc_id").distinct(), "dropped")
    return join_counted(docs, dropped, "doc_id", "left_anti")
