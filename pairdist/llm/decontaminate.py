"""Benchmark decontamination: rare n-gram seeds, then Smith-Waterman alignment.

Words are lower-cased runs without ASCII punctuation. One pass counts in how many
training texts each word n-gram of a test item stands. An n-gram is a rare seed of its
item if that count is at most ``COMMON`` times the item's median count, or
``ALWAYS``; so a copied passage keeps its seeds however often it was copied, and
everyday phrases in it give none. A second pass joins texts to items through seeds,
gathers the seeds of an item into regions no wider than the item asks for, and aligns
each region with the item. A pair is reported when the alignment score, as a share of
a perfect copy's, reaches ``least_score``.

Items travel to the tasks in lots of at most ``LOT_BYTES``, so what is broadcast is
bounded however many items there are; each lot is a pass of its own.

Null, empty and wordless texts and items match nothing; items shorter than the seed
use one seed of their length. Repeated texts and items each give their pairs; a text
with an item twice gives its best region (ties: the first). Empty tables give an empty
result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairdist.llm import textcore as tc
from pairdist.llm.sized import join_counted
from pairdist.session import materialise

SEED = 3
COMMON, ALWAYS = 8, 50
#: Distinct seeds that a region must hold, or half of its item's if those are fewer.
SEEDS = 3
LEAST_SCORE = 0.5
LOT_BYTES = 8 << 20
#: Alignment: a match, a mismatch and a gap.
MATCH, MISMATCH, GAP = 1.0, -0.5, 0.5

PAIRS = "doc_id bigint, item_id bigint, n_seeds int, score double, first_word bigint, end_word bigint, contaminated boolean"


class Items(NamedTuple):
    ids: np.ndarray
    words: list[np.ndarray]
    seeds: np.ndarray  # sorted hashes
    owners: list[np.ndarray]  # items of each seed
    widths: np.ndarray  # distinct widths of seeds, in words


def _lowered(texts: pa.Array) -> Iterator[tc.Texts]:
    return tc.slices(pc.utf8_lower(texts))


def _words(t: tc.Texts) -> tuple[np.ndarray, np.ndarray]:
    w = tc.words(t, tc.PUNCTUATED)
    return tc.span_hash(tc.sums(t.data), w.start, w.end), w.text


def _seeds(words: np.ndarray) -> np.ndarray:
    n = min(SEED, len(words))
    return np.unique(tc.windows(words, np.zeros(len(words), np.int64), n)[0]) if n else np.zeros(0, np.uint64)


def items_of(rows: list[tuple[int, str]], rare: dict[int, np.ndarray] | None = None) -> Items:
    """Words and seeds of test items; ``rare`` keeps, for each position, only those seeds."""
    ids, words, pairs = [], [], []
    for item_id, text in rows:
        own = _words(next(_lowered(pa.array([text or ""]))))[0]
        seeds = _seeds(own)
        if rare is not None:
            seeds = rare[len(ids)]
        pairs.append(seeds)
        ids.append(item_id)
        words.append(own)
    flat = np.concatenate(pairs) if pairs else np.zeros(0, np.uint64)
    item = np.repeat(np.arange(len(ids)), [len(x) for x in pairs])
    order = np.argsort(flat, kind="stable")
    seeds, first = np.unique(flat[order], return_index=True)
    widths = np.unique([min(SEED, len(w)) for w in words if len(w)])
    return Items(np.array(ids, np.int64), words, seeds, np.split(item[order], first[1:]) if len(seeds) else [], widths)


def _hits(word: np.ndarray, text: np.ndarray, seeds: np.ndarray, widths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First word and seed number of every place where a seed stands."""
    at_all, seed_all = [], []
    table = np.zeros(1 << 20, bool)  # a first look that most windows fail
    table[(seeds >> tc.U64(44)).astype(np.int64)] = True
    for n in widths.tolist():
        h, at = tc.windows(word, text, int(n))
        maybe = np.flatnonzero(table[(h >> tc.U64(44)).astype(np.int64)])
        k = np.minimum(np.searchsorted(seeds, h[maybe]), max(len(seeds) - 1, 0))
        ok = seeds[k] == h[maybe] if len(seeds) else np.zeros(len(maybe), bool)
        at_all.append(at[maybe[ok]])
        seed_all.append(k[ok])
    at, seed = np.concatenate(at_all), np.concatenate(seed_all)
    order = np.argsort(at, kind="stable")
    return at[order], seed[order]


def align(item: np.ndarray, region: np.ndarray) -> tuple[float, int, int]:
    """Best local alignment: score, and begin and end in ``region``.

    One row of the table at a time. Gaps along the row are a running maximum, and the
    place where each alignment began rides along.
    """
    m = len(region)
    ramp = GAP * np.arange(m + 1)
    row, begin = np.zeros(m + 1), np.arange(m + 1)
    best = (0.0, 0, 0)
    for symbol in item:
        diagonal = row[:-1] + np.where(region == symbol, MATCH, MISMATCH)
        up = row[1:] - GAP
        take = diagonal >= up
        new = np.zeros(m + 1)
        new[1:] = np.maximum(np.where(take, diagonal, up), 0.0)
        start = np.arange(m + 1)
        start[1:] = np.where(new[1:] > 0, np.where(take, begin[:-1], begin[1:]), start[1:])
        lifted = new + ramp
        peak = np.maximum.accumulate(lifted)
        source = np.maximum.accumulate(np.where(lifted >= peak, np.arange(m + 1), 0))
        row, begin = peak - ramp, start[source]
        j = int(row.argmax())
        if row[j] > best[0]:
            best = (float(row[j]), int(begin[j]), j)
    return best


def _counter(lot):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items: Items = lot.value
        total = np.zeros(len(items.seeds), np.int64)
        for batch in batches:
            for t in _lowered(batch.column("text")):
                word, text = _words(t)
                at, seed = _hits(word, text, items.seeds, items.widths)
                once = np.unique(text[at] * max(len(items.seeds), 1) + seed)
                total += np.bincount(once % max(len(items.seeds), 1), minlength=len(items.seeds))
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], ["seed", "n"])

    return run


def _matcher(lot, least_score: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items: Items = lot.value
        wanted = np.bincount(np.concatenate(items.owners), minlength=len(items.ids)) if items.owners else np.zeros(len(items.ids), np.int64)
        fan = np.array([len(o) for o in items.owners], np.int64)
        flat = np.concatenate(items.owners) if items.owners else np.zeros(0, np.int64)
        first = np.cumsum(fan) - fan
        sizes = np.array([len(w) for w in items.words], np.int64)
        for batch in batches:
            found = []
            for t in _lowered(batch.column("text")):
                word, text = _words(t)
                at, seed = _hits(word, text, items.seeds, items.widths)
                if not len(at):
                    continue
                n = fan[seed]
                item = flat[np.repeat(first[seed] - (np.cumsum(n) - n), n) + np.arange(n.sum())]
                at, seed = np.repeat(at, n), np.repeat(seed, n)
                order = np.lexsort((at, item, text[at]))
                at, seed, item = at[order], seed[order], item[order]
                new = np.ones(len(at), bool)  # a region ends where text or item change or a gap is longer than the item
                new[1:] = (item[1:] != item[:-1]) | (text[at[1:]] != text[at[:-1]]) | (at[1:] - at[:-1] > sizes[item[1:]])
                heads = np.append(np.flatnonzero(new), len(at))
                bounds = np.searchsorted(text, np.arange(t.n + 1))
                best: dict[tuple[int, int], tuple] = {}
                for a, b in zip(heads[:-1].tolist(), heads[1:].tolist(), strict=True):
                    k, own = int(item[a]), int(text[at[a]])
                    distinct = len(np.unique(seed[a:b]))
                    if distinct < min(SEEDS, -(-int(wanted[k]) // 2)):
                        continue
                    lo, hi = max(int(bounds[own]), int(at[a]) - int(sizes[k])), min(int(bounds[own + 1]), int(at[b - 1]) + int(sizes[k]) + SEED)
                    score, begin, end = align(items.words[k], word[lo:hi])
                    score /= MATCH * sizes[k]
                    if score >= least_score and ((own, k) not in best or score > best[own, k][0]):
                        best[own, k] = (score, distinct, lo + begin - int(bounds[own]), lo + end - int(bounds[own]))
                found += [(t.first + own, int(items.ids[k]), *x) for (own, k), x in best.items()]
            if found:
                rows = [list(c) for c in zip(*found, strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").take(pa.array(rows[0])), pa.array(rows[1], pa.int64()), pa.array(rows[3], pa.int32()), pa.array(rows[2]), pa.array(rows[4], pa.int64()), pa.array(rows[5], pa.int64()), pa.array([True] * len(found))],
                    ["doc_id", "item_id", "n_seeds", "score", "first_word", "end_word", "contaminated"],
                )

    return run


def rare_seeds(items: Items, counts: np.ndarray) -> list[np.ndarray]:
    """The rare seeds of each item, given in how many texts each seed stands."""
    own: list[list[int]] = [[] for _ in items.ids]
    for s, owners in enumerate(items.owners):
        for k in owners.tolist():
            own[k].append(s)
    out = []
    for mine in own:
        at = np.array(mine, np.int64)
        limit = max(ALWAYS, COMMON * float(np.median(counts[at]))) if len(at) else 0
        out.append(items.seeds[at[counts[at] <= limit]])
    return out


def find(docs: DataFrame, benchmark: DataFrame, least_score: float = LEAST_SCORE) -> DataFrame:
    """Pairs of a text and a test item it holds a copy of, exact or edited."""
    spark = docs.sparkSession
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    tests = benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), "text").where("item_id is not null and text is not null")
    volume = tests.agg(F.sum(F.octet_length("text") + 64)).first()[0] or 0
    lots = -(-volume // LOT_BYTES)
    out = None
    for lot in range(lots):
        rows = [(r["item_id"], r["text"]) for r in tests.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(lots)) == lot).orderBy("item_id", "text").collect()]
        items = items_of(rows)
        counts = np.zeros(len(items.seeds), np.int64)
        counted = texts.select("text").mapInArrow(_counter(spark.sparkContext.broadcast(items)), "seed bigint, n bigint").groupBy("seed").agg(F.sum("n").alias("n")).toArrow()
        counts[counted.column("seed").to_numpy()] = counted.column("n").to_numpy()
        chosen = items_of(rows, dict(enumerate(rare_seeds(items, counts))))
        pairs = texts.mapInArrow(_matcher(spark.sparkContext.broadcast(chosen), least_score), PAIRS)
        out = pairs if out is None else out.unionByName(pairs)
    return out if out is not None else spark.createDataFrame([], PAIRS)


def clean(docs: DataFrame, benchmark: DataFrame, least_score: float = LEAST_SCORE) -> DataFrame:
    """The rows of ``docs`` that hold no copy of a test item."""
    dropped = materialise(find(docs, benchmark, least_score).select("doc_id").distinct(), "contaminated")
    return join_counted(docs, dropped, "doc_id", "left_anti")
