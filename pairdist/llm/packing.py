"""Best-fit packing of tokenised documents into sequences by bin completion.

Documents become token ids and an end mark; longer ones than a sequence are cut.
Only the histogram of piece lengths (at most as many rows as a sequence has tokens)
reaches the driver, where branch and bound finds fillings: around the largest piece
left it enumerates undominated fillings, prunes by the waste that a better solution
could still afford and by the lower bound of what is left, and starts from the best-fit
solution as incumbent. All fillings and all numbers of times are choices, the greatest
number first, so the work follows the number of lengths, not of pieces, and only the
budget of nodes, the same for every size, ends the search early. A node does not pack
what is left anew: the sequences of the node above are repaired. Every piece then finds
its place from its rank among the pieces of its length.

Null and empty texts are documents of the end mark alone. Repeated rows and null ids
are pieces like any other; equal lengths are interchangeable and ranked by hash, id
and content. An empty table gives an empty result. Further columns are ignored.
"""

from __future__ import annotations

import bisect
import hashlib
import itertools
import math
import os
import zlib
from array import array
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairdist.llm import textcore as tc
from pairdist.session import materialise

CAPACITY = 4096
END = 1
#: Words whose ids a worker keeps; beyond it starts anew.
CACHED_WORDS = 500_000
#: Bytes of text coded at once: more share more of their words.
CODED_BYTES = 1 << 20
#: Words that are tokenised together.
LEARNT = 8192
#: Nodes that the search may open before the incumbent stands, whatever the number of lengths.
NODES = 4000
#: Lists of pieces looked at before the fillings among them are tried, least waste first; each lot counts as a node.
LOOKED_AT = 400

#: Between a letter or digit and one of these the tokenizer always parts, so that both
#: sides can be looked up alone. No part of a special token is among them.
_ALNUM = np.array([b < 128 and chr(b).isalnum() for b in range(256)])
_APART = np.zeros(256, bool)
_APART[[ord(c) for c in ".,;:!?*#$%&"]] = True

Filling = tuple[tuple[int, int], ...]  # (length, pieces of it), descending


class WordIds:
    """Token ids by white-space word: the tokenizer never joins or sees across ASCII white space."""

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # the cores belong to other tasks
        self.tokenizer = Tokenizer.from_file(path)
        self.clear()

    def clear(self) -> None:
        # Two 64-bit hashes together stand for a word; the first is sorted.
        self.hashes, self.checks, self.places = np.zeros(0, np.uint64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.ids = np.zeros(1 << 16, np.uint32)  # grows by doubling; the first ``offsets[n]`` are used
        self.offsets = np.zeros(1 << 14, np.int64)

    def learn(self, new: list[bytes], hashes: np.ndarray, checks: np.ndarray) -> np.ndarray:
        """Adds words and returns their places."""
        known = len(self.hashes)
        places = np.arange(known, known + len(new))
        for k in range(0, len(new), LEARNT):
            lot = new[k : k + LEARNT]
            coded = [e.ids for e in self.tokenizer.encode_batch_fast([w.decode() for w in lot], add_special_tokens=False)]
            sizes = np.fromiter(map(len, coded), np.int64, len(coded))
            ends = self.offsets[known] + np.cumsum(sizes)
            self.ids = _roomy(self.ids, int(ends[-1]))
            self.offsets = _roomy(self.offsets, known + len(lot) + 1)
            self.ids[self.offsets[known] : ends[-1]] = np.fromiter(itertools.chain.from_iterable(coded), np.uint32, int(sizes.sum()))
            self.offsets[known + 1 : known + 1 + len(lot)] = ends
            known += len(lot)
        order = np.argsort(hashes)
        at = np.searchsorted(self.hashes, hashes[order])
        self.hashes, self.checks, self.places = (np.insert(held, at, x[order]) for held, x in ((self.hashes, hashes), (self.checks, checks), (self.places, places)))
        return places

    def index(self, words: pa.BinaryArray) -> np.ndarray:
        """Places of the words in the store; Arrow finds the distinct ones, and Python sees only the new."""
        coded = words.dictionary_encode()
        kinds = coded.dictionary
        _, ends, letters = kinds.buffers()
        ends = np.frombuffer(ends, np.int32)[: len(kinds) + 1] if len(kinds) else np.zeros(1, np.int32)
        letters = np.frombuffer(letters, np.uint8)[: ends[-1]] if ends[-1] else np.zeros(0, np.uint8)
        both = [tc.span_hash(tc.sums(letters ^ np.uint8(turn)), ends[:-1], ends[1:]) for turn in (0, 0xFF)]
        if not len(self.hashes):
            place, new = np.zeros(len(kinds), np.int64), np.arange(len(kinds))
        else:
            at = np.minimum(np.searchsorted(self.hashes, both[0]), len(self.hashes) - 1)
            place, new = self.places[at], np.flatnonzero((self.hashes[at] != both[0]) | (self.checks[at] != both[1]))
        if len(new):
            if len(self.hashes) and len(self.hashes) + len(new) > CACHED_WORDS:
                self.clear()
                return self.index(words)
            place[new] = self.learn(kinds.take(pa.array(new)).to_pylist(), both[0][new], both[1][new])
        return place[np.asarray(coded.indices)]

    def encode(self, t: tc.Texts) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts of a slice, each ended by END, and n + 1 offsets."""
        data = t.data
        if b"<|" not in data.tobytes():
            data = tc.LOWER[data]  # the tokenizer lowers what is no special token
        gaps = np.flatnonzero(_ALNUM[data[:-1]] & _APART[data[1:]]) + 1
        t = t._replace(data=np.insert(data, gaps, 32), offsets=t.offsets + np.searchsorted(gaps, t.offsets, "left"))
        w = tc.words(t)
        ends = np.append(0, np.cumsum(w.end - w.start))
        letters = t.data[~tc.WHITE[t.data]]  # white space parts words and stands in none
        index = self.index(pa.BinaryArray.from_buffers(pa.binary(), len(w.start), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(letters)]))
        first, size = self.offsets[index], self.offsets[index + 1] - self.offsets[index]
        before = np.append(0, np.cumsum(size))
        ends = before[np.searchsorted(w.text, np.arange(t.n), "right")]
        offsets = np.append(0, ends + np.arange(1, t.n + 1))
        flat = np.full(offsets[-1], END, "<u4")
        inside = np.ones(len(flat), bool)
        inside[offsets[1:] - 1] = False
        flat[inside] = self.ids[np.repeat(first - before[:-1], size) + np.arange(before[-1])]
        return flat, offsets


def _roomy(held: np.ndarray, least: int) -> np.ndarray:
    """``held`` with room for at least ``least`` items."""
    return held if least <= len(held) else np.append(held, np.zeros(max(least, 2 * len(held)) - len(held), held.dtype))


_coders: dict[str, WordIds] = {}


def coder(path: str) -> WordIds:
    """The coder of this worker process: what it learnt serves the tasks that follow."""
    if path not in _coders:
        _coders[path] = WordIds(path)
    return _coders[path]


def pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length and checksum of the pieces of all documents; on request their ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = coder(tokenizer)
        for batch in batches:
            for t in tc.slices(batch.column("text"), CODED_BYTES):
                ids, offsets = ids_of.encode(t)
                size = np.diff(offsets)
                parts = -(-size // capacity)
                owner = np.repeat(np.arange(t.n), parts)
                piece = np.arange(len(owner)) - np.repeat(np.cumsum(parts) - parts, parts)
                start = piece * capacity
                length = np.minimum(capacity, size[owner] - start)
                begin = offsets[owner] + start
                crc = [zlib.crc32(ids[a : a + n]) for a, n in zip(begin.tolist(), length.tolist(), strict=True)]
                columns = [batch.column("doc_id").slice(t.first, t.n).take(pa.array(owner)), *map(pa.array, (piece.astype(np.int32), start, length)), pa.array(crc, pa.int64())]
                names = ["doc_id", "piece", "start", "length", "ids_crc32"]
                if with_ids:
                    columns.append(pa.ListArray.from_arrays(pa.array(np.append(begin, offsets[-1]).astype(np.int32)), pa.array(ids.astype(np.int32))))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names)

    schema = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, schema)


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Sequences that no packing can do without: by volume, and by pieces too long to share."""
    number = np.zeros(capacity + 1, np.int64)
    for n, c in counts.items():
        number[n] = c
    return _lower_bound(number, capacity)


def _lower_bound(left: np.ndarray, capacity: int) -> int:
    """The same of the pieces by length, from 0 to ``capacity``."""
    number = np.append(0, left)
    volume = np.cumsum(number * np.arange(-1, capacity + 1))  # of pieces shorter than the index
    number = np.cumsum(number)
    half = capacity // 2
    k = np.arange(half + 1)  # pieces of at least k and at most half are to be shared out
    alone = number[-1] - number[capacity - k + 1]
    halves = number[capacity - k + 1] - number[half + 1]
    room = halves * capacity - (volume[capacity - k + 1] - volume[half + 1])
    small = volume[half + 1] - volume[k]
    shared = np.maximum(0, -(-(small - room) // capacity))
    return max(-(-int(volume[-1]) // capacity), int((alone + halves + shared).max()))


def _times(filling: Filling, left: dict[int, int]) -> int:
    return min(left[n] // k for n, k in filling)


def _take(filling: Filling, times: int, left: dict[int, int]) -> None:
    for n, k in filling:
        left[n] -= k * times
        if not left[n]:
            del left[n]


def _best_fit(largest: int, left: dict[int, int], ascending: list[int], capacity: int) -> Filling:
    """The largest piece, and always the largest further piece that fits."""
    room, out = capacity - largest, {largest: 1}
    i = bisect.bisect_right(ascending, room) - 1
    while room and i >= 0:
        n = ascending[i]
        if (have := left[n] - out.get(n, 0)) > 0:
            k = min(have, room // n)
            out[n] = out.get(n, 0) + k
            room -= k * n
        i = bisect.bisect_right(ascending, room, 0, i) - 1
    return tuple(out.items())


def best_fit(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[Filling, int]]:
    """Fillings and how often each is taken, largest pieces first."""
    left, out = dict(counts), []
    ascending = sorted(left)
    while left:
        filling = _best_fit(ascending[-1], left, ascending, capacity)
        times = _times(filling, left)
        out.append((filling, times))
        _take(filling, times, left)
        for n, _ in filling:
            if n not in left:
                ascending.pop(bisect.bisect_left(ascending, n))
    return out


def _fillings(left: Sequence[int], lengths: Sequence[int], capacity: int, most_waste: Callable[[], int]) -> Iterator[list[tuple[int, Filling]]]:
    """All undominated fillings around the largest piece, in lots: (waste, filling), least waste first within a lot.

    A filling is dominated if a further piece fits, or a piece could be exchanged for a
    larger one that is left; neither can lead to fewer sequences. ``lengths`` are those
    left, ascending.
    """
    largest, found, looked = lengths[-1], [], 0
    stack: list[tuple[int, int, tuple[tuple[int, int], ...]]] = [(capacity - largest, len(lengths) - 1, ())]
    while stack:
        room, i, taken = stack.pop()
        looked += 1
        i = min(i, bisect.bisect_right(lengths, room) - 1)
        if i >= 0 and lengths[i] == largest and left[largest] == 1:
            i -= 1
        if i >= 0:
            n = lengths[i]
            stack.append((room, i - 1, taken))
            for k in range(1, min(room // n, left[n] - (n == largest)) + 1):
                stack.append((room - k * n, i - 1, (*taken, (n, k))))
        elif room <= most_waste():
            used = {largest: 1}
            for n, k in taken:
                used[n] = used.get(n, 0) + k
            if not room or not _dominated(room, used, taken, left, lengths):
                found.append((room, tuple(sorted(used.items(), reverse=True))))
        if looked % LOOKED_AT == 0 or not stack:
            yield sorted(found)
            found = []


def _dominated(room: int, used: dict[int, int], taken: tuple, left: Sequence[int], lengths: Sequence[int]) -> bool:
    """Whether a piece not used fits into the room, or in place of a smaller one."""
    for low in (0, *(m for m, _ in taken)):
        i = bisect.bisect_right(lengths, low)
        while i < len(lengths) and lengths[i] <= low + room:
            if left[lengths[i]] > used.get(lengths[i], 0):
                return True
            i += 1
    return False


class _Tail:
    """Sequences for the pieces that a node leaves, changed in place and undone by a journal."""

    def __init__(self, fillings: list[tuple[Filling, int]], capacity: int) -> None:
        self.capacity, self.sequences = capacity, 0
        self.times: dict[Filling, int] = {}
        self.holding: dict[int, dict[Filling, None]] = {}
        self.open: list[tuple[int, Filling]] = []  # (room, filling) where there is room, ascending
        self.journal: list[tuple[Filling, int]] = []
        for filling, times in fillings:
            self.change(filling, times)

    def change(self, filling: Filling, by: int) -> None:
        if not filling or not by:
            return
        self.journal.append((filling, by))
        self.sequences += by
        before = self.times.get(filling, 0)
        if before + by:
            self.times[filling] = before + by
        else:
            del self.times[filling]
        if before and before + by:
            return
        room = self.capacity - sum(n * k for n, k in filling)
        if before:
            for n, _ in filling:
                del self.holding[n][filling]
            if room:
                self.open.pop(bisect.bisect_left(self.open, (room, filling)))
        else:
            for n, _ in filling:
                self.holding.setdefault(n, {})[filling] = None
            if room:
                bisect.insort(self.open, (room, filling))

    def undo(self, to: int) -> None:
        while len(self.journal) > to:
            filling, by = self.journal.pop()
            self.change(filling, -by)
            self.journal.pop()

    def replace(self, filling: Filling, times: int, add: int = 0, drop: int = 0) -> None:
        """``times`` of the sequences get a piece ``add``, lose a piece ``drop``, or both."""
        own = dict(filling)
        if add:
            own[add] = own.get(add, 0) + 1
        if drop:
            own[drop] -= 1
        self.change(filling, -times)
        self.change(tuple(sorted(((n, k) for n, k in own.items() if k), reverse=True)), times)

    def take(self, filling: Filling, times: int) -> None:
        """Takes the pieces out, then dissolves as many of the roomiest sequences and shares out their pieces."""
        same = min(times, self.times.get(filling, 0))
        self.change(filling, -same)
        times -= same
        for n, k in filling:
            need = k * times
            while need:
                holder = next(iter(self.holding[n]))
                some = min(need, self.times[holder])
                self.replace(holder, some, drop=n)
                need -= some
        self.dissolve(times)

    def dissolve(self, sequences: int) -> None:
        loose: dict[int, int] = {}
        while sequences > 0 and self.open:
            _, filling = self.open[-1]
            some = min(sequences, self.times[filling])
            self.change(filling, -some)
            sequences -= some
            for n, k in filling:
                loose[n] = loose.get(n, 0) + k * some
        waiting = sorted(loose)
        while waiting:
            n = waiting.pop()
            number = loose.pop(n)
            while number:
                at = bisect.bisect_left(self.open, (n,))
                if at < len(self.open):
                    filling, dropped = self.open[at][1], 0
                else:
                    filling, dropped = self.exchange(n)
                if not filling:
                    k = min(number, self.capacity // n)
                    self.change(((n, k),), number // k)
                    number -= k * (number // k)
                    continue
                some = min(number, self.times[filling])
                self.replace(filling, some, n, dropped)
                number -= some
                if dropped:
                    if dropped not in loose:
                        bisect.insort(waiting, dropped)
                    loose[dropped] = loose.get(dropped, 0) + some

    def exchange(self, n: int) -> tuple[Filling, int]:
        """The sequence where ``n`` can stand in place of the least smaller piece, and that piece."""
        best, where = n, ()
        for room, filling in reversed(self.open):
            if n - room >= best:
                break
            for m, _ in filling:
                if n - room <= m < best:
                    best, where = m, filling
        return where, best if where else 0


def complete(counts: dict[int, int], capacity: int = CAPACITY, nodes: int | None = NODES) -> list[tuple[Filling, int]]:
    """Bin completion from the best-fit incumbent on; stops at the lower bound or after ``nodes`` (None: at the proof of the optimum)."""
    incumbent = best_fit(counts, capacity)
    best, bound = sum(t for _, t in incumbent), lower_bound(counts, capacity)
    if best <= bound:
        return incumbent
    total = sum(n * c for n, c in counts.items())
    # One array for all frames: whenever a frame goes on, it is as the frame left it.
    left = array("q", bytes(8 * (capacity + 1)))
    for n, c in counts.items():
        left[n] = c
    tail = _Tail(incumbent, capacity)
    opened, volume, seen = 0, total, {}
    # A frame: the choices not yet tried, the sequences so far and the filling that led here.
    frames: list[tuple[Iterator, int, tuple[Filling, int] | None, int]] = []

    def waste_left(used: int) -> int:
        """The waste that a better solution could still afford."""
        return (best - 1) * capacity - total - (used * capacity - (total - volume))

    def choices(used: int) -> Iterator[tuple[int, Filling, int] | None]:
        """(waste, filling, times), every filling at its greatest number of times first; None after a lot without any."""
        lengths = array("i", np.flatnonzero(np.frombuffer(left, np.int64)).astype(np.int32).tobytes())
        for lot in _fillings(left, lengths, capacity, lambda: waste_left(used)):
            yield None
            most = []
            for waste, filling in lot:
                times = min(left[n] // k for n, k in filling)
                if waste:  # no more often than a better solution affords
                    times = min(times, waste_left(used) // waste)
                if times > 0:
                    yield waste, filling, times
                    most.append((waste, filling, times))
            for waste, filling, times in most:
                for fewer in range(times - 1, 0, -1):
                    yield waste, filling, fewer

    frames.append((choices(0), 0, None, len(tail.journal)))
    while frames and best > bound and (nodes is None or opened < nodes):
        untried, used, _, _ = frames[-1]
        choice = next(untried, False)
        if choice is False or waste_left(used) < 0:
            _, _, step, mark = frames.pop()
            if step:
                for n, k in step[0]:
                    left[n] += k * step[1]
                    volume += n * k * step[1]
                tail.undo(mark)
            continue
        opened += 1
        if choice is None:
            continue
        waste, filling, times = choice
        if times * waste > waste_left(used):  # the incumbent has become better since
            continue
        mark = len(tail.journal)
        for n, k in filling:
            left[n] -= k * times
            volume -= n * k * times
        tail.take(filling, times)
        used += times
        if used + tail.sequences < best:
            best = used + tail.sequences
            incumbent = [step for _, _, step, _ in frames if step] + [(filling, times), *tail.times.items()]
        state = hashlib.blake2b(left.tobytes(), digest_size=16).digest()
        if volume and best > bound and waste_left(used) >= 0 and used < seen.get(state, used + 1) and used + _lower_bound(np.frombuffer(left, np.int64), capacity) < best:
            seen[state] = used
            frames.append((choices(used), used, (filling, times), mark))
        else:
            for n, k in filling:
                left[n] += k * times
                volume += n * k * times
            tail.undo(mark)
    return incumbent


def places(fillings: list[tuple[Filling, int]]) -> np.ndarray:
    """Runs of ranks: (length, first rank, first sequence, offset), by length and rank."""
    rows, taken, sequence = [], {}, 0
    for filling, times in fillings:
        offset = 0
        for n, k in filling:
            for _ in range(k):
                rows.append((n, taken.get(n, 0), sequence, offset))
                taken[n] = taken.get(n, 0) + times
                offset += n
        sequence += times
    return np.array(sorted(rows), np.int64).reshape(-1, 4)


#: Pieces of one length are ranked in so many groups by hash, so that no task ranks them all.
RANK_BUCKETS = 512


def ranked(rows: DataFrame) -> DataFrame:
    """``rows`` with their rank among the rows of their length, from 0."""
    order = ["doc_id", "piece", "ids_crc32", "start"]
    spread = rows.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(RANK_BUCKETS)).cast("int"))
    counts = spread.groupBy("length", "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy("length").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    shift = counts.select("length", "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    within = Window.partitionBy("length", "_bucket").orderBy(*order)
    return spread.withColumn("_row", F.row_number().over(within) - 1).join(shift, ["length", "_bucket"]).withColumn("rank", F.col("_shift") + F.col("_row")).drop("_bucket", "_row", "_shift")


def pack(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """Every piece with its sequence and its offset there."""
    rows = materialise(pieces(docs, tokenizer, capacity), "pieces")
    counts = {int(r["length"]): int(r["n"]) for r in rows.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    table = docs.sparkSession.sparkContext.broadcast(places(complete(counts, capacity)))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        runs = table.value
        width = 1 << max(1, 62 - math.ceil(math.log2(capacity + 1)))
        keys = runs[:, 0] * width + runs[:, 1] if len(runs) else np.zeros(0, np.int64)
        for batch in batches:
            length, rank = (np.asarray(batch.column(c)) for c in ("length", "rank"))
            at = np.searchsorted(keys, length * width + rank, "right") - 1
            columns = [batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(runs[at, 2] + rank - runs[at, 1]), pa.array(runs[at, 3])], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked(rows).mapInArrow(place, "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint, sequence_id bigint, offset bigint")
