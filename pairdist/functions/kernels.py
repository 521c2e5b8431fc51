"""Edit-distance kernels that run inside a task."""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence

import numpy as np


class Memo:
    """Distances of prefix pairs, shared by all pairs asked of one memo.

    Prefixes are numbered by a trie, so a key is two small numbers and not two slices.
    The recursion of the method (answer from the memo, answer an empty side by the
    other's length without storing it, else combine three shorter pairs and store) runs
    on an explicit stack, in the order diagonal, shorter first, shorter second string.
    """

    def __init__(self, max_cells: int | None = None) -> None:
        self.children: list[dict[str, int]] = [{}]
        self.cells: dict[tuple[int, int], int] = {}
        self.max_cells = max_cells
        self.calls = self.hits = self.base = self.misses = self.pairs = 0

    def path(self, s: str) -> list[int]:
        """Numbers of the prefixes of ``s``, the empty one first."""
        node, out = 0, [0]
        for symbol in s:
            below = self.children[node]
            if symbol not in below:
                below[symbol] = len(self.children)
                self.children.append({})
            node = below[symbol]
            out.append(node)
        return out

    def distance(self, s: str, t: str) -> int:
        if self.max_cells is not None and len(self.cells) > self.max_cells:
            self.cells.clear()  # costs reuse, never correctness
        rows, columns, cells = self.path(s), self.path(t), self.cells
        self.pairs += 1
        value = 0
        stack: list[list[int]] = [[len(s), len(t), 0, 0, 0]]
        while stack:
            frame = stack[-1]
            i, j, stage = frame[0], frame[1], frame[2]
            if stage == 0:
                self.calls += 1
                known = cells.get((rows[i], columns[j]))
                if known is not None:
                    self.hits += 1
                    value = known
                elif not i or not j:
                    self.base += 1
                    value = i + j
                else:
                    frame[2] = 1
                    stack.append([i - 1, j - 1, 0, 0, 0])
                    continue
                stack.pop()
            elif stage == 1:
                frame[2], frame[3] = 2, value + (s[i - 1] != t[j - 1])
                stack.append([i - 1, j, 0, 0, 0])
            elif stage == 2:
                frame[2], frame[4] = 3, value + 1
                stack.append([i, j - 1, 0, 0, 0])
            else:
                value = min(frame[3], frame[4], value + 1)
                cells[rows[i], columns[j]] = value
                self.misses += 1
                stack.pop()
        return value

    def counters(self) -> dict[str, int]:
        return {k: getattr(self, k) for k in ("pairs", "calls", "hits", "base", "misses")}


def memo_distance(s: str, t: str, memo: Memo | None = None) -> int:
    """Distance by memoised recursion; a memo that is passed in is used and extended."""
    return (Memo() if memo is None else memo).distance(s, t)


def row_distance(s: str, t: str) -> int:
    """Distance bottom-up, with one row of the table at a time."""
    if len(s) < len(t):
        s, t = t, s
    row = list(range(len(t) + 1))
    for i, a in enumerate(s, 1):
        corner, row[0] = row[0], i
        for j, b in enumerate(t, 1):
            corner, row[j] = row[j], min(corner + (a != b), row[j] + 1, row[j - 1] + 1)
    return row[-1]


def distance_table(s: str, t: str) -> Iterator[tuple[int, int, str, str, int]]:
    """All pairs of non-empty prefixes with their distance."""
    memo = Memo()
    memo.distance(s, t)
    rows, columns = memo.path(s), memo.path(t)
    for i in range(1, len(s) + 1):
        for j in range(1, len(t) + 1):
            yield i, j, s[:i], t[:j], memo.cells[rows[i], columns[j]]


def edit_script(s: str, t: str) -> list[dict]:
    """Operations that turn ``s`` into ``t``; among equals keep or replace, then delete, then insert."""
    table = [[i + j if not i or not j else 0 for j in range(len(t) + 1)] for i in range(len(s) + 1)]
    for i, a in enumerate(s, 1):
        for j, b in enumerate(t, 1):
            table[i][j] = min(table[i - 1][j - 1] + (a != b), table[i - 1][j] + 1, table[i][j - 1] + 1)
    i, j, out = len(s), len(t), []
    while i or j:
        if i and j and table[i][j] == table[i - 1][j - 1] + (s[i - 1] != t[j - 1]):
            i, j = i - 1, j - 1
            out.append({"op": "keep" if s[i] == t[j] else "replace", "pos_s": i, "pos_t": j, "from": s[i], "to": t[j]})
        elif i and table[i][j] == table[i - 1][j] + 1:
            i -= 1
            out.append({"op": "delete", "pos_s": i, "pos_t": j, "from": s[i], "to": ""})
        else:
            j -= 1
            out.append({"op": "insert", "pos_s": i, "pos_t": j, "from": "", "to": t[j]})
    return out[::-1]


def apply_script(s: str, script: Iterable[dict]) -> str:
    """The string that a script makes of ``s``."""
    at, out = 0, []
    for step in script:
        if step["op"] != "insert":
            if s[at] != step["from"]:
                raise ValueError(f"{step} does not fit at {at}")
            at += 1
        if step["op"] != "delete":
            out.append(step["to"])
    if at != len(s):
        raise ValueError("the script ends before the string")
    return "".join(out)


class Trie:
    """Prefixes of a block of strings, by level: parent in the level above, symbol, strings that end there."""

    def __init__(self, strings: Sequence[str]) -> None:
        self.size = len(strings)
        order = sorted(range(len(strings)), key=strings.__getitem__)
        self.parents: list[np.ndarray] = []
        self.symbols: list[np.ndarray] = []
        self.ends: list[tuple[np.ndarray, np.ndarray]] = []  # nodes of the level, strings that end in them
        node = np.zeros(len(strings), np.int64)  # of each string in the level reached
        alive, level = order, 0
        while True:
            done = [k for k in alive if len(strings[k]) == level]
            self.ends.append((node[done], np.array(done, np.int64)))
            alive = [k for k in alive if len(strings[k]) > level]
            if not alive:
                break
            parent = node[alive]
            symbol = np.array([ord(strings[k][level]) for k in alive], np.int64)
            new = np.ones(len(alive), bool)
            new[1:] = (parent[1:] != parent[:-1]) | (symbol[1:] != symbol[:-1])
            node[alive] = np.cumsum(new) - 1
            self.parents.append(parent[new])
            self.symbols.append(symbol[new])
            level += 1

    @property
    def levels(self) -> int:
        return len(self.parents)

    @property
    def nodes(self) -> int:
        return sum(map(len, self.parents))


def trie_block(a: Trie, b: Trie) -> np.ndarray:
    """Distances of all strings of one block to all of another.

    The memo of a block is the matrix (prefixes of one) x (prefixes of the other). It is
    filled level by level with whole-matrix operations; of the first block only two
    levels are held at a time.
    """
    longest = max(a.levels, b.levels)
    kind = np.uint8 if longest < 255 else np.uint16 if longest < 65_535 else np.int32
    out = np.zeros((a.size, b.size), kind)
    above = [np.zeros((1, 1), kind)] + [np.full((1, len(p)), level, kind) for level, p in enumerate(b.parents, 1)]

    def emit(level: int, row: list[np.ndarray]) -> None:
        nodes, strings = a.ends[level]
        if len(strings):
            for matrix, (ends, others) in zip(row, b.ends, strict=True):
                if len(others):
                    out[np.ix_(strings, others)] = matrix[np.ix_(nodes, ends)]

    emit(0, above)
    for level, (up, symbol) in enumerate(zip(a.parents, a.symbols, strict=True), 1):
        row = [np.full((len(up), 1), level, kind)]
        for k, (left, other) in enumerate(zip(b.parents, b.symbols, strict=True), 1):
            best = above[k - 1][np.ix_(up, left)] + (symbol[:, None] != other[None, :]).astype(kind)
            np.minimum(best, above[k][up] + kind(1), out=best)
            np.minimum(best, row[k - 1][:, left] + kind(1), out=best)
            row.append(best)
        emit(level, row)
        above = row
    return out


#: Distances of one slice of rows that are held at once.
SLICE_CELLS = 1 << 19
#: Strings below which a class of short strings is filled together with the next longer one.
CLASS_STRINGS = 256
#: Symbols from which a string is long, and long strings up to which each is compared by itself.
LONG, MOST_LONG = 256, 64
_OUTSIDE = 0xFFFFFFFF


def _symbol_rows(strings: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of the strings, one row each, ``_OUTSIDE`` beyond their ends, and their lengths."""
    lengths = np.fromiter(map(len, strings), np.int64, len(strings))
    width = max(1, int(lengths.max(initial=0)))
    symbols = np.array(strings, f"<U{width}").view(np.uint32).reshape(len(strings), width)
    symbols[np.arange(width)[None, :] >= lengths[:, None]] = _OUTSIDE
    return symbols, lengths


class Alphabet:
    """Rows of symbols: their places in order, and one more for any other."""

    def __init__(self, strings: Sequence[str]) -> None:
        self.codes = np.array(sorted(map(ord, set().union(*strings))), np.uint32)
        self.other, self.table = len(self.codes), None
        if self.other and self.codes[-1] < 1 << 12:
            self.table = np.full(int(self.codes[-1]) + 2, self.other)
            self.table[self.codes] = np.arange(self.other)

    def rows(self, symbols: np.ndarray) -> np.ndarray:
        if not self.other:
            return np.full(symbols.shape, self.other)
        if self.table is not None:
            return self.table[np.minimum(symbols, len(self.table) - 1)]
        at = np.minimum(np.searchsorted(self.codes, symbols), self.other - 1)
        return np.where(self.codes[at] == symbols, at, self.other)


class BitColumns:
    """Strings of similar length as bit vectors: for each symbol the places where it stands in each string."""

    def __init__(self, strings: Sequence[str], places: np.ndarray, alphabet: Alphabet) -> None:
        symbols, self.lengths = _symbol_rows(strings)
        self.places, longest = places, int(self.lengths.max())
        self.kind = np.uint8 if longest <= 8 else np.uint16 if longest <= 16 else np.uint32 if longest <= 32 else np.uint64
        self.size = 8 * np.dtype(self.kind).itemsize
        rows, each = alphabet.rows(symbols), np.arange(len(strings))
        self.equal, self.masks = [], []
        ones = np.array([(1 << k) - 1 for k in range(self.size + 1)], np.uint64).astype(self.kind)
        for first in range(0, max(longest, 1), self.size):
            equal = np.zeros((alphabet.other + 1, len(strings)), self.kind)
            for k in range(first, min(first + self.size, symbols.shape[1])):
                equal[rows[:, k], each] |= self.kind(1 << (k - first))
            equal[alphabet.other] = 0
            self.equal.append(equal)
            self.masks.append(ones[np.clip(self.lengths - first, 0, self.size)])


def _levels(strings: Sequence[str], alphabet: Alphabet) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]]:
    """Trie of ascending strings: the empty ones, then by level the parents, symbols' rows, strings that end and their nodes."""
    symbols, lengths = _symbol_rows(strings)
    rows = alphabet.rows(symbols)
    differs = symbols[1:] != symbols[:-1]
    shared = np.zeros(len(strings), np.int64)
    shared[1:] = np.where(differs.any(1), differs.argmax(1), symbols.shape[1])
    out, before = [], np.zeros(len(strings), np.int64)
    for level in range(int(lengths.max(initial=0))):
        new = (lengths > level) & (shared <= level)
        node = np.cumsum(new) - 1
        ends = np.flatnonzero(lengths == level + 1)
        out.append((before[new], rows[new, level], ends, node[ends]))
        before = node
    return np.flatnonzero(lengths == 0), out


def _fill(size: int, empty: np.ndarray, levels: list, columns: BitColumns, begin: int, kind: type) -> np.ndarray:
    """Distances of the ``size`` strings of a trie to the columns from ``begin`` on.

    A node holds, for every column, the table's column of its prefix as two bit vectors, the
    places where the distance rises and falls by one; a child follows from its parent by a
    fixed number of operations on whole words.
    """
    equal = [np.ascontiguousarray(e[:, begin:]) for e in columns.equal]
    masks, n, top = [m[begin:] for m in columns.masks], len(columns.lengths) - begin, columns.size - 1
    out = np.empty((size, n), kind)
    out[empty] = columns.lengths[begin:]
    rises = [np.full((1, n), ~columns.kind(0)) for _ in equal]
    falls = [np.zeros((1, n), columns.kind) for _ in equal]
    for level, (parents, rows, ends, nodes) in enumerate(levels, 1):
        up, down = [], []
        carry_up = carry_down = None
        for word, table in enumerate(equal):
            e, p, m = table.take(rows, axis=0), rises[word].take(parents, axis=0), falls[word].take(parents, axis=0)
            vertical = e | m
            if word:
                e |= carry_down
            across = e & p
            across += p
            across ^= p
            across |= e
            ph = across | p
            np.invert(ph, out=ph)
            ph |= m
            p &= across
            next_up, next_down = (ph >> top, p >> top) if word + 1 < len(equal) else (None, None)
            ph <<= 1
            p <<= 1
            ph |= carry_up if word else columns.kind(1)
            if word:
                p |= carry_down
            carry_up, carry_down = next_up, next_down
            np.bitwise_or(vertical, ph, out=m)
            np.invert(m, out=m)
            m |= p
            ph &= vertical
            up.append(m)
            down.append(ph)
        rises, falls = up, down
        if len(ends):
            found = np.full((len(ends), n), level, kind)
            for mask, p, m in zip(masks, rises, falls, strict=True):
                found += np.bitwise_count(p[nodes] & mask)
                found -= np.bitwise_count(m[nodes] & mask)
            out[ends] = found
    return out


def _classes(strings: Sequence[str], alphabet: Alphabet) -> list[BitColumns]:
    lengths = np.fromiter(map(len, strings), np.int64, len(strings))
    bounds, held, out = [8, 16, 32, 64], np.zeros(0, np.int64), []
    while bounds[-1] < lengths.max():
        bounds.append(bounds[-1] * 2)
    for low, high in zip([-1, *bounds], bounds, strict=False):
        held = np.concatenate([held, np.flatnonzero((lengths > low) & (lengths <= high))])
        if len(held) >= CLASS_STRINGS or (len(held) and not (lengths > high).any()):
            held.sort()
            out.append(BitColumns([strings[k] for k in held.tolist()], held, alphabet))
            held = held[:0]
    return out


def long_distances(long: str, others: Sequence[str]) -> list[int]:
    """Distances of one long string to others, its places held in whole numbers of any size."""
    every, places, out = (1 << len(long)) - 1, {}, []
    for k, symbol in enumerate(long):
        places[symbol] = places.get(symbol, 0) | 1 << k
    for other in others:
        p, m = every, 0
        for symbol in other:
            e = places.get(symbol, 0)
            vertical = e | m
            across = (((e & p) + p) ^ p) | e
            ph, mh = (m | ~(across | p)) & every, p & across
            ph, mh = (ph << 1 | 1) & every, mh << 1 & every
            p, m = (mh | ~(vertical | ph)) & every, ph & vertical
        out.append(len(other) + p.bit_count() - m.bit_count())
    return out


def _apart(strings: Sequence[str]) -> tuple[list[int], list[int]]:
    """Places of the strings to fill together, and of a few long ones that would make every step of the others wide."""
    long = [k for k, s in enumerate(strings) if len(s) > LONG]
    if not long or len(long) > MOST_LONG:
        return list(range(len(strings))), []
    return [k for k, s in enumerate(strings) if len(s) <= LONG], long


def bit_blocks(left: Sequence[str], right: Sequence[str] | None = None, lead: int = 0) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, int]]:
    """(rows, places, distances, square): strings of ``left`` at ``rows`` against those of ``right`` at ``places``.

    ``left`` ascends. Without ``right`` its own strings are the others, and every pair comes once,
    but for the first ``square`` places: they are among the rows, so that these pairs come in both
    orders, and each row with itself. With ``right`` ``square`` is 0. Slices of rows end where the
    leading ``lead`` symbols change, unless so many strings share them.
    """
    alone = right is None
    if not left or not (alone or right):
        return
    ends = left[0], left[-1], min(left if alone else right), max(left if alone else right)
    low, high = min(ends), max(ends)
    common = next((k for k, (a, b) in enumerate(zip(low, high, strict=False)) if a != b), min(len(low), len(high)))
    if common:  # a lead that all share changes no distance
        left, lead = [s[common:] for s in left], max(0, lead - common)
        right = None if alone else [s[common:] for s in right]
    others = left if alone else right
    kind = np.uint8 if max(max(map(len, left)), max(map(len, others))) < 256 else np.int32
    some, long = _apart(left)
    same, far = (some, long) if alone else _apart(others)
    for number, k in enumerate(long):
        against = same + far[number + 1 :] if alone else same + far
        if against:
            yield np.array([k]), np.array(against), np.array([long_distances(left[k], [others[x] for x in against])], kind), 0
    if not alone and some:
        for k in far:
            yield np.array(some), np.array([k]), np.array(long_distances(others[k], [left[x] for x in some]), kind)[:, None], 0
    rows, columns_at = np.array(some, np.int64), np.array(same, np.int64)
    left, others = [left[k] for k in some], [others[k] for k in same]
    if not left or not others:
        return
    alphabet = Alphabet(others)
    classes = _classes(others, alphabet)
    most = min(1024, max(16, SLICE_CELLS // len(others)))
    first = 0
    while first < len(left):
        last = min(first + most, len(left))
        if lead and last < len(left):
            cut = last
            while cut > first and left[cut][:lead] == left[cut - 1][:lead]:
                cut -= 1
            last = cut if cut > first else last
        empty, levels = _levels(left[first:last], alphabet)
        for columns in classes:
            begin, square = (int(x) for x in np.searchsorted(columns.places, (first, last))) if alone else (0, 0)
            if begin < len(columns.places):
                distances = _fill(last - first, empty, levels, columns, begin, kind)
                yield rows[first:last], columns_at[columns.places[begin:]], distances, square - begin if alone else 0
        first = last


def _counts(distances: np.ndarray) -> np.ndarray:
    if distances.dtype == np.uint8 and distances.size > 1 << 17:
        flat = np.ascontiguousarray(distances).reshape(-1)
        two = np.bincount(flat[: len(flat) // 2 * 2].view(np.uint16), minlength=1 << 16).reshape(256, 256)
        out = two.sum(0) + two.sum(1)
        if len(flat) % 2:
            out[flat[-1]] += 1
        return out
    return np.bincount(distances.ravel(), minlength=256)


def block_histogram(left: Sequence[str], right: Sequence[str] | None = None, lead: int = 0) -> np.ndarray:
    """Pairs by distance of ``left`` with ``right``, or of distinct ascending ``left`` among themselves, each once."""
    twice = np.zeros(256, np.int64)
    for _, _, distances, square in bit_blocks(left, right, lead):
        for part, weight in ((distances[:, :square], 1), (distances[:, square:], 2)):
            if part.size:
                found = _counts(part) * weight
                if len(found) > len(twice):
                    twice = np.concatenate([twice, np.zeros(len(found) - len(twice), np.int64)])
                twice[: len(found)] += found
    if right is None:
        twice[0] = 0  # only each string with itself
    return twice // 2


def block_nearest(queries: Sequence[str], strings: Sequence[str], k: int) -> Iterator[tuple[str, str, int]]:
    """(s, t, distance): of each query the ``k`` nearest other strings, ties by order; both sides distinct and ascending."""
    best: list[list[int]] = [[] for _ in queries]
    for rows, places, distances, _ in bit_blocks(queries, strings):
        ranked = distances.astype(np.int64) * len(strings) + places
        if k + 1 < ranked.shape[1]:  # one more, for the query itself
            ranked = np.partition(ranked, k, axis=1)[:, : k + 1]
        for row, found in zip(rows.tolist(), ranked.tolist(), strict=True):
            best[row] += found
    for s, found in zip(queries, best, strict=True):
        for x in sorted(x for x in found if x >= len(strings))[:k]:
            yield s, strings[x % len(strings)], x // len(strings)
