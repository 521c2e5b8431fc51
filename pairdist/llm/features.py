"""Hashed word and character n-gram features, pooled per text, and linear scoring.

Three blocks share one table of weights: single words, word pairs and characters
of 3 and 4 bytes. A block's features are shares (counts over the block's size), so
long and short texts compare, and a score is a mean of weights that numpy sums
without building a row per text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from pairdist.llm import textcore as tc

#: Hash slots of each block.
SLOTS = 1 << 13
BLOCKS = ("word", "pair", "char3", "char4")
DIMENSIONS = SLOTS * len(BLOCKS)
#: Entries of sparse rows that are multiplied at once.
PART = 1 << 19


def _slot(hashes: np.ndarray, block: int) -> np.ndarray:
    return (hashes >> tc.U64(64 - 13)).astype(np.int64) + block * SLOTS


def grams(t: tc.Texts) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each block, slots and texts of all n-grams of the slice."""
    w = tc.words(t)
    prefix = tc.sums(t.data)
    hashes = tc.span_hash(prefix, w.start, w.end)
    yield _slot(hashes, 0), w.text
    pair, first = tc.windows(hashes, w.text, 2)
    yield _slot(pair, 1), w.text[first]
    data = t.data.astype(np.uint32)
    for block, n in ((2, 3), (3, 4)):
        m = len(data) - n + 1
        if m <= 0:
            yield np.zeros(0, np.int64), np.zeros(0, np.int64)
            continue
        code = data[:m].copy()
        for k in range(1, n):
            code = (code << np.uint32(8)) | data[k : k + m]
        inside = np.ones(m, bool)
        for cut in t.offsets[1:-1]:
            inside[max(0, cut - n + 1) : cut] = False
        text = np.repeat(np.arange(t.n), np.diff(t.offsets))[:m]
        slot = ((code * np.uint32(0x9E3779B1)) >> np.uint32(32 - 13)).astype(np.int64) + block * SLOTS
        yield slot[inside], text[inside]


def linear(t: tc.Texts, weights: np.ndarray) -> np.ndarray:
    """Sum over blocks of the mean weight of the block's n-grams, for each text."""
    out = np.zeros(t.n)
    for slot, text in grams(t):
        size = np.bincount(text, minlength=t.n)
        out += np.bincount(text, weights[slot], t.n) / np.maximum(size, 1)
    return out


def vectors(t: tc.Texts) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Sparse shares of each text: slots and values."""
    parts = [(slot, text, 1.0 / np.maximum(np.bincount(text, minlength=t.n), 1)) for slot, text in grams(t)]
    keys = np.concatenate([text * DIMENSIONS + slot for slot, text, _ in parts])
    values = np.concatenate([share[text] for _, text, share in parts])
    kinds, at = np.unique(keys, return_inverse=True)
    total = np.bincount(at, values, len(kinds))
    cuts = np.searchsorted(kinds, np.arange(t.n + 1) * DIMENSIONS)
    for i in range(t.n):
        a, b = cuts[i], cuts[i + 1]
        yield (kinds[a:b] - i * DIMENSIONS).astype(np.int32), total[a:b].astype(np.float32)


class Sparse:
    """Rows of sparse vectors."""

    def __init__(self, sizes: np.ndarray, slot: np.ndarray, value: np.ndarray):
        self.n, self.slot, self.value = len(sizes), slot, value
        self.row = np.repeat(np.arange(self.n, dtype=np.int16 if self.n < 1 << 15 else np.int32), sizes)

    def _parts(self) -> Iterator[slice]:
        """Entries in parts, so that what a product needs besides the rows stays small."""
        return (slice(a, a + PART) for a in range(0, len(self.slot), PART))

    def dot(self, weights: np.ndarray) -> np.ndarray:
        out = np.zeros(self.n)
        for x in self._parts():
            out += np.bincount(self.row[x], self.value[x] * weights[self.slot[x]], self.n)
        return out

    def back(self, residual: np.ndarray) -> np.ndarray:
        out = np.zeros(DIMENSIONS)
        for x in self._parts():
            out += np.bincount(self.slot[x], self.value[x] * residual[self.row[x]], DIMENSIONS)
        return out


def descend(gradient, start: np.ndarray, steps: int, rate: float) -> np.ndarray:
    """Adam with a decaying rate; ``gradient`` maps parameters to their gradient."""
    x, m, v = start.astype(float).copy(), np.zeros(len(start)), np.zeros(len(start))
    for i in range(1, steps + 1):
        g = gradient(x)
        m = 0.9 * m + 0.1 * g
        v = 0.99 * v + 0.01 * g * g
        x -= rate * (1 - i / (steps + 1)) * (m / (1 - 0.9**i)) / (np.sqrt(v / (1 - 0.99**i)) + 1e-9)
    return x


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -60, 60)))
