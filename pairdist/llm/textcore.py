"""Vectorised text primitives over Arrow string batches.

Texts stay UTF-8 bytes in one buffer; words, windows and n-grams are found with
numpy over the whole slice, so no Python code runs per word. A slice holds half
a MB of text (or one longer text), which bounds the memory of a worker.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa

#: Bytes of text handled at once; one longer text is still handled whole.
SLICE_BYTES = 1 << 19

U64 = np.uint64
_BASE = U64(0x9E3779B97F4A7C4B)  # 3 modulo 8, so that differences of powers keep few factors of two
_INVERSE = U64(pow(int(_BASE), -1, 1 << 64))
_SYMBOL = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)

#: Space and the control characters 0x09 to 0x0D part words.
WHITE = np.zeros(256, bool)
WHITE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: Every ASCII character but letters and digits.
PUNCTUATED = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32

_powers: dict[str, np.ndarray] = {}


def _power(kind: str, n: int) -> np.ndarray:
    """The first ``n`` powers of the base or of its inverse."""
    have = _powers.get(kind)
    if have is None or len(have) < n:
        have = np.full(max(n, SLICE_BYTES + 1), _BASE if kind == "up" else _INVERSE, U64)
        have[0] = 1
        have = _powers[kind] = np.multiply.accumulate(have)
    return have[:n]


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """Finaliser of 64-bit hashes."""
    x = x + U64((seed * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) % (1 << 64))
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


class Texts(NamedTuple):
    """Texts ``first`` to ``first + n - 1`` of a batch: bytes and n + 1 offsets into them."""

    first: int
    data: np.ndarray
    offsets: np.ndarray

    @property
    def n(self) -> int:
        return len(self.offsets) - 1

    def piece(self, i: int) -> bytes:
        return self.data[self.offsets[i] : self.offsets[i + 1]].tobytes()


def slices(column: pa.Array | pa.ChunkedArray, limit: int = SLICE_BYTES) -> Iterator[Texts]:
    """The texts of an Arrow string column in slices; null is the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = column.chunk(0) if column.num_chunks else pa.array([], pa.string())
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    if not n:
        return
    _, offsets, data = column.buffers()
    ends = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(ends, ends[i] + limit, "right")) - 1)
        yield Texts(i, raw[ends[i] : ends[j]], ends[i : j + 1] - ends[i])
        i = j


class Words(NamedTuple):
    start: np.ndarray
    end: np.ndarray
    text: np.ndarray  # index of the text of each word


def words(t: Texts, parts: np.ndarray = WHITE) -> Words:
    """Maximal runs of bytes that are not separators, in order."""
    if not len(t.data):
        none = np.zeros(0, np.int64)
        return Words(none, none, none)
    inside = ~parts[t.data]
    head = np.zeros(len(t.data) + 1, bool)
    head[t.offsets] = True
    start = inside.copy()
    start[1:] &= ~inside[:-1] | head[1:-1]
    end = inside.copy()
    end[:-1] &= ~inside[1:] | head[1:-1]
    s = np.flatnonzero(start)
    return Words(s, np.flatnonzero(end) + 1, owner(t, s))


def owner(t: Texts, at: np.ndarray) -> np.ndarray:
    """The index of the text that holds each byte position."""
    return np.searchsorted(t.offsets, at, "right") - 1


def sums(data: np.ndarray) -> np.ndarray:
    """Prefix sums from which ``span_hash`` takes the hash of any span."""
    out = np.zeros(len(data) + 1, U64)
    np.cumsum(_SYMBOL[data] * _power("up", len(data)), out=out[1:])
    return out


def span_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte spans, equal for equal spans wherever they stand."""
    return mix((prefix[end] - prefix[start]) * _power("down", len(prefix))[start] + (end - start).astype(U64) * U64(0xD6E8FEB86659FD93))


def windows(hashes: np.ndarray, text: np.ndarray, n: int, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all windows of ``n`` items within a text, and the index of their first items."""
    m = len(hashes) - n + 1
    if m <= 0:
        return np.zeros(0, U64), np.zeros(0, np.int64)
    whole = np.flatnonzero(text[:m] == text[n - 1 :])
    total = np.zeros(len(whole), U64)
    for k in range(n):
        total = total * U64(0x9FB21C651E98DF25) + hashes[whole + k]
    return mix(total, seed + n), whole


def count(text: np.ndarray, n: int) -> np.ndarray:
    return np.bincount(text, minlength=n).astype(np.int64) if len(text) else np.zeros(n, np.int64)


def repeated(hashes: np.ndarray, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Whether an item occurs twice or more in its text, and whether it is the first of its kind."""
    if not len(hashes):
        return np.zeros(0, bool), np.zeros(0, bool)
    key = mix(hashes ^ mix(text.astype(U64), 7))
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    more, first = np.zeros(len(key), bool), np.ones(len(key), bool)
    more[order[1:]] |= same
    more[order[:-1]] |= same
    first[order[1:]] = ~same
    return more, first
