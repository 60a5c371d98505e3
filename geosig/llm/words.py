"""Words and their hashes, vectorised over Arrow string columns.

A block of texts is one byte buffer; words are runs of bytes outside a set of
separators, and every hash below comes from prefix sums over that buffer, so
the cost a byte does not depend on how texts are cut into rows.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
PLAIN = np.arange(256, dtype=np.uint8)
#: A-Z to a-z, other bytes as they are
LOWER = PLAIN.copy()
LOWER[0x41:0x5B] += 32
#: separators of the alphanumeric words: all ASCII but digits and letters
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[:0x80] = True
NOT_ALNUM[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B)]] = False

ODD, ODD2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (splitmix)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


class _Powers:
    """Powers of an odd number and of its inverse modulo 2^64, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inverse = np.uint64(base), np.uint64(pow(base, -1, 2**64))
        self.up = self.down = np.ones(0, np.uint64)

    def __call__(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            n = max(n, 1 << 16)
            self.up, self.down = _powers(self.base, n), _powers(self.inverse, n)
        return self.up, self.down


_CHAR, _WORD, _WORD2 = _Powers(0x9E3779B97F4A7C15), _Powers(0xC2B2AE3D27D4EB4F), _Powers(0xD6E8FEB86659FD93)
_TABLE = mix(np.arange(1, 257, dtype=np.uint64) * ODD)


class Block:
    """Words of some texts: ``start``/``end`` byte of each word, ``first`` word of each text (one more at the end)."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, separators: np.ndarray = SPACE, fold: np.ndarray = PLAIN):
        base = int(offsets[0])
        self.bytes = fold[data[base : int(offsets[-1])]]
        self.offsets = offsets = offsets.astype(np.int64) - base
        n = len(self.bytes)
        inside = np.zeros(n + 1, bool)
        inside[:n] = ~separators[self.bytes]
        edge = np.zeros(n + 1, bool)
        edge[offsets] = True
        before = np.zeros(n + 1, bool)
        before[1:] = inside[:-1]
        self.start = np.flatnonzero(inside & (edge | ~before))
        self.end = np.flatnonzero(before & (edge | ~inside))
        self.first = np.searchsorted(self.start, offsets)
        self.n_words = np.diff(self.first)

    def __len__(self) -> int:
        return len(self.offsets) - 1

    def hashes(self) -> np.ndarray:
        """A nonzero 64-bit hash of every word."""
        n = len(self.bytes)
        up, down = _CHAR(n + 1)
        total = np.zeros(n + 1, np.uint64)
        np.cumsum(_TABLE[self.bytes] * up[:n], out=total[1:])
        return mix((total[self.end] - total[self.start]) * down[self.start]) | np.uint64(1)

    def word(self, i: int) -> bytes:
        return self.bytes[self.start[i] : self.end[i]].tobytes()

    def doc_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(len(self)), self.n_words)

    def room(self) -> np.ndarray:
        """For each word, the words from it to the end of its text."""
        return np.repeat(self.first[1:], self.n_words) - np.arange(len(self.start))


def grams(h: np.ndarray, k: int, second: bool = False) -> np.ndarray:
    """Hash of every run of ``k`` consecutive values of ``h``; n - k + 1 of them. Runs over text ends are for the caller to drop."""
    n = len(h)
    if n < k:
        return np.zeros(0, np.uint64)
    up, down = (_WORD2 if second else _WORD)(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(h * up[:n], out=total[1:])
    return mix((total[k:] - total[:-k]) * down[: n - k + 1] + np.uint64(k))


def spread(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenation of the ranges [start, start + length)."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    shift = np.repeat(starts - np.concatenate([[0], np.cumsum(lengths)[:-1]]), lengths)
    return np.arange(total) + shift


def covered(n: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Which of n positions lie in any [start, end)."""
    edges = np.zeros(n + 1, np.int64)
    np.add.at(edges, starts, 1)
    np.add.at(edges, ends, -1)
    return np.cumsum(edges[:n]) > 0


def text_buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if offsets is not None else np.zeros(1, np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)), offs


def slices(offsets: np.ndarray, most: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``most`` bytes of text; a longer text is a range of its own."""
    n, at = len(offsets) - 1, 0
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1
        to = min(max(to, at + 1), n)
        yield at, to
        at = to


def as_int64(x: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(x).view(np.int64) if x.dtype == np.uint64 else x.astype(np.int64))


def give_back() -> None:
    """Return freed memory to the machine: idle Python workers live beside the next stage's."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # a C library without it
        pass
