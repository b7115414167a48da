"""Texts as UTF-8 bytes in numpy: chunks of whole documents, substring hashes, words and shingles.

A hash of any substring comes from two prefix sums: with ``T`` a table of random 64-bit numbers
and ``m`` an odd multiplier, ``prefix[i]`` adds ``T[byte] * m**-j`` for j < i, so that
``(prefix[e] - prefix[s]) * m**s`` depends on the bytes alone and not on where they stand.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Small enough that the arrays over a chunk stay in a core's cache.
CHUNK = 1 << 18
_M = 0xD1342543DE82EF95
_U = np.uint64
_powers: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit."""
    x = x ^ (x >> _U(31))
    x *= _U(0x7FB5D329728EA185)
    x ^= x >> _U(27)
    x *= _U(0x81DADEF4BC2DD44D)
    x ^= x >> _U(33)
    return x


TABLE = mix(np.arange(1, 257, dtype=_U) * _U(0x9E3779B97F4A7C15))
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(9, 14)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """m**i and m**-i for i up to n."""
    if not _powers or len(_powers[0]) <= n:
        size = max(n + 1, CHUNK + 1)
        up, down = np.full(size, _M, _U), np.full(size, pow(_M, -1, 1 << 64), _U)
        up[0] = down[0] = 1
        _powers[:] = [np.multiply.accumulate(up), np.multiply.accumulate(down)]
    return _powers[0], _powers[1]


class Hasher:
    """Hashes of substrings of one byte array."""

    def __init__(self, data: np.ndarray):
        self.up, down = powers(len(data))
        self.prefix = np.zeros(len(data) + 1, _U)
        np.cumsum(TABLE[data] * down[: len(data)], out=self.prefix[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.prefix[end] - self.prefix[start]) * self.up[start])

    def every(self, width: int, mixed: bool = True) -> np.ndarray:
        """The hash of every substring of this width; where only the upper bits are compared, it needs no mixing."""
        n = len(self.prefix) - width
        if n <= 0:
            return np.zeros(0, _U)
        h = self.prefix[width:] - self.prefix[:n]
        h *= self.up[:n]
        return mix(h) if mixed else h


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column, and the n + 1 offsets of its rows; null counts as empty."""
    column = column.fill_null("") if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else column.fill_null(b"")
    column = column.cast(pa.large_binary())
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if offsets else np.zeros(1, np.int64)
    return (np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8)), at


def chunks(column: pa.Array, limit: int = CHUNK) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, bytes, offsets from 0) of runs of whole rows of about ``limit`` bytes."""
    data, at = text_bytes(column)
    first = 0
    while first < len(column):
        last = max(first + 1, int(np.searchsorted(at, at[first] + limit, side="right")) - 1)
        yield first, last, data[at[first] : at[last]], at[first : last + 1] - at[first]
        first = last


def words(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of non-space bytes, and the n + 1 offsets of rows into them."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    inside = ~SPACE[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[at] = True
    starts = inside.copy()
    starts[1:] &= ~inside[:-1] | edge[1:-1]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:] | edge[1:-1]
    starts, ends = np.flatnonzero(starts), np.flatnonzero(ends) + 1
    return starts, ends, np.searchsorted(starts, at)


def word_hashes(data: np.ndarray, at: np.ndarray, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """A 64-bit hash of each word, and the offsets of rows into them. Only A-Z is lowered."""
    if lower:
        data = LOWER[data]
    starts, ends, rows = words(data, at)
    return Hasher(data).of(starts, ends), rows


def shingle_sets(data: np.ndarray, at: np.ndarray, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct hashes of each row's shingles of ``width`` words, and the offsets of rows into them.

    A row with fewer words has its whole sequence as one shingle; one without words has none.
    """
    hashes, rows = word_hashes(data, at)
    count = np.diff(rows)
    n = len(hashes)
    total = np.zeros(n, _U)
    for t in range(width):
        total[: max(0, n - t)] += hashes[t:] * powers(width)[0][t + 1]
    total = mix(total)
    full = np.maximum(count - width + 1, 0)
    out, sizes = [], np.zeros(len(count) + 1, np.int64)
    for i in np.flatnonzero(count):
        a = rows[i]
        if full[i]:
            s = np.unique(total[a : a + full[i]])
        else:
            c = int(count[i])
            s = mix(np.sum(hashes[a : a + c] * powers(width)[0][1 : c + 1], keepdims=True) + _U(c))
        out.append(s)
        sizes[i + 1] = len(s)
    return (np.concatenate(out) if out else np.zeros(0, _U)), np.cumsum(sizes)
