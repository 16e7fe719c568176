"""Words of whole texts as 64-bit hashes, for a whole Arrow column at once and without a Python loop over words.

A word's hash is a polynomial over its bytes modulo 2**64, each byte standing for a random number, taken from prefix sums
and then mixed: equal words have equal hashes, and others differ but for chance (2**-64 a pair).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

_BASE = 0x9E3779B97F4A7C15  # odd, so that it has an inverse modulo 2**64
_BYTES = np.random.Generator(np.random.PCG64(20240607)).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]

SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: All ASCII but letters parts words; bytes of other scripts count as letters.
NOT_LETTER = np.array([b < 128 and not chr(b).isalpha() for b in range(256)])
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers whose every output bit depends on every input bit."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        for i, base in enumerate((_BASE, pow(_BASE, -1, 2**64))):
            x = np.full(n, np.uint64(base))
            x[0] = 1
            _POWERS[i] = np.multiply.accumulate(x)
    return _POWERS[0][:n], _POWERS[1][:n]


@dataclass
class Words:
    """Words of consecutive rows: row r of the column (from first) has words bounds[r]..bounds[r + 1]."""

    first: int
    bounds: np.ndarray
    hashes: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    data: np.ndarray
    row_starts: np.ndarray

    def rows(self) -> int:
        return len(self.bounds) - 1

    def prefix(self, n: int) -> np.ndarray:
        """Hashes of the words' first n bytes (whole words where they are shorter)."""
        return _hash(self.data, self.starts, np.minimum(self.starts + n, self.ends))

    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(self.rows()), np.diff(self.bounds))


def _hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    up, down = _powers(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTES[data] * up[:-1], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def split_words(column: pa.Array, apart: np.ndarray = SPACE, lower: bool = True, block: int = 1 << 20) -> Iterator[Words]:
    """Words (runs of bytes that are not in apart) of every row, in blocks of rows of about so many bytes. Null rows have none."""
    column = column.cast(pa.large_string()).fill_null("")
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    if not n:
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + block, "right")) - 1)
        data = raw[offsets[at] : offsets[to]]
        if lower:
            data = _LOWER[data]
        rows = offsets[at : to + 1] - offsets[at]
        word = np.zeros(len(data) + 1, bool)
        word[:-1] = ~apart[data]
        begin = word.copy()
        begin[1:] &= ~word[:-1]
        inner = rows[:-1]
        begin[inner] = word[inner]
        end = np.zeros(len(data) + 1, bool)
        end[1:] = word[:-1] & ~word[1:]
        edge = rows[1:][rows[1:] > rows[:-1]]
        end[edge] |= word[edge - 1]
        starts, ends = np.flatnonzero(begin), np.flatnonzero(end)
        yield Words(at, np.searchsorted(starts, rows).astype(np.int64), _hash(data, starts, ends), starts, ends, data, rows)
        at = to


def windows(words: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of n words that lie in one row, and the index of each run's first word."""
    v = words.hashes
    if len(v) < n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    total = np.zeros(len(v) - n + 1, np.uint64)
    for k in range(n):
        total = total * np.uint64(_BASE) + v[k : len(v) - n + 1 + k]
    row = words.row_of()
    inside = np.flatnonzero(row[: len(v) - n + 1] == row[n - 1 :])
    return mix(total[inside]), inside
