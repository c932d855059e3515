"""Vectorised words and word hashes over Arrow string columns.

Texts are handled as one flat byte buffer a slice of rows, so memory is bounded by the
slice (``slices``) and no Python object is made for a word.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_rng = np.random.default_rng(20240229)
_TABLE = _rng.integers(1, 2**63, 256, dtype=np.uint64) | np.uint64(1)
_BASE = int(_rng.integers(2**40, 2**63)) | 1
_INVERSE = pow(_BASE, -1, 2**64)
_POWERS: dict[int, np.ndarray] = {}

#: The bytes of white space that separate words.
SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def _powers(base: int, n: int) -> np.ndarray:
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        out = np.full(max(n, 1 << 16), base, np.uint64)
        out[0] = 1
        _POWERS[base] = have = np.multiply.accumulate(out)
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def slices(column: pa.Array | pa.ChunkedArray, limit: int = 250_000):
    """Yield ``(first_row, data, offsets)`` for runs of rows of about ``limit`` bytes; null is empty.

    A text longer than ``limit`` forms a slice of its own, so it is never cut.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_binary())
    if not len(column):
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset:column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    row = 0
    while row < len(column):
        end = int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1
        end = min(len(column), max(end, row + 1))
        yield row, data[offsets[row]:offsets[end]], offsets[row:end + 1] - offsets[row]
        row = end


def spans(data: np.ndarray, offsets: np.ndarray):
    """Byte starts and ends of the words of all rows, and the first word of each row (plus the total)."""
    word = np.zeros(len(data) + 1, bool)
    word[:-1] = ~SPACE[data]
    before = np.zeros(len(data) + 1, bool)
    before[1:] = word[:-1]
    border = np.zeros(len(data) + 1, bool)
    border[offsets] = True
    starts = np.flatnonzero(word & (~before | border))
    ends = np.flatnonzero(before & (~word | border))
    first = np.searchsorted(starts, offsets)
    return starts, ends, first


class Hasher:
    """Prefix sums of one slice, from which the hash of any byte range follows."""

    def __init__(self, data: np.ndarray, lower: bool = False):
        if lower:
            data = _LOWER[data]
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(_TABLE[data] * _powers(_BASE, len(data)), out=self.sums[1:])

    def __call__(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        h = (self.sums[ends] - self.sums[starts]) * _powers(_INVERSE, len(self.sums))[starts]
        return mix(h + (ends - starts).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def word_hashes(data: np.ndarray, offsets: np.ndarray, lower: bool = False):
    """64-bit hashes of all words and the first word of each row (plus the total)."""
    starts, ends, first = spans(data, offsets)
    return Hasher(data, lower)(starts, ends), first


def grams(h: np.ndarray, n: int, seed: int = 0) -> np.ndarray:
    """Hash of the ``n`` words from each word on (the last n-1 entries are dropped)."""
    m = max(0, len(h) - n + 1)
    out = np.full(m, np.uint64(seed * 2 + 1), np.uint64)
    for j in range(n):
        out = out * np.uint64(0xD1342543DE82EF95) + h[j:j + m]
    return mix(out)


def row_of(first: np.ndarray) -> np.ndarray:
    """The row of every word."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))
