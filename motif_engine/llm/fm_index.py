"""A compressed full-text index over integer sequences, searched for many patterns at once.

The index keeps the last column of the sorted suffixes as a wavelet matrix of packed bits
with one count a 64-bit word. Backward search narrows the suffix ranges of all patterns
together, one token at a time; a pattern whose range holds one suffix stops early, since
it occurs only where it came from.
"""

from __future__ import annotations

import numpy as np


class BitVector:
    """Packed bits with counts of the ones before each word."""

    def __init__(self, bits: np.ndarray):
        words = -(-(len(bits) + 1) // 64)
        padded = np.zeros(words * 64, np.uint8)
        padded[:len(bits)] = bits
        self.words = np.packbits(padded, bitorder="little").view(np.uint64)
        ones = np.bitwise_count(self.words).astype(np.int64)
        self.before = (np.cumsum(ones) - ones).astype(np.int32)

    def rank(self, i: np.ndarray) -> np.ndarray:
        """Ones before each position."""
        w = i >> 6
        mask = (np.uint64(1) << (i & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[w] + np.bitwise_count(self.words[w] & mask)


class WaveletMatrix:
    """Rank of any symbol before any position in as many steps as symbols have bits."""

    def __init__(self, values: np.ndarray, top: int):
        self.levels, v = [], values
        for bit in range(max(1, int(top).bit_length()) - 1, -1, -1):
            bits = (v >> bit & 1).astype(np.uint8)
            zero = bits == 0
            self.levels.append((bit, BitVector(bits), int(zero.sum())))
            v = np.concatenate((v[zero], v[~zero]))
        self.base = self._walk(np.arange(top + 1), np.zeros(top + 1, np.int64))

    def _walk(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        for bit, ones, zeros in self.levels:
            r = ones.rank(i)
            i = np.where(symbol >> bit & 1 == 1, zeros + r, i - r)
        return i

    def rank(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        return self._walk(symbol, i) - self.base[symbol]


def suffixes(text: np.ndarray, depth: int) -> np.ndarray:
    """Order of all suffixes by their first ``depth`` tokens (at least), by prefix doubling."""
    n = len(text)
    rank = np.unique(text, return_inverse=True)[1].astype(np.int64)
    order, done = np.argsort(rank, kind="stable"), 1
    while done < depth:
        nxt = np.zeros(n, np.int64)
        nxt[:n - done] = rank[done:] + 1
        key = rank * (n + 2) + nxt
        order = np.argsort(key, kind="stable")
        ordered = key[order]
        new = np.zeros(n, np.int64)
        new[order] = np.concatenate(([0], np.cumsum(ordered[1:] != ordered[:-1])))
        rank, done = new, done * 2
        if rank[order[-1]] == n - 1:
            break
    return order


class FMIndex:
    """Index of ``text`` (integers from 0; 0 is the separator) for patterns of up to ``depth`` tokens.

    Of the text and its sorted suffixes only the wavelet matrix and, by rank, the code of
    the owner of each suffix are kept.
    """

    def __init__(self, text: np.ndarray, owner: np.ndarray, depth: int):
        order = suffixes(text, depth)
        self.top = int(text.max(initial=0))
        self.counts = np.concatenate(([0], np.cumsum(np.bincount(text, minlength=self.top + 1))))
        self.matrix = WaveletMatrix(text[order - 1], self.top)
        self.owners, code = np.unique(owner, return_inverse=True)
        self.owner = code[order].astype(np.int32)

    def statistics(self, patterns: np.ndarray):
        """Backward search of each row of ``patterns``: the suffix range ``[lo, hi)`` of the part that was
        matched, and its length: the number of last tokens that occur at more than one place, or all."""
        last = patterns[:, -1]
        lo, hi = self.counts[last].copy(), self.counts[last + 1].copy()
        length = np.where(hi - lo > 1, 1, 0)
        for k in range(patterns.shape[1] - 2, -1, -1):
            go = np.flatnonzero(hi - lo > 1)
            if not len(go):
                break
            c = patterns[go, k]
            lo[go] = self.counts[c] + self.matrix.rank(c, lo[go])
            hi[go] = self.counts[c] + self.matrix.rank(c, hi[go])
            length[go] += hi[go] - lo[go] > 1
        return lo, hi, length

    def least(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Smallest owner in each suffix range."""
        pairs, inverse = np.unique(np.stack((lo, hi), 1), axis=0, return_inverse=True)
        edges = pairs.ravel()
        by_rank = np.append(self.owner, np.iinfo(np.int32).max)
        return self.owners[np.minimum.reduceat(by_rank, edges)[0::2][inverse.ravel()]]


def earliest(text: np.ndarray, owner: np.ndarray, starts: np.ndarray, length: int) -> np.ndarray:
    """Smallest owner among all places where the ``length`` tokens from each start occur.

    ``owner`` has the owner of each place of ``text``; tokens are integers from 1, with 0
    between sequences. ``starts`` must name places whose ``length`` tokens lie in one
    sequence. A start repeats where its matching statistic reaches ``length``.
    """
    out = owner[starts].copy()
    if not len(starts):
        return out
    index = FMIndex(text, owner, length)
    lo, hi, matched = index.statistics(text[starts[:, None] + np.arange(length)])
    many = np.flatnonzero(matched >= length)
    if len(many):
        out[many] = index.least(lo[many], hi[many])
    return out
