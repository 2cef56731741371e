"""A compressed full-text index of one shard: suffix order, BWT in a wavelet matrix of packed bits, backward search."""

from __future__ import annotations

import numpy as np

from .suffix import suffix_order


class PackedBits:
    """Bit vector in 64-bit words with a running count for each word; rank is vectorised."""

    def __init__(self, bits: np.ndarray):
        n = len(bits)
        packed = np.packbits(np.append(bits.astype(np.uint8), np.zeros(-n % 64 + 64, np.uint8)), bitorder="little")
        self.words = packed.view(np.uint64)
        self.before = np.append(0, np.cumsum(np.bitwise_count(self.words), dtype=np.int64))[:-1].astype(np.int32)

    def rank(self, at: np.ndarray) -> np.ndarray:
        """Ones before each position."""
        word = at >> 6
        mask = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[word] + np.bitwise_count(self.words[word] & mask)


class FMIndex:
    """Index over segments of symbols 0..alphabet-1; matches never cross segments.

    ``ends[i]`` is the end of the segment that holds position i. Suffixes are compared up to the end of their
    segment; equal ones keep any order, which no search interval can tell apart.
    """

    def __init__(self, symbols: np.ndarray, ends: np.ndarray, starts: np.ndarray, alphabet: int):
        n = len(symbols)
        self.suffixes = suffix_order(symbols, ends).astype(np.int32 if n < 1 << 31 else np.int64)
        # 0 stands for "no symbol before" (a segment's first position)
        previous = np.where(self.suffixes > starts[self.suffixes], symbols[np.maximum(self.suffixes - 1, 0)] + 1, 0)
        self.first = np.append(0, np.cumsum(np.bincount(symbols, minlength=alphabet)))
        # one-symbol suffixes have nothing behind them, so no entry before theirs; they come first among their like
        self.skip = self.first[:-1] + np.bincount(symbols[ends == np.arange(n) + 1], minlength=alphabet)
        self.depth = max(1, int(alphabet).bit_length())
        self.levels: list[tuple[PackedBits, int]] = []
        row = previous
        for level in range(self.depth - 1, -1, -1):
            bit = (row >> level) & 1
            zeros = n - int(bit.sum())
            self.levels.append((PackedBits(bit), zeros))
            row = np.concatenate([row[bit == 0], row[bit == 1]])
        self.origin = self._walk(np.arange(alphabet) + 1, np.zeros(alphabet, np.int64))

    def _walk(self, code: np.ndarray, at: np.ndarray) -> np.ndarray:
        for (bits, zeros), level in zip(self.levels, range(self.depth - 1, -1, -1), strict=True):
            ones = bits.rank(at)
            at = np.where((code >> level) & 1, zeros + ones, at - ones)
        return at

    def extend(self, symbol: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """One step of backward search: intervals of the strings with ``symbol`` put in front."""
        base = self.skip[symbol] - self.origin[symbol]
        both = self._walk(np.concatenate([symbol, symbol]) + 1, np.concatenate([low, high]))
        return base + both[: len(low)], base + both[len(low) :]

    def matches(self, symbols: np.ndarray, starts: np.ndarray, cap: int, least: int = 1, ends: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Capped matching statistics of streamed segments, from right to left.

        For each end position (or only those of ``ends``; the others are left at 0): the length, up to ``cap``, of the longest string ending there that occurs at least
        ``least`` times in the index, and its interval. Symbols outside the alphabet (-1) match nothing.
        """
        n = len(symbols)
        length, low, high = np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64)
        live = np.flatnonzero(symbols >= 0) if ends is None else ends[symbols[ends] >= 0]
        lo, hi = self.first[symbols[live]], self.first[symbols[live] + 1]
        for step in range(1, cap + 1):
            ok = hi - lo >= least
            live, lo, hi = live[ok], lo[ok], hi[ok]
            length[live], low[live], high[live] = step, lo, hi
            ahead = live - step
            ok = ahead >= starts[live]
            ok[ok] = symbols[ahead[ok]] >= 0
            live, lo, hi = live[ok], lo[ok], hi[ok]
            if step == cap or not len(live):
                break
            lo, hi = self.extend(symbols[live - step], lo, hi)
        return length, low, high


def interval_minima(values: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Smallest value in each interval; intervals are disjoint or equal."""
    if not len(low):
        return np.zeros(0, values.dtype)
    edges, back = np.unique(np.stack([low, high], axis=1), axis=0, return_inverse=True)
    flat = edges.ravel()
    if flat[-1] == len(values):
        values = np.append(values, values[-1:])
    return np.minimum.reduceat(values, flat)[::2][back.ravel()]
