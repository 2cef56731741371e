"""Word-level suffix arrays by prefix doubling, vectorised over many documents at once."""

from __future__ import annotations

import numpy as np


class WordIds(dict):
    """Numbers words in the order of first sight."""

    def __missing__(self, word):
        self[word] = number = len(self)
        return number


def doubling_ranks(symbols: np.ndarray, ends: np.ndarray) -> list[np.ndarray]:
    """Ranks of all suffixes by their first 1, 2, 4, ... symbols, until all differ or are equal up to their ends.

    ``ends[i]`` is the end of the document that holds position i; if documents shall not match one another,
    their symbols must differ. The rank of a suffix is the place of
    its group's head in the suffix array, so a rank never changes once the suffix is alone in its group.
    """
    n = len(symbols)
    order = np.argsort(symbols, kind="stable")
    ordered = symbols[order]
    head = np.ones(n, bool)
    head[1:] = ordered[1:] != ordered[:-1]
    starts = np.flatnonzero(head)
    rank = np.empty(n, np.int64)
    rank[order] = np.repeat(starts, np.diff(np.append(starts, n)))
    narrow = np.int32 if n < 1 << 31 else np.int64  # what is kept of each doubling
    levels, width = [rank.astype(narrow)], 1
    sizes = np.diff(np.append(starts, n))
    open_ = order[np.repeat(sizes > 1, sizes)]
    while len(open_):
        ahead = open_ + width
        inside = ahead < ends[open_]
        if not inside.any():
            break  # what is left are equal suffixes of several documents
        second = np.zeros(len(open_), np.int64)
        second[inside] = rank[ahead[inside]] + 1
        key = rank[open_] * (n + 1) + second
        by = np.argsort(key, kind="stable")
        open_, key = open_[by], key[by]
        first = np.ones(len(key), bool)
        first[1:] = key[1:] != key[:-1]
        old = rank[open_]
        group = np.ones(len(key), bool)
        group[1:] = old[1:] != old[:-1]
        group_at = np.flatnonzero(group)
        within = np.arange(len(key)) - np.repeat(group_at, np.diff(np.append(group_at, len(key))))
        heads = np.flatnonzero(first)
        sizes = np.diff(np.append(heads, len(key)))
        rank = rank.copy()
        rank[open_] = np.repeat((old + within)[heads], sizes)
        levels.append(rank.astype(narrow))
        open_ = open_[np.repeat(sizes > 1, sizes)]
        width *= 2
    return levels


def suffix_order(symbols: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Suffix array alone."""
    return np.argsort(doubling_ranks(symbols, ends)[-1], kind="stable") if len(symbols) else np.zeros(0, np.int64)


def suffix_array(symbols: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array, and the longest common prefix of each suffix with the one before it (0 for the first)."""
    n = len(symbols)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    levels = doubling_ranks(symbols, ends)
    sa = np.argsort(levels[-1], kind="stable")
    lcp = np.zeros(n, np.int64)
    at = np.flatnonzero(levels[0][sa[1:]] == levels[0][sa[:-1]]) + 1
    left, right, common = sa[at - 1].copy(), sa[at].copy(), np.zeros(len(at), np.int64)
    for depth in range(len(levels) - 1, -1, -1):
        ok = (left < n) & (right < n)
        same = np.zeros(len(at), bool)
        same[ok] = levels[depth][left[ok]] == levels[depth][right[ok]]
        # equal ranks at this depth mean 2**depth equal symbols, all inside their documents
        step = 1 << depth
        same &= (left + step <= ends[np.minimum(left, n - 1)]) & (right + step <= ends[np.minimum(right, n - 1)])
        left, right, common = left + step * same, right + step * same, common + step * same
    lcp[at] = common
    return sa, lcp


def repeat_lengths(symbols: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """For each position, the length of the longest string from there that occurs elsewhere in its document.

    That is the length of the deepest LCP interval that holds the suffix: the larger of its LCPs with both neighbours. The
    spans of these strings have the same union as those of all maximal repeats, since each string here is the end of one.
    """
    sa, lcp = suffix_array(symbols, ends)
    after = np.append(lcp[1:], 0) if len(lcp) else lcp
    out = np.zeros(len(sa), np.int64)
    out[sa] = np.maximum(lcp, after)
    return out


def lcp_intervals(lcp: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """LCP intervals (first, last, length) of at least ``least`` symbols: one for each repeated string that is maximal to the right."""
    out, stack = [], [(0, 0)]
    for i in range(1, len(lcp) + 1):
        value, start = int(lcp[i]) if i < len(lcp) else 0, i - 1
        while stack and stack[-1][0] > value:
            length, start = stack.pop()
            if length >= least:
                out.append((start, i - 1, length))
        if not stack or stack[-1][0] < value:
            stack.append((value, start))
    return out


def covered(starts: np.ndarray, lengths: np.ndarray, n: int) -> np.ndarray:
    """Boolean mask of the positions inside the union of the spans."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, starts, 1)
    np.add.at(edge, starts + lengths, -1)
    return np.cumsum(edge[:-1]) > 0
