"""Half-open ranges without single-key parts, for comparison with conventional range partitioning."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Any

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import search
from .cdf import key_frequencies


@dataclass(frozen=True)
class RangeSet:
    """Upper ends of the ranges (previous, key]; one more range follows the last key."""

    keys: tuple[Any, ...]
    counts: tuple[int, ...]
    bound: int
    key_type: T.DataType

    @property
    def largest(self) -> int:
        return max(self.counts, default=0)


def _closed(ranks: search.Ranks, start: int, bound: int, view: str) -> int:
    """Where the range that starts at a rank ends if it may have ``bound`` rows: after the last key that ends within them, or (fast) as late as a
    key that was not fetched might end; -1 if no key ends within them."""
    j = int(np.searchsorted(ranks.hi, start + bound, side="right"))  # keys before j end within the bound
    slow = int(ranks.hi[j - 1]) if j else 0
    if view == "slow":
        return slow if slow > start else -1
    fast = min(start + bound, int(ranks.lo[j]) if j < len(ranks.lo) else ranks.n)
    return max(fast, slow) if max(fast, slow) > start else -1


def _ends(ranks: search.Ranks, k: int, bound: int, view: str) -> list[int] | None:
    """Ends of the first ranges of the walk for one bound, or None if k + 1 ranges do not suffice."""
    out, start = [], 0
    while ranks.n - start > bound:
        end = _closed(ranks, start, bound, view)
        if len(out) == k or end < 0:
            return None
        out.append(end)
        start = end
    return out


def _least_largest(ranks: search.Ranks, k: int, view: str = "slow", low: int | None = None) -> int:
    """Least possible size of the largest of k+1 ranges."""
    low, high = max(-(-ranks.n // (k + 1)), low or 0), ranks.n
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if _ends(ranks, k, mid, view) is not None else (mid + 1, high)
    return high


def _minmax(frequencies: DataFrame, k: int, budget: int | None = None) -> tuple[list[Any], list[int], int]:
    """Keys, their rows up to and including them, and the least largest range, from anchors only; exact.

    The slow walk closes ranges at fetched keys only, the fast one wherever a key might end. Keys are fetched at a finer
    spacing where both differ, until they agree.
    """
    cdf = search.cdf_of(frequencies).persist()
    try:
        n = cdf.agg(F.max("hi")).first()[0] or 0
        if not n:
            return [], [], 0
        budget, spacing = search._spacing(n, k, budget)
        known = {r[0]: r for r in search._fetch(cdf, spacing, None)}
        while True:
            rows = [known[x] for x in sorted(known)]
            ranks = search.Ranks(np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], np.int64), n)
            low = _least_largest(ranks, k, "fast")
            high = _least_largest(ranks, k, "slow", low)
            slow, fast = (_ends(ranks, k, b, v) or [] for b, v in ((high, "slow"), (low, "fast")))
            exact = low == high and slow == fast
            if exact or spacing == 1 and len(known) == cdf.count():
                by_end = {r[1]: r[2] for r in rows}
                return [by_end[e] for e in slow], slow, high
            # a range's true end lies between the slow walk's for the lower bound and the fast one's for the upper
            spans, starts = [], [0, 0]
            for _ in range(k):
                a, b = _closed(ranks, starts[0], low, "slow"), _closed(ranks, starts[1], high, "fast")
                a, b = (a if a >= 0 else starts[0]), (b if b >= 0 else min(n, starts[1] + high))
                spans.append((a, max(a, b)))
                starts = [a, b]
            spans = search._merged(spans)
            spacing = max(1, min(spacing // 2, sum(b - a + 1 for a, b in spans) // budget))
            known |= {r[0]: r for r in search._fetch(cdf, spacing, spans)}
    finally:
        cdf.unpersist()


def range_splitters(df: DataFrame, key: str | Column, k: int, mode: str = "merge", min_bound: int = 0) -> RangeSet:
    """``merge``: the equality search, each open part joined with the splitter after it; its bound says nothing of the ranges.
    ``minmax``: the ranges whose largest is smallest."""
    if mode != "minmax":
        one = search.optimal_splitters(df, key, k, min_bound)
        merged = [a + b for a, b in zip(one.counts[0::2], [*one.counts[1::2], 0], strict=True)]
        return RangeSet(one.keys, tuple(merged), one.bound, one.key_type)
    frequencies = key_frequencies(df, key).persist()
    try:
        kind = frequencies.schema["key"].dataType
        if search.is_local(frequencies):
            ranks, all_keys = search.local_keys(frequencies)
            bound = _least_largest(ranks, k)
            upto = _ends(ranks, k, bound, "slow") or []
            keys, n = [all_keys[int(np.searchsorted(ranks.hi, e))] for e in upto], ranks.n
        else:
            keys, upto, bound = _minmax(frequencies, k)
            n = frequencies.agg(F.sum("cnt")).first()[0] or 0
        ends = [0, *upto, n]
        return RangeSet(tuple(keys), tuple(b - a for a, b in zip(ends, ends[1:], strict=False)), bound, kind)
    finally:
        frequencies.unpersist()
