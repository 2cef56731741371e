"""Sets of 1, 2, 4, ... splitters of one column, searched on one set of running sums."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame

from ..model import SplitterSet
from . import search
from .cdf import key_frequencies


def build(df: DataFrame, key: str | Column, top: int) -> tuple[dict[int, SplitterSet], dict[int, int]]:
    """Sets by k, and the probes that each took (beyond ``search.LOCAL_LIMIT`` distinct keys: the anchors that each brought to the driver)."""
    frequencies = key_frequencies(df, key).persist()
    kind = frequencies.schema["key"].dataType
    out, probes, k = {}, {}, 1
    try:
        if not search.is_local(frequencies):
            cdf = search.cdf_of(frequencies).persist()
            while k <= top:
                out[k], effort = search.refine(frequencies, k, cdf=cdf)
                probes[k] = effort.rows
                k *= 2
            return out, probes
        ranks, keys = search.local_keys(frequencies)
        while k <= top:
            before = ranks.effort.probes
            bound, ordinals = search.optimum(ranks, k)
            out[k] = SplitterSet(tuple(keys[j] for j in ordinals), search.part_sizes(ranks, ordinals), bound, k, ranks.n, kind)
            probes[k] = ranks.effort.probes - before
            k *= 2
        return out, probes
    finally:
        frequencies.unpersist()


def choose(levels: dict[int, SplitterSet], parts: int | None = None, rows: int | None = None) -> SplitterSet:
    """The coarsest set with at least ``parts`` parts, or with open parts of at most ``rows`` rows; else the finest."""
    for k in sorted(levels):
        s = levels[k]
        if (parts is None or 2 * s.m + 1 >= parts) and (rows is None or s.breadth <= rows):
            return s
    return levels[max(levels)]


def subset(splitters: SplitterSet, k: int) -> SplitterSet:
    """Every (m/k)-th key of a larger set, with its counts: valid, but not optimal for k."""
    if k >= splitters.m:
        return splitters
    chosen = sorted({(i + 1) * (splitters.m + 1) // (k + 1) - 1 for i in range(k)})
    counts, held = [], 0
    for p, c in enumerate(splitters.counts):
        if p % 2 and p // 2 in chosen:
            counts += [held, c]
            held = 0
        else:
            held += c
    counts.append(held)
    return SplitterSet(tuple(splitters.keys[i] for i in chosen), tuple(counts), max(counts[0::2]), k, splitters.n, splitters.key_type)
