"""Splitter sets as histograms: exact for splitter keys, bounded for ranges."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Any

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet
from . import search
from .assign import partition_id
from .cdf import key_frequencies


@dataclass(frozen=True)
class Estimate:
    low: int
    value: float
    high: int


def _inside(low: Any, high: Any, at: Any) -> float:
    """Share of an open range below a point, if keys are spread evenly; half where that cannot be told."""
    try:
        return min(1.0, max(0.0, float((at - low) / (high - low))))
    except (TypeError, ZeroDivisionError, ValueError):
        return 0.5


def _place(splitters: SplitterSet, value: Any) -> int:
    """Part of a value; numbers, dates and strings compare as in Spark."""
    import bisect

    i = bisect.bisect_right(splitters.keys, value)
    return 2 * i - (i > 0 and splitters.keys[i - 1] == value)


def rows_below(splitters: SplitterSet, value: Any) -> Estimate:
    """Rows with a smaller key: exact at splitters, else off by no more than the part's size."""
    pid = _place(splitters, value)
    before, size = splitters.offsets[pid], splitters.counts[pid]
    if pid % 2 or not size:
        return Estimate(before, float(before), before)
    low, high = splitters.lower(pid), splitters.upper(pid)
    share = _inside(low, high, value) if low is not None and high is not None else 0.5
    return Estimate(before, before + share * size, before + size)


def range_rows(splitters: SplitterSet, low: Any, high: Any) -> Estimate:
    """Rows with low <= key < high, with hard limits."""
    a, b = rows_below(splitters, low), rows_below(splitters, high)
    return Estimate(max(0, b.low - a.high), max(0.0, b.value - a.value), b.high - a.low)


def eq_rows(splitters: SplitterSet, value: Any, distinct: list[int] | None = None) -> Estimate:
    """Rows with one key: exact for a splitter; else the part's size over its number of keys, if known."""
    pid = _place(splitters, value)
    size = splitters.counts[pid]
    if pid % 2:
        return Estimate(size, float(size), size)
    return Estimate(0, size / max(1, distinct[pid]) if distinct else size / 2, size)


def part_statistics(df: DataFrame, key: str, splitters: SplitterSet, value: str) -> DataFrame:
    """(pid, cnt, total, least, most) of a column, one row a part: what approximate answers are made of."""
    rows = df.withColumn("pid", partition_id(F.col(key), splitters))
    return rows.groupBy("pid").agg(F.count("*").alias("cnt"), F.sum(value).alias("total"), F.min(value).alias("least"), F.max(value).alias("most"))


def approx_sum(df: DataFrame, key: str, splitters: SplitterSet, value: str, low: Any, high: Any) -> DataFrame:
    """(value, low, high) of a sum over low <= key < high from the parts' statistics; for values of 0 or more."""
    stats = part_statistics(df, key, splitters, value)
    first, last = _place(splitters, low), _place(splitters, high)
    whole = (F.col("pid") > first) & (F.col("pid") < last) | ((F.col("pid") == first) & F.lit(first % 2 == 1) & F.lit(first < last))
    edge = F.col("pid").isin([p for p in {first, last} if p % 2 == 0])
    return stats.agg(
        F.coalesce(F.sum(F.when(whole, F.col("total")).when(edge, F.col("total") / 2)), F.lit(0.0)).alias("value"),
        F.coalesce(F.sum(F.when(whole, F.col("total"))), F.lit(0.0)).alias("low"),
        F.coalesce(F.sum(F.when(whole | edge, F.col("total"))), F.lit(0.0)).alias("high"),
    )


def quantile(splitters: SplitterSet, q: float) -> tuple[Any, Any]:
    """Splitters around rank ceil(q * n); both the same where the rank falls on a splitter."""
    rank = max(1, -int(-q * splitters.n // 1))
    pid = next(p for p, (o, c) in enumerate(zip(splitters.offsets, splitters.counts, strict=True)) if o + c >= rank)
    return splitters.lower(pid), splitters.upper(pid) if pid % 2 == 0 else splitters.lower(pid)


def _depths(frequencies: DataFrame, buckets: int) -> list[tuple[Any, int]]:
    ranks, keys = search.quantile_keys(frequencies, buckets)
    if not ranks.n:
        return []
    ordinals = sorted(set(np.searchsorted(ranks.hi, search.quantile_ranks(ranks.n, buckets, last=True), side="right").tolist()))
    ends = [0, *[int(ranks.hi[j]) for j in ordinals]]
    return [(keys[j], b - a) for j, a, b in zip(ordinals, ends, ends[1:], strict=False)]


def equi_depth(df: DataFrame, key: str | Column, buckets: int) -> list[tuple[Any, int]]:
    """(upper key, rows) of buckets of nearly equal depth."""
    return _depths(key_frequencies(df, key), buckets)


def compressed(df: DataFrame, key: str | Column, buckets: int) -> tuple[dict[Any, int], list[tuple[Any, int]]]:
    """Exact counts of keys that would fill a bucket, and equi-depth buckets of all others."""
    frequencies = key_frequencies(df, key).persist()
    try:
        n = frequencies.agg(F.sum("cnt")).first()[0] or 0
        heavy = {r["key"]: r["cnt"] for r in frequencies.filter(F.col("cnt") * buckets >= n).orderBy("key").collect()}  # `buckets` rows at most
        return heavy, _depths(frequencies.filter(F.col("cnt") * buckets < n), max(1, buckets - len(heavy)))
    finally:
        frequencies.unpersist()
