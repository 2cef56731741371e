"""Bounds that need no search."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet


def guarantee(n: int, k: int) -> int:
    """Open parts never need more rows than this, whatever the keys."""
    return max(0, -(-(n - k) // (k + 1)))


def keys_guarantee(distinct: int, k: int) -> int:
    """By the pigeonhole principle some open part has at least this many keys."""
    return max(0, -(-(distinct - k) // (k + 1)))


def forced_keys(frequencies: DataFrame, k: int) -> DataFrame:
    """(key, cnt) of the keys that every optimal set of k <= N splitters has: at most k rows."""
    n = frequencies.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("n")).first()["n"]
    if not 0 < k <= n:
        return frequencies.filter(F.lit(False))
    return frequencies.filter(F.col("cnt") >= -(-n // k))


def satisfies_left(splitters: SplitterSet, bound: int) -> list[bool]:
    """For each splitter, whether the open part just before it keeps the bound."""
    return [c <= bound for c in splitters.counts[0:-1:2]]
