"""Counts kept up to date under inserts and deletes, and when to search again."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet
from .assign import partition_id
from .bounds import guarantee
from .search import optimal_splitters


def apply(splitters: SplitterSet, delta: DataFrame, key: str | Column = "key", op: str | None = None) -> SplitterSet:
    """Counts after a batch. ``op`` names a column with '+' or '-'; without it all rows are inserts. 2m+2 numbers reach the driver."""
    key = F.col(key) if isinstance(key, str) else key
    sign = F.lit(1) if op is None else F.when(F.col(op) == "-", -1).otherwise(1)
    changes = {r["pid"]: r["d"] for r in delta.groupBy(partition_id(key, splitters).alias("pid")).agg(F.sum(sign).alias("d")).collect()}
    counts = [c + changes.get(p, 0) for p, c in enumerate(splitters.counts)]
    if min(counts, default=0) < 0:
        raise ValueError("a batch deletes rows that were never counted")
    return splitters.with_counts(counts, splitters.nulls + changes.get(-1, 0))


def current_breadth(splitters: SplitterSet) -> int:
    """Largest open part as counted now: the bound that still holds."""
    return splitters.breadth


def needs_rebuild(splitters: SplitterSet, eps: float = 0.2) -> bool:
    """Breadth so far beyond what is always possible that the set cannot be optimal."""
    return splitters.breadth > (1 + eps) * guarantee(splitters.n, splitters.k)


def refresh(df: DataFrame, key: str | Column, splitters: SplitterSet, eps: float = 0.2, policy: Callable[[SplitterSet], bool] | None = None) -> SplitterSet:
    """A new search on ``df`` if the policy asks for it, else the same set."""
    due = policy(splitters) if policy else needs_rebuild(splitters, eps)
    return optimal_splitters(df, key, splitters.k) if due else splitters


def drift(df: DataFrame, key: str | Column, splitters: SplitterSet) -> tuple[int, int]:
    """Breadth as maintained, and the optimum of the data as they are."""
    return splitters.breadth, optimal_splitters(df, key, splitters.k).bound
