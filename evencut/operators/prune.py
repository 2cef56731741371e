"""From predicates on keys to predicates on part numbers, which prune folders of a partitioned table."""

from __future__ import annotations

import bisect
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet


def part_of(splitters: SplitterSet, value: Any) -> int:
    i = bisect.bisect_right(splitters.keys, value)
    return 2 * i - (i > 0 and splitters.keys[i - 1] == value)


def pids_for_range(splitters: SplitterSet, low: Any = None, high: Any = None, low_open: bool = False, high_open: bool = True) -> tuple[int, int]:
    """First and last part that can hold keys of a range; None leaves a side unbounded."""
    first = 0 if low is None else part_of(splitters, low)
    last = 2 * splitters.m if high is None else part_of(splitters, high)
    first += low is not None and low_open and first % 2
    last -= high is not None and high_open and last % 2
    return first, last


def pids_for_values(splitters: SplitterSet, values: list[Any]) -> list[int]:
    """Parts for equality and IN; None stands for IS NULL."""
    return sorted({-1 if v is None else part_of(splitters, v) for v in values})


def pids_for_prefix(splitters: SplitterSet, prefix: str) -> tuple[int, int]:
    """Parts for LIKE 'prefix%' on string keys."""
    return pids_for_range(splitters, prefix, prefix + "\U0010ffff", high_open=False) if prefix else (0, 2 * splitters.m)


def range_filter(splitters: SplitterSet, key: str, low: Any, high: Any) -> Column:
    """low <= key < high with the part filter that prunes."""
    first, last = pids_for_range(splitters, low, high)
    return F.col("pid").between(first, last) & (F.col(key) >= low) & (F.col(key) < high)


def scan_range(table: DataFrame, splitters: SplitterSet, key: str, low: Any, high: Any) -> DataFrame:
    """Rows of a range from a table laid out by ``pid``."""
    return table.filter(range_filter(splitters, key, low, high))
