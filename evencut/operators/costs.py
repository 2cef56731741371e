"""Join costs of a part from its two row counts: integer, never falling in either count."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Cost:
    """``of`` takes integer arrays; ``column`` builds the same as a Spark expression."""

    name: str
    of: Callable[[Any, Any], Any]
    column: Callable[[Column, Column], Column]


total = Cost("total", lambda a, b: a + b, lambda a, b: a + b)
largest = Cost("largest", np.maximum, F.greatest)
left_only = Cost("left_only", lambda a, b: a + 0 * b, lambda a, b: a)
right_only = Cost("right_only", lambda a, b: b + 0 * a, lambda a, b: b)
product = Cost("product", lambda a, b: a * b, lambda a, b: a * b)


def hash_join(build: int = 3, probe: int = 1, cache_rows: int | None = None, probe_miss: int | None = None, width1: int = 1, width2: int = 1) -> Cost:
    """Building on the smaller side and probing with the larger.

    A probe costs ``probe`` while the build side has at most ``cache_rows`` rows and ``probe_miss`` beyond.
    Widths weigh the rows of each table (columns to copy) in the step that reads them.
    """
    miss = probe if probe_miss is None else probe_miss
    if miss < probe:
        raise ValueError("a probe beyond the cache cannot cost less")

    def of(a, b):
        a, b = a * width1, b * width2
        small, big = np.minimum(a, b), np.maximum(a, b)
        step = probe if cache_rows is None else np.where(small <= cache_rows, probe, miss)
        return build * small + big * step

    def column(a: Column, b: Column) -> Column:
        a, b = a * width1, b * width2
        small, big = F.least(a, b), F.greatest(a, b)
        step = F.lit(probe) if cache_rows is None else F.when(small <= cache_rows, probe).otherwise(miss)
        return build * small + big * step

    return Cost("hash_join", of, column)


NAMED: dict[str, Callable[[], Cost]] = {"total": lambda: total, "largest": lambda: largest, "left_only": lambda: left_only, "right_only": lambda: right_only, "product": lambda: product, "hash_join": hash_join}


def check_monotone(cost: Cost, top: int = 64, samples: int = 2000, seed: int = 0) -> bool:
    """Whether the cost is integral and never falls, on random neighbouring counts."""
    rng = np.random.default_rng(seed)
    a, b = rng.integers(0, top, samples), rng.integers(0, top, samples)
    here = np.asarray(cost.of(a, b))
    return bool(np.issubdtype(here.dtype, np.integer) and (np.asarray(cost.of(a + 1, b)) >= here).all() and (np.asarray(cost.of(a, b + 1)) >= here).all())
