"""Search for optimal splitters on running sums.

No search brings an unbounded number of keys to the driver: up to ``LOCAL_LIMIT`` distinct keys it takes all of them, beyond
that it works on anchors or on the keys at given ranks, with the same results.

The walk for one bound jumps from splitter to splitter as far as the bound lets it. All walks of a round of bounds
go in step, as one vectorised search per splitter, and each round leaves a 64th of the bracket. Three tiers share
this: all keys on the driver; exact with a few anchors a round; one round with a certified gap.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet
from .bounds import guarantee
from .cdf import key_cdf, key_frequencies, running_sums

#: Distinct keys that the driver takes; beyond, the search works on anchors.
LOCAL_LIMIT = 5_000_000
FAN_OUT = 64


@dataclass
class Effort:
    """Operation counts: walks, probes (walk steps), rounds and rows brought to the driver."""

    walks: int = 0
    probes: int = 0
    rounds: int = 0
    rows: int = 0


@dataclass
class Ranks:
    """Keys by ordinal with the rows before (lo) and up to (hi) them; gaps between keys are keys that were not fetched."""

    lo: np.ndarray
    hi: np.ndarray
    n: int
    effort: Effort = field(default_factory=Effort)


def _advance(ranks: Ranks, at: np.ndarray, view: str) -> np.ndarray:
    """Start after the splitter that covers each rank. For a rank in a gap: the least (slow) or greatest (fast) it can be."""
    j = np.searchsorted(ranks.hi, at, side="right")
    inside = j < len(ranks.hi)
    lo = np.where(inside, ranks.lo[np.minimum(j, len(ranks.lo) - 1)], ranks.n) if len(ranks.lo) else np.full(len(at), ranks.n)
    hi = np.where(inside, ranks.hi[np.minimum(j, len(ranks.hi) - 1)], ranks.n) if len(ranks.hi) else np.full(len(at), ranks.n)
    return np.where(inside & (lo <= at), hi, at + 1 if view == "slow" else lo)


def feasible(ranks: Ranks, bounds: np.ndarray, k: int, view: str = "slow") -> np.ndarray:
    """For each bound, whether at most k splitters keep all open parts within it."""
    start = np.zeros(len(bounds), np.int64)
    ranks.effort.walks += len(bounds)
    for _ in range(k):
        go = np.flatnonzero(start + bounds < ranks.n)
        if not len(go):
            break
        ranks.effort.probes += len(go)
        start[go] = _advance(ranks, start[go] + bounds[go], view)
    return start + bounds >= ranks.n


def least_bound(ranks: Ranks, k: int, low: int, high: int, view: str = "slow") -> int:
    """Smallest feasible bound of [low, high], given that high is feasible."""
    while low < high:
        ranks.effort.rounds += 1
        bounds = np.unique(np.linspace(low, high - 1, num=min(FAN_OUT, high - low)).astype(np.int64))
        first = int(np.argmax(np.append(feasible(ranks, bounds, k, view), True)))
        high = int(bounds[first]) if first < len(bounds) else high
        low = int(bounds[first - 1]) + 1 if first else low
    return high


def chain(ranks: Ranks, bound: int, k: int) -> list[int] | None:
    """Ordinals of the splitters that the walk for one bound sets, or None if it needs more than k."""
    out, start = [], 0
    while start + bound < ranks.n:
        if len(out) == k:
            return None
        j = int(np.searchsorted(ranks.hi, start + bound, side="right"))
        out.append(j)
        start = int(ranks.hi[j])
    return out


def part_sizes(ranks: Ranks, ordinals: list[int]) -> tuple[int, ...]:
    out, start = [], 0
    for j in ordinals:
        out += [int(ranks.lo[j]) - start, int(ranks.hi[j] - ranks.lo[j])]
        start = int(ranks.hi[j])
    return (*out, ranks.n - start)


def ranks_of(counts: np.ndarray) -> Ranks:
    hi = np.cumsum(counts, dtype=np.int64)
    return Ranks(hi - counts, hi, int(hi[-1]) if len(hi) else 0)


class Keys(Sequence):
    """Keys by ordinal, kept as an Arrow column; only those that are asked for become Python values."""

    def __init__(self, column: pa.ChunkedArray):
        self.column = column

    def __len__(self) -> int:
        return len(self.column)

    def __getitem__(self, j: int) -> Any:
        value = self.column[int(j)].as_py()
        return tuple(value.values()) if isinstance(value, dict) else value


def local_keys(frequencies: DataFrame) -> tuple[Ranks, Keys]:
    """All keys in Spark's order and their ranks, as two Arrow columns; the driver never compares keys itself."""
    rows = frequencies.orderBy("key").select("key", "cnt").toArrow()
    ranks = ranks_of(rows.column("cnt").to_numpy().astype(np.int64))
    ranks.effort.rows += rows.num_rows
    return ranks, Keys(rows.column("key"))


def is_local(frequencies: DataFrame) -> bool:
    """Whether the driver may take all distinct keys. Counts no further than the limit."""
    return frequencies.limit(LOCAL_LIMIT + 1).count() <= LOCAL_LIMIT


def quantile_ranks(n: int, shares: int, last: bool = False) -> list[int]:
    """Ranks (from 0) that end the first ``shares`` - 1 of ``shares`` equal shares of n rows, or (``last``) all of them."""
    return [-(-i * n // shares) - 1 for i in range(1, shares + last)] if n else []


def quantile_keys(frequencies: DataFrame, shares: int) -> tuple[Ranks, Sequence]:
    """Ranks and keys that cover at least ``quantile_ranks``: all keys where the driver may take them, else those alone."""
    if is_local(frequencies):
        return local_keys(frequencies)
    cdf = cdf_of(frequencies)
    n = int(frequencies.agg(F.sum("cnt")).first()[0])
    # the first share that ends after the rows before the key; the key covers its end if that share ends within the key
    first = cdf.withColumn("share", F.expr(f"(cast(lo as decimal(38,0)) * {shares}) div {n}") + 1)
    ends = F.expr(f"cast(share as decimal(38,0)) * {n} <= cast(hi as decimal(38,0)) * {shares}")
    rows = first.filter((F.col("share") <= shares) & ends).select("lo", "hi", "key").collect()  # `shares` rows at most
    rows.sort(key=lambda r: r["lo"])
    ranks = Ranks(np.array([r["lo"] for r in rows], np.int64), np.array([r["hi"] for r in rows], np.int64), n)
    ranks.effort.rows += len(rows)
    return ranks, [r["key"] for r in rows]


def cdf_of(frequencies: DataFrame) -> DataFrame:
    """(key, cnt, lo, hi) of key counts."""
    return running_sums(frequencies, "key", {"cnt": "lo"}).withColumn("hi", F.col("lo") + F.col("cnt"))


def optimum(ranks: Ranks, k: int, min_bound: int = 0) -> tuple[int, list[int]]:
    """Best bound and the ordinals of its splitters. ``min_bound`` 1 keeps the bound at 1 even where 0 would do."""
    bound = least_bound(ranks, k, min_bound, max(min_bound, guarantee(ranks.n, k)))
    return bound, chain(ranks, bound, k)


def _nulls(df: DataFrame, key: Column) -> int:
    return df.select(F.count_if(key.isNull())).first()[0]


def optimal_splitters(df: DataFrame, key: str | Column, k: int, min_bound: int = 0, method: str = "auto", count_nulls: bool = False) -> SplitterSet:
    """The best splitters of a column. ``method``: auto, local (keys on the driver) or refine (anchors only)."""
    key = F.col(key) if isinstance(key, str) else key
    frequencies = key_frequencies(df, key).persist()
    try:
        kind = frequencies.schema["key"].dataType
        if method == "auto":
            method = "local" if is_local(frequencies) else "refine"
        if method == "refine":
            one = refine(frequencies, k, min_bound)[0]
            return one.with_counts(one.counts, _nulls(df, key)) if count_nulls else one
        ranks, keys = local_keys(frequencies)
        bound, ordinals = optimum(ranks, k, min_bound)
        nulls = _nulls(df, key) if count_nulls else 0
        return SplitterSet(tuple(keys[j] for j in ordinals), part_sizes(ranks, ordinals), bound, k, ranks.n, kind, nulls)
    finally:
        frequencies.unpersist()


def greedy_splitters(df: DataFrame, key: str | Column, k: int, bound: int) -> SplitterSet | None:
    """Fewest splitters that keep all open parts within ``bound``; None if k do not suffice."""
    frequencies = key_frequencies(df, key).persist()
    try:
        if not is_local(frequencies):
            return refine(frequencies, k, bound=bound)[0]
        ranks, keys = local_keys(frequencies)
        ordinals = chain(ranks, bound, k)
        if ordinals is None:
            return None
        return SplitterSet(tuple(keys[j] for j in ordinals), part_sizes(ranks, ordinals), bound, k, ranks.n, frequencies.schema["key"].dataType)
    finally:
        frequencies.unpersist()


#: Anchors that a round of ``refine`` brings to the driver at most, whatever k.
MOST_ANCHORS = 1_000_000


def _fetch(cdf: DataFrame, spacing: int, spans: list[tuple[int, int]] | None) -> list:
    """CDF rows that cover a multiple of ``spacing``, in rank order; only those that meet the rank spans, if given."""
    covers = F.expr(f"floor((hi - 1) / {spacing}) <> floor((lo - 1) / {spacing})")
    rows = cdf.filter(covers)
    if spans is not None:
        near = F.lit(False)
        for a, b in spans:
            near = near | ((F.col("lo") <= b) & (F.col("hi") > a))
        rows = rows.filter(near)
    return [(r["lo"], r["hi"], r["key"]) for r in rows.select("lo", "hi", "key").collect()]


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _steps(ranks: Ranks, bound: int, k: int, view: str) -> list[int]:
    """Ranks that the walk for one bound probes."""
    out, start = [], 0
    for _ in range(k):
        if start + bound >= ranks.n:
            break
        out.append(start + bound)
        start = int(_advance(ranks, np.array([start + bound]), view)[0])
    return out


def _spacing(n: int, k: int, budget: int | None) -> tuple[int, int]:
    """Anchors of a round, and the rows between them in the first round."""
    budget = budget or min(MOST_ANCHORS, max(64, 4 * k * k))
    return budget, max(1, n // budget)


def refine(frequencies: DataFrame, k: int, min_bound: int = 0, budget: int | None = None, cdf: DataFrame | None = None, bound: int | None = None) -> tuple[SplitterSet | None, Effort]:
    """Exact optimum without bringing all keys to the driver, or the walk for a given ``bound`` (None if k splitters do not suffice).

    Anchors are the keys that cover a multiple of a spacing. Two walks bound the true one: in a gap between anchors the
    slow walk moves on by one row, the fast one to the next anchor. The rank spans between them are fetched at a finer
    spacing, until both agree and every probe hits a key.
    """
    kind = frequencies.schema["key"].dataType
    cdf = (cdf_of(frequencies) if cdf is None else cdf).persist()
    try:
        n = cdf.agg(F.max("hi")).first()[0] or 0
        budget, spacing = _spacing(n, k, budget)
        known = {r[0]: r for r in _fetch(cdf, spacing, None)} if n else {}
        effort = Effort(rows=len(known), rounds=1)
        while True:
            rows = [known[x] for x in sorted(known)]
            ranks = Ranks(np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], np.int64), n)
            if bound is None:
                top = max(min_bound, guarantee(n, k))
                low = least_bound(ranks, k, min_bound, top, "fast")
                high = least_bound(ranks, k, low, top + spacing, "slow") if n else low
            else:
                low = high = bound
            if low == high:
                probes = _steps(ranks, low, k, "slow")
                j = np.searchsorted(ranks.hi, probes, side="right") if probes else np.zeros(0, np.int64)
                if all(x < len(rows) and ranks.lo[x] <= p for x, p in zip(j, probes, strict=True)):
                    ordinals = chain(ranks, low, k)
                    if ordinals is None:
                        return None, effort
                    return SplitterSet(tuple(rows[x][2] for x in ordinals), part_sizes(ranks, ordinals), low, k, n, kind), effort
            slow, fast = _steps(ranks, low, k, "slow"), _steps(ranks, high, k, "fast")
            fast += [n - 1] * (len(slow) - len(fast))
            spans = _merged([(a, max(a, b)) for a, b in zip(slow, fast, strict=False)])
            width = sum(b - a + 1 for a, b in spans)
            spacing = max(1, min(spacing // 2, width // budget))
            new = _fetch(cdf, spacing, spans)
            effort.rows += len(new)
            effort.rounds += 1
            known |= {r[0]: r for r in new}
    finally:
        cdf.unpersist()


def certified(cdf: DataFrame, k: int, anchors: int) -> tuple[SplitterSet, int, int]:
    """One round: splitters taken from about ``anchors`` anchors only, and the range [low, high] that has the optimum.

    The set's breadth is at most ``high``; high - low is at most about two spacings, n / anchors rows each.
    """
    kind = cdf.schema["key"].dataType
    n = cdf.agg(F.max("hi")).first()[0] or 0
    spacing = max(1, n // max(1, anchors))
    rows = sorted(_fetch(cdf, spacing, None)) if n else []
    ranks = Ranks(np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], np.int64), n)
    low = least_bound(ranks, k, 0, guarantee(n, k), "fast")

    def settle(bound: int) -> list[int] | None:
        out, start = [], 0
        while start + bound < n:
            j = int(np.searchsorted(ranks.lo, start + bound, side="right")) - 1  # the last anchor that starts in reach
            if len(out) == k or j < 0 or ranks.hi[j] <= start:
                return None
            out.append(j)
            start = int(ranks.hi[j])
        return out

    a, b = low, n
    while a < b:
        mid = (a + b) // 2
        a, b = (a, mid) if settle(mid) is not None else (mid + 1, b)
    ordinals = settle(b)
    return SplitterSet(tuple(rows[j][2] for j in ordinals), part_sizes(ranks, ordinals), b, k, n, kind), low, b


def refine_column(df: DataFrame, key: str | Column, k: int, budget: int | None = None) -> tuple[SplitterSet, Effort]:
    return refine(key_frequencies(df, key), k, budget=budget, cdf=key_cdf(df, key))
