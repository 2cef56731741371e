"""Common splitters for two tables that are joined: least greatest cost of an open part."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import PairSplitters, SplitterSet
from . import costs
from .cdf import key_frequencies, running_sums
from .costs import Cost
from .search import FAN_OUT, MOST_ANCHORS, Effort, Keys, _merged, is_local


@dataclass
class PairRanks:
    """Running sums of both tables over the union of their keys: before1[i] rows of table 1 have a key below key i; one entry more at the end."""

    before1: np.ndarray
    before2: np.ndarray
    effort: Effort


def number_type(cost: Cost, n1: int, n2: int) -> type:
    """64-bit integers, unless the cost of all rows, taken with Python's integers, leaves them: costs never fall, so none is greater."""
    return np.int64 if int(np.asarray(cost.of(np.array([n1], object), np.array([n2], object)))[0]) < 1 << 61 else object


def _ranks(n1: np.ndarray, n2: np.ndarray, cost: Cost = costs.product) -> PairRanks:
    wide = number_type(cost, int(n1.sum()), int(n2.sum()))
    before = [np.concatenate([[0], np.cumsum(x.astype(np.int64))]).astype(wide) for x in (n1, n2)]
    return PairRanks(before[0], before[1], Effort())


def _reach(ranks: PairRanks, start: np.ndarray, bounds: np.ndarray, cost: Cost) -> np.ndarray:
    """Furthest key (or the end) such that the rows from the start up to it, without it, keep the bound."""
    low, high = start.copy(), np.full(len(start), len(ranks.before1) - 1)
    while (low < high).any():
        mid = (low + high + 1) // 2
        ranks.effort.probes += len(mid)
        ok = cost.of(ranks.before1[mid] - ranks.before1[start], ranks.before2[mid] - ranks.before2[start]) <= bounds
        low, high = np.where(ok, mid, low), np.where(ok, high, mid - 1)
    return low


def _feasible(ranks: PairRanks, bounds: np.ndarray, k: int, cost: Cost) -> np.ndarray:
    end = len(ranks.before1) - 1
    start, done = np.zeros(len(bounds), np.int64), np.zeros(len(bounds), bool)
    ranks.effort.walks += len(bounds)
    for left in range(k, -1, -1):
        go = np.flatnonzero(~done)
        if not len(go):
            break
        at = _reach(ranks, start[go], bounds[go], cost)
        done[go[at == end]] = True
        if left:
            start[go] = np.minimum(at + 1, end)
            rest = at < end
            done[go[rest & (start[go] == end)]] = cost.of(0, 0) <= bounds[go[rest & (start[go] == end)]]
    return done


def chain(ranks: PairRanks, bound: int, k: int, cost: Cost) -> list[int] | None:
    end, start, out = len(ranks.before1) - 1, 0, []
    while True:
        at = int(_reach(ranks, np.array([start]), np.array([bound], dtype=ranks.before1.dtype), cost)[0])
        if at == end:
            return out
        if len(out) == k:
            return None
        out.append(at)
        start = at + 1


def optimum(ranks: PairRanks, k: int, cost: Cost) -> tuple[int, list[int]]:
    high = int(cost.of(ranks.before1[-1:], ranks.before2[-1:])[0])
    zero = np.zeros(1, dtype=ranks.before1.dtype)
    low = int(np.asarray(cost.of(zero, zero))[0])
    while low < high:
        ranks.effort.rounds += 1
        width = high - low
        steps = min(FAN_OUT, width)
        bounds = np.array(sorted({low + width * i // steps for i in range(steps)}), dtype=ranks.before1.dtype)
        ok = _feasible(ranks, bounds, k, cost)
        first = int(np.argmax(np.append(ok, True)))
        high = int(bounds[first]) if first < len(bounds) else high
        low = int(bounds[first - 1]) + 1 if first else low
    return high, chain(ranks, high, k, cost)


def _named(cost: str | Cost) -> Cost:
    return costs.NAMED[cost]() if isinstance(cost, str) else cost


def _result(keys, n1, n2, ranks, ordinals, bound, k, cost, kind) -> PairSplitters:
    left, right, spent, start = [], [], [], 0
    for j in [*ordinals, len(keys)]:
        a, b = int(ranks.before1[j] - ranks.before1[start]), int(ranks.before2[j] - ranks.before2[start])
        left.append(a), right.append(b)
        if j < len(keys):
            left.append(int(n1[j])), right.append(int(n2[j]))
            start = j + 1
    wide = ranks.before1.dtype
    spent = [int(x) for x in np.asarray(cost.of(np.array(left, dtype=wide), np.array(right, dtype=wide)))]
    return PairSplitters(tuple(keys[j] for j in ordinals), tuple(left), tuple(right), tuple(spent), bound, k, cost.name, kind, ranks.effort.probes)


def _both(left: DataFrame, left_key: str | Column, right: DataFrame, right_key: str | Column) -> DataFrame:
    """(key, n1, n2) over the keys of both tables."""
    a, b = (key_frequencies(d, k).withColumnRenamed("cnt", c) for d, k, c in ((left, left_key, "n1"), (right, right_key, "n2")))
    return a.join(b, "key", "full_outer").select("key", F.coalesce("n1", F.lit(0)).cast("long").alias("n1"), F.coalesce("n2", F.lit(0)).cast("long").alias("n2"))


@dataclass
class _Anchors:
    """Fetched keys in order: rows of both tables before (lo) and up to (hi) each, and the key's number, so that neighbours are known as such."""

    lo1: np.ndarray
    hi1: np.ndarray
    lo2: np.ndarray
    hi2: np.ndarray
    number: np.ndarray
    end: tuple[int, int, int]
    effort: Effort

    def reach(self, start: tuple[int, int], bound: int, cost: Cost) -> int:
        """How many anchors can end an open part that starts after ``start``: those that keep the bound, as costs never fall; with the end as one more."""
        low, high = 0, len(self.number) + 1
        while low < high:
            mid = (low + high) // 2
            self.effort.probes += 1
            a, b = (self.lo1[mid], self.lo2[mid]) if mid < len(self.number) else self.end[:2]
            ok = int(np.asarray(cost.of(max(0, a - start[0]), max(0, b - start[1])))) <= bound
            low, high = (mid + 1, high) if ok else (low, mid)
        return low

    def walk(self, bound: int, k: int, cost: Cost, view: str) -> tuple[bool, list[tuple[int, bool]]]:
        """Whether k splitters suffice, and for each step the anchor that was reached and whether it is known to be the last possible.

        A key between two anchors may be the true splitter. Slow: it is the anchor before; fast: as if the rows up to the next
        anchor went with it.
        """
        start, out = (0, 0), []
        while True:
            n = self.reach(start, bound, cost)
            if n > len(self.number):
                return True, out
            if len(out) == k:
                return False, out
            after = (self.lo1[n], self.lo2[n]) if n < len(self.number) else self.end[:2]
            sure = n > 0 and (self.number[n] if n < len(self.number) else self.end[2]) == self.number[n - 1] + 1
            out.append((n - 1, bool(sure)))
            if sure or view == "slow":
                if n == 0 or (self.hi1[n - 1], self.hi2[n - 1]) <= start:
                    return False, out
                start = (self.hi1[n - 1], self.hi2[n - 1])
            else:
                start = after


def _least(ok, low: int, high: int) -> int:
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if ok(mid) else (mid + 1, high)
    return high


def refine(both: DataFrame, k: int, cost: str | Cost, bound: int | None = None, budget: int | None = None) -> PairSplitters | None:
    """The optimum, or the walk for a given ``bound``, from a few anchors a round; the same keys as with all keys on the driver.

    Anchors are keys that cover a multiple of a spacing in the rows of both tables together. The bound of the slow walk
    can be kept, that of the fast walk must be. Where a walk's splitter is not known for sure, the keys around it are
    fetched at a finer spacing.
    """
    cost = _named(cost)
    kind = both.schema["key"].dataType
    sums = running_sums(both.withColumn("one", F.lit(1)), "key", {"n1": "lo1", "n2": "lo2", "one": "number"})
    cdf = sums.select("key", "n1", "n2", "lo1", "lo2", "number", (F.col("lo1") + F.col("lo2")).alias("lo"), (F.col("lo1") + F.col("lo2") + F.col("n1") + F.col("n2")).alias("hi")).persist()
    try:
        total = cdf.agg(F.sum("n1"), F.sum("n2"), F.count("*")).first()
        end = tuple(int(x or 0) for x in total)
        n = end[0] + end[1]
        budget = budget or min(MOST_ANCHORS, max(64, 4 * k * k))
        spacing = max(1, n // budget)
        known: dict[int, tuple] = {}
        effort = Effort()

        def fetch(spans: list[tuple[int, int]] | None) -> None:
            rows = cdf.filter(F.expr(f"floor((hi - 1) / {spacing}) <> floor((lo - 1) / {spacing})"))
            if spans is not None:
                near = F.lit(False)
                for a, b in spans:
                    near = near | ((F.col("lo") <= b) & (F.col("hi") >= a))
                rows = rows.filter(near)
            new = rows.select("number", "key", "n1", "n2", "lo1", "lo2").collect()
            effort.rows += len(new)
            effort.rounds += 1
            known.update({r["number"]: tuple(r) for r in new})

        if n:
            fetch(None)
        wide = number_type(cost, *end[:2])
        while True:
            rows = [known[x] for x in sorted(known)]
            column = lambda i: np.array([r[i] for r in rows], dtype=wide)  # noqa: B023, E731
            n1, n2, lo1, lo2 = (column(i) for i in (2, 3, 4, 5))
            here = _Anchors(lo1, lo1 + n1, lo2, lo2 + n2, np.array([r[0] for r in rows], np.int64), end, effort)
            most = int(np.asarray(cost.of(*end[:2])))
            if bound is None:
                low = _least(lambda b: here.walk(b, k, cost, "fast")[0], int(np.asarray(cost.of(0, 0))), most)  # noqa: B023
                high = _least(lambda b: here.walk(b, k, cost, "slow")[0], low, most)  # noqa: B023
            else:
                low = high = bound
            feasible, steps = here.walk(low, k, cost, "slow")
            if low == high and all(sure for _, sure in steps):
                if not feasible:
                    return None
                return _parts(rows, [j for j, _ in steps], end, low, k, cost, kind, effort)
            spans = []
            for b, view in ((low, "slow"), (low, "fast"), (high, "slow"), (high, "fast")):
                for j, sure in here.walk(b, k, cost, view)[1]:
                    if not sure:
                        a = int(here.lo1[j] + here.lo2[j]) if j >= 0 else 0
                        z = int(here.lo1[j + 1] + here.lo2[j + 1]) if j + 1 < len(rows) else n
                        spans.append((a, z))
            if not spans:  # the walks agree on all they know, so every gap counts
                spans = [(0, n)]
            spans = _merged(spans)
            spacing = max(1, min(spacing // 2, sum(z - a + 1 for a, z in spans) // budget))
            fetch(spans)
    finally:
        cdf.unpersist()


def _parts(rows: list[tuple], chosen: list[int], end: tuple[int, int, int], bound: int, k: int, cost: Cost, kind, effort: Effort) -> PairSplitters:
    left, right, at = [], [], (0, 0)
    for j in chosen:
        _, _, a, b, lo1, lo2 = rows[j]
        left += [int(lo1 - at[0]), int(a)]
        right += [int(lo2 - at[1]), int(b)]
        at = (lo1 + a, lo2 + b)
    left.append(int(end[0] - at[0])), right.append(int(end[1] - at[1]))
    spent = [int(x) for x in np.asarray(cost.of(np.array(left, object), np.array(right, object)))] if number_type(cost, *end[:2]) is object else [int(x) for x in np.asarray(cost.of(np.array(left, np.int64), np.array(right, np.int64)))]
    return PairSplitters(tuple(rows[j][1] for j in chosen), tuple(left), tuple(right), tuple(spent), bound, k, cost.name, kind, effort.probes)


def _searched(left, left_key, right, right_key, k: int, cost: Cost, bound: int | None) -> PairSplitters | None:
    both = _both(left, left_key, right, right_key).persist()
    try:
        if not is_local(both):
            return refine(both, k, cost, bound)
        rows = both.orderBy("key").toArrow()
        keys, (n1, n2) = Keys(rows.column("key")), (rows.column(c).to_numpy().astype(np.int64) for c in ("n1", "n2"))
        ranks = _ranks(n1, n2, cost)
        if bound is None:
            bound, ordinals = optimum(ranks, k, cost)
        else:
            ordinals = chain(ranks, bound, k, cost)
        return None if ordinals is None else _result(keys, n1, n2, ranks, ordinals, bound, k, cost, both.schema["key"].dataType)
    finally:
        both.unpersist()


def optimal_pair_splitters(left: DataFrame, left_key: str | Column, right: DataFrame, right_key: str | Column, k: int, cost: str | Cost = "hash_join") -> PairSplitters:
    """The best common splitters under a cost. Up to ``search.LOCAL_LIMIT`` distinct keys go to the driver as counts; beyond, anchors only."""
    return _searched(left, left_key, right, right_key, k, _named(cost), None)


def greedy_pair_splitters(left: DataFrame, left_key: str | Column, right: DataFrame, right_key: str | Column, k: int, bound: int, cost: str | Cost = "hash_join") -> PairSplitters | None:
    """Fewest common splitters whose open parts all cost at most ``bound``; None if k do not suffice."""
    return _searched(left, left_key, right, right_key, k, _named(cost), bound)


def single_side_splitters(small: DataFrame, key: str | Column, k: int) -> SplitterSet:
    """One table's own set, to be used for both: its open parts are bounded, the other table's are not."""
    from .search import optimal_splitters

    return optimal_splitters(small, key, k)


def counted(left: DataFrame, left_key: str | Column, right: DataFrame, right_key: str | Column, splitters: SplitterSet, cost: str | Cost) -> PairSplitters:
    """Parts and costs of both tables under any given set."""
    from .assign import partition_id

    cost = _named(cost)
    sizes = []
    for df, key in ((left, left_key), (right, right_key)):
        found = key_frequencies(df, key).groupBy(partition_id(F.col("key"), splitters).alias("pid")).agg(F.sum("cnt").alias("n")).collect()
        by = {r["pid"]: r["n"] for r in found}
        sizes.append([by.get(p, 0) for p in range(2 * splitters.m + 1)])
    wide = number_type(cost, sum(sizes[0]), sum(sizes[1]))
    spent = [int(x) for x in np.asarray(cost.of(np.array(sizes[0], wide), np.array(sizes[1], wide)))]
    return PairSplitters(splitters.keys, tuple(sizes[0]), tuple(sizes[1]), tuple(spent), max(spent[0::2]), splitters.k, cost.name, splitters.key_type)
