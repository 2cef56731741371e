"""Splitters inside SQL: a table function, an aggregate, and a scalar function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..model import SplitterSet
from ..operators import search


@F.udtf(returnType="ordinal int, key bigint, open_cnt bigint, eq_cnt bigint, bound bigint")
class SplitterTable:
    """splitters(TABLE(t) PARTITION BY g ORDER BY key, k): optimal splitters of (key, cnt) rows with integer keys, for each group."""

    def __init__(self):
        self.keys, self.counts, self.k = [], [], 0

    def eval(self, row, k: int):
        self.keys.append(row["key"])
        self.counts.append(row["cnt"])
        self.k = k

    def terminate(self):
        order = np.argsort(np.array(self.keys, np.int64), kind="stable")
        ranks = search.ranks_of(np.array(self.counts, np.int64)[order])
        bound, ordinals = search.optimum(ranks, self.k)
        sizes = search.part_sizes(ranks, ordinals)
        for i, j in enumerate(ordinals):
            yield i + 1, int(self.keys[order[j]]), int(sizes[2 * i]), int(sizes[2 * i + 1]), int(bound)


def breadth_aggregate():
    """Aggregate over (part number, rows) of counted parts: rows of the fullest open part. Its input has one row a part, never the table."""

    @F.pandas_udf("long")
    def breadth(pid: pd.Series, cnt: pd.Series) -> int:
        open_ = cnt[(pid >= 0) & (pid % 2 == 0)]
        return int(open_.max()) if len(open_) else 0

    return breadth


def register(spark: SparkSession) -> None:
    """Makes ``splitters`` (table function) known to SQL."""
    spark.udtf.register("splitters", SplitterTable)


def create_part_id(spark: SparkSession, name: str, splitters: SplitterSet) -> None:
    """A temporary SQL function of one key that returns its part number."""
    kind = splitters.key_type.simpleString()
    quoted = ", ".join(f"cast('{k}' as {kind})" for k in splitters.keys)
    below = f"size(filter(array({quoted}), s -> s <= x))"
    spark.sql(f"create or replace temporary function {name}(x {kind}) returns int return if(x is null, -1, 2 * {below} - if(array_contains(array({quoted}), x), 1, 0))")


def greedy_in_sql(table: str, key: str, bound: int, k: int) -> str:
    """The walk for one bound as a recursive query over running sums, for demonstrations on small tables; no row if k splitters do not suffice.

    The walk takes one step more than k, which is how it shows that it needs more.
    """
    return f"""
    with recursive f as (select {key} as key, count(*) as cnt from {table} where {key} is not null group by {key}),
    c as (select key, cnt, sum(cnt) over (order by key) - cnt as lo, sum(cnt) over (order by key) as hi from f),
    walk(step, start, key, eq_cnt, open_cnt) as (
      select 0, cast(0 as bigint), cast(null as bigint), cast(0 as bigint), cast(0 as bigint)
      union all
      select w.step + 1, c.hi, c.key, c.cnt, c.lo - w.start from walk w join c on c.lo <= w.start + {bound} and w.start + {bound} < c.hi where w.step <= {k})
    select step as ordinal, key, open_cnt, eq_cnt from (select *, max(step) over () as steps from walk) where step > 0 and steps <= {k}
    """
