"""Sorting by parts, and what the known counts give for free: ranks, quantiles, pages, ends."""

from __future__ import annotations

from typing import Any

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import SplitterSet
from .assign import partition_id
from .cdf import key_frequencies, running_sums
from .layout import even_slots, own_slots, row_number, task_count


def partition_sort(df: DataFrame, key: str | Column, splitters: SplitterSet, target_rows: int | None = None) -> DataFrame:
    """Globally ordered rows, rows without a key last: placed once, then sorted inside each task; the columns of ``df``.

    Rows of a single-key part are in order as they are. Where no rows lie between the splitters and every key has slots of
    its own, nothing is sorted, whatever the type. Else keys of fixed width are sorted by radix, which makes no pass
    over what a task's rows have in common, so none over the slots of one key; for other types the sort key of
    single-key rows is left empty, so no two of them are compared.
    """
    column = F.col(key) if isinstance(key, str) else key
    tasks = task_count(df, splitters, target_rows)
    pure = own_slots(splitters, tasks)
    if pure:
        return df.repartitionById(pure.total, pure.column(partition_id(column, splitters), row_number()))
    # a single key with no more rows than the largest open part need not be cut either
    plan = even_slots(splitters, tasks, splitters.breadth)
    if isinstance(splitters.key_type, T.NumericType | T.DatetimeType) and not isinstance(splitters.key_type, T.DecimalType):
        placed = df.repartitionById(plan.total, plan.of_key(column, splitters, row_number()))
        return placed.sortWithinPartitions(column)  # slots follow the order of the keys
    rows = df.withColumn("__pid", partition_id(column, splitters))
    rows = rows.withColumn("__slot", plan.column(F.col("__pid"), row_number()))
    placed = rows.repartitionById(plan.total, F.col("__slot"))
    return placed.sortWithinPartitions("__pid", F.when(F.col("__pid") % 2 == 0, column)).drop("__pid", "__slot")


def global_rank(df: DataFrame, key: str, splitters: SplitterSet) -> DataFrame:
    """Adds ``rank`` (1 + rows with a smaller key): no window ever spans more than an open part."""
    starts = F.array(*map(F.lit, splitters.offsets))
    rows = df.withColumn("pid", partition_id(F.col(key), splitters)).filter("pid >= 0").withColumn("_start", F.get(starts, F.col("pid")).cast("long"))
    single = rows.filter("pid % 2 = 1").withColumn("rank", F.col("_start") + 1)
    open_ = rows.filter("pid % 2 = 0").withColumn("rank", F.col("_start") + F.rank().over(Window.partitionBy("pid").orderBy(key)))
    return single.unionByName(open_).drop("_start")


def key_ranks(df: DataFrame, key: str | Column, tiles: int = 4) -> DataFrame:
    """(key, cnt, rank, dense_rank, percent_rank, cume_dist, first_tile, last_tile) of every key, from running sums of key counts.

    What the window functions of these names give each row with the key; equal keys share all but the tile, which
    is told for the first and the last of them. No window spans the rows, so neither the table nor a heavy key sits in a task.
    """
    sums = running_sums(key_frequencies(df, key).withColumn("one", F.lit(1)), "key", {"cnt": "lo", "one": "before"})
    n = F.lit(sums.agg(F.coalesce(F.max(F.col("lo") + F.col("cnt")), F.lit(0))).first()[0])
    size, rest = F.floor(n / tiles), n % tiles  # the first `rest` tiles have a row more

    def tile(row: Column) -> Column:
        wide = rest * (size + 1)
        return (F.when(row < wide, F.floor(row / (size + 1))).otherwise(rest + F.floor((row - wide) / F.greatest(size, F.lit(1)))) + 1).cast("int")

    return sums.select(
        "key", "cnt", (F.col("lo") + 1).alias("rank"), (F.col("before") + 1).alias("dense_rank"), (F.col("lo") / F.greatest(n - 1, F.lit(1))).alias("percent_rank"),
        ((F.col("lo") + F.col("cnt")) / n).alias("cume_dist"), tile(F.col("lo")).alias("first_tile"), tile(F.col("lo") + F.col("cnt") - 1).alias("last_tile"),
    )


def _span(splitters: SplitterSet, first: int, stop: int) -> tuple[int, int]:
    """Parts that hold the ranks first..stop-1 (from 0)."""
    ends = [o + c for o, c in zip(splitters.offsets, splitters.counts, strict=True)]
    low = next((p for p, e in enumerate(ends) if e > first), len(ends))
    high = next((p for p, e in enumerate(ends) if e >= stop), len(ends) - 1)
    return low, high


def top_k(df: DataFrame, key: str, splitters: SplitterSet, k: int) -> DataFrame:
    """The k rows with the largest keys; only the last parts that hold them are sorted."""
    low, _ = _span(splitters, max(0, splitters.n - k), splitters.n)
    return df.withColumn("pid", partition_id(F.col(key), splitters)).filter(F.col("pid") >= low).orderBy(F.col(key).desc()).limit(k)


def bottom_k(df: DataFrame, key: str, splitters: SplitterSet, k: int) -> DataFrame:
    _, high = _span(splitters, 0, min(k, splitters.n))
    return df.withColumn("pid", partition_id(F.col(key), splitters)).filter((F.col("pid") >= 0) & (F.col("pid") <= high)).orderBy(key).limit(k)


def page(df: DataFrame, key: str, splitters: SplitterSet, first: int, rows: int) -> DataFrame:
    """Ranks first..first+rows-1 (from 0) in key order, read from the parts that hold them."""
    low, high = _span(splitters, first, min(first + rows, splitters.n))
    skip = first - splitters.offsets[low] if low < len(splitters.offsets) else 0
    near = df.withColumn("pid", partition_id(F.col(key), splitters)).filter(F.col("pid").between(low, high))
    return near.orderBy(key).offset(max(0, skip)).limit(rows)


def exact_quantile(df: DataFrame, key: str, splitters: SplitterSet, q: float) -> Any:
    """Key at rank ceil(q * n): a splitter at once, else from the one open part that holds the rank."""
    if not splitters.n:
        return None
    rank = max(1, -int(-q * splitters.n // 1))
    low, _ = _span(splitters, rank - 1, rank)
    if low % 2:
        return splitters.keys[low // 2]
    inside = df.filter(partition_id(F.col(key), splitters) == low).select(key).orderBy(key).offset(rank - 1 - splitters.offsets[low]).limit(1)
    return inside.first()[0]
