"""Two key columns: grids, nested sets, composite keys, and a tree split for comparison."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet
from . import search
from .assign import partition_id
from .cdf import key_cdf
from .search import optimal_splitters


def grid(df: DataFrame, x: str, y: str, kx: int, ky: int) -> tuple[DataFrame, SplitterSet, SplitterSet]:
    """Rows with their cell (px, py), and the two one-dimensional sets: at most (2kx+1)(2ky+1) cells."""
    sx, sy = optimal_splitters(df, x, kx), optimal_splitters(df, y, ky)
    return df.withColumn("px", partition_id(F.col(x), sx)).withColumn("py", partition_id(F.col(y), sy)), sx, sy


def cells(rows: DataFrame) -> DataFrame:
    """(px, py, cnt) of the cells that are not empty."""
    return rows.groupBy("px", "py").agg(F.count("*").alias("cnt"))


def shares(weights: dict[int, float], total: int) -> dict[int, int]:
    """Whole shares of ``total`` in proportion to the weights, by largest remainders; ties by part number."""
    whole = sum(weights.values())
    if not whole:
        return dict.fromkeys(weights, 0)
    exact = {p: total * w / whole for p, w in weights.items()}
    out = {p: int(v) for p, v in exact.items()}
    for p in sorted(weights, key=lambda p: (out[p] - exact[p], p))[: total - sum(out.values())]:
        out[p] += 1
    return out


def nested_splitters(df: DataFrame, x: str, y: str, kx: int, ky: int, budget: int | None = None, by: str = "rows") -> tuple[SplitterSet, DataFrame]:
    """The x set, and (px, ordinal, key, bound) rows of the optimal y set of each x part.

    Each x part is solved in one task from its (y key, count) rows, so the distinct y keys of a part have to fit a task.
    With a ``budget``, that many y splitters are shared out by the parts' rows, distinct y keys or y range
    (``by``: rows, y_distinct, y_range) instead of ky each.
    """
    sx = optimal_splitters(df, x, kx)
    counted = df.select(partition_id(F.col(x), sx).alias("px"), F.col(y).alias("key")).filter("px >= 0 and key is not null").groupBy("px", "key").agg(F.count("*").alias("cnt"))
    wanted = {p: ky for p in range(2 * sx.m + 1)}
    if budget is not None:
        weight = {"rows": F.sum("cnt"), "y_distinct": F.count("*"), "y_range": F.max("key") - F.min("key")}[by]
        wanted = shares({r[0]: float(r[1]) for r in counted.groupBy("px").agg(weight).collect()}, budget)
    kind = counted.schema["key"].dataType.simpleString()

    def solve(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("key")
        ranks = search.ranks_of(rows["cnt"].to_numpy(np.int64))
        bound, ordinals = search.optimum(ranks, wanted.get(int(key[0]), 0))
        return pd.DataFrame({"px": np.int32(key[0]), "ordinal": np.arange(1, len(ordinals) + 1, dtype=np.int32), "key": rows["key"].to_numpy()[ordinals], "bound": np.int64(bound)})

    return sx, counted.groupBy("px").applyInPandas(solve, f"px int, ordinal int, key {kind}, bound long")


def nested_cells(df: DataFrame, x: str, y: str, sx: SplitterSet, ys: DataFrame) -> DataFrame:
    """(px, py, cnt) of a nested partitioning; the y sets are one short array for each x part."""
    arrays = ys.groupBy("px").agg(F.array_sort(F.collect_list("key")).alias("keys"))
    rows = df.select(partition_id(F.col(x), sx).alias("px"), F.col(y).alias("y")).filter("px >= 0 and y is not null")
    joined = rows.groupBy("px", "y").agg(F.count("*").alias("cnt")).join(F.broadcast(arrays), "px", "left")
    keys = F.coalesce("keys", F.array().cast(ys.schema["key"].dataType.simpleString().join(("array<", ">"))))
    below, hit = F.size(F.filter(keys, lambda k: k <= F.col("y"))), F.array_contains(keys, F.col("y")).cast("int")
    return joined.groupBy("px", (2 * below - hit).alias("py")).agg(F.sum("cnt").alias("cnt"))


def partition_filtered(df: DataFrame, x: str, condition: Column, k: int) -> SplitterSet:
    """The best splitters of one column for the rows that meet a condition on others."""
    return optimal_splitters(df.filter(condition), x, k)


def kd_split(df: DataFrame, columns: list[str], depth: int) -> DataFrame:
    """Adds ``node``: repeated median splits, a column after the other, without single-key parts.

    The medians of a level are the keys at given ranks of (node, key) counts in order; 2**depth of them reach the driver in
    all, and no task sees a whole column.
    """
    rows = df.withColumn("node", F.lit(1))
    for level in range(depth):
        c = columns[level % len(columns)]
        cdf = key_cdf(rows.filter(F.col(c).isNotNull()), F.struct("node", c)).select("key.node", F.col(f"key.{c}").alias("value"), "lo", "hi")
        ends = cdf.groupBy("node").agg(F.min("lo").alias("first"), F.max("hi").alias("stop"))  # one row a node
        at = cdf.join(F.broadcast(ends), "node").withColumn("rank", F.col("first") + F.floor((F.col("stop") - F.col("first") - 1) / 2))
        medians = {r["node"]: r["value"] for r in at.filter("lo <= rank and rank < hi").select("node", "value").collect()}
        cut = F.coalesce(*[F.when(F.col("node") == n, F.lit(m)) for n, m in medians.items()]) if medians else F.lit(None)
        rows = rows.withColumn("node", 2 * F.col("node") + F.when(F.col(c) > cut, 1).otherwise(0))
    return rows
