"""Cost and accuracy measures of splitter sets and of what is built on them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import PairSplitters, SplitterSet
from .assign import partition_id
from .bounds import guarantee
from .cdf import key_frequencies
from .ranges import RangeSet


def breadth(splitters: SplitterSet) -> int:
    return splitters.breadth


def tightness(splitters: SplitterSet) -> dict[str, float]:
    """Bound, the guarantee, bound over guarantee, and the mean share N / ((k+1) * bound)."""
    g = guarantee(splitters.n, splitters.k)
    return {"bound": splitters.bound, "guarantee": g, "of_guarantee": splitters.bound / g if g else 0.0, "evenness": splitters.n / ((splitters.k + 1) * splitters.bound) if splitters.bound else 0.0}


def size_profile(spark: SparkSession, splitters: SplitterSet) -> DataFrame:
    """(rank, kind, cnt, bound): parts from large to small."""
    rows = splitters.partition_rows(spark)
    return rows.select(F.row_number().over(Window.orderBy(F.desc("cnt"), "pid")).alias("rank"), "kind", "cnt", F.lit(splitters.bound).cast("long").alias("bound"))


def empty_open_parts(splitters: SplitterSet) -> int:
    return sum(c == 0 for c in splitters.counts[0::2])


def largest_equal_over_bound(splitters: SplitterSet) -> float:
    return max(splitters.counts[1::2], default=0) / max(1, splitters.bound)


def equality_mass(splitters: SplitterSet) -> float:
    """Share of the rows that sit in single-key parts and need no further sorting."""
    return sum(splitters.counts[1::2]) / max(1, splitters.n)


def keys_per_part(df: DataFrame, key: str | Column, splitters: SplitterSet) -> DataFrame:
    """(pid, n_keys, cnt) of the open parts that are not empty."""
    rows = key_frequencies(df, key).withColumn("pid", partition_id(F.col("key"), splitters))
    return rows.filter("pid % 2 = 0").groupBy("pid").agg(F.count("*").alias("n_keys"), F.sum("cnt").alias("cnt"))


def pair_costs(spark: SparkSession, sizes: PairSplitters) -> DataFrame:
    return sizes.partition_rows(spark)


def cost_spread(sizes: PairSplitters) -> dict[str, float]:
    open_ = sizes.costs[0::2]
    return {"largest": max(open_), "mean": sum(open_) / len(open_)}


def task_imbalance(df: DataFrame) -> float:
    """Rows of the fullest task over the mean of all tasks that have rows."""
    sizes = [r["count"] for r in df.groupBy(F.spark_partition_id().alias("task")).count().collect()]
    return max(sizes) * len(sizes) / sum(sizes) if sizes else 0.0


def structure_bytes(k: int, key_bytes: int = 8, offset_bytes: int = 4) -> int:
    """k keys and 2k+1 offsets."""
    return k * key_bytes + (2 * k + 1) * offset_bytes


def space(k: int, data_bytes: int, key_bytes: int = 8, offset_bytes: int = 4) -> tuple[int, float]:
    """Bytes of the structure, and percent of the data."""
    size = structure_bytes(k, key_bytes, offset_bytes)
    return size, 100 * size / max(1, data_bytes)


def alternative_bytes(rows: int, row_bytes: int, key_bytes: int = 8, copies: int = 1, joined_rows: int = 0) -> dict[str, int]:
    """Bytes of what splitters stand in for: sorted copies, a full index, a stored join."""
    return {"sorted_copies": copies * rows * row_bytes, "index": rows * (key_bytes + 8), "stored_join": joined_rows * 2 * row_bytes}


def range_profile(ranges: RangeSet) -> dict[str, int]:
    return {"unique": len(ranges.keys), "largest": ranges.largest}


def grid_profile(cells: DataFrame) -> DataFrame:
    """(filled, largest, total) of two-dimensional cells."""
    return cells.agg(F.count("*").alias("filled"), F.max("cnt").alias("largest"), F.sum("cnt").cast("long").alias("total"))


def estimate_error(estimate: float, true: int, n: int) -> float:
    return abs(estimate - true) / max(1, n)
