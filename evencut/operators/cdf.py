"""Key frequencies and their running sums: what stands in for a sorted column."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .assign import position

#: Sampled keys for each coarse range of the running sum.
SAMPLE_PER_RANGE = 64


def key_frequencies(df: DataFrame, key: str | Column) -> DataFrame:
    """(key, cnt) of all rows with a key: one pass over one column, combined before the shuffle."""
    key = F.col(key) if isinstance(key, str) else key
    return df.select(key.alias("key")).filter(F.col("key").isNotNull()).groupBy("key").agg(F.count("*").alias("cnt"))


def coarse_keys(frequencies: DataFrame, ranges: int) -> list:
    """About ``ranges`` boundaries, in key order, from the keys with the smallest hashes; a bounded number of rows reaches the driver."""
    few = frequencies.select("key").orderBy(F.xxhash64("key"), "key").limit(SAMPLE_PER_RANGE * ranges)
    keys = [r[0] for r in few.orderBy("key").collect()]
    step = max(1, len(keys) // ranges)
    return keys[step::step]


def running_sums(rows: DataFrame, key: str, sums: dict[str, str], ranges: int | None = None) -> DataFrame:
    """Adds, for each (column, name) of ``sums``, the column's sum over all rows with a smaller key.

    Rows are dealt to ranges of the key whose boundaries are a pure function of the keys, summed inside each
    range, and shifted by the ranges' totals, so there is no window over the whole table.
    """
    spark = rows.sparkSession
    ranges = ranges or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    kind = rows.schema[key].dataType
    boundaries = coarse_keys(rows.select(F.col(key).alias("key")), ranges)
    placed = rows.withColumn("_range", position(F.col(key), boundaries, kind))
    totals = placed.groupBy("_range").agg(*[F.sum(c).alias(c) for c in sums])
    ahead = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # over the ranges, not the rows
    shifts = totals.select("_range", *[F.coalesce(F.sum(c).over(ahead), F.lit(0)).alias(f"_shift_{n}") for c, n in sums.items()])
    inside = Window.partitionBy("_range").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    out = placed.select("*", *[F.coalesce(F.sum(c).over(inside), F.lit(0)).alias(f"_in_{n}") for c, n in sums.items()])
    out = out.join(F.broadcast(shifts), "_range")
    return out.select(*rows.columns, *[(F.col(f"_in_{n}") + F.col(f"_shift_{n}")).cast("long").alias(n) for n in sums.values()])


def key_cdf(df: DataFrame, key: str | Column, ranges: int | None = None) -> DataFrame:
    """(key, cnt, lo, hi): rows with the key, rows before it, rows up to it."""
    return running_sums(key_frequencies(df, key), "key", {"cnt": "lo"}, ranges).withColumn("hi", F.col("lo") + F.col("cnt"))


def pair_cdf(left: DataFrame, left_key: str | Column, right: DataFrame, right_key: str | Column, ranges: int | None = None) -> DataFrame:
    """(key, n1, n2, lo1, hi1, lo2, hi2) over the keys of both tables."""
    a, b = (key_frequencies(d, k).withColumnRenamed("cnt", c) for d, k, c in ((left, left_key, "n1"), (right, right_key, "n2")))
    both = a.join(b, "key", "full_outer").select("key", F.coalesce("n1", F.lit(0)).cast("long").alias("n1"), F.coalesce("n2", F.lit(0)).cast("long").alias("n2"))
    out = running_sums(both, "key", {"n1": "lo1", "n2": "lo2"}, ranges)
    return out.select("key", "n1", "n2", "lo1", (F.col("lo1") + F.col("n1")).alias("hi1"), "lo2", (F.col("lo2") + F.col("n2")).alias("hi2"))
