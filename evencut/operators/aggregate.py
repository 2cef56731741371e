"""Aggregation by splitters: single-key parts need one running value each, the rest is grouped part by part."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet
from .assign import _quick, key_array, partition_id


def split_aggregate(df: DataFrame, key: str, splitters: SplitterSet, aggs: dict[str, Column], by_part: bool | None = None) -> DataFrame:
    """(key, aggregates...) for each key, in one pass and one shuffle.

    Rows of single-key parts are grouped by the part's number alone, a small integer whose group every task combines before
    the shuffle; the others by their key. A key of fixed width is as cheap to group by as a part number, which would have to
    be searched first, so unless ``by_part`` says so, such keys are grouped as they are.
    """
    columns = [a.alias(n) for n, a in aggs.items()]
    if not (by_part or by_part is None and not _quick(splitters.key_type)):
        return df.groupBy(key).agg(*columns).select(key, *aggs)
    pid = F.col("__pid")
    rows = df.withColumn("__pid", partition_id(F.col(key), splitters))
    single = pid % 2 == 1
    part, own = F.when(single, pid).alias("__part"), F.when(~single, F.col(key)).alias("__key")
    out = rows.groupBy(part, own).agg(*columns)
    keys = key_array(splitters.keys, splitters.key_type)
    named = F.when(F.col("__part").isNotNull(), F.get(keys, F.floor(F.col("__part") / 2).cast("int"))).otherwise(F.col("__key"))
    return out.select(named.alias(key), *aggs)


def by_part(df: DataFrame, key: str, splitters: SplitterSet) -> DataFrame:
    """Adds pid and kind, for rollups, cubes and grouping sets over parts."""
    pid = partition_id(F.col(key), splitters)
    return df.withColumn("pid", pid).withColumn("kind", F.when(F.col("pid") < 0, "none").when(F.col("pid") % 2 == 1, "eq").otherwise("open"))
