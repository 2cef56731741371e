"""What splitters are compared with: full sorts, quantiles, sampling, hashing, native ranges, plain joins and aggregates."""

from __future__ import annotations

from typing import Any

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import search
from .assign import position
from .cdf import key_frequencies
from .online import sample_expected
from .ranges import RangeSet


def full_sort(df: DataFrame, key: str) -> DataFrame:
    return df.orderBy(key)


def quantile_splitters(df: DataFrame, key: str | Column, k: int, dedup: bool = False, approx: bool = False, sketch: bool = False) -> list[Any]:
    """Keys at the ranks ceil(i * N / (k + 1)); heavy keys come several times unless ``dedup``. ``sketch``: from a KLL sketch of integer keys, a few kilobytes a task."""
    if sketch:
        column = F.col(key) if isinstance(key, str) else key
        cells = F.array(*[F.lit(i / (k + 1)) for i in range(1, k + 1)])
        found = df.filter(column.isNotNull()).agg(F.kll_sketch_agg_bigint(column.cast("long")).alias("s")).select(F.kll_sketch_get_quantile_bigint("s", cells)).first()[0]
        out = found or []
    elif approx:
        column = F.col(key) if isinstance(key, str) else key
        out = df.select(F.percentile_approx(column, [i / (k + 1) for i in range(1, k + 1)])).first()[0] or []
    else:
        ranks, keys = search.quantile_keys(key_frequencies(df, key), k + 1)
        out = [keys[j] for j in np.searchsorted(ranks.hi, search.quantile_ranks(ranks.n, k + 1), side="right")]
    return list(dict.fromkeys(out)) if dedup else list(out)


def quantile_ranges(df: DataFrame, key: str | Column, k: int) -> RangeSet:
    """Ranges (previous, key] of the distinct quantiles."""
    frequencies = key_frequencies(df, key)
    ranks, keys = search.quantile_keys(frequencies, k + 1)
    ordinals = sorted(set(np.searchsorted(ranks.hi, search.quantile_ranks(ranks.n, k + 1), side="right").tolist()))
    ends = [0, *[int(ranks.hi[j]) for j in ordinals], ranks.n]
    return RangeSet(tuple(keys[j] for j in ordinals), tuple(b - a for a, b in zip(ends, ends[1:], strict=False)), 0, frequencies.schema["key"].dataType)


def sample_sort(df: DataFrame, key: str, k: int, share: float = 0.1, seed: int = 7) -> DataFrame:
    """Sample rows, take quantiles of the sample, count the ranges, place the rows, sort every range."""
    sample = sample_expected(df.select(key), round(share * 1_000_000), 1_000_000, seed=seed)
    keys = quantile_splitters(sample, key, k, dedup=True)
    place = position(F.col(key), keys, df.schema[key].dataType)
    df.groupBy(place.alias("__range")).count().collect()  # the counting pass: k + 1 numbers
    return df.withColumn("__range", place).repartitionById(len(keys) + 1, F.col("__range")).drop("__range").sortWithinPartitions(key)


def hash_partition(df: DataFrame, key: str, n: int) -> DataFrame:
    return df.repartition(n, key)


def hash_sizes(df: DataFrame, key: str, n: int, hashed: Column | None = None) -> DataFrame:
    """(bucket, cnt) of hash partitioning, by Spark's hash or one of your own."""
    return df.groupBy(F.pmod(F.hash(key) if hashed is None else hashed, F.lit(n)).cast("int").alias("bucket")).agg(F.count("*").alias("cnt"))


def native_range(df: DataFrame, key: str, n: int) -> DataFrame:
    return df.repartitionByRange(n, key)


def native_range_sizes(df: DataFrame, key: str, n: int) -> DataFrame:
    return native_range(df.select(key), key, n).groupBy(F.spark_partition_id().alias("task")).agg(F.count("*").alias("cnt"))


def plain_join(left: DataFrame, right: DataFrame, on: str, hint: str | None = None, how: str = "inner") -> DataFrame:
    return left.join(right.hint(hint) if hint else right, on, how)


def grouped_aggregate(df: DataFrame, key: str, aggs: dict[str, Column]) -> DataFrame:
    return df.groupBy(key).agg(*[a.alias(n) for n, a in aggs.items()])
