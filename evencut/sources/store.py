"""Sinks: splitter sets and running sums, partitioned layouts, bucketed tables."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..model import SplitterSet
from ..operators.assign import partition_id
from ..operators.layout import partition


def save(spark: SparkSession, splitters: SplitterSet, path: str, **more: int) -> None:
    """A few kilobytes of Parquet: keys in their own type, sizes, and a JSON header, with ``more`` numbers of the caller."""
    head = json.dumps({"bound": splitters.bound, "k": splitters.k, "n": splitters.n, "nulls": splitters.nulls, **more})
    schema = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("key", splitters.key_type), T.StructField("cnt", T.LongType()), T.StructField("head", T.StringType())])
    rows = [(p, splitters.keys[p // 2] if p % 2 else None, c, head if p == 0 else None) for p, c in enumerate(splitters.counts)]
    spark.createDataFrame(rows, schema).coalesce(1).write.mode("overwrite").parquet(path)


def load_with_head(spark: SparkSession, path: str) -> tuple[SplitterSet, dict]:
    """A stored set and its header."""
    df = spark.read.parquet(path)
    rows = df.orderBy("part").collect()
    head = json.loads(rows[0]["head"])
    return SplitterSet(tuple(r["key"] for r in rows if r["part"] % 2), tuple(r["cnt"] for r in rows), head["bound"], head["k"], head["n"], df.schema["key"].dataType, head["nulls"]), head


def load(spark: SparkSession, path: str) -> SplitterSet:
    return load_with_head(spark, path)[0]


def save_cdf(cdf: DataFrame, path: str) -> None:
    """Running sums in key order, so that rank predicates skip row groups."""
    cdf.sortWithinPartitions("lo").write.mode("overwrite").parquet(path)


def write_partitioned(df: DataFrame, key: str, splitters: SplitterSet, path: str, target_rows: int | None = None) -> None:
    """Folders ``pid=i``, for pruning by part number; sorted by key inside a file."""
    partition(df, key, splitters, target_rows).sortWithinPartitions("pid", key).write.mode("overwrite").partitionBy("pid").parquet(path)


def write_bucketed(df: DataFrame, key: str, splitters: SplitterSet, table: str, buckets: int) -> None:
    """A table bucketed by part number: later joins and aggregations on pid need no exchange."""
    from pyspark.sql import functions as F

    df.withColumn("pid", partition_id(F.col(key), splitters)).write.mode("overwrite").bucketBy(buckets, "pid").sortBy("pid", key).saveAsTable(table)
