"""Tables in: the given Parquet tables, other formats, literal rows, numbers, file streams."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options: str) -> DataFrame:
    """Parquet, CSV, JSON, ORC or text; a schema spares the pass that infers one."""
    reader = spark.read.format(kind).options(**({"header": "true"} if kind == "csv" else {}) | options)
    return (reader.schema(schema) if schema else reader).load(path)


def literal(spark: SparkSession, values: Sequence, kind: str = "long") -> DataFrame:
    return spark.createDataFrame([(v,) for v in values], f"key {kind}")


def numbers(spark: SparkSession, n: int, **columns: str) -> DataFrame:
    """Rows 0..n-1 as ``i``, with further columns as SQL expressions of it."""
    return spark.range(n).withColumnRenamed("id", "i").selectExpr("i", *[f"{e} as {c}" for c, e in columns.items()])


def stream(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
