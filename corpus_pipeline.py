"""A corpus pipeline: quality rules, near duplicates, benchmark decontamination, mixing, shards.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written and read again for the next one.
"""

from __future__ import annotations

import os
import uuid

from pyspark.sql import DataFrame, SparkSession

from evencut.llm.common import remove, scratch, shared_dir
from evencut.llm.decontamination import decontaminated
from evencut.llm.mixing import mixed
from evencut.llm.quality_rules import keep_unrepetitive
from evencut.llm.sharding import in_shards
from evencut.llm.simhash import one_of_each_group


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose repetition inside stays within the rules, all columns.

    Null, empty and short texts (under 50 words) do not pass; repeated rows pass or fail together.
    """
    return keep_unrepetitive(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each near-duplicate group, all columns.

    Of equal rows one stays; rows without a doc_id stay only where no row of their group has one; null and empty texts
    form one group.
    """
    return one_of_each_group(docs)


def benchmark_overlap(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no benchmark item contaminates, all columns. Null and empty texts are clean; repeated rows stay or go together."""
    return decontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mixture takes it, from not at all to three times, in the order of virtual finish times, all columns.

    Texts without words never come; the null source is a source like any other.
    """
    return mixed(docs)


def shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row, all columns, with its shard and its place there; copies of a document share a shard.

    A null doc_id counts as key 0; columns named shard or slot are replaced.
    """
    return in_shards(docs, 8)


STAGES = [
    ("quality rules", quality_rules),
    ("near duplicates", near_duplicates),
    ("benchmark decontamination", benchmark_overlap),
    ("source mix", source_mix),
    ("shards", shards),
]

#: SQL has no XXH64, so the fingerprints of the second stage cannot be told in DuckDB; tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents table, each written to the shared folder and read again; what a stage needed is deleted after it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base, last = os.path.join(shared_dir(spark), f"pipeline-{uuid.uuid4().hex}"), None
    for number, (_, stage) in enumerate(STAGES):
        path = f"{base}/stage-{number}"
        with scratch(spark):
            out = stage(spark, docs, sf_dir)
            out.write.parquet(path)
        if last:
            remove(spark, last)
        docs, last = spark.read.schema(out.schema).parquet(path), path
    return docs
