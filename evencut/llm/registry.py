"""Queries of the corpus operators and, where SQL can say the same, their DuckDB text."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

#: Where the public vocabulary files lie, unless the environment names another folder.
TOKENIZERS = os.environ.get("TOKENIZER_DIR", "/opt/tokenizers")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_suffix_repetition(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality_rules import repetition_report

    return repetition_report(table(spark, sf_dir, "documents")).drop("longest_repeat")


def op2_jump_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import shard_report

    return shard_report(table(spark, sf_dir, "documents"), 8)


def op3_unigram_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import load_vocabulary, token_counts

    return token_counts(table(spark, sf_dir, "documents"), load_vocabulary(f"{TOKENIZERS}/piece_bpe_32k.model"))


def op4_ngram_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontamination import contamination_report

    return contamination_report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_fair_queue_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import mix_report

    return mix_report(table(spark, sf_dir, "documents"))


def op6_bootstrapped_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .personal_data import personal_data_report

    return personal_data_report(table(spark, sf_dir, "documents"))


def op7_pigeonhole_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .simhash import simhash_report

    return simhash_report(table(spark, sf_dir, "documents"))


def op8_licence_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .licences import licence_report

    return licence_report(table(spark, sf_dir, "documents"))


def op9_fm_index_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring_dedup import passage_report

    return passage_report(table(spark, sf_dir, "documents"))


def op10_quadratic_discriminant(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality_classifier import quality_scores

    return quality_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = (
        op1_suffix_repetition, op2_jump_shards, op3_unigram_token_counts, op4_ngram_decontamination, op5_fair_queue_mix,
        op6_bootstrapped_personal_data, op7_pigeonhole_simhash, op8_licence_index, op9_fm_index_passages, op10_quadratic_discriminant,
    )
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    from . import oracles

    return dict(oracles.SQL)
