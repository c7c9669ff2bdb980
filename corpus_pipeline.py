"""A training-data pipeline over ``documents``: five stages, each written as Parquet and read again as the next one's input."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from edgecube.llm import decontaminate, language_id, mixing, near_dedup, sharding
from edgecube.llm.common import cut, load, small_batches


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language go; learned from all rows that have one."""
    return language_id.keep_known(docs, language_id.train(docs))


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return near_dedup.drop_near(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontaminate.drop_leaks(docs, load(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rates bring toxic text to nothing and leave the rest at its weight; documents whose rate falls to nothing go."""
    labels = load(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    return mixing.drop_by_rate(docs, labels, mixing.toxic_domain())


def sharding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Forty shards of near equal bytes."""
    return sharding.shard_pipeline(docs)


def light(stage: Callable[[SparkSession, DataFrame, str], DataFrame]) -> Callable[[SparkSession, DataFrame, str], DataFrame]:
    """The stage, with rows going to Python in small batches: what one stage has taken of an executor's memory the next finds taken."""

    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        small_batches(spark)
        return stage(spark, docs, sf_dir)

    return run


STAGES = [
    ("language_id", light(language_stage)),
    ("near_dedup", light(near_dedup_stage)),
    ("decontamination", light(decontamination_stage)),
    ("mixing", light(mixing_stage)),
    ("sharding", light(sharding_stage)),
]

#: No SQL: models, fingerprints and differencing; tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order."""
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = cut(docs, name)
    return docs
