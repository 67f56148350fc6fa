"""A training corpus from ``documents``: quality rules, near duplicates, benchmark passages, source mix, shards.

Each stage takes what its predecessor kept, written as Parquet, and all but the last return the columns of the table.
Of an empty table every stage makes an empty one. Nulls in any column, ties, repeated rows and very long texts are met as
the stages' modules say: null and empty texts go in the first stage, rows of no source are a source of their own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from solenoid.llm import decontamination, mixing, near_duplicates, quality, sharding
from solenoid.llm.common import documents, durable
from solenoid.sources.scratch import scratch_path


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass every quality rule."""
    return quality.keep_good(docs)


def near_duplicate_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near duplicates the document with the least id."""
    return near_duplicates.keep_one(docs)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark item, in order or not."""
    return decontamination.keep_clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources uses them; those that it doesn't use go."""
    return mixing.mixed_rows(docs)


def slot_sharding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The shard and place of every row of the mix."""
    return sharding.shard(docs, maps=scratch_path(spark, "slot-maps"))[0]


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicate_join", near_duplicate_join),
    ("benchmark_decontamination", benchmark_decontamination),
    ("source_mix", source_mix),
    ("slot_sharding", slot_sharding),
]
#: Groups of near duplicates, tiles and the flow can't be said in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
