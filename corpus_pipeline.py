"""From raw documents to training shards: five stages, each reading what the one before it wrote.

Every stage takes ``(spark, docs, sf_dir)``; all but the last return the columns of ``documents``.  ``run`` writes each
stage's rows as Parquet to the shared folder and reads them back, so that a stage starts from files, not from lineage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pairjoin.llm import decontamination, mixing, near_dedup, quality, training_order
from pairjoin.llm.scratch import materialise


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.good_documents(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.deduplicate(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs)


def write_training_order(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return training_order.training_shards(docs)


STAGES = [
    ("quality", keep_good),
    ("near_copies", drop_near_copies),
    ("benchmark_leaks", drop_benchmark_leaks),
    ("source_mix", mix_sources),
    ("training_order", write_training_order),
]

#: No SQL can express the classifier, the retrieval or the tokeniser; tests/llm holds brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
