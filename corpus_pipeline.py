"""Corpus pipeline over `documents`: quality rules, line dedup, near-dedup, decontamination, mixing.

Every stage is a function of (spark, docs, sf_dir); :func:`run` writes each stage's rows as Parquet in the shared folder and
gives the next stage what it reads back.
"""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession

from setcontain.llm import decontamination, line_dedup, mixing, quality, simhash
from setcontain.llm.common import staged, table

#: Settings of the session under which a batch of whole texts is a few MB: Arrow batches go by bytes, and the Parquet reader decodes fewer rows at once.
#: Batches of 10,000 texts are tens of MB, which the allocators of an executor and of its Python workers keep from stage to stage.
BATCHES = {"spark.sql.execution.arrow.maxBytesPerBatch": "4m", "spark.sql.parquet.columnarReaderBatchSize": "512"}


def small_batches(stage):
    """The stage under `BATCHES`, which stay set, as its plan runs after it has returned."""

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        for key, value in BATCHES.items():
            spark.conf.set(key, value)
        return stage(spark, docs, sf_dir)

    return run


@small_batches
def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules or the isolation forest reject go."""
    return quality.keep_good_documents(docs, table(spark, sf_dir, "labels"))


@small_batches
def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Long lines shared by five documents or more stay in the largest doc_id only."""
    return line_dedup.dedup_lines(docs)


@small_batches
def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays: five-word shingles, similarity of 0.8 or more."""
    return simhash.drop_near_duplicates(docs)


@small_batches
def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a window similar to a benchmark item go."""
    return decontamination.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


@small_batches
def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the mixture takes, with how often."""
    return mixing.mixed_documents(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup_stage),
    ("near_dedup", near_dedup),
    ("benchmark_decontamination", benchmark_decontamination),
    ("mixing", mix_sources),
]

#: SimHash groups, forests and knapsacks can't be said in SQL; tests/llm hold the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
