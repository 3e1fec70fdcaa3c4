"""A training corpus from raw documents in five stages, each one of the operators of dimhorizon.llm.

run(spark, sf_dir) applies the stages in turn; each result is written as Parquet in the shared folder and reread by the next. SQL cannot
express the classifier, so ORACLE_SQL is None; test_pipeline_against_brute_force holds what each stage makes of its input against a plain version.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dimhorizon.llm.common import durable, table
from dimhorizon.llm.line_dedup import dedup_lines
from dimhorizon.llm.mixing import mix
from dimhorizon.llm.neardup_stage import drop_near_duplicates
from dimhorizon.llm.packing import pack
from dimhorizon.llm.quality import fit_quality, with_score

ORACLE_SQL = None
BOILERPLATE_SITES = 3  # two sources may quote each other; a line on more is no document's own, however few sources there are or large one is


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under 0.3 go."""
    field = fit_quality(docs, table(spark, sf_dir, "labels"))
    return with_score(docs, field, "__score").where(F.col("__score") >= 0.3).drop("__score")


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that spread over a few sources stay in one document only."""
    return dedup_lines(docs, least_sites=BOILERPLATE_SITES)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays."""
    return drop_near_duplicates(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Small sources come up to twice, every document once at least."""
    return mix(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces with their places in sequences of 1024 tokens."""
    return pack(docs)


STAGES = [("quality", quality), ("line_dedup", lines), ("near_duplicates", near_duplicates), ("mixing", mixing), ("packing", packing)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        durable(spark.range(1))  # sets the folder where the session has none
    base = f"{context.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k == len(STAGES) - 1:
            return out
        out.write.parquet(f"{base}/{k}-{name}")
        docs = spark.read.parquet(f"{base}/{k}-{name}")
    return docs
