"""What the operators of this folder share: tables, durable cuts of lineage, Arrow helpers."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def durable(df: DataFrame) -> DataFrame:
    """df cut from its lineage by files in the shared checkpoint folder, so a lost executor costs no recomputation.

    The folder is the session's spark.checkpoint.dir; only where that is unset (local tests) a temporary one is set.
    """
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoint-"))
    return df.checkpoint(eager=True)


def slots(spark: SparkSession) -> int:
    """Shuffle partitions of the session, the unit by which work is dealt out."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def texts(column) -> list[str]:
    """An Arrow string column as Python strings; null is the empty text."""
    return [x or "" for x in column.to_pylist()]
