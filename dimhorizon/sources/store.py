"""Reading and writing uncertain objects."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..config import UncertainSpec, bind, nest


def load_instances(spark: SparkSession, path: str, spec: UncertainSpec | None = None, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    """Instances from files of any of Spark's formats, bound to a spec if one is given."""
    reader = spark.read.format(fmt)
    if schema:
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    df = reader.load(path)
    return bind(df, spec) if spec else df


def write_objects(flat: DataFrame, path: str, nested: bool = True, files: int | None = None, fmt: str = "parquet") -> None:
    """Objects at rest: one row each (formats without arrays take instances), dealt by object."""
    out = nest(flat) if nested and fmt != "csv" else flat
    writer = (out.repartition(files, "oid") if files else out).write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def save_bucketed(flat: DataFrame, name: str, buckets: int = 64) -> None:
    """A table bucketed by object, from which nesting needs no shuffle."""
    flat.write.mode("overwrite").bucketBy(buckets, "oid").sortBy("oid", "iid").saveAsTable(name)
