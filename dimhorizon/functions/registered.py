"""Functions for SQL users: an Arrow scalar function, an aggregate and a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf


def _dominates(a: pd.Series, b: pd.Series) -> pd.Series:
    if len(a) and a.notna().all() and b.notna().all() and len(n := set(a.map(len)) | set(b.map(len))) == 1 and n != {0}:  # of one length: all at once
        x, y = np.stack(a.to_numpy()), np.stack(b.to_numpy())
        return pd.Series((x <= y).all(1) & (x < y).any(1))
    return pd.Series([bool((np.asarray(x) <= np.asarray(y)).all() and (np.asarray(x) < np.asarray(y)).any()) for x, y in zip(a, b)])


def _none_of(p: pd.Series) -> float:
    return float((1 - p).prod())


def dominates_arrays():
    """Function of two arrays: whether the first dominates the second. Made on demand, as it needs a session."""
    return pandas_udf(_dominates, "boolean")


def prob_product():
    """Aggregate: product of 1 - p, the chance that none of several independent things is there."""
    return pandas_udf(_none_of, "double")


class ScatterLeaves:
    """Table function: paths of the boxes of each depth that hold a point of [0, bound)^2."""

    def eval(self, x0: float, x1: float, bound: float, depth: int):
        path = ""
        for level in range(1, depth + 1):
            cell = bound / (1 << level)
            path += f"{int(x0 / cell) & 1}{int(x1 / cell) & 1}"
            yield level, path


def scatter_leaves():
    return udtf(ScatterLeaves, returnType="level int, path string")


def register(spark: SparkSession) -> None:
    spark.udf.register("dominates_arrays", dominates_arrays())
    spark.udf.register("prob_product", prob_product())
    spark.udtf.register("scatter_leaves", scatter_leaves())
