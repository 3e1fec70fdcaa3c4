"""The dominance join: rows of one frame with the rows of another that dominate them, by an equality on cells with dominance as residual.

Both sides are cut into cells along the first two dimensions at quantiles of the dominated side. A possible dominator goes to every cell that holds rows it could
dominate, so the join is hashed on cells and skewed cells can be split by the engine; no side is sent whole to every task. A small side, counted first, is broadcast instead.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import below, dominates

SMALL = 20_000  # rows up to which a side is broadcast
CELLS = 8


def small(df: DataFrame, rows: int = SMALL) -> bool:
    """Whether df has at most so many rows; looks at no more than that."""
    return df.select(F.lit(1)).limit(rows + 1).count() <= rows


def _cuts(df: DataFrame, names: list[str], cells: int) -> list[list[float]]:
    got = df.approxQuantile(names, [i / cells for i in range(1, cells)], 0.02)
    return [sorted(set(g)) for g in got]


def _cell(x: Column, cuts: list[float]) -> Column:
    """How many cuts lie at or below x."""
    return sum((F.when(x >= c, 1).otherwise(0) for c in cuts), F.lit(0))


def dominance_join(u: DataFrame, v: DataFrame, at: list[str], by: list[str], residual: Column | None = None, how: str = "inner", cells: int = CELLS, strict: bool = False) -> DataFrame:
    """u with the rows of v whose point `by` dominates the point `at` (strict: is smaller everywhere). Column names of the two must differ.

    how: inner, left_semi or left_anti.
    """
    a, b = [F.col(c) for c in at], [F.col(c) for c in by]
    on = _strict(b, a) if strict else dominates(b, a)
    if residual is not None:
        on = on & residual
    if small(v):
        return u.join(F.broadcast(v), on, how)
    cuts = _cuts(u, at[:2], cells)
    names = [f"__cell{k}" for k in range(len(cuts))]
    left, right = u, v
    for name, x, y, c in zip(names, at, by, cuts):
        left = left.withColumn(name, _cell(F.col(x), c))
        # a dominator is nowhere larger, so its own cell is the least that can hold what it dominates
        right = right.withColumn(f"{name}v", F.explode(F.sequence(_cell(F.col(y), c), F.lit(len(c)))))
    for name in names:
        on = (F.col(name) == F.col(f"{name}v")) & on
    out = left.join(right, on, how)
    return out.drop(*names, *(f"{n}v" for n in names))


def least_points(x: np.ndarray, size: int = 512) -> np.ndarray:
    """The distinct points of x that no other dominates."""
    x = np.unique(x, axis=0)
    x = x[np.argsort(x.sum(1), kind="stable")]
    kept = x[:0]
    for i in range(0, len(x), size):
        some = x[i : i + size]
        for j in range(0, len(kept), size):
            some = some[~below(kept[j : j + size], some).any(1)]
        kept = np.vstack([kept, some[~below(some, some).any(1)]])
    return kept


def undominated(points: DataFrame, dims: list[str], keys: list[str] | None = None) -> DataFrame:
    """Distinct points (keys, dims) that no other of the same keys dominates: first within each partition, then among what is left."""
    keys = keys or []
    names = [*keys, *dims]

    def reduced(own: pd.DataFrame) -> pd.DataFrame:
        each = own.groupby(keys, dropna=False) if keys else [((), own)]
        parts = [(key, least_points(f[dims].to_numpy(float))) for key, f in each]
        return pd.concat([pd.DataFrame({**{k: [v] * len(x) for k, v in zip(keys, key)}, **{c: x[:, i] for i, c in enumerate(dims)}}) for key, x in parts])

    def least(frames):
        some = [reduced(f) for f in frames if len(f)]
        if some:
            yield reduced(pd.concat(some))[names]

    points = points.select(*names)
    some = points.mapInPandas(least, points.schema)
    return (some.repartition(*keys) if keys else some.repartition(1)).mapInPandas(least, points.schema)


def _strict(b: list[Column], a: list[Column]) -> Column:
    on = b[0] < a[0]
    for x, y in zip(b[1:], a[1:]):
        on = on & (x < y)
    return on
