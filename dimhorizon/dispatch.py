"""The threshold query by whichever method is asked for."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .config import SkylineConfig
from .operators import affect, exact, pair, quad

METHODS = {"quad_pruned": quad.quad_pruned, "quad_plain": quad.quad_plain, "pair_pruned": pair.pair_pruned, "pair_plain": pair.pair_plain}
SMALL = 2_000  # instances up to which one broadcast join is the whole plan


def probabilistic_skyline(df: DataFrame, cfg: SkylineConfig, method: str = "auto", bounds: list[float] | None = None) -> DataFrame:
    """(oid, p_sky) of the objects at or over the threshold. df: instances (oid, iid, p, x0...) or regions (oid, lo, hi, kind).

    auto: the plain relation for a few instances, else the tree method with its filters.
    """
    if method == "auto":
        method = "exact" if "lo" not in df.columns and len(df.limit(SMALL + 1).take(SMALL + 1)) <= SMALL else "quad_pruned"
    if method == "exact":
        return exact.object_probability(df).where(F.col("p_sky") >= cfg.threshold)
    if method == "cand_affect":
        return affect.cand_affect(df, cfg)
    return METHODS[method](df, cfg, bounds)
