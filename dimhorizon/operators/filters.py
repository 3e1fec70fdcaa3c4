"""The filters as relations of their own, for inspection and for checking against SQL.

S is a frame of whole objects (same columns as the instances), broadcast if it is small when counted, else joined on cells. The map side of the tree method does the same in numpy.
Boxes are (oid, lo, hi) with a uniform density. A grid of width w stands for any partition into boxes; leaf_rows() makes a relation of a tree's leaves instead.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import EPS, dims_of
from ..functions.dominance import dominates, uniform_factor
from ..plans.tree import SpaceTree
from .joins import dominance_join


def snapped_column(f: Column) -> Column:
    """f with rounding dust set to zero."""
    return F.when(F.abs(f) < EPS, 0.0).otherwise(f)


def _masses(u: DataFrame, at: list[str], S: DataFrame) -> DataFrame:
    """Product over S of 1 - mass dominating the point `at` of each row; S's own part is left out where skip says so."""
    xs = dims_of(S)
    s = S.select(F.col("oid").alias("s"), F.col("p").alias("sp"), *(F.col(c).alias(f"s_{c}") for c in xs))
    hit = dominance_join(u, s, at, [f"s_{c}" for c in xs])
    one = hit.groupBy("oid", "iid", "s").agg(F.sum("sp").alias("m"))
    f = F.when(F.abs(1 - F.col("m")) < EPS, 0.0).otherwise(1 - F.col("m"))
    return one.groupBy("oid", "iid").agg(F.product(f).alias("all"), F.product(F.when(F.col("s") == F.col("oid"), 1.0).otherwise(f)).alias("others"))


def subset_bound(flat: DataFrame, S: DataFrame) -> DataFrame:
    """(oid, bound): skyline probability over S alone, an upper bound of the whole."""
    m = _masses(flat, dims_of(flat), S)
    return flat.join(m, ["oid", "iid"], "left").groupBy("oid").agg(F.sum(F.col("p") * F.coalesce("others", F.lit(1.0))).alias("bound"))


def corner_bound(flat: DataFrame, S: DataFrame, corners: list[Column], own_share: str = "member_only") -> DataFrame:
    """(oid, iid, p, corner_product, beta, up) through the least corner of a box that holds the instance.

    member_only leaves the object's own part out; 'paper' divides by it whether or not the object is in S, which is looser.
    """
    at = [f"c{k}" for k in range(len(corners))]
    u = flat.withColumns(dict(zip(at, corners)))
    m = _masses(u, at, S)
    base = flat.join(m, ["oid", "iid"], "left").withColumns({"corner_product": F.coalesce("all", F.lit(1.0)), "beta": F.coalesce("others", F.lit(1.0))})
    if own_share == "paper":
        xs = dims_of(flat)
        own = u.alias("u").join(flat.alias("w"), (F.col("u.oid") == F.col("w.oid")) & dominates([F.col(f"w.{c}") for c in xs], [F.col(f"u.{c}") for c in at])).groupBy(F.col("u.oid").alias("oid"), F.col("u.iid").alias("iid")).agg(F.sum("w.p").alias("own"))
        base = base.join(own, ["oid", "iid"], "left").withColumn("beta", F.coalesce(F.try_divide("corner_product", 1 - F.coalesce("own", F.lit(0.0))), F.lit(1.0)))
    return base.select("oid", "iid", "p", "corner_product", "beta", (F.col("p") * F.col("beta")).alias("up"))


def filter_upper_bound(bounds: DataFrame, threshold: float) -> DataFrame:
    """oids whose bound reaches the threshold; bounds is subset_bound's or corner_bound's result."""
    b = bounds if "bound" in bounds.columns else bounds.groupBy("oid").agg(F.sum("up").alias("bound"))
    return b.where(F.col("bound") >= threshold - EPS).select("oid", "bound")


def filter_zero(corner: DataFrame) -> DataFrame:
    """Instances of corner_bound's result that may be possible at all."""
    return corner.where(F.abs("corner_product") >= EPS)


def filter_single_instance(flat: DataFrame, S: DataFrame, threshold: float, corners: list[Column] | None = None) -> DataFrame:
    """(oid, beta, cand, witness) for objects of one instance; without corners the box is the point itself."""
    b = corner_bound(flat, S, corners or [F.col(c) for c in dims_of(flat)])
    return b.select("oid", "beta", (F.col("up") >= threshold - EPS).alias("cand"), (F.col("beta") >= threshold - EPS).alias("witness"))


def filter_power(flat: DataFrame, strong: DataFrame, threshold: float) -> DataFrame:
    """(oid, bound, cand) over the strongest objects alone."""
    return subset_bound(flat, strong).select("oid", "bound", (F.col("bound") >= threshold - EPS).alias("cand"))


def subset_bound_region(points: DataFrame, S: DataFrame, d: int) -> DataFrame:
    """(oid, bound) of uniform boxes by their evaluation points (oid, j, u0...) over the boxes S."""
    v = S.select(F.col("oid").alias("v"), *(F.get("lo", F.lit(k)).alias(f"a{k}") for k in range(d)), *(F.get("hi", F.lit(k)).alias(f"b{k}") for k in range(d)))
    f = snapped_column(uniform_factor([F.col(f"u{k}") for k in range(d)], [F.col(f"a{k}") for k in range(d)], [F.col(f"b{k}") for k in range(d)]))
    met = dominance_join(points, v, [f"u{k}" for k in range(d)], [f"a{k}" for k in range(d)], F.col("oid") != F.col("v"), strict=True)
    one = met.groupBy("oid", "j").agg(F.product(f).alias("f"))
    return points.join(one, ["oid", "j"], "left").groupBy("oid").agg(F.avg(F.coalesce("f", F.lit(1.0))).alias("bound"))


def object_corners(flat: DataFrame) -> DataFrame:
    xs = dims_of(flat)
    return flat.groupBy("oid").agg(*(F.min(c).alias(f"min_{c}") for c in xs), *(F.max(c).alias(f"max_{c}") for c in xs))


def _boxes_of(S: DataFrame, d: int) -> DataFrame:
    return S.select(F.col("oid").alias("v"), *(F.get("lo", F.lit(k)).alias(f"a{k}") for k in range(d)), *(F.get("hi", F.lit(k)).alias(f"b{k}") for k in range(d)))


def region_cells(boxes: DataFrame, width: list[float]) -> DataFrame:
    """(oid, g0..., c0..., share): the grid cells that each box lies in, their least corners, and the share of the box's volume in each."""
    out = boxes.select("oid", "lo", "hi")
    share = F.lit(1.0)
    for k, w in enumerate(width):
        lo, hi = F.get("lo", F.lit(k)), F.get("hi", F.lit(k))
        last = F.greatest(F.floor(lo / w), F.ceil(hi / w) - 1)
        out = out.withColumn(f"g{k}", F.explode(F.sequence(F.floor(lo / w).cast("long"), last.cast("long"))))
        share = share * (F.least(hi, (F.col(f"g{k}") + 1) * w) - F.greatest(lo, F.col(f"g{k}") * w)) / (hi - lo)
    return out.select("oid", *(f"g{k}" for k in range(len(width))), *((F.col(f"g{k}") * F.lit(float(w))).alias(f"c{k}") for k, w in enumerate(width)), share.alias("share"))


def corner_products_region(cells: DataFrame, S: DataFrame, d: int) -> DataFrame:
    """cells with corner_product and others: the product over the boxes S, and that without the object's own, of the chance that nothing of them dominates the cell's least corner.

    As at that corner hardly anything dominates, no point of the cell has a greater chance.
    """
    v = _boxes_of(S, d)
    f = snapped_column(uniform_factor([F.col(f"c{k}") for k in range(d)], [F.col(f"a{k}") for k in range(d)], [F.col(f"b{k}") for k in range(d)]))
    met = dominance_join(cells, v, [f"c{k}" for k in range(d)], [f"a{k}" for k in range(d)], strict=True)
    keys = ["oid", *(f"g{k}" for k in range(d))]
    one = met.groupBy(*keys).agg(F.product(f).alias("all"), F.product(F.when(F.col("v") == F.col("oid"), 1.0).otherwise(f)).alias("without"))
    return cells.join(one, keys, "left").withColumns({"corner_product": F.coalesce("all", F.lit(1.0)), "others": F.coalesce("without", F.lit(1.0))}).drop("all", "without")


def corner_bound_region(boxes: DataFrame, S: DataFrame, width: list[float]) -> DataFrame:
    """(oid, bound): the corner bound of densities by volume: shares of a box's cells times their corner products."""
    cells = corner_products_region(region_cells(boxes, width), S, len(width))
    return cells.groupBy("oid").agg(F.sum(F.col("share") * F.col("others")).alias("bound"))


def corner_bound_points(points: DataFrame, S: DataFrame, width: list[float]) -> DataFrame:
    """(oid, bound): the same by evaluation points (oid, j, u0...) instead of volumes."""
    at = points.select("oid", F.col("j").alias("g"), *((F.floor(F.col(f"u{k}") / w) * F.lit(float(w))).alias(f"c{k}") for k, w in enumerate(width)))
    v = _boxes_of(S, len(width))
    d = len(width)
    f = snapped_column(uniform_factor([F.col(f"c{k}") for k in range(d)], [F.col(f"a{k}") for k in range(d)], [F.col(f"b{k}") for k in range(d)]))
    one = dominance_join(at, v, [f"c{k}" for k in range(d)], [f"a{k}" for k in range(d)], F.col("v") != F.col("oid"), strict=True).groupBy("oid", "g").agg(F.product(f).alias("f"))
    return at.join(one, ["oid", "g"], "left").groupBy("oid").agg(F.avg(F.coalesce("f", F.lit(1.0))).alias("bound"))


def filter_zero_region(boxes: DataFrame, S: DataFrame, width: list[float]) -> DataFrame:
    """(oid, g0...): the cells of each box in which a point may be undominated at all."""
    return corner_products_region(region_cells(boxes, width), S, len(width)).where(F.col("others") > 0).select("oid", *(f"g{k}" for k in range(len(width))))


def filter_power_region(points: DataFrame, strong: DataFrame, threshold: float, d: int) -> DataFrame:
    """(oid, bound, cand) of uniform boxes by their evaluation points over the strongest boxes alone."""
    return subset_bound_region(points, strong, d).select("oid", "bound", (F.col("bound") >= threshold - EPS).alias("cand"))


def leaf_rows(spark, tree: SpaceTree) -> DataFrame:
    """(leaf, p_min, l0..., h0...): a tree's leaves as a relation, a row a leaf; the tree bounds their number."""
    d = tree.lo.shape[1]
    rows = [(p, float(v), *map(float, a), *map(float, b)) for p, v, a, b in zip(tree.path, np.where(np.abs(tree.p_min) < EPS, 0.0, tree.p_min), tree.lo, tree.hi)]
    return spark.createDataFrame(rows, "leaf string, p_min double, " + ", ".join(f"{c}{k} double" for c in "lh" for k in range(d)))


def tree_bound(located: DataFrame, leaves: DataFrame, S: DataFrame) -> DataFrame:
    """(oid, iid, p, p_min, beta): located (oid, iid, p, leaf); beta is the leaf's least probability without the object's own factor, which only objects of S are in.

    An own factor of zero can't be divided out; the leaf's value then stays as it is.
    """
    d = sum(c[0] == "l" and c[1:].isdigit() for c in leaves.columns)
    at = located.join(F.broadcast(leaves), "leaf")
    s = S.select(F.col("oid").alias("s"), F.col("p").alias("sp"), *(F.col(f"x{k}").alias(f"s{k}") for k in range(d)))
    own = at.join(s, (F.col("oid") == F.col("s")) & dominates([F.col(f"s{k}") for k in range(d)], [F.col(f"l{k}") for k in range(d)])).groupBy("oid", "iid").agg(snapped_column(1 - F.sum("sp")).alias("own"))
    beta = F.when(F.col("own") > 0, F.col("p_min") / F.col("own")).otherwise(F.col("p_min"))
    return at.join(own, ["oid", "iid"], "left").select("oid", "iid", "p", "p_min", F.coalesce(beta, F.col("p_min")).alias("beta"))


def tree_object_bound(bounds: DataFrame) -> DataFrame:
    """(oid, bound) of tree_bound's result."""
    return bounds.groupBy("oid").agg(F.sum(F.col("p") * F.col("beta")).alias("bound"))


def tree_zero(bounds: DataFrame) -> DataFrame:
    """Instances of tree_bound's result that may be possible at all."""
    return bounds.where(F.col("p_min") > 0)


def tree_bound_region(boxes: DataFrame, leaves: DataFrame) -> DataFrame:
    """(oid, bound) of uniform boxes outside S: shares of volume in the leaves times the leaves' least probabilities."""
    d = sum(c[0] == "l" and c[1:].isdigit() for c in leaves.columns)
    share, on = F.lit(1.0), F.lit(True)
    for k in range(d):
        lo, hi = F.get("lo", F.lit(k)), F.get("hi", F.lit(k))
        part = F.least(hi, F.col(f"h{k}")) - F.greatest(lo, F.col(f"l{k}"))
        on, share = on & (lo < F.col(f"h{k}")) & (hi > F.col(f"l{k}")), share * part / (hi - lo)
    return boxes.join(F.broadcast(leaves), on).groupBy("oid").agg(F.sum(share * F.col("p_min")).alias("bound"))
