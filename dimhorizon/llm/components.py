"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable


def _nearest(pairs: DataFrame) -> DataFrame:
    """node -> least of itself and its neighbours; partial aggregation keeps hubs cheap."""
    return pairs.groupBy("node").agg(F.least(F.min("other"), F.col("node")).alias("low"))


def _both(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array(F.struct(F.col("a").alias("node"), F.col("b").alias("other")), F.struct(F.col("b").alias("node"), F.col("a").alias("other")))).alias("e")).select("e.*")


def _star(pairs: DataFrame, keep) -> DataFrame:
    """Every kept neighbour, and the node itself, is hung below the least node in reach."""
    low = _nearest(pairs)
    hung = pairs.where(keep).join(low, "node").select(F.col("other").alias("x"), F.col("low").alias("y"))
    own = low.select(F.col("node").alias("x"), F.col("low").alias("y"))
    return hung.unionByName(own).where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def connected_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """edges(a, b): longs, undirected; loops and repeats are harmless. Returns (node, root): root is the least node in reach.

    Only nodes of proper edges appear. Each round is two shuffles of the shrinking edge table, cut by a durable
    copy; rounds grow with the logarithm of the longest chain. No edge or label is brought to the driver but two numbers.
    """
    now = durable(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    mark = None
    for _ in range(most_rounds):
        sign = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if sign[0] == 0 or tuple(sign) == mark:
            break
        mark = tuple(sign)
        large = _star(_both(now), F.col("other") > F.col("node"))
        # small star: a node hands its smaller neighbours over to the least of them
        now = durable(_star(large.select(F.col("b").alias("node"), F.col("a").alias("other")), F.lit(True)))
    else:
        raise RuntimeError("components did not settle")
    return now.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("root")).unionByName(now.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())
