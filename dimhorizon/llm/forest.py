"""Approximate nearest neighbours by a forest of random-projection trees.

Trees are fitted on a bounded sample (`sample` vectors, least hash first): a node splits by the median along the difference of two of its vectors. Every vector is
then indexed by its leaf in each tree. A query walks all trees through one shared priority queue, ordered by the worst margin on the way, until the leaves it has
taken add up to `effort` (in units of all vectors, over all trees). Where no effort is given, it is the least one at which TRIED vectors of the sample find `goal` of their neighbours in the sample: a small one for
clustered data; on directions spread evenly in 64 dimensions no index of this kind saves more than about half.

Vectors lie in blocks, each in one: neighbouring leaves of the first tree together, a large leaf in several by hash. A query goes to the blocks that hold any cell it has taken, and there the rows that lie in a taken leaf of
any tree, each once, are ranked by distances that are exact on the original vectors; the nearest of all blocks are merged. What the driver and the tasks share is bounded: the forest, and a few bits a block of at most BLOCKS.
Vectors that are null, zero, or hold null or non-finite components take no part. Vectors of different dimensions have no distance; each dimension is searched by itself. Rows of one vec_id count as one candidate, with their least distance.
A query row that is repeated is asked once for each different vector. Other columns are ignored. Empty tables give no row.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import durable, slots, table

BLOCK, BLOCKS, QUERIES = 2048, 1 << 16, 512  # rows of a block, blocks, queries in a task
CELL = 6  # levels of a tree that tell its cells apart: one word a tree
TRIED = 128


class Forest:
    """Complete trees of one depth: node m has children 2m (not over the cut) and 2m+1."""

    def __init__(self, sample: np.ndarray, trees: int, depth: int, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.depth, self.dim = depth, sample.shape[1]
        self.axis = np.zeros((trees, 1 << depth, self.dim), np.float32)
        self.cut = np.zeros((trees, 1 << depth))
        for t in range(trees):
            inside = {1: np.arange(len(sample))}
            for m in range(1, 1 << depth):
                own = inside.pop(m)
                a = sample[rng.choice(own, 2, replace=False)] if len(own) > 1 else np.zeros((2, self.dim))
                axis = a[0] - a[1]
                if not axis.any():
                    axis = rng.standard_normal(self.dim)
                self.axis[t, m] = axis / np.linalg.norm(axis)
                p = sample[own] @ self.axis[t, m]
                self.cut[t, m] = np.median(p) if len(p) else 0.0
                inside[2 * m], inside[2 * m + 1] = own[p <= self.cut[t, m]], own[p > self.cut[t, m]]

    def leaves(self, x: np.ndarray) -> np.ndarray:
        """(rows, trees): the leaf of each vector in each tree."""
        out = np.ones((len(x), len(self.axis)), np.int64)
        for t in range(len(self.axis)):
            p = x @ self.axis[t].T > self.cut[t]
            node = out[:, t]
            for _ in range(self.depth):
                node[:] = 2 * node + p[np.arange(len(x)), node]
        return out

    def queue(self, q: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The leaves of all trees, as tree * leaves + leaf, in the order in which one shared priority queue gives them out, nearest first: by the worst margin by which the way to a leaf
        leaves the query's side; and the sum of their sizes up to each. size (trees, leaves): shares of rows."""
        margin = np.einsum("tnd,d->tn", self.axis, q) - self.cut
        worst = np.zeros((len(self.axis), 1))
        for level in range(self.depth):
            d = margin[:, 1 << level : 2 << level]
            worst = np.stack([np.maximum(worst, np.maximum(d, 0)), np.maximum(worst, np.where(d <= 0, -d, 0))], axis=2).reshape(len(d), -1)
        order = np.argsort(worst.ravel(), kind="stable")
        return order, np.cumsum(size.ravel()[order])

    def probe(self, q: np.ndarray, size: np.ndarray, effort: float) -> np.ndarray:
        """(trees, leaves): which leaves are taken until they add up to that effort; all, if they never do."""
        order, total = self.queue(q, size)
        taken = np.zeros(size.size, bool)
        taken[order[: np.searchsorted(total, effort - 1e-9) + 1]] = True
        return taken.reshape(size.shape)


def calibrated(forest: Forest, sample: np.ndarray, size: np.ndarray, k: int, goal: float) -> float:
    """The least effort at which TRIED vectors of the sample find `goal` of their k nearest in it; the number of trees, which takes all, where the sample is too small to tell."""
    if len(sample) <= 2 * k:
        return float(len(forest.axis))
    leaf = forest.leaves(sample) - (1 << forest.depth)
    spent = []
    for q in sample[np.linspace(0, len(sample) - 1, min(TRIED, len(sample))).astype(int)]:
        d = ((sample - q) ** 2).sum(1)
        d[d == 0] = np.inf
        best = np.argpartition(d, k)[:k]
        order, total = forest.queue(q, size)
        at = np.empty(len(order))
        at[order] = total
        spent.append(at.reshape(size.shape)[np.arange(size.shape[0])[None], leaf[best]].min(1))
    return float(np.quantile(np.concatenate(spent), goal, method="higher"))


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id, v): vectors that take part."""
    v = F.col(vec_col)
    ok = v.isNotNull() & (F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)
    return vectors.where(F.col(id_col).isNotNull() & ok).select(F.col(id_col).cast("long").alias("id"), v.alias("v"))


def _matrix(column, dim: int) -> np.ndarray:
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(-1, dim)


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 10, trees: int = 32, leaf_rows: int = 16, effort: float | None = None, goal: float = 0.94, sample: int = 20_000) -> DataFrame:
    """vectors, queries (id, v) -> (query_id, rank, vec_id, score, n_ranked): each query's k nearest found among vectors of other ids; n_ranked: vectors whose distance was worked out for it.

    leaf_rows: vectors of the sample in a leaf.
    """
    spark, names = vectors.sparkSession, "query_id long, rank int, vec_id long, score double, n_ranked long"
    dims = [r["n"] for r in queries.select(F.size("v").alias("n")).distinct().orderBy("n").collect()]
    out = spark.createDataFrame([], names)
    for dim in dims:
        out = out.unionByName(_nearest(vectors.where(F.size("v") == dim), queries.where(F.size("v") == dim), dim, k, trees, leaf_rows, effort, goal, sample)) if len(dims) > 1 else _nearest(vectors, queries, dim, k, trees, leaf_rows, effort, goal, sample)
    return out


def _nearest(vectors: DataFrame, queries: DataFrame, dim: int, k: int, trees: int, leaf_rows: int, effort: float | None, goal: float, sample: int) -> DataFrame:
    spark = vectors.sparkSession
    vectors = vectors.where(F.size("v") == dim)
    drawn = np.array([r["v"] for r in vectors.orderBy(F.xxhash64("id", F.lit(11)), "id").limit(sample).collect()], np.float64).reshape(-1, dim)
    drawn = np.unique(drawn, axis=0)  # copies would shape the trees and their sizes
    depth = max(1, int(np.log2(max(2, len(drawn) / leaf_rows))))
    leaves = 1 << depth
    grown = Forest(drawn, trees, depth)
    size = np.stack([np.bincount(c, minlength=leaves) for c in (grown.leaves(drawn) - leaves).T]) / max(1, len(drawn)) if len(drawn) else np.zeros((trees, leaves))
    effort = calibrated(grown, drawn, size, k, goal) if effort is None else effort
    forest = spark.sparkContext.broadcast((grown, size))
    kind = "<f4" if vectors.schema["v"].dataType.elementType.simpleString() == "float" else "<f8"
    raw = lambda x: pa.array([r.tobytes() for r in x.astype(kind)], pa.binary())
    shift = max(0, depth - CELL)

    def index(batches):
        for b in batches:
            if b.num_rows:
                x = _matrix(b.column("v"), dim)
                leaf = forest.value[0].leaves(x) - leaves
                cells = (np.uint64(1) << (leaf >> shift).astype(np.uint64)).view(np.int64)
                yield pa.RecordBatch.from_arrays([b.column("id"), raw(x), pa.array([r.tobytes() for r in leaf.astype("<u2")], pa.binary()), pa.array(leaf[:, 0], pa.int32()), pa.array(list(cells), pa.list_(pa.int64()))], names=["id", "raw", "codes", "leaf", "cells"])

    indexed = durable(vectors.mapInArrow(index, "id long, raw binary, codes binary, leaf int, cells array<long>"))
    counts = np.zeros(leaves, np.int64)
    for r in indexed.groupBy("leaf").count().collect():  # a row a leaf of one tree
        counts[r["leaf"]] = r["count"]
    rows = max(BLOCK, -(-2 * int(counts.sum()) // BLOCKS))
    first, many, at, held = np.zeros(leaves, int), np.ones(leaves, int), -1, rows
    for m, n in enumerate(counts.tolist()):  # leaves in order fill a block; a larger one has blocks of its own
        if n > rows or held + n > rows:
            at, held = at + 1, 0
        first[m], many[m] = at, max(1, -(-n // rows))
        at, held = (at + int(many[m]) - 1, rows) if n > rows else (at, held + n)
    rule = F.broadcast(spark.createDataFrame([(m, int(a), int(n)) for m, (a, n) in enumerate(zip(first, many))], "leaf int, first int, many int"))
    placed = indexed.join(rule, "leaf").withColumn("block", (F.col("first") + F.pmod(F.hash("id", F.spark_partition_id()), F.col("many"))).cast("int")).drop("leaf", "first", "many")
    bits = placed.groupBy("block").agg(*(F.bit_or(F.get("cells", F.lit(t))).alias(f"c{t}") for t in range(trees))).collect()  # BLOCKS rows at most
    holds = np.zeros((at + 1, trees), np.uint64)
    for r in bits:
        holds[r["block"]] = np.array(r[1:], np.int64).view(np.uint64)
    presence = spark.sparkContext.broadcast(holds)

    def walk(batches):
        for b in batches:
            for i, q in zip(b.column("id").to_pylist(), _matrix(b.column("v"), dim) if b.num_rows else ()):
                grown, size = forest.value
                taken = grown.probe(q, size, effort)
                cells = taken.reshape(trees, -1, 1 << shift).any(2)
                word = np.array([sum(1 << int(c) for c in np.flatnonzero(r)) for r in cells], np.uint64)
                to = np.flatnonzero((presence.value & word).any(1))
                n = len(to)
                yield pa.RecordBatch.from_arrays([pa.array(to, pa.int32()), pa.array([i] * n, pa.int64()), pa.array([q.astype(kind).tobytes()] * n, pa.binary()), pa.array([np.packbits(taken).tobytes()] * n, pa.binary())], names=["block", "id", "raw", "codes"])

    probes = durable(queries.where(F.size("v") == dim).distinct().mapInArrow(walk, "block int, id long, raw binary, codes binary"))
    lots = probes.groupBy(F.col("block").alias("b")).agg(F.ceil(F.count("*") / QUERIES).cast("int").alias("lots"))
    left = placed.join(lots, F.col("block") == F.col("b")).select("block", F.explode(F.sequence(F.lit(0), F.col("lots") - 1)).alias("lot"), F.lit(0).alias("asks"), "id", "raw", "codes")
    right = probes.join(lots, F.col("block") == F.col("b")).select("block", F.pmod(F.hash("id", "raw"), F.col("lots")).alias("lot"), F.lit(1).alias("asks"), "id", "raw", "codes")
    dealt = left.unionByName(right).repartition(slots(spark), "block", "lot").sortWithinPartitions("block", "lot", "asks")

    def rank(batches):
        own, key, block = [], None, None  # rows of the block at hand, and what they come to
        for b in batches:
            keys = list(zip(b.column("block").to_pylist(), b.column("lot").to_pylist()))
            asks, ids, vectors, codes = (b.column(n).to_pylist() for n in ("asks", "id", "raw", "codes"))
            found: list[tuple] = []
            for i in range(b.num_rows):
                if keys[i] != key:
                    own, key, block = [], keys[i], None
                if not asks[i]:
                    own.append((ids[i], vectors[i], codes[i]))
                    continue
                if block is None:
                    x = np.frombuffer(b"".join(r[1] for r in own), kind).reshape(-1, dim).astype(np.float64)
                    leaf = np.frombuffer(b"".join(r[2] for r in own), "<u2").reshape(-1, trees).T.astype(np.int64)
                    block = (np.array([r[0] for r in own]), x, leaf, (x * x).sum(1))
                    own = []
                name, x, leaf, norm = block
                q = np.frombuffer(vectors[i], kind).astype(np.float64)
                taken = np.unpackbits(np.frombuffer(codes[i], np.uint8), count=trees * leaves).reshape(trees, leaves)
                some = name != ids[i]
                some &= np.logical_or.reduce([taken[t][leaf[t]] for t in range(trees)])
                some = np.flatnonzero(some)
                if not len(some):
                    continue
                near = norm[some] - 2 * (x[some] @ q)
                limit = np.partition(near, min(k, len(some)) - 1)[min(k, len(some)) - 1]
                few = some[near <= limit + 1e-9 * (1 + abs(limit) + norm.max() + (q * q).sum())]
                d = np.sqrt(((x[few] - q) ** 2).sum(1))
                best = np.lexsort((name[few], d))[:k]
                found += [(ids[i], vectors[i], int(name[few[j]]), float(d[j]), len(some) if j == best[0] else 0) for j in best]
            if found:
                cols = list(zip(*found))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.binary(), pa.int64(), pa.float64(), pa.int64()))], names=["query_id", "raw", "vec_id", "score", "n"])

    found = dealt.mapInArrow(rank, "query_id long, raw binary, vec_id long, score double, n long")
    one = found.groupBy("query_id", "raw", "vec_id").agg(F.min("score").alias("score"), F.sum("n").alias("n"))
    own = Window.partitionBy("query_id", "raw")
    ranked = one.withColumns({"n_ranked": F.sum("n").over(own), "rank": F.row_number().over(own.orderBy("score", "vec_id"))})
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score", "n_ranked")


def op7_projection_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = usable(table(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    return nearest(vectors, vectors.where("id % 100 = 0"))
