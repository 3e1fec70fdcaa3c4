"""Mixing sources to target weights by temperature.

A source's weight is its share of all tokens to the power of an exponent in [0, 1], normalised. The exponent
is bisected: either to the flattest mixture that repeats no source over `most_repeats` times, or to a target entropy (a fraction of the
largest possible). The budget is in tokens; "cover" takes the least budget that gives every source whole at least once.
A source's documents lie in hash blocks. Each epoch is a new permutation of its blocks: whole epochs
are copies of everything, the last one takes whole blocks in its order and part of one more, up to the source's budget.

The driver sees one row a source and, for the cut, one row a block (`blocks` a source at most). The block that is cut is itself taken in SUB parts by hash, so that only
one part of one block of a source is ever put in order. Tokens are words between white space.
Nulls: a null text has no token and comes with every epoch; a null source is a source of its own; a null doc_id is hashed as 'null'. Repeated rows share a block and are separate documents; equal rows are interchangeable. Empty tables give empty results.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import durable, table


SUB = 10  # bits: parts of a cut block


@dataclass(frozen=True)
class Mixture:
    exponent: float
    weights: np.ndarray
    budgets: np.ndarray
    repeats: np.ndarray


def solve(tokens: np.ndarray, most_repeats: float | None = 2.0, entropy: float | None = None, budget: float | str = "cover") -> Mixture:
    """Exponent, weights, budgets and repeats of sources that have so many tokens."""
    share = tokens / tokens.sum()

    def at(e: float):
        w = np.where(share > 0, share**e, 0.0) if e else (share > 0).astype(float)
        w = w / w.sum()
        ratio = np.divide(w, share, out=np.zeros_like(w), where=share > 0)
        total = tokens.sum() / ratio[share > 0].min() if budget == "cover" else float(budget)
        return w, w * total, ratio * total / tokens.sum()

    def good(e: float) -> bool:
        w, _, r = at(e)
        if entropy is not None:
            p = w[w > 0]
            return -(p * np.log(p)).sum() <= entropy * np.log(max(2, len(p)))
        return most_repeats is None or r.max() <= most_repeats

    low, high = 0.0, 1.0
    if good(0.0):
        high = 0.0
    for _ in range(60 if high else 0):
        mid = (low + high) / 2
        low, high = (low, mid) if good(mid) else (mid, high)
    w, b, r = at(high)
    return Mixture(high, w, b, r)


def _key(salt: Column, block: Column) -> Column:
    """Place of a block in an epoch's order: the same in any engine that has md5."""
    return F.conv(F.substring(F.md5(F.concat_ws("/", salt.cast("string"), block.cast("string"))), 1, 12), 16, 10).cast("long")


def _block(doc: Column, blocks: int) -> Column:
    return F.pmod(F.conv(F.substring(F.md5(F.coalesce(doc.cast("string"), F.lit("null"))), 1, 8), 16, 10).cast("long"), F.lit(blocks))


def mix(docs: DataFrame, most_repeats: float | None = 2.0, entropy: float | None = None, budget: float | str = "cover", blocks: int = 1024, detail: bool = False) -> DataFrame:
    """Each row of docs as often as the mixture takes it; detail adds epoch, position, n_tokens, weight and repeats."""
    tokens = F.coalesce(F.regexp_count("text", F.lit(r"\S+")), F.lit(0)).cast("long")
    named = docs.withColumns({"__tokens": tokens, "__block": _block(F.col("doc_id"), blocks)})
    sums = durable(named.groupBy("source", "__block").agg(F.sum("__tokens").alias("n")))
    totals = [(r["source"], r["n"]) for r in sums.groupBy("source").agg(F.sum("n").alias("n")).orderBy("source").collect()]
    spark = docs.sparkSession
    if not totals or not sum(n for _, n in totals):
        plan = [(s, 1, -1, -1, 0, 1.0 / max(1, len(totals)), 1.0) for s, _ in totals]
    else:
        count = np.array([n for _, n in totals], float)
        m = solve(count, most_repeats, entropy, budget)
        whole = [int(np.floor(r + 1e-9)) for r in m.repeats]
        left = [max(0, int(np.floor(b - w * n + 1e-6))) if n else 0 for b, w, n in zip(m.budgets, whole, count)]
        part = spark.createDataFrame([(s, w, x) for (s, _), w, x in zip(totals, whole, left)], "source string, whole int, rest long")
        # the cut: blocks in the order of the partial epoch until the rest is used up
        order = sums.join(F.broadcast(part), sums.source.eqNullSafe(part.source)).select(part.source.alias("source"), "rest", "n", _key(F.col("whole"), F.col("__block")).alias("key"), F.col("__block").alias("block"))
        run = Window.partitionBy("source").orderBy("key", "block")
        cut = order.withColumn("upto", F.sum("n").over(run)).groupBy("source").agg(F.max(F.when(F.col("upto") <= F.col("rest"), F.struct("key", "block", "upto"))).alias("last"), F.min(F.when(F.col("upto") > F.col("rest"), F.struct("key", "block"))).alias("next"))
        cuts = {r["source"]: r for r in cut.collect()}
        plan = []
        for (s, n), w, x, weight, r in zip(totals, whole, left, m.weights, m.repeats):
            c = cuts[s]
            used = c["last"]["upto"] if c["last"] and x else 0
            plan.append((s, w if n else 1, c["last"]["key"] if c["last"] and x else -1, c["next"]["block"] if c["next"] and x else -1, x - used, float(weight), float(r)))
    rules = F.broadcast(spark.createDataFrame(plan, "__source string, __whole int, __upto long, __cut int, __room long, __weight double, __repeats double"))
    rows = named.join(rules, F.col("source").eqNullSafe(F.col("__source")))
    inside = _key(F.col("__whole"), F.col("__block")) <= F.col("__upto")
    rows = rows.withColumn("__n", F.col("__whole") + F.when(inside, 1).otherwise(0))
    even = rows.where("__n > 0").withColumn("__epoch", F.explode(F.sequence(F.lit(0), F.col("__n") - 1)))
    # part of the cut block of each source: one of `blocks`, in hash order up to the room that is left
    place = F.xxhash64("doc_id", "__whole")
    at_cut = rows.where("__block = __cut").withColumn("__sub", F.shiftright(place, 64 - SUB))
    subs = at_cut.groupBy("source", "__sub", "__room").agg(F.sum("__tokens").alias("n"))  # at most 1 << SUB rows a source
    before = subs.withColumn("__before", F.sum("n").over(Window.partitionBy("source").orderBy("__sub").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")).where("__before <= __room")
    before = before.select(F.col("source").alias("__s"), F.col("__sub").alias("__p"), "__before", (F.col("__before") + F.col("n") <= F.col("__room")).alias("__all"))
    near = at_cut.join(F.broadcast(before), F.col("source").eqNullSafe(F.col("__s")) & (F.col("__sub") == F.col("__p")))
    in_order = Window.partitionBy("source", "__sub").orderBy(place, "doc_id", F.xxhash64("text")).rowsBetween(Window.unboundedPreceding, 0)
    part = near.where("not __all").withColumn("__upto_here", F.sum("__tokens").over(in_order) + F.col("__before")).where("__upto_here <= __room").drop("__upto_here")
    some = near.where("__all").unionByName(part).withColumn("__epoch", F.col("__whole")).drop("__sub", "__s", "__p", "__before", "__all")
    out = even.unionByName(some)
    more = [F.col("__epoch").alias("epoch"), _key(F.col("__epoch"), F.col("__block")).alias("position"), F.col("__tokens").alias("n_tokens"), F.round("__weight", 9).alias("weight"), F.round("__repeats", 9).alias("repeats")] if detail else []
    return out.select(*(F.col(f"`{c}`") for c in docs.columns), *more)


def op1_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return mix(docs, detail=True).drop("text")
