"""The two-phase baseline for objects of one instance: candidate and affect sets, then partial products of all candidates."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import EPS, SkylineConfig, dims_of
from ..sources.datasets import settled
from .kernel import Group, Rows

LOCAL = 32768  # objects that phase 1 holds against each other
CHUNK = 128  # of them that lie close together and meet the same others
SHARE = 500_000  # affecting objects of a task


def _product(u: np.ndarray, uo: np.ndarray, up: np.ndarray, v: np.ndarray, vp: np.ndarray, vo: np.ndarray, least: float) -> np.ndarray:
    """For each u the product of 1 - vp over the v of other objects that dominate it. Where up times it is under `least` it is not carried on: any value that is too small as well."""
    out = np.ones(len(u))
    at = np.flatnonzero(~np.isnan(u).any(axis=1))  # others are dominated by nothing
    if not len(at) or not len(v):
        return out
    points = lambda o, p, x: Rows(o, np.full(len(o), -1), np.ones(len(o), np.int64), o, p, x, None, [])
    group = Group((0, 1), u.shape[1], least, CHUNK)
    group.add(points(uo[at], up[at], u[at]))
    group.seal()
    strong = np.argsort(v.sum(axis=1), kind="stable")
    group.meet(points(vo[strong], vp[strong], v[strong]))
    out[at] = group.run
    return out


def refuse_many(flat: DataFrame) -> None:
    if not flat.groupBy("oid").count().where("count > 1").isEmpty():
        raise ValueError("candidate and affect sets are for objects of one instance")


def phase1(flat: DataFrame, cfg: SkylineConfig) -> DataFrame:
    """(oid, p, x0..., role): candidates can be members; affecting objects can still count for one. Others are gone."""
    xs = dims_of(flat)

    def run(batches):
        held: list[pa.RecordBatch] = []

        def sift():
            t = pa.Table.from_batches(held)
            oid, p = t.column("oid").to_numpy(), t.column("p").to_numpy()
            x = np.stack([t.column(c).to_numpy() for c in xs], axis=1)
            f = _product(x, oid, np.ones(len(x)), x, p, oid, cfg.threshold)
            role = np.where(p * f >= cfg.threshold - EPS, 0, np.where(f >= cfg.threshold - EPS, 1, 2))
            keep = role < 2
            yield from t.append_column("role", pa.array(role.astype("i4"))).filter(pa.array(keep)).to_batches()

        for b in batches:
            held.append(b)
            if sum(x.num_rows for x in held) >= LOCAL:
                yield from sift()
                held = []
        if held:
            yield from sift()

    dealt = flat.select("oid", "p", *xs)  # in whatever parts it comes
    return dealt.mapInArrow(run, "oid long, p double, " + ", ".join(f"{c} double" for c in xs) + ", role int")


def cand_affect(flat: DataFrame, cfg: SkylineConfig, most_broadcast: int = 200_000) -> DataFrame:
    """(oid, p_sky). Candidates are sent to every share of the affecting objects if there are few enough, else dealt in blocks that meet every share. Shares and blocks
    grow in number, not in size: a task holds most_broadcast candidates and SHARE affecting objects at most."""
    refuse_many(flat)
    xs = dims_of(flat)
    sets = settled(phase1(flat, cfg))
    cands = sets.where("role = 0").select("oid", "p", *xs)
    n = cands.count()
    blocks = n // most_broadcast + 1
    u = cands.withColumn("block", F.pmod(F.xxhash64("oid"), F.lit(blocks)))
    shares = max(cfg.machines, sets.count() // SHARE + 1)
    both = u.select(F.lit(0).alias("kind"), "block", F.explode(F.sequence(F.lit(0), F.lit(shares - 1))).alias("share"), "oid", "p", *xs).unionByName(
        sets.select(F.lit(1).alias("kind"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("block"), F.pmod(F.xxhash64("oid", F.lit(5)), F.lit(shares)).cast("int").alias("share"), "oid", "p", *xs)
    )

    def meet(frame: pd.DataFrame) -> pd.DataFrame:
        a, b = frame[frame.kind == 0], frame[frame.kind == 1]
        f = _product(a[xs].to_numpy(), a.oid.to_numpy(), a.p.to_numpy(), b[xs].to_numpy(), b.p.to_numpy(), b.oid.to_numpy(), cfg.threshold)
        return pd.DataFrame({"oid": a.oid.to_numpy(), "p": a.p.to_numpy(), "partial": f})

    parts = both.groupBy("block", "share").applyInPandas(meet, "oid long, p double, partial double")
    return parts.groupBy("oid").agg((F.first("p") * F.product("partial")).alias("p_sky")).where(F.col("p_sky") >= cfg.threshold)
