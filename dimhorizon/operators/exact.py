"""Definitions as relations: the meaning the methods are held against. Dominators are found by the join on cells of joins.py, never by a nested loop over two whole tables."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import EPS, dims_of
from ..functions.dominance import dominates, golden_steps, uniform_factor
from ..sources.datasets import settled, stored
from .joins import SMALL, dominance_join, least_points, small, undominated
from .plane import plane_factors

PLANE_INSTANCES = 64  # of an object, and
PLANE_POINTS = 6_000_000  # of a group: twice the points that a task holds at most for the sums over the plane
NOTHING = 1e-18  # a share of a box's probability that is lost in rounding


def certain_skyline(points: DataFrame, dims: list[str]) -> DataFrame:
    """Points that no other dominates."""
    other = points.select(*(F.col(c).alias(f"__{c}") for c in dims)).distinct()
    return dominance_join(points, other, dims, [f"__{c}" for c in dims], how="left_anti")


def certain_corners(flat: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """(keys, c_x0...): the least corners of objects of full mass. What such a corner dominates is dominated by a whole object, so that its probability is zero and not merely small.

    An own corner dominates none of its instances, and what dominates an instance that no corner dominates is itself dominated by none: the instances that are left are all that the rest of the work needs.
    """
    keys, xs = keys or [], dims_of(flat)
    whole = (F.abs(F.lit(1.0) - F.sum("p")) < EPS) & F.bool_and(reduce(lambda a, b: a & b, (F.col(c).isNotNull() for c in xs)))
    tops = flat.groupBy(*keys, "oid").agg(whole.alias("__whole"), *(F.max(c).alias(f"c_{c}") for c in xs)).where("__whole")
    return undominated(tops, [f"c_{c}" for c in xs], keys)


def plane(open_: DataFrame, keys: list[str] | None = None) -> DataFrame | None:
    """(keys, oid, iid, f): the factors of instances in two dimensions among those of the same keys, by sums over the plane instead of pairs; None where a task can't hold that: the join is for those."""
    keys, (a, b) = keys or [], dims_of(open_)
    n = open_.groupBy(*keys, "oid").agg(F.count("*").alias("n"))
    per = n.groupBy(*keys).agg(F.max("n").alias("most"), F.sum(F.col("n") * (F.col("n") + 1)).alias("all")).agg(F.max("most").alias("most"), F.max("all").alias("all")).first()
    if (per["most"] or 0) > PLANE_INSTANCES or (per["all"] or 0) > PLANE_POINTS:
        return None
    kinds = dict(open_.dtypes)

    def solve(own: pd.DataFrame) -> pd.DataFrame:
        return own[[*keys, "oid", "iid"]].assign(f=plane_factors(own["oid"].to_numpy(), own["p"].to_numpy(float), own[[a, b]].to_numpy(float)))

    there = F.col(a).isNotNull() & F.col(b).isNotNull()  # what has no place neither dominates nor is dominated
    f = open_.where(there).groupBy(*keys).applyInPandas(solve, ", ".join(f"`{c}` {kinds[c]}" for c in [*keys, "oid", "iid"]) + ", f double")
    return f.unionByName(open_.where(~there).select(*keys, "oid", "iid", F.lit(1.0).alias("f")))


def _valued(flat: DataFrame) -> DataFrame:
    """(oid, iid, p, f) of the instances that no whole object lies before; flat is settled."""
    xs = dims_of(flat)
    open_ = settled(dominance_join(flat, settled(certain_corners(flat)), xs, [f"c_{c}" for c in xs], how="left_anti"))
    f = plane(open_) if len(xs) == 2 and not small(open_) else None  # a few are soon joined
    if f is None:
        v = open_.select(F.col("oid").alias("other"), F.col("p").alias("q"), *(F.col(c).alias(f"v_{c}") for c in xs))
        hit = dominance_join(open_.select("oid", "iid", *xs), v, xs, [f"v_{c}" for c in xs], F.col("oid") != F.col("other"))
        left = F.lit(1.0) - F.sum("q")
        one = hit.groupBy("oid", "iid", "other").agg(F.when(F.abs(left) < EPS, 0.0).otherwise(left).alias("f"))
        f = one.groupBy("oid", "iid").agg(F.product("f").alias("f"))
    return open_.select("oid", "iid", "p").join(f.hint("shuffle_merge"), ["oid", "iid"], "left").select("oid", "iid", "p", F.coalesce("f", F.lit(1.0)).alias("f"))


def instance_probability(flat: DataFrame) -> DataFrame:
    """(oid, iid, p, p_sky_inst): an instance's own probability times, for every other object, the chance that nothing of it dominates."""
    flat = settled(flat)
    value = _valued(flat).select("oid", "iid", "f")
    return flat.join(value.hint("shuffle_merge"), ["oid", "iid"], "left").select("oid", "iid", "p", (F.col("p") * F.coalesce("f", F.lit(0.0))).alias("p_sky_inst"))


def object_probability(flat: DataFrame) -> DataFrame:
    """(oid, p_sky): the sums of instance_probability, without its join: an instance that is not open adds nothing."""
    flat = settled(flat)
    value = _valued(flat).select("oid", (F.col("p") * F.col("f")).alias("v"))
    return flat.select("oid", (F.col("p") * 0.0).alias("v")).unionByName(value).groupBy("oid").agg(F.sum("v").alias("p_sky"))


def worlds_probability(flat: DataFrame) -> DataFrame:
    """By enumerating possible worlds: for tests, with a handful of objects."""
    xs = dims_of(flat)
    rows: dict[int, list] = {}
    for r in flat.collect():
        rows.setdefault(r["oid"], []).append((r["p"], tuple(r[c] for c in xs)))
    if len(rows) > 8:
        raise ValueError("too many worlds")
    out = {o: 0.0 for o in rows}
    worlds = [(1.0, {})]
    for o, inst in rows.items():
        options = [*inst, (1 - sum(p for p, _ in inst), None)]
        worlds = [(w * p, {**m, o: x}) for w, m in worlds for p, x in options if p > 0]
    for w, m in worlds:
        here = {o: x for o, x in m.items() if x is not None}
        for o, x in here.items():
            if not any(y != x and all(a <= b for a, b in zip(y, x)) for k, y in here.items() if k != o):
                out[o] += w
    return flat.sparkSession.createDataFrame(list(out.items()), "oid long, p_sky double")


def region_points_frame(boxes: DataFrame, d: int, q: int) -> DataFrame:
    """(oid, j, u0, ...): the fixed evaluation points of each box, as SQL can make them too."""
    steps = golden_steps(d)
    j = boxes.select("oid", "lo", "hi", F.explode(F.sequence(F.lit(1), F.lit(q))).alias("j"))
    raw = [F.lit(0.5) + F.col("j") * F.lit(float(g)) for g in steps]
    return j.select("oid", "j", *((F.get("lo", F.lit(k)) + (F.get("hi", F.lit(k)) - F.get("lo", F.lit(k))) * (r - F.floor(r))).alias(f"u{k}") for k, r in enumerate(raw)))


def open_boxes(boxes: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """The boxes that don't begin beyond the whole of another, and the least largest corners (c0...) that tell so. boxes is stored.

    A box that does is zero at each of its points, and so is each point that any of it lies before: the values of the others are the same without it. Its other's corner is never its own, nor that of a box
    that begins beyond a third one's, as the third's is then less.
    """
    lows, highs = [F.get("lo", F.lit(k)) for k in range(d)], [F.get("hi", F.lit(k)) for k in range(d)]
    cs, vs = [f"c{k}" for k in range(d)], [f"__lo{k}" for k in range(d)]
    ends, near = boxes.select(*(x.alias(c) for x, c in zip(highs, cs))), boxes
    first = ends.agg(F.min_by(F.struct(*cs), reduce(lambda a, b: a + b, (F.col(c) for c in cs))).alias("c")).first()["c"]
    if first is not None and None not in first:  # this one corner settles most boxes, in the scan
        one = [F.lit(float(first[c])) for c in cs]
        ends = ends.where(~dominates(one, [F.col(c) for c in cs]))
        near = boxes.where(~F.coalesce(reduce(lambda a, b: a & b, (c < x for c, x in zip(one, lows))), F.lit(False)))
    some = ends.limit(SMALL + 1).collect()
    if len(some) <= SMALL:  # a few are soon compared here, without a start of Python in the tasks
        tops = boxes.sparkSession.createDataFrame(pa.table(dict(zip(cs, least_points(np.array(some, float).reshape(-1, d)).T))))
    else:
        tops = settled(undominated(ends, cs))
    near = near.select("*", *(x.alias(v) for x, v in zip(lows, vs)))
    return stored(dominance_join(near, tops, vs, cs, how="left_anti", strict=True).drop(*vs)), tops


def boxes_before(chosen: DataFrame, boxes: DataFrame, d: int) -> DataFrame:
    """The boxes that begin below the end of a chosen one: the chosen ones themselves and all that can lie before a point of theirs."""
    us, vs = [f"__u{k}" for k in range(d)], [f"__v{k}" for k in range(d)]
    u = boxes.select("*", *((-F.get("lo", F.lit(k))).alias(c) for k, c in enumerate(us)))
    v = chosen.select(*((-F.get("hi", F.lit(k))).alias(c) for k, c in enumerate(vs)))
    return dominance_join(u, v, us, vs, how="left_semi", strict=True).drop(*us)


def mc_region_probability(boxes: DataFrame, d: int, q: int = 16) -> DataFrame:
    """(oid, p_sky) of uniform boxes: the mean over the points of the product of closed-form factors."""
    us, vs, cs = ([f"{c}{k}" for k in range(d)] for c in "uac")
    boxes = stored(boxes)
    near, tops = open_boxes(boxes, d)
    # beyond the whole of another box the value is zero, whatever else lies before the point
    u = settled(dominance_join(region_points_frame(near, d, q), tops, us, cs, how="left_anti", strict=True))
    v = near.select(F.col("oid").alias("v"), *(F.get("lo", F.lit(k)).alias(f"a{k}") for k in range(d)), *(F.get("hi", F.lit(k)).alias(f"b{k}") for k in range(d)))
    f = uniform_factor([F.col(c) for c in us], [F.col(c) for c in vs], [F.col(f"b{k}") for k in range(d)])
    met = dominance_join(u, v, us, vs, F.col("oid") != F.col("v"), strict=True)
    one = met.groupBy("oid", "j").agg(F.product(F.when(F.abs(f) < EPS, 0.0).otherwise(f)).alias("f"))
    some = u.join(one, ["oid", "j"], "left").groupBy("oid").agg((F.sum(F.coalesce("f", F.lit(1.0))) / q).alias("value"))
    return boxes.select("oid").join(some, "oid", "left").select("oid", F.coalesce("value", F.lit(0.0)).alias("p_sky"))


def _line(start: float, end: float, v_lo: np.ndarray, v_hi: np.ndarray, s: np.ndarray, least: np.ndarray, nodes: int) -> np.ndarray:
    """For each row of s the integral over (start, end) of the product of 1 - s t over the boxes, t being the share of a box's edge (v_lo, v_hi) before a place. least: what no row of s is below."""
    near = v_lo < end
    v_lo, v_hi, s, least = v_lo[near], v_hi[near], s[:, near], least[near]
    edges = np.unique(np.clip(np.concatenate([[start, end], v_lo, v_hi]), start, end))
    width = np.diff(edges)
    # how much the factors that change in a cell can do so all told: where the rule doesn't take their product exactly, cells are cut until it does to rounding
    ends = [np.searchsorted(edges, np.clip(v, start, end)) for v in (v_lo, v_hi)]
    cut = lambda w: np.cumsum(np.bincount(ends[0], w, len(edges)) - np.bincount(ends[1], w, len(edges)))[:-1]
    change = np.maximum(cut(s.max(0) / (v_hi - v_lo)) * width, 0.0)
    small = 4 * nodes / np.e * 10 ** (-8.5 / nodes)
    pieces = np.where(np.round(cut(np.ones(len(v_lo)))) < 2 * nodes, 1, np.ceil(change / small).clip(1)).astype(np.int64)
    cell = np.repeat(width / pieces, pieces)
    at = np.repeat(edges[:-1], pieces) + cell * (np.arange(len(cell)) - np.repeat(np.cumsum(pieces) - pieces, pieces))
    out = np.zeros(len(s))
    i, step = 0, 1
    while i < len(cell):
        first, last = at[i], at[min(i + step, len(cell)) - 1] + cell[min(i + step, len(cell)) - 1]
        share = np.clip((first - v_lo) / (v_hi - v_lo), 0, 1)
        if (1 - least * share).prod() < NOTHING:  # nor is anything beyond, as no factor grows
            break
        over, here = v_hi <= first, (v_lo < last) & (v_hi > first)
        node, weight = np.polynomial.legendre.leggauss(min(nodes, int(here.sum()) // 2 + 1))
        half = cell[i : i + step] / 2
        y = ((at[i : i + step] + half)[:, None] + half[:, None] * node[None]).ravel()
        wy = (half[:, None] * weight[None]).ravel()
        t = np.clip((y[:, None] - v_lo[None, here]) / (v_hi - v_lo)[None, here], 0, 1)
        out += (1 - s[:, over]).prod(1) * np.array([((1 - own[None] * t).prod(1) * wy).sum() for own in s[:, here]])
        i += step
        step = max(1, min(32, 2 * step, 2_000_000 // max(1, nodes * int(here.sum()))))
    return out


def integral(lo: np.ndarray, hi: np.ndarray, v_lo: np.ndarray, v_hi: np.ndarray, nodes: int = 8) -> float:
    """Skyline probability of the uniform box (lo, hi) among uniform boxes, in one or two dimensions, without sampling.

    Cut at the bounds of the others, the box falls into cells on each of which the integrand is a polynomial: of degree one in each coordinate for each box that the cell cuts. A Gauss rule with half as many
    nodes and one more takes it exactly; with `nodes` where that is fewer, to rounding, in cells cut so small that the factors change little in them, however many they are. The integrand never grows
    along a coordinate, so that a strip, and the strips, end where it is lost in rounding: the work grows with the boxes that matter, not with all that begin below the end.
    """
    d = len(lo)
    if d > 2:
        raise ValueError("the integral is for one or two dimensions")
    near = (v_lo < hi).all(1)
    v_lo, v_hi = v_lo[near], v_hi[near]
    if (v_hi <= lo).all(1).any():
        return 0.0
    if not len(v_lo):
        return 1.0
    one = np.ones((1, len(v_lo)))
    if d == 1:
        return float(_line(lo[0], hi[0], v_lo[:, 0], v_hi[:, 0], one, one[0], nodes)[0] / (hi - lo)[0])
    edges = np.unique(np.clip(np.concatenate([[lo[0], hi[0]], v_lo[:, 0], v_hi[:, 0]]), lo[0], hi[0]))
    small = 4 * nodes / np.e * 10 ** (-8.5 / nodes)
    total = 0.0
    for a, b in zip(edges, edges[1:]):
        cut = v_lo[:, 0] < b  # a strip of cells; the others add nothing in it
        a_lo, a_hi = v_lo[cut], v_hi[cut]
        inside = a_hi[:, 0] > a
        change = (1 / (a_hi - a_lo)[inside, 0]).sum() * (b - a)
        pieces = 1 if inside.sum() < 2 * nodes else max(1, int(np.ceil(change / small)))
        node, weight = np.polynomial.legendre.leggauss(min(nodes, int(inside.sum()) // 2 + 1))
        h, left = (b - a) / pieces / 2, False
        for k in range(pieces):
            x0 = a + 2 * h * k
            x = x0 + h + h * node
            share = np.clip((np.r_[x0, x][:, None] - a_lo[None, :, 0]) / (a_hi - a_lo)[None, :, 0], 0, 1)  # [node, box]
            start = np.clip((lo[1] - a_lo[:, 1]) / (a_hi - a_lo)[:, 1], 0, 1)
            left = (1 - share[0] * start).prod() >= NOTHING
            if not left:
                break
            total += (weight * h * _line(lo[1], hi[1], a_lo[:, 1], a_hi[:, 1], share[1:], share[0], nodes)).sum()
        if not left:
            break
    return float(total / np.prod(hi - lo))


def exact_region_probability(chosen: DataFrame, boxes: DataFrame, d: int) -> DataFrame:
    """(oid, p_sky) of the chosen uniform boxes among all boxes, by integral(), however many begin below a chosen one's end. Its work grows with about the cube of the number of those that begin where
    the chosen one's points still have a value. Choose few: members, or what the filters leave."""
    lows, highs = [f"v_lo{k}" for k in range(d)], [f"v_hi{k}" for k in range(d)]
    u = chosen.select("oid", F.col("lo").alias("u_lo"), F.col("hi").alias("u_hi"), *(F.get("hi", F.lit(k)).alias(f"u{k}") for k in range(d)))
    v = boxes.select(F.col("oid").alias("v"), *(F.get("lo", F.lit(k)).alias(c) for k, c in enumerate(lows)), *(F.get("hi", F.lit(k)).alias(c) for k, c in enumerate(highs)))
    met = dominance_join(u, v, [f"u{k}" for k in range(d)], lows, F.col("oid") != F.col("v"), strict=True)

    def solve(frame: pd.DataFrame) -> pd.DataFrame:
        lo, hi = (np.array(frame[c].iloc[0], float) for c in ("u_lo", "u_hi"))
        return pd.DataFrame({"oid": [frame["oid"].iloc[0]], "p": [integral(lo, hi, frame[lows].to_numpy(float), frame[highs].to_numpy(float))]})

    some = met.select("oid", "u_lo", "u_hi", *lows, *highs).groupBy("oid").applyInPandas(solve, "oid long, p double")
    return chosen.select("oid").join(some, "oid", "left").select("oid", F.coalesce("p", F.lit(1.0)).alias("p_sky"))
