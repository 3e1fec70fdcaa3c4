"""The tree method: one plan on the driver, a map side with three filters, one exchange, a streaming kernel.

QuadPlain is the same with no filter and no early stop. Discrete objects and regions share the code: a candidate is a set of weighted evaluation points
(its instances, or fixed quadrature points of its box), a witness a set of weighted instances or a box.
"""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import EPS, SkylineConfig, dims_of, nest, unnest
from ..functions.dominance import below, density, dominates, dominating_power, point_factors, region_points, snapped, unit_points
from ..plans.grid import LEAST_CELLS, MOST_CELLS, MassGrid, grid_edges
from ..plans.grouping import allocate_slices, estimate_leaf_stats, foreign_size, group_leaves, required_sample, split_threshold
from ..plans.tree import Sample, SpaceTree, build_space_tree, leaf_pmin
from ..sources.datasets import stored
from .joins import least_points
from .kernel import FLAT, MESSAGE, STATS, _lists, evaluator, messages_batch

TRIED = 64  # corners that are always tried
GRID_OBJECTS = 1000  # fewer need no grid of masses
ENVELOPE = "grp int, objects long, top array<double>, cells binary"
REPORT = "oid long, instances long, zero_removed long, bound double, bound_rejects boolean, power_rejects boolean, candidate boolean"


@dataclass
class Plan:
    """What the driver ships: bounded by the sample, the leaves and the strongest objects."""

    d: int
    bounds: np.ndarray
    objects: int
    single: bool
    region: bool
    sample: Sample
    tree: SpaceTree
    group_of: np.ndarray  # leaf -> group
    reach: np.ndarray  # [source leaf, group]
    slices: np.ndarray
    blocks: np.ndarray  # parts into which the candidates of a group are split
    strong: Sample
    corners: np.ndarray  # beyond one of these a point is beyond a whole object
    frame: DataFrame | None = None  # the objects, a row each; stays on the driver
    near: DataFrame | None = None  # those of them that don't lie beyond a corner as a whole: all that can send anything
    grid: MassGrid | None = None

    def __getstate__(self) -> dict:
        return {**self.__dict__, "frame": None, "near": None}

    @property
    def base(self) -> np.ndarray:
        """First partition of each group: its blocks, each with its slices."""
        return np.r_[0, np.cumsum(self.slices * self.blocks)[:-1]]

    @property
    def parts(self) -> int:
        return int((self.slices * self.blocks).sum())

    def block_of(self, oid: np.ndarray, g: int) -> np.ndarray:
        return ((oid.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93) >> np.uint64(31)) % np.uint64(self.blocks[g])).astype(np.int64)


def sample_objects(ids: DataFrame, size: int, seed: int = 0) -> DataFrame:
    """oids of a stable sample of whole objects: the least by hash."""
    return ids.select("oid").distinct().orderBy(F.xxhash64("oid", F.lit(seed)), "oid").limit(size)


def dominating_set(flat: DataFrame, bounds: list[float], k: int) -> DataFrame:
    """(oid, power) of the k objects of greatest dominating power."""
    power = F.sum(F.col("p") * dominating_power([F.col(c) for c in dims_of(flat)], bounds)).alias("power")
    return flat.groupBy("oid").agg(power).orderBy(F.desc("power"), "oid").limit(k)


def dominating_set_region(boxes: DataFrame, bounds: list[float], k: int) -> DataFrame:
    """The same for boxes of symmetric density: the power of the middle."""
    mid = [(F.get("lo", F.lit(i)) + F.get("hi", F.lit(i))) / 2 for i in range(len(bounds))]
    return boxes.select("oid", dominating_power(mid, bounds).alias("power")).orderBy(F.desc("power"), "oid").limit(k)


def _whole(flat: DataFrame, oids: list[int]) -> Sample:
    """Instances of the given objects, on the driver."""
    if not oids:
        return Sample(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0), np.zeros((0, len(dims_of(flat)))))
    chosen = flat.sparkSession.createDataFrame([(o,) for o in oids], "oid long")
    t = flat.join(F.broadcast(chosen), "oid").orderBy("oid", "iid").toArrow()
    oid = t.column("oid").to_numpy()
    x = np.stack([t.column(c).to_numpy() for c in dims_of(flat)], axis=1)
    starts = np.flatnonzero(np.r_[True, np.diff(oid) != 0])
    return Sample(oid[starts], starts, t.column("p").to_numpy(), x)


def _nested(frame: DataFrame, oids: list[int], d: int) -> Sample:
    """The same from a row an object."""
    chosen = frame.sparkSession.createDataFrame([(o,) for o in oids], "oid long")
    rows = frame.select("oid", "p", "x").join(F.broadcast(chosen), "oid").orderBy("oid").collect()
    n = [len(r["p"]) for r in rows]
    return Sample(np.array([r["oid"] for r in rows], np.int64), np.cumsum([0, *n[:-1]]), np.array([v for r in rows for v in r["p"]]), np.array([v for r in rows for v in r["x"]]).reshape(-1, d))


def _boxes(df: DataFrame, oids: list[int], cfg: SkylineConfig) -> Sample:
    if not oids:
        raise ValueError("no regions")
    chosen = df.sparkSession.createDataFrame([(o,) for o in oids], "oid long")
    rows = df.join(F.broadcast(chosen), "oid").orderBy("oid").collect()
    lo, hi = np.array([r["lo"] for r in rows]), np.array([r["hi"] for r in rows])
    x = np.concatenate([region_points(a, b, cfg.points, cfg.rule, r["oid"], cfg.seed) for a, b, r in zip(lo, hi, rows)])
    n = len(rows)
    return Sample(np.array([r["oid"] for r in rows]), np.arange(n) * cfg.points, np.full(n * cfg.points, 1.0 / cfg.points), x, (lo, hi, [r["kind"] for r in rows]))


def _subset(s: Sample, oids: list[int]) -> Sample:
    """Those of the objects that the sample holds."""
    at = [i for i, o in enumerate(s.oids.tolist()) if o in set(oids)]
    if s.boxes:
        q = len(s.p) // max(1, s.objects)
        x = s.x.reshape(s.objects, q, s.x.shape[1])[at].reshape(len(at) * q, s.x.shape[1])
        return Sample(s.oids[at], np.arange(len(at)) * q, np.full(len(at) * q, 1.0 / max(1, q)), x, (s.boxes[0][at], s.boxes[1][at], [s.boxes[2][i] for i in at]))
    spans = [s.of(i) for i in at]
    pick = np.concatenate([np.arange(v.start, v.stop) for v in spans]) if spans else np.zeros(0, int)
    return Sample(s.oids[at], np.cumsum([0, *(v.stop - v.start for v in spans[:-1])]) if spans else np.zeros(0, np.int64), s.p[pick], s.x[pick])


def whole_corners(each: DataFrame, bounds: np.ndarray, most: int) -> np.ndarray:
    """Least corners among the largest corners (b0...) of the `most` objects for which that has the greatest dominating power, strongest first."""
    names = [f"b{k}" for k in range(len(bounds))]
    if not most:
        return np.zeros((0, len(bounds)))
    rows = each.select(*names, dominating_power([F.col(c) for c in names], bounds.tolist()).alias("power")).orderBy(F.desc("power"), *names).limit(most).collect()
    x = least_points(np.array([[r[c] for c in names] for r in rows], float).reshape(-1, len(bounds)))
    return x[np.argsort(-np.prod(bounds - x, axis=1), kind="stable")]


def not_beyond(corners: np.ndarray, x: np.ndarray, names: list, strict: bool, most: int = 8) -> Column:
    """Condition on an object's least corner (names): not beyond `most` corners, those among the strongest that the points x most lie beyond; few, as the condition is to stay one compiled method."""
    beyond = (corners[None, :TRIED] < x[:, None]).all(-1) if strict else below(corners[:TRIED], x)
    out, left = F.lit(True), np.ones(len(x), bool)
    for _ in range(most):
        gone = beyond[left].sum(0)
        if not gone.any():
            break
        k = int(np.argmax(gone))
        left &= ~beyond[:, k]
        c = [F.lit(float(v)) for v in corners[k]]
        out = out & ~(reduce(lambda p, q: p & q, (a < b for a, b in zip(c, names))) if strict else dominates(c, names))
    return out


def gathered(df: DataFrame, bounds: list[float] | None = None) -> DataFrame:
    """Instances as a stored row an object, with what a plan asks for beside them. make_plan takes this in place of the instances, for several runs on the same objects (and bounds)."""
    xs = dims_of(df)
    power = [F.sum(F.col("p") * dominating_power([F.col(c) for c in xs], bounds)).alias("power")] if bounds and xs else []
    return stored(nest(df, F.count("*").alias("n"), *(F.min(c).alias(f"a{k}") for k, c in enumerate(xs)), *(F.max(c).alias(f"b{k}") for k, c in enumerate(xs)), F.sum("p").alias("mass"), *power))


def _within(rows: list, most: int) -> list[int]:
    """oids in turn while their instances stay within `most`; one that would not fit is left out. Any set of whole objects gives right bounds."""
    out, used = [], 0
    for r in rows:
        if used + r["n"] <= most:
            out.append(r["oid"])
            used += r["n"]
    return out


def mass_grid(objects: DataFrame, x: np.ndarray, instances: int) -> MassGrid:
    """The masses of all objects on a grid cut by a sample's points, of more cells where there are many instances."""
    grid = MassGrid(grid_edges(x, min(MOST_CELLS, max(LEAST_CELLS, instances // 4))))
    cells = int(np.prod(grid.shape))

    def run(batches):
        mass, corner = np.zeros(cells), np.zeros(cells)
        for b in batches:
            p = _lists(b.column("p"))[1]
            at, on = grid.counted(_lists(b.column("x"))[1].reshape(len(p), -1))
            mass += np.bincount(at[at >= 0], p[at >= 0], cells)
            corner += np.bincount(at[on], p[on], cells)
        some = np.flatnonzero(mass)
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(mass[some]), pa.array(corner[some])], names=["cell", "mass", "corner"])

    sums = objects.select("p", "x").mapInArrow(run, "cell int, mass double, corner double").groupBy("cell").agg(F.sum("mass").alias("mass"), F.sum("corner").alias("corner")).toArrow()
    grid.fill(*(sums.column(c).to_numpy() for c in ("cell", "mass", "corner")))
    return grid


def make_plan(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None) -> Plan | None:
    """df: instances (oid, iid, p, x0...), gathered() or not, or regions (oid, lo, hi, kind). None for an empty input.

    One shuffle makes a row an object, instances nested, with what the driver asks for beside them; it is written once, and everything after reads that table, only the columns it needs: the extent,
    the sample and the strongest objects, and the screens.
    """
    region = "lo" in df.columns
    if region:
        one = df.first()
        if one is None:
            return None
        d = len(one["lo"])
        lows, highs = [F.get("lo", F.lit(k)) for k in range(d)], [F.get("hi", F.lit(k)) for k in range(d)]
        middle = [(a + b) / 2 for a, b in zip(lows, highs)]
        frame = df
        each = df.select("oid", F.lit(cfg.points).cast("long").alias("n"), *(c.alias(f"a{k}") for k, c in enumerate(lows)), *(c.alias(f"b{k}") for k, c in enumerate(highs)), *([dominating_power(middle, bounds).alias("power")] if bounds else []))
    else:
        frame = df if "x" in df.columns else gathered(df, bounds)
        d = sum(c[0] == "a" and c[1:].isdigit() for c in frame.columns)
        each = frame.drop("iid", "p", "x")
    s = each.agg(F.count("*").alias("n"), F.sum("n").alias("all"), F.max("n").alias("most"), *(F.min(f"a{k}").alias(f"lo{k}") for k in range(d)), *(F.max(f"b{k}").alias(f"hi{k}") for k in range(d))).first()
    objects, instances, most = s["n"], s["all"], 2 if region else s["most"]
    if not objects:
        return None
    lo = np.array([s[f"lo{k}"] for k in range(d)])
    top = np.array([s[f"hi{k}"] for k in range(d)])
    hi = np.nextafter(np.maximum(top, lo + 1e-9), np.inf)  # half-open boxes: the root ends above every point
    b = np.array(bounds, float) if bounds else hi
    mem = cfg.memory(objects)
    draw = cfg.sample_of(objects, required_sample(objects, cfg.obj_bytes, mem, cfg.alpha, cfg.delta))
    picks = each.select("oid", "n").orderBy(F.xxhash64("oid", F.lit(cfg.seed)), "oid").limit(draw).select(F.lit(0).alias("kind"), "oid", "n")
    if "power" in cfg.filters and bounds:
        picks = picks.unionByName(each.select("oid", "n", "power").orderBy(F.desc("power"), "oid").limit(cfg.top_k).select(F.lit(1).alias("kind"), "oid", "n"))
    rows = picks.collect()
    drawn = _within([r for r in rows if not r["kind"]], cfg.sample_instances)
    strong_ids = _within([r for r in rows if r["kind"]], cfg.sample_instances)
    if "power" in cfg.filters and not bounds:
        strong_ids = [r["oid"] for r in (dominating_set_region(df, b.tolist(), cfg.top_k) if region else dominating_set(unnest(frame, d), b.tolist(), cfg.top_k)).collect()]
    wanted = list(dict.fromkeys(drawn + strong_ids))
    fetched = _boxes(df, wanted, cfg) if region else _nested(frame, wanted, d)
    sample, strong = _subset(fetched, drawn), _subset(fetched, strong_ids)
    corners = whole_corners(each if region else each.where(F.abs(1 - F.col("mass")) < EPS), b, cfg.corners)
    rho = cfg.split_threshold or split_threshold(cfg.alpha, mem, cfg.obj_bytes, objects, max(1, sample.objects), instances / objects)
    tree = build_space_tree(sample.x, lo, hi, rho, cfg.max_depth, cfg.max_leaves)
    tree.p_min = leaf_pmin(tree, sample)
    relation = tree.relation()
    home, inside = estimate_leaf_stats(sample, tree, objects)
    group_of = group_leaves(home, inside, relation, cfg.alpha * mem / cfg.obj_bytes) if cfg.group else np.arange(tree.leaves)
    groups = int(group_of.max()) + 1
    reach = np.zeros((tree.leaves, groups), bool)
    for leaf in range(tree.leaves):
        reach[:, group_of[leaf]] |= relation[:, leaf]
    foreign = [float(inside[reach[:, g]].sum()) for g in range(groups)]
    slices = np.array(allocate_slices(foreign, cfg.machines) if cfg.balance else [1] * groups)
    near = frame
    if len(corners) and "running" not in cfg.filters:  # a heap's verdicts depend on all the rows before
        least = sample.boxes[0] if region else np.minimum.reduceat(sample.x, sample.starts, axis=0) if sample.objects else sample.x
        near = frame.where(not_beyond(corners, least, lows if region else [F.col(f"a{k}") for k in range(d)], region))
    shipped = ["oid", "lo", "hi", "kind"] if region else ["oid", "iid", "p", "x"]
    plan = Plan(d, b, objects, most == 1, region, sample, tree, group_of, reach, slices, np.ones(groups, int), strong, corners, frame.select(*shipped), near.select(*shipped))
    if not region and cfg.corners and cfg.threshold > 0 and objects >= GRID_OBJECTS and sample.objects and "running" not in cfg.filters:
        plan.grid = mass_grid(near, sample.x, instances)
    return plan


class Screen:
    """The map side over a batch of whole objects: zero, bound and power filters, then messages to groups."""

    def __init__(self, plan: Plan, cfg: SkylineConfig):
        self.plan, self.cfg = plan, cfg
        self.member = {int(o): i for i, o in enumerate(plan.sample.oids)}
        self.heap: list[tuple[float, int, np.ndarray, np.ndarray]] = []
        self.marked = np.zeros(len(plan.grid.mass), bool) if plan.grid is not None else None

    def within(self, b: pa.RecordBatch) -> pa.RecordBatch:
        """The boxes of b that don't begin beyond a corner: the others send nothing, so that their points need not be made."""
        if not (self.plan.region and len(self.plan.corners)) or "running" in self.cfg.filters:
            return b
        lo = b.column("lo").flatten().to_numpy().reshape(-1, self.plan.d)
        return b.filter(pa.array(~self._beyond(self.plan.corners[:TRIED], lo, True)))

    def read(self, b: pa.RecordBatch) -> None:
        plan, cfg = self.plan, self.cfg
        self.oid = b.column("oid").to_numpy(zero_copy_only=False)
        if plan.region:
            lo, hi = (b.column(c).flatten().to_numpy().reshape(-1, plan.d) for c in ("lo", "hi"))
            kinds = b.column("kind").to_pylist()
            q = cfg.points
            t = unit_points(plan.d, q)[None] if cfg.rule == "lowdisc" else np.stack([unit_points(plan.d, q, cfg.rule, int(o), cfg.seed) for o in self.oid])
            self.x = (lo[:, None] + (hi - lo)[:, None] * t).reshape(-1, plan.d)
            self.p = np.empty((len(lo), q))
            which = np.array(kinds, dtype=object)
            for k in set(kinds):
                at = which == k
                self.p[at] = density(t if len(t) == 1 else t[at], k).prod(-1) / q
            self.p = self.p.ravel()
            self.iid = np.tile(np.arange(1, q + 1), len(self.oid))
            self.n = np.full(len(self.oid), q)
            self.box, self.kinds, self.corner = np.hstack([lo, hi]), kinds, hi
            self.power = np.prod(plan.bounds - (lo + hi) / 2, axis=1)
        else:
            at, self.p = _lists(b.column("p"))
            self.n = np.diff(at)
            self.iid = _lists(b.column("iid"))[1]
            self.x = _lists(b.column("x"))[1].reshape(-1, plan.d)
            self.box, self.kinds = None, None
            each = self.p * np.prod(plan.bounds - self.x, axis=1)
            self.power = np.bincount(np.repeat(np.arange(len(self.n)), self.n), each, minlength=len(self.n))
        self.of = np.repeat(np.arange(len(self.n)), self.n)
        self.leaf = plan.tree.locate(self.x)

    def own_share(self) -> np.ndarray:
        """Divisor that takes an object's own mass out of its leaf's bound; objects outside the sample aren't in it."""
        out = np.ones(len(self.p))
        whose = range(len(self.oid)) if self.cfg.own_share == "paper" else [i for i, o in enumerate(self.oid.tolist()) if o in self.member]
        first = np.r_[0, np.cumsum(np.bincount(self.of, minlength=len(self.oid)))]
        for i in whose:
            s = slice(first[i], first[i + 1])
            if s.start == s.stop:
                continue
            corner = self.plan.tree.lo[self.leaf[s]]
            if self.plan.region:
                k = self.member.get(int(self.oid[i]))
                if k is None:
                    continue
                own = Sample(self.oid[i : i + 1], np.array([0]), self.p[s], self.x[s], tuple(a[i : i + 1] for a in (self.box[:, : self.plan.d], self.box[:, self.plan.d :])) + ([self.kinds[i]],))
                out[s] = own.factors(corner)[:, 0]
            else:
                out[s] = point_factors(corner, self.x[s], self.p[s], np.array([0]))[:, 0]
        return np.where(out <= 0, 1.0, out)

    def by_strong(self, use: np.ndarray) -> np.ndarray:
        """Value of each object over the strong set alone (its own part left out); 1 for objects not in use."""
        value = np.ones(len(self.oid))
        strong = self.plan.strong
        pick = use[self.of]
        if not strong.objects or not pick.any():
            return value
        for at in np.array_split(np.flatnonzero(pick), max(1, pick.sum() * max(1, len(strong.p)) // 4_000_000)):
            f = strong.factors(self.x[at])
            f[self.oid[self.of[at]][:, None] == strong.oids[None]] = 1.0
            self.scratch[at] = f.prod(1)
        value[use] = np.bincount(self.of[pick], self.p[pick] * self.scratch[pick], minlength=len(self.oid))[use]
        return value

    def filter(self) -> None:
        cfg, plan = self.cfg, self.plan
        t = cfg.threshold - EPS
        objects = len(self.oid)
        self.total = self.n.copy()
        before = self.leave_hopeless()
        p_min = snapped(plan.tree.p_min[self.leaf])
        self.witness = np.ones(objects, bool)
        removed = np.zeros(objects, np.int64)
        if "zero" in cfg.filters:
            if plan.region:
                self.witness &= snapped(plan.tree.p_min[plan.tree.locate(self.box[:, : plan.d])]) > 0
                keep = self.witness[self.of]
            else:
                keep = p_min > 0
            removed = np.bincount(self.of[~keep], minlength=objects)
            self.of, self.p, self.x, self.iid, self.leaf, p_min = self.of[keep], self.p[keep], self.x[keep], self.iid[keep], self.leaf[keep], p_min[keep]
            self.n = np.bincount(self.of, minlength=objects)
        self.removed = removed
        cand = (self.n > 0) & before
        self.bound = np.ones(objects)
        if "bound" in cfg.filters:
            beta = p_min / self.own_share()
            self.bound = np.bincount(self.of, self.p * beta, minlength=objects)
            if plan.single and not plan.region:  # one instance each: a hopeless point's dominated points are hopeless too
                best = np.zeros(objects)
                best[self.of] = beta
                self.witness &= best >= t
        self.bound_rejects = cand & (self.bound < t)
        cand &= ~self.bound_rejects
        self.scratch = np.ones(len(self.p))
        self.power_rejects = np.zeros(objects, bool)
        if "power" in cfg.filters:
            self.power_rejects = cand & (self.by_strong(cand) < t)
            cand &= ~self.power_rejects
        if "running" in cfg.filters:
            self.run_heap(cand, t)
        self.cand = cand
        self.leave_beyond()

    def leave_hopeless(self) -> np.ndarray:
        """By the grid of masses: takes out points before which so much mass lies that no sum that reaches the threshold has a digit for them; tells which objects' points may reach it.

        An object of mass m before a point leaves at most exp(-m) of it. Whatever such a point dominates is left out too, whosever it is, as an object's own part of the mass is at most 1.
        """
        grid, objects = self.plan.grid, len(self.oid)
        if grid is None:
            return np.ones(objects, bool)
        before = grid.before(self.x)
        others = before - (np.bincount(self.of, self.p, minlength=objects)[self.of] - self.p)
        value = np.bincount(self.of, self.p * np.exp(-np.maximum(0.0, others)), minlength=objects)
        self.keep(before <= 1 + 60 * math.log(2) - math.log(self.cfg.threshold))
        return value >= self.cfg.threshold - EPS if "bound" in self.cfg.filters else np.ones(objects, bool)

    def keep(self, left: np.ndarray) -> None:
        """Only these points, by mask."""
        if not left.all():
            self.of, self.p, self.x, self.iid, self.leaf = self.of[left], self.p[left], self.x[left], self.iid[left], self.leaf[left]
            self.n = np.bincount(self.of, minlength=len(self.oid))

    def leave_beyond(self) -> None:
        """Takes out points beyond a corner: zero, like all that they dominate. Corners are tried in growing numbers as long as enough points fall to them."""
        corners, strict = self.plan.corners, self.plan.region
        left, at, step = np.arange(len(self.p)), 0, 16
        while at < len(corners) and len(left):
            gone = self._beyond(corners[at : at + step], self.x[left], strict)
            left, at, step = left[~gone], at + step, 2 * step
            if at >= TRIED and gone.mean() < 0.02:
                break
        if strict and len(corners):
            self.witness = self.witness & ~self._beyond(corners[:TRIED], self.box[:, : self.plan.d], strict)
        self.keep(np.isin(np.arange(len(self.p)), left, assume_unique=True))
        self.cand = self.cand & (self.n > 0)
        if self.plan.grid is not None and self.plan.grid.wanted is not None:
            self.keep(self.plan.grid.matters(self.x))  # all points of a candidate do

    @staticmethod
    def _beyond(corners: np.ndarray, x: np.ndarray, strict: bool) -> np.ndarray:
        out = np.zeros(len(x), bool)
        for i in range(0, len(x), max(1, 4_000_000 // len(corners))):
            own = x[i : i + max(1, 4_000_000 // len(corners))]
            out[i : i + len(own)] = ((corners[None] < own[:, None]).all(-1) if strict else below(corners, own)).any(1)
        return out

    def run_heap(self, cand: np.ndarray, t: float) -> None:
        """The running variant: a heap of the strongest survivors of this task so far."""
        first = np.r_[0, np.cumsum(self.n)]
        for i in np.flatnonzero(cand):
            s = slice(first[i], first[i + 1])
            f = np.ones(self.n[i])
            if self.heap:
                starts = np.cumsum([0, *(len(h[3]) for h in self.heap[:-1])])
                f = point_factors(self.x[s], np.concatenate([h[2] for h in self.heap]), np.concatenate([h[3] for h in self.heap]), starts).prod(1)
            if (self.p[s] * f).sum() < t:
                cand[i], self.power_rejects[i] = False, True
            else:
                push = (float(self.power[i]), int(self.oid[i]), self.x[s], self.p[s])
                if len(self.heap) < self.cfg.top_k:
                    heapq.heappush(self.heap, push)
                elif push[0] > self.heap[0][0]:
                    heapq.heapreplace(self.heap, push)

    def report(self) -> pa.RecordBatch:
        cols = [(self.oid, pa.int64()), (self.total, pa.int64()), (self.removed, pa.int64()), (self.bound, pa.float64()), (self.bound_rejects, pa.bool_()), (self.power_rejects, pa.bool_()), (self.cand, pa.bool_())]
        return pa.RecordBatch.from_arrays([pa.array(a, t) for a, t in cols], names=[c.split()[0] for c in REPORT.split(", ")])

    def homes(self) -> np.ndarray:
        """Group of each object's largest corner, -1 where nothing is left of it."""
        plan = self.plan
        home = np.full(len(self.oid), -1)
        some = np.flatnonzero(self.n > 0)
        if len(some):
            first = np.r_[0, np.cumsum(self.n)]
            corner = self.corner[some] if plan.region else np.maximum.reduceat(self.x, first[:-1][some], axis=0)
            home[some] = plan.group_of[plan.tree.locate(corner)]
        return home

    def envelopes(self):
        """Per group that has candidates here: how many, and the least corner over all their points. Their cells are marked, and told once a task."""
        home = self.homes()
        if self.marked is not None:
            at = self.plan.grid.cell(self.x[self.cand[self.of]])
            self.marked[at[at >= 0]] = True
        for g in np.unique(home[self.cand]):
            own = self.cand & (home == g)
            top = self.x[own[self.of]].max(0)
            yield pa.RecordBatch.from_arrays([pa.array([g], pa.int32()), pa.array([int(own.sum())], pa.int64()), pa.array([top.tolist()], pa.list_(pa.float64())), pa.array([None], pa.binary())], names=["grp", "objects", "top", "cells"])

    def cells(self):
        if self.marked is not None and self.marked.any():
            yield pa.RecordBatch.from_arrays([pa.array([-1], pa.int32()), pa.array([0], pa.int64()), pa.array([None], pa.list_(pa.float64())), pa.array([np.packbits(self.marked).tobytes()], pa.binary())], names=["grp", "objects", "top", "cells"])

    def slice_of(self, objects: np.ndarray, g: int) -> np.ndarray:
        mixed = (self.oid[objects].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(g)) >> np.uint64(33)
        return (mixed % np.uint64(self.plan.slices[g])).astype(np.int64)

    def scatter(self, tops: dict[int, np.ndarray] | None):
        """Candidates to every slice of their home group, witness parts to one slice of each group they can matter to: none where a group has no candidate, and nothing that lies beyond all its candidates."""
        plan = self.plan
        rows: dict[str, list] = {c: [] for c in ("part", "grp", "slice", "cls", "power", "oid", "side", "iid", "p", "x", "box", "kind")}
        first = np.r_[0, np.cumsum(self.n)]
        home = self.homes()

        base, first_block = plan.base, np.r_[0, np.cumsum(plan.blocks)[:-1]]

        def put(objects, grp, block, slc, cls, pick):
            """pick: which points go along; None for all of the objects' own."""
            n = np.bincount(self.of[pick], minlength=len(self.oid))[objects] if pick is not None else self.n[objects]
            at = np.flatnonzero(pick) if pick is not None else np.concatenate([np.arange(first[i], first[i + 1]) for i in objects])
            k = len(objects)
            rows["part"].append(base[grp] + block * plan.slices[grp] + slc)
            rows["grp"].append(np.full(k, first_block[grp] + block))
            rows["slice"].append(slc)
            rows["cls"].append(cls)
            rows["power"].append(self.power[objects])
            rows["oid"].append(self.oid[objects])
            rows["side"].append(np.full(k, -1))
            if plan.region and pick is not None:  # a box says it all
                rows["iid"].append((np.zeros(k, int), np.zeros(0, np.int64)))
                rows["p"].append((np.ones(k, int), np.ones(k)))
                rows["x"].append((np.zeros(k, int), np.zeros(0)))
            else:
                rows["iid"].append((n, self.iid[at]))
                rows["p"].append((n, self.p[at]))
                rows["x"].append((n * plan.d, self.x[at].ravel()))
            rows["box"].append((np.full(k, 2 * plan.d), self.box[objects].ravel()) if plan.region else (np.zeros(k, int), np.zeros(0)))
            rows["kind"].append([self.kinds[i] for i in objects] if plan.region else [None] * k)

        cand = np.flatnonzero(self.cand)
        start = plan.tree.locate(self.box[:, : plan.d]) if plan.region else None
        for g in range(len(plan.slices)):
            m = int(plan.slices[g])
            own = cand[home[cand] == g]
            whose = plan.block_of(self.oid[own], g)
            for k in range(int(plan.blocks[g]) if len(own) else 0):
                here, others = own[whose == k], own[whose != k]
                for s in range(m if len(here) else 0):
                    put(here, g, k, np.full(len(here), s), np.zeros(len(here), int), None)
                if len(others):  # a block's candidates are witnesses for the others
                    put(others, g, k, self.slice_of(others, g), np.ones(len(others), int), np.isin(self.of, others))
            if tops is not None and g not in tops:
                continue
            elsewhere = self.witness & ~(self.cand & (home == g))
            if plan.region:
                # a region has one row: its corner decides
                out = np.flatnonzero(elsewhere & plan.reach[start, g] & ((self.box[:, : plan.d] < tops[g]).all(1) if tops is not None else True))
                pick = np.zeros(len(self.p), bool)
            else:
                pick = plan.reach[self.leaf, g] & elsewhere[self.of]
                if tops is not None:
                    pick &= (self.x <= tops[g]).all(1)
                out = np.unique(self.of[pick])
            if len(out):
                for k in range(int(plan.blocks[g])):
                    put(out, g, k, self.slice_of(out, g), np.where(self.cand[out], 1, 2), pick)
        if rows["oid"]:
            yield messages_batch(rows)


def settle(objects: DataFrame, plan: Plan, cfg: SkylineConfig) -> tuple[Plan, dict[int, np.ndarray] | None]:
    """One more pass over the screens and a row a group. It tells the corner that no candidate of a group exceeds, for far fewer witnesses in the shuffle,
    and how many candidates a group really has: one with more than a task may hold is split into blocks, whatever the sample said.
    """
    bound = plan.objects * cfg.obj_bytes > cfg.alpha * cfg.task_bytes
    if "running" in cfg.filters or not (cfg.envelope or bound):  # a heap's verdicts depend on the order of rows, so two passes can differ
        return plan, None
    top = [F.max(F.get("top", F.lit(k))) for k in range(plan.d)]
    rows = screened(objects, plan, cfg, "envelopes").groupBy("grp", "cells").agg(F.sum("objects").alias("objects"), F.array(*top).alias("top")).collect()
    if plan.grid is not None and cfg.envelope:
        marked = np.zeros(len(plan.grid.mass), bool)
        for r in rows:
            if r["grp"] < 0:
                marked |= np.unpackbits(np.frombuffer(r["cells"], np.uint8), count=len(marked)).astype(bool)
        plan = replace(plan, grid=replace(plan.grid, wanted=plan.grid.want(marked)))
    rows = [r for r in rows if r["grp"] >= 0]
    blocks = np.ones(len(plan.slices), int)
    for r in rows:
        blocks[r["grp"]] = max(1, math.ceil(r["objects"] * cfg.obj_bytes / (cfg.alpha * cfg.task_bytes)))
    return replace(plan, blocks=blocks), {r["grp"]: np.array(r["top"]) for r in rows} if cfg.envelope else None


def screened(objects: DataFrame, plan: Plan, cfg: SkylineConfig, what: str = "messages", tops: dict[int, np.ndarray] | None = None) -> DataFrame:
    """Messages of the map side; or a report, one row an object that tells what the filters did; or envelopes of candidates by group."""

    if what == "report":
        plan = replace(plan, grid=None)  # it tells what the filters alone do

    def run(batches):
        screen = Screen(plan, cfg)
        for b in batches:
            b = b if what == "report" else screen.within(b)
            if b.num_rows:
                screen.read(b)
                screen.filter()
                if what == "report":
                    yield screen.report()
                elif what == "envelopes":
                    yield from screen.envelopes()
                else:
                    yield from screen.scatter(tops)
        if what == "envelopes":
            yield from screen.cells()

    return objects.mapInArrow(run, {"report": REPORT, "envelopes": ENVELOPE}.get(what, MESSAGE))


def messages(plan: Plan, cfg: SkylineConfig) -> tuple[DataFrame, Plan]:
    """What the map side sends, and the plan as it stands after the pass that looks at the groups."""
    objects = plan.near.coalesce(cfg.slots) if cfg.slots else plan.near
    plan, tops = settle(objects, plan, cfg)
    return screened(objects, plan, cfg, tops=tops), plan


def exchange(messages: DataFrame, parts: int, slots: int | None = None) -> DataFrame:
    """The one shuffle: each slice of a group to its own partition, or several to one of `slots`, rows in the order that the kernel wants."""
    n = min(parts, slots or parts)
    return messages.repartitionById(n, F.col("part") % n).sortWithinPartitions("grp", "slice", "cls", F.desc("power"), "oid")


def combine(partials: DataFrame, threshold: float | None) -> DataFrame:
    """Products over slices or pairs, sums over instances, then the threshold."""
    value = partials.groupBy("oid", "iid").agg(F.first("p").alias("p"), F.product("partial").alias("f")).groupBy("oid").agg(F.sum(F.col("p") * F.col("f")).alias("p_sky"))
    return value if threshold is None else value.where(F.col("p_sky") >= threshold)


def quad_pruned(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None, plan: Plan | None = None) -> DataFrame:
    """(oid, p_sky) of the objects whose skyline probability reaches the threshold."""
    plan = plan or make_plan(df, cfg, bounds)
    if plan is None:
        return df.sparkSession.createDataFrame([], "oid long, p_sky double")
    sent, plan = messages(plan, cfg)
    if cfg.engine == "sql":
        return by_join(sent, plan, cfg)
    stop = cfg.threshold if cfg.early_stop else None
    partials = exchange(sent, plan.parts, cfg.slots).mapInArrow(evaluator(plan.d, stop, chunk=cfg.chunk, least=cfg.threshold), FLAT)
    if (plan.slices == 1).all():  # nothing to multiply
        return partials.groupBy("oid").agg(F.sum(F.col("p") * F.col("partial")).alias("p_sky")).where(F.col("p_sky") >= cfg.threshold)
    return combine(partials, cfg.threshold)


def quad_plain(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None) -> DataFrame:
    return quad_pruned(df, replace(cfg, filters=frozenset(), early_stop=False, envelope=False), bounds)


def by_join(sent: DataFrame, plan: Plan, cfg: SkylineConfig) -> DataFrame:
    """The kernel's step as a relation: candidates joined to the witnesses of their slice by an equality on the slice and dominance as residual."""
    d = plan.d
    at = [F.get("x", F.col("k") * d + i).alias(f"x{i}") for i in range(d)]
    flat = sent.select("part", "slice", "cls", "oid", F.posexplode(F.arrays_zip("iid", "p")).alias("k", "i"), "x").select("part", "slice", "cls", "oid", "i.iid", "i.p", *at)
    u = flat.where("cls = 0").alias("u")
    v = flat.where("cls > 0 or slice = 0").alias("v")
    on = (F.col("u.part") == F.col("v.part")) & (F.col("u.oid") != F.col("v.oid")) & dominates([F.col(f"v.x{i}") for i in range(d)], [F.col(f"u.x{i}") for i in range(d)])
    mass = u.join(v, on, "left").groupBy("u.part", "u.oid", "u.iid", "v.oid").agg(F.first("u.p").alias("p"), F.sum("v.p").alias("mass"))
    factor = F.when(F.abs(1 - F.col("mass")) < EPS, 0.0).otherwise(1 - F.coalesce("mass", F.lit(0.0)))
    return combine(mass.toDF("part", "oid", "iid", "other", "p", "mass").select("oid", "iid", "p", factor.alias("partial")), cfg.threshold)


def group_stats(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None, plan: Plan | None = None) -> DataFrame:
    """One row a slice: candidates held, instances received, comparisons made, objects stopped early."""
    plan = plan or make_plan(df, cfg, bounds)
    sent, plan = messages(plan, cfg)
    return exchange(sent, plan.parts, cfg.slots).mapInArrow(evaluator(plan.d, cfg.threshold if cfg.early_stop else None, True, cfg.chunk, cfg.threshold), STATS)


def filter_report(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None, plan: Plan | None = None) -> DataFrame:
    plan = plan or make_plan(df, cfg, bounds)
    return screened(plan.frame, plan, cfg, "report")


def transmitted(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None, plan: Plan | None = None) -> DataFrame:
    """(cls, rows, instances) that the map side sends."""
    plan = plan or make_plan(df, cfg, bounds)
    return messages(plan, cfg)[0].groupBy("cls").agg(F.count("*").alias("rows"), F.sum(F.size("p")).alias("instances"))


def planned_balance(plan: Plan) -> list[tuple[int, int, float]]:
    """(group, slices, estimated foreign instances) of a plan."""
    home, inside = estimate_leaf_stats(plan.sample, plan.tree, plan.objects)
    relation = plan.tree.relation()
    return [(g, int(m), foreign_size(np.flatnonzero(plan.group_of == g), relation, inside)) for g, m in enumerate(plan.slices)]
