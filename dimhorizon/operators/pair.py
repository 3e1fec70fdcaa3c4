"""The pair method: random partitions, every pair of them compared, local products multiplied.

PairPruned marks candidates with the filters of the tree method first; PairPlain takes every object as one. Its work is quadratic and each object is
sent once for every partition, so it is a baseline; told `most_objects`, it refuses more.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SkylineConfig
from ..plans.grouping import pair_count
from .kernel import FLAT, MESSAGE, STATS, evaluator, messages_batch
from .quad import Plan, Screen, combine, exchange, make_plan, settle


def paired(objects: DataFrame, plan: Plan, cfg: SkylineConfig, parts: int) -> DataFrame:
    """Messages: every object to each pair that holds its partition, as candidate or as witness."""

    def run(batches):
        screen = Screen(plan, cfg)
        for b in batches:
            b = screen.within(b)
            if not b.num_rows:
                continue
            screen.read(b)
            screen.filter()
            live = np.flatnonzero(((screen.n > 0) | plan.region) & (screen.witness | screen.cand))  # a box without points left still dominates
            if not len(live):
                continue
            mixed = screen.oid[live].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)
            own = (mixed % np.uint64(parts)).astype(np.int64)
            first = np.r_[0, np.cumsum(screen.n)]
            at = np.concatenate([np.arange(first[i], first[i + 1]) for i in live])
            n, k, d = screen.n[live], len(live), plan.d
            for other in range(parts):
                i, j = np.minimum(own, other), np.maximum(own, other)
                pair = (j * (j + 1) // 2 + i).astype(np.int64)
                yield messages_batch(
                    {
                        "part": [pair], "grp": [pair], "slice": [np.zeros(k, int)], "cls": [np.where(screen.cand[live], 0, 2)], "power": [screen.power[live]], "oid": [screen.oid[live]],
                        "side": [np.where(own == other, -1, own)], "iid": [(n, screen.iid[at])], "p": [(n, screen.p[at])], "x": [(n * d, screen.x[at].ravel())],
                        "box": [(np.full(k, 2 * d), screen.box[live].ravel())] if plan.region else [(np.zeros(k, int), np.zeros(0))], "kind": [[screen.kinds[x] for x in live] if plan.region else [None] * k],
                    }
                )

    return objects.mapInArrow(run, MESSAGE)


def _dealt(df: DataFrame, cfg: SkylineConfig, bounds, most_objects: int | None = None) -> tuple[DataFrame | None, Plan | None]:
    plan = make_plan(df, cfg, bounds)
    if plan is None:
        return None, None
    if most_objects is not None and plan.objects > most_objects:
        raise ValueError(f"{plan.objects} objects: the pair method is quadratic; use quad_pruned")
    m = pair_count(cfg.machines)
    objects = plan.near.coalesce(cfg.slots) if cfg.slots else plan.near
    if plan.grid is not None and cfg.filters and cfg.envelope:
        plan = replace(plan, grid=settle(objects, plan, cfg)[0].grid)  # where candidates are, so that only what may lie before one is sent
    return exchange(paired(objects, plan, cfg, m), m * (m + 1) // 2, cfg.slots), plan


def pair_pruned(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None, most_objects: int | None = None) -> DataFrame:
    dealt, plan = _dealt(df, cfg, bounds, most_objects)
    if plan is None:
        return df.sparkSession.createDataFrame([], "oid long, p_sky double")
    return combine(dealt.mapInArrow(evaluator(plan.d, cfg.threshold if cfg.early_stop else None, chunk=cfg.chunk, least=cfg.threshold), FLAT), cfg.threshold)


def pair_plain(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None, most_objects: int | None = None) -> DataFrame:
    return pair_pruned(df, replace(cfg, filters=frozenset(), early_stop=False), bounds, most_objects)


def pair_stats(df: DataFrame, cfg: SkylineConfig, bounds: list[float] | None = None) -> DataFrame:
    dealt, plan = _dealt(df, cfg, bounds)
    return dealt.mapInArrow(evaluator(plan.d, cfg.threshold if cfg.early_stop else None, True, cfg.chunk, cfg.threshold), STATS)


