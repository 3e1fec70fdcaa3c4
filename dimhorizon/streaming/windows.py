"""Per-window objects: the same transformation over a stream or a table.

An object is a user within a window, its instances the user's events there. A closed window's instances go to the skyline methods; adding whole objects
can only lower values, so a rejected object stays rejected and is kept as witness alone.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import EPS, SkylineConfig, dims_of
from ..functions.dominance import below, dominates
from ..operators.exact import certain_corners, plane
from ..operators.joins import dominance_join
from ..sources.datasets import settled


def window_objects(events: DataFrame, window: Column, late: str | None = None) -> DataFrame:
    """(start, user_id, events, best, load): one row for a user's window; late sets a watermark on streams.

    load is the mean of the values added up in their order of size: equal values give the same double however the rows are dealt, so that of two equal windows neither comes to dominate the other.
    """
    values = F.array_sort(F.collect_list("value"))
    load = F.try_divide(F.aggregate(values, F.lit(0.0), lambda a, b: a + b), F.size(values))
    e = events.withWatermark("ts", late) if late else events
    return e.groupBy(window.alias("w"), "user_id").agg(F.count("*").alias("events"), F.max("value").alias("best"), load.alias("load")).select(F.col("w.start").alias("start"), "user_id", "events", "best", "load")


def tumbling(events: DataFrame, late: str | None = None) -> DataFrame:
    return window_objects(events, F.window("ts", "1 day"), late)


def sliding(events: DataFrame, late: str | None = None) -> DataFrame:
    return window_objects(events, F.window("ts", "1 day", "6 hours"), late)


def sessions(events: DataFrame, late: str | None = None) -> DataFrame:
    return window_objects(events, F.session_window("ts", "2 hours"), late)


def window_skyline(rows: DataFrame, dims: list[str], key: str = "start") -> DataFrame:
    """Rows of each window that no other of the same window dominates: an equality on the window with dominance as residual."""
    other = rows.select(F.col(key).alias("__key"), *(F.col(c).alias(f"__{c}") for c in dims)).distinct()
    on = (F.col(key) == F.col("__key")) & dominates([F.col(f"__{c}") for c in dims], [F.col(c) for c in dims])
    return rows.join(other.hint("shuffle_merge"), on, "left_anti")


def window_probability(instances: DataFrame, key: str = "start") -> DataFrame:
    """(start, oid, p_sky): instances (start, oid, iid, p, x0...) against those of the same window."""
    xs = dims_of(instances)
    instances = settled(instances)
    corner = certain_corners(instances, [key]).withColumnRenamed(key, "__key")
    beyond = (F.col(key) == F.col("__key")) & dominates([F.col(f"c_{c}") for c in xs], [F.col(c) for c in xs])
    left = settled(instances.join(corner.hint("shuffle_merge"), beyond, "left_anti"))
    f = plane(left, [key]) if len(xs) == 2 else None
    if f is None:
        v = left.select(F.col(key).alias("__key"), F.col("oid").alias("other"), F.col("p").alias("q"), *(F.col(c).alias(f"v_{c}") for c in xs))
        on = (F.col(key) == F.col("__key")) & (F.col("oid") != F.col("other")) & dominates([F.col(f"v_{c}") for c in xs], [F.col(c) for c in xs])
        one = left.join(v.hint("shuffle_merge"), on).groupBy(key, "oid", "iid", "other").agg((1 - F.sum("q")).alias("f"))
        f = one.groupBy(key, "oid", "iid").agg(F.product(F.when(F.abs("f") < EPS, 0.0).otherwise(F.col("f"))).alias("f"))
    some = left.join(f.hint("shuffle_merge"), [key, "oid", "iid"], "left").groupBy(key, "oid").agg(F.sum(F.col("p") * F.coalesce("f", F.lit(1.0))).alias("value"))
    return instances.select(key, "oid").distinct().join(some, [key, "oid"], "left").select(key, "oid", F.coalesce("value", F.lit(0.0)).alias("p_sky"))


def once_each(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """A stream without the repeats that come within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def running_skylines(points: DataFrame, dims: list[str], late: str = "1 hour", idle: str = "6 hours") -> DataFrame:
    """points(key, ts, dims) as a stream -> (key, points, last, closed): each key's undominated points so far, whenever they change, and once more when it has been idle in event time.

    The state of a key is its skyline alone: a dominated point can't come back, as whatever dominates it stays or is itself replaced by a better one. Late points within the watermark count like others.
    """
    d, wait = len(dims), int(pd.Timedelta(idle).total_seconds() * 1000)

    def step(key, frames, state):
        (kept, last), seen = state.get if state.exists else ([], 0), False
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame({"key": [key[0]], "points": [[list(p) for p in np.reshape(kept, (-1, d))]], "last": [pd.Timestamp(last, unit="ms")], "closed": [True]})
            return
        x = np.reshape(np.array(kept, float), (-1, d))
        before = x
        for f in frames:
            seen = True
            x = np.unique(np.vstack([x, f[dims].to_numpy(float)]), axis=0)
            x = x[~below(x, x).any(1)]
            last = max(last, int(f["ts"].max().timestamp() * 1000))
        state.update((x.ravel().tolist(), last))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + wait)
        if seen and not np.array_equal(x, before):
            yield pd.DataFrame({"key": [key[0]], "points": [x.tolist()], "last": [pd.Timestamp(last, unit="ms")], "closed": [False]})

    rows = points.withWatermark("ts", late).groupBy("key")
    return rows.applyInPandasWithState(step, "key long, points array<array<double>>, last timestamp, closed boolean", "points array<double>, last long", "append", "EventTimeTimeout")


def _factors(u: DataFrame, v: DataFrame) -> DataFrame:
    """(oid, iid, f): the product over the objects of v, the own one left out, of the chance that nothing of them dominates the instance."""
    xs = dims_of(u)
    w = v.select(F.col("oid").alias("other"), F.col("p").alias("q"), *(F.col(c).alias(f"v_{c}") for c in xs))
    hit = dominance_join(u.select("oid", "iid", *xs), w, xs, [f"v_{c}" for c in xs], F.col("oid") != F.col("other"))
    one = hit.groupBy("oid", "iid", "other").agg((1 - F.sum("q")).alias("m"))
    return one.groupBy("oid", "iid").agg(F.product(F.when(F.abs("m") < EPS, 0.0).otherwise(F.col("m"))).alias("f"))


def _lowered(u: DataFrame, v: DataFrame, threshold: float) -> DataFrame:
    """u(oid, iid, p, x0..., partial) with the factors of v's objects multiplied in; objects that can't reach the threshold any more are gone."""
    out = u.join(_factors(u, v), ["oid", "iid"], "left").withColumn("partial", F.col("partial") * F.coalesce("f", F.lit(1.0))).drop("f")
    alive = out.groupBy("oid").agg(F.sum(F.col("p") * F.col("partial")).alias("value")).where(F.col("value") >= threshold - EPS)
    return out.join(alive.select("oid"), "oid", "left_semi")


def maintain(path: str, cfg: SkylineConfig, bounds: list[float] | None = None) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: keeps path/answer/batch=n, the members among all objects up to batch n. A batch that is replayed overwrites its own files.

    An object that has fallen under the threshold never comes back, so only the living ones are kept with what their instances are worth so far (path/alive). A batch lowers those by its own
    objects alone. Its new objects are first held against the living and each other, which an object seldom survives; only the survivors meet the objects of earlier batches.
    """

    def each(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.write.mode("overwrite").parquet(f"{path}/objects/batch={number}")
        new = spark.read.parquet(f"{path}/objects/batch={number}").withColumn("partial", F.lit(1.0))
        if number:
            old = spark.read.parquet(f"{path}/alive/batch={number - 1}").select(new.columns)
            earlier = spark.read.parquet(f"{path}/objects").where(F.col("batch") < number).drop("batch")
            kept = _lowered(old, new, cfg.threshold)
            _lowered(_lowered(new, new, cfg.threshold), old, cfg.threshold).write.mode("overwrite").parquet(f"{path}/fresh/batch={number}")
            fresh = spark.read.parquet(f"{path}/fresh/batch={number}").select(new.columns)
            rest = earlier.join(old.select("oid").distinct(), "oid", "left_anti")
            alive = kept.select(new.columns).unionByName(_lowered(fresh, rest, cfg.threshold).select(new.columns))
        else:
            alive = _lowered(new, new, cfg.threshold)
        alive.write.mode("overwrite").parquet(f"{path}/alive/batch={number}")
        now = spark.read.parquet(f"{path}/alive/batch={number}")
        now.groupBy("oid").agg(F.sum(F.col("p") * F.col("partial")).alias("p_sky")).where(F.col("p_sky") >= cfg.threshold).write.mode("overwrite").parquet(f"{path}/answer/batch={number}")

    return each
