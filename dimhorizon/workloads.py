"""The experiment workloads on the given tables: each returns one row a run with its time and counts, or, under the name's `_counts`, the counts alone, which do not vary from run to run."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace
from functools import cache, partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .config import SkylineConfig
from .dispatch import probabilistic_skyline
from .operators import exact, pair, quad
from .plans.grouping import allocate_slices, estimate_leaf_stats
from .sources import datasets as D

ROW = "workload string, data string, method string, setting string, seconds double, objects long, candidates long, members long, sent_instances long, comparisons long, balance double, speedup double"
SIZED = [10200.0] * 8
KINDS = ("COR", "IND", "ANTI")


def _counted(df: DataFrame, cfg: SkylineConfig, how: str, bounds: list[float] | None) -> tuple:
    """(objects, candidates, sent instances, comparisons, balance): balance is the most comparisons of a task over the mean."""
    c = cfg if how.endswith("pruned") else replace(cfg, filters=frozenset(), early_stop=False, envelope=False)
    total = [F.sum("comparisons").alias("sum"), (F.max("comparisons") / F.avg("comparisons")).alias("balance")]
    if how.startswith("pair"):
        r = pair.pair_stats(df, c, bounds).agg(*total).first()
        return None, None, None, r["sum"], r["balance"]
    plan = quad.make_plan(df, c, bounds)
    sent, candidates = F.sum(F.col("candidate_instances") + F.col("witness_instances")).alias("sent"), F.sum(F.when(F.col("slice") == 0, F.col("candidates"))).alias("candidates")
    r = quad.group_stats(df, c, plan=plan).agg(*total, sent, candidates).first()
    return plan.objects, r["candidates"], r["sent"], r["sum"], r["balance"]


def measured(name: str, data: str, df: DataFrame | Callable[[], DataFrame], cfg: SkylineConfig, how: str, bounds: list[float] | None, setting: str = "", counts: bool = False, base: float | None = None) -> tuple:
    """One run: seconds of planning and answer (of the nesting of instances too, where df is not gathered() yet; not those of a function that makes df), then, if asked for, the counts of the tree or pair method. base: the seconds that a speed-up is told against."""
    df = df() if callable(df) else df
    start = time.time()
    members = probabilistic_skyline(df, cfg, how, bounds).count()
    seconds = time.time() - start
    objects, candidates, sent, comparisons, balance = _counted(df, cfg, how, bounds) if counts else (None,) * 5
    return (name, data, how, setting, round(seconds, 3), objects, candidates, members, sent, comparisons, balance, base / seconds if base else None)


def frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, ROW)


def choose_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five sample sizes by five sizes of the strong set, on orders and independent data."""
    rows = []
    for data, df, b, t in (("orders", D.order_items(spark, sf_dir, 3), D.ORDER_BOUNDS[:3], 0.1), ("IND", D.synthetic(spark, sf_dir, "IND", 4), SIZED[:4], 0.3)):
        df = quad.gathered(df, b)
        rows += [measured("sizes", data, df, SkylineConfig(threshold=t, sample_size=s, top_k=k), "quad_pruned", b, f"sample {s}, strong {k}") for s in (50, 100, 200, 500, 1000) for k in (5, 20, 50, 100, 200)]
    return frame(spark, rows)


def vary_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All methods on the three kinds, on all objects and on every fourth and sixteenth key, at whatever size the tables have."""
    rows = []
    for kind in KINDS:
        for step in (16, 4, 1):
            df = cache(partial(quad.gathered, D.synthetic(spark, sf_dir, kind, 4, every=step), SIZED[:4]))
            rows += [measured("objects", kind, df, SkylineConfig(), how, SIZED[:4], f"1/{step}", step == 1) for how in ("quad_pruned", "pair_pruned", "quad_plain", "pair_plain")]
    return frame(spark, rows)


def vary_dimensions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two to eight dimensions, on vectors and the three kinds. A box has 2^d children, so the tree gets shallower as they grow."""
    rows = []
    for d in (2, 4, 6, 8):
        df = D.settled(D.vectors(spark, sf_dir, d))
        rows += [measured("dimensions", "vectors", df, SkylineConfig(max_depth=4), how, [2.0] * d, f"d {d}") for how in ("quad_pruned", "pair_pruned")]
        for kind in KINDS:
            df = D.settled(D.synthetic(spark, sf_dir, kind, d))
            rows += [measured("dimensions", kind, df, SkylineConfig(), how, SIZED[:d], f"d {d}") for how in ("quad_pruned", "pair_pruned")]
    return frame(spark, rows)


def vary_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six thresholds on orders and the three kinds, and their mean over the data."""
    rows = []
    for data, df, b in (("orders", D.order_items(spark, sf_dir, 3), D.ORDER_BOUNDS[:3]), *((k, D.synthetic(spark, sf_dir, k, 4), SIZED[:4]) for k in KINDS)):
        df = D.settled(df)
        rows += [measured("threshold", data, df, SkylineConfig(threshold=t), how, b, f"threshold {t}", how == "quad_pruned" and data == "orders") for t in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6) for how in ("quad_pruned", "pair_pruned")]
    return frame(spark, rows + means(rows))


def vary_instances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Up to 1, 4, 8, 40 and 400 instances an object; the synthetic kinds on every sixteenth key, so that 400 can be run beside the others."""
    rows = []
    for kind in KINDS:
        for n in (1, 4, 8, 40, 400):
            df = D.settled(D.synthetic(spark, sf_dir, kind, 4, n, every=16))
            rows += [measured("instances", kind, df, SkylineConfig(), how, SIZED[:4], f"up to {n}") for how in ("quad_pruned", "pair_pruned")]
    rows.append(measured("instances", "by part", D.settled(D.part_items(spark, sf_dir)), SkylineConfig(threshold=0.1), "quad_pruned", [110000.0, 51.0, 1.0], "by part", True))
    rows.append(measured("instances", "by supplier", D.settled(D.part_items(spark, sf_dir, "l_suppkey")), SkylineConfig(threshold=0.01), "quad_pruned", [110000.0, 51.0, 1.0], "by supplier", True))
    return frame(spark, rows)


def single_instances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tree method against the two-phase baseline where every object has one instance; N varies on the synthetic kinds."""
    rows = []
    sets = [("vectors", D.vectors(spark, sf_dir), [2.0] * 4, "all"), ("parts", D.parts(spark, sf_dir), [1001.0, 51.0], "all")]
    sets += [(k, D.synthetic(spark, sf_dir, k, 4, 1, every=e), SIZED[:4], f"1/{e}") for k in KINDS for e in (16, 4, 1)]
    for data, df, b, setting in sets:
        df = D.settled(df)
        rows += [measured("single", data, df, SkylineConfig(max_depth=6), how, b, setting) for how in ("quad_pruned", "cand_affect")]
    return frame(spark, rows)


def vary_machines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs held to so many tasks at once, with their speed-up over one (no more than the cores there are); and the slices a plan would cut for the machine counts of large clusters."""
    rows = []
    for kind in KINDS:
        df = D.settled(D.synthetic(spark, sf_dir, kind, 4))
        for how in ("quad_pruned", "pair_pruned"):
            base = None
            for t in (1, 2, 4, 8):
                row = measured("machines", kind, df, SkylineConfig(machines=t, slots=t), how, SIZED[:4], f"{t} slots", False, base)
                base = base or row[4]
                rows.append((*row[:-1], base / row[4] if row[4] else None))
        plan = quad.make_plan(df, SkylineConfig(machines=25), SIZED[:4])
        foreign = [f for _, _, f in quad.planned_balance(plan)]
        for t in (10, 20, 25, 30, 40, 50, 100, 200):
            m = allocate_slices(foreign, t)
            share = [f / k for f, k in zip(foreign, m)]
            rows.append(("machines", kind, "plan", f"{t} machines: {sum(m)} slices", None, plan.objects, None, None, int(max(share)), None, max(share) * sum(m) / max(1e-9, sum(foreign)), None))
    return frame(spark, rows)


FILTERS = ((), ("zero",), ("bound",), ("power",), ("zero", "bound"), ("zero", "bound", "power"), ("zero", "bound", "running"))


def _filter_sets(spark: SparkSession, sf_dir: str) -> list[tuple]:
    return [("orders", D.settled(D.order_items(spark, sf_dir, 3)), D.ORDER_BOUNDS[:3]), *((k, D.settled(D.synthetic(spark, sf_dir, k, 4)), SIZED[:4]) for k in KINDS)]


def filter_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each combination of filters, at every size."""
    return frame(spark, [measured("filters", data, df, SkylineConfig(filters=frozenset(f)), "quad_pruned", b, "+".join(f) or "none", bool(f) and data in ("orders", "IND")) for data, df, b in _filter_sets(spark, sf_dir) for f in FILTERS])


def filter_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each filter removes, in sequence."""
    out = None
    for data, df, b in _filter_sets(spark, sf_dir):
        r = quad.filter_report(df, SkylineConfig(), b).agg(F.count("*").alias("objects"), F.sum("instances").alias("instances"), F.sum("zero_removed").alias("zero_removed"), F.count_if("bound_rejects").alias("bound_rejects"), F.count_if("power_rejects").alias("power_rejects"), F.count_if("candidate").alias("candidates")).select(F.lit(data).alias("data"), "*")
        out = r if out is None else out.unionByName(r)
    return out


PUBLISHED = {"envelope": False, "chunk": None, "corners": 0}  # the tree method without what this engine adds to it


def grouping_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neither, grouping, grouping and balancing; on the three kinds, and their mean."""
    rows = []
    for kind in KINDS:
        df = D.settled(D.synthetic(spark, sf_dir, kind, 4))
        rows += [measured("grouping", kind, df, SkylineConfig(group=g, balance=b, **more), "quad_pruned", SIZED[:4], s + tail, True) for more, tail in ((PUBLISHED, ""), ({}, ", envelopes and parts")) for g, b, s in ((False, False, "neither"), (True, False, "grouping"), (True, True, "grouping and balancing"))]
    return frame(spark, rows + means(rows))


def means(rows: list[tuple]) -> list[tuple]:
    """For each workload, method and setting a row `mean` over the data."""
    groups: dict[tuple, list[tuple]] = {}
    for r in rows:
        groups.setdefault((r[0], r[2], r[3]), []).append(r)
    mean = lambda own, k: None if any(r[k] is None for r in own) else sum(r[k] for r in own) / len(own)
    out = []
    for (w, how, setting), own in groups.items():
        values = [mean(own, k) for k in range(4, 12)]
        out.append((w, "mean", how, setting, values[0], *(None if v is None else int(v) for v in values[1:6]), *values[6:]))
    return out


def partition_effect(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for kind in KINDS:
        df = D.settled(D.synthetic(spark, sf_dir, kind, 4))
        rows += [measured("partitioning", kind, df, SkylineConfig(**more), how, SIZED[:4], s, True) for how, more, s in (("quad_pruned", PUBLISHED, ""), ("quad_pruned", {}, "envelopes and parts"), ("pair_pruned", {}, ""))]
    return frame(spark, rows + means(rows))


def continuous(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Boxes of orders and of the three kinds; N varies on the latter. The tree method takes a larger sample and strong set than the pair method, in the published proportion."""
    rows = []
    sets = [("order boxes", D.order_boxes(spark, sf_dir), "all")]
    sets += [(f"{k} boxes", D.key_boxes(spark, sf_dir, k, 2, e), f"1/{e}") for k in KINDS for e in (16, 4, 1)]
    sets += [("COR boxes d4", D.key_boxes(spark, sf_dir, "COR", 4), "all")]
    for data, df, setting in sets:
        df = D.settled(df)
        rows += [measured("continuous", data, df, SkylineConfig(sample_size=s, top_k=k), how, None, f"{setting}, 16 points") for how, s, k in (("quad_pruned", 500, 100), ("pair_pruned", 100, 50))]
    return frame(spark, rows)


def point_count_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How far the answers by q points, fixed or random, are from the integral, for all boxes that 64 points put over 0.2.

    Boxes that begin beyond the whole of another are zero and change nothing in the others, so they are taken out once for all runs; and the runs by q points see, beside the boxes that are told about,
    whatever begins below the end of one of them: nothing else can lie before any of their points, so their answers are those among all boxes. Answers for the other boxes in it are not looked at.
    """
    boxes, _ = exact.open_boxes(D.stored(D.order_boxes(spark, sf_dir)), 2)
    few = D.settled(probabilistic_skyline(boxes, SkylineConfig(threshold=0.2, points=64), "quad_pruned").select("oid"))
    best = D.settled(exact.exact_region_probability(boxes.join(few, "oid"), boxes, 2).withColumnRenamed("p_sky", "best"))
    boxes = D.stored(exact.boxes_before(boxes.join(best.select("oid"), "oid"), boxes, 2))
    out = None
    for rule in ("lowdisc", "random"):
        for q in (4, 16, 64, 256):
            gap = F.col("p_sky") - F.col("best")
            r = probabilistic_skyline(boxes, SkylineConfig(threshold=0.05, points=q, rule=rule), "quad_pruned").join(best, "oid").agg(F.lit(rule).alias("rule"), F.lit(q).alias("points"), F.count("*").alias("objects"), F.avg(gap).alias("bias"), F.avg(F.abs(gap)).alias("mean_error"), F.max(F.abs(gap)).alias("max_error"))
            out = r if out is None else out.unionByName(r)
    return out


def bound_tightness(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = D.settled(D.order_items(spark, sf_dir, 3))
    cfg = SkylineConfig(threshold=0.1)
    return quad.filter_report(df, cfg, D.ORDER_BOUNDS[:3]).join(probabilistic_skyline(df, cfg, "quad_pruned", D.ORDER_BOUNDS[:3]), "oid").select("oid", "p_sky", "bound", (F.col("bound") / F.col("p_sky")).alias("looseness"))


def estimate_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Estimated and real home objects and instances of a group under several samples; within: the estimate reaches alpha of the real number, as the sample rule promises for all but a few."""
    df = D.settled(D.order_items(spark, sf_dir, 3))
    rows = []
    for seed in range(4):
        cfg = SkylineConfig(threshold=0.1, filters=frozenset(), balance=False, corners=0, seed=seed)
        plan = quad.make_plan(df, cfg, D.ORDER_BOUNDS[:3])
        home, _ = estimate_leaf_stats(plan.sample, plan.tree, plan.objects)
        guess = {g: float(home[plan.group_of == g].sum()) for g in range(len(plan.slices))}
        foreign = {g: f for g, _, f in quad.planned_balance(plan)}
        sent, _ = quad.messages(plan, replace(cfg, envelope=False))
        real = sent.groupBy("grp").agg(F.count_if(F.col("cls") == 0).alias("home"), F.sum(F.when(F.col("cls") > 0, F.size("p"))).alias("witness")).collect()
        rows += [(seed, r["grp"], guess[r["grp"]], r["home"], foreign[r["grp"]], r["witness"] or 0, guess[r["grp"]] >= cfg.alpha * r["home"]) for r in real]
    return spark.createDataFrame(rows, "seed int, grp int, estimated double, real long, estimated_instances double, real_instances long, within boolean")


def counts_by_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(data, threshold, members) of the threshold workload on orders, without the seconds."""
    found = D.settled(probabilistic_skyline(D.settled(D.order_items(spark, sf_dir, 3)), SkylineConfig(threshold=0.1), "quad_pruned", D.ORDER_BOUNDS[:3]))
    steps = spark.createDataFrame([(t,) for t in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6)], "threshold double")
    return found.join(F.broadcast(steps), F.col("p_sky") >= F.col("threshold")).groupBy("threshold").agg(F.count("*").alias("members")).select(F.lit("orders").alias("data"), "threshold", "members")


def counts_by_method(spark: SparkSession, sf_dir: str, make: Callable, cfg: SkylineConfig, bounds: list[float] | None, methods: tuple[str, ...]) -> DataFrame:
    """(method, members, total): how many members each method finds and what their probabilities add up to."""
    df, out = D.settled(make(spark, sf_dir)), None
    for how in methods:
        r = probabilistic_skyline(df, cfg, how, bounds).agg(F.count("*").alias("members"), F.round(F.sum("p_sky"), 4).alias("total")).select(F.lit(how).alias("method"), "*")
        out = r if out is None else out.unionByName(r)
    return out


WORKLOADS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "w01_choose_sizes": choose_sizes,
    "w02_vary_objects": vary_objects,
    "w03_vary_dimensions": vary_dimensions,
    "w04_vary_threshold": vary_threshold,
    "w05_vary_instances": vary_instances,
    "w06_single_instances": single_instances,
    "w07_vary_machines": vary_machines,
    "w08_filter_counts": filter_counts,
    "w09_filter_ablation": filter_ablation,
    "w10_grouping_ablation": grouping_ablation,
    "w11_partition_effect": partition_effect,
    "w12_continuous": continuous,
    "w13_point_count_error": point_count_error,
    "w14_bound_tightness": bound_tightness,
    "w15_estimate_quality": estimate_quality,
}
