"""Definitions, methods and planner, held against worked answers, enumeration of worlds and brute force."""

from dataclasses import replace

import numpy as np
import pytest

from dimhorizon.config import Dim, RegionSpec, SkylineConfig, UncertainSpec, bind, bind_regions, nest, unnest
from dimhorizon.dispatch import probabilistic_skyline
from dimhorizon.functions.dominance import box_factors, golden_steps, region_points, sampled_factor
from dimhorizon.operators import affect, exact, filters, pair, quad
from dimhorizon.plans.grouping import allocate_slices, group_leaves, pair_count, required_sample, split_threshold
from dimhorizon.plans.tree import build_space_tree
from dimhorizon.sources import datasets as D

KNOWN = {1: 0.9, 2: 0.4, 3: 0.036, 4: 0.74}


def answer(df):
    return {r["oid"]: r["p_sky"] for r in df.collect()}


def same(a, b):
    return a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-9 for k in a)


def brute(rows):
    """oid -> value from a list of (oid, iid, p, coordinates)."""
    out = {}
    for o, _, p, u in rows:
        mass = {}
        for w, _, q, v in rows:
            if w != o and all(a <= b for a, b in zip(v, u)) and v != u:
                mass[w] = mass.get(w, 0) + q
        out[o] = out.get(o, 0) + p * np.prod([1 - m if abs(1 - m) > 1e-12 else 0 for m in mass.values()])
    return out


def random_rows(rng, objects, most, d, grid):
    rows = []
    for o in range(objects):
        n = int(rng.integers(1, most + 1))
        q = int(1024 / n) / 1024
        for i in range(n):
            p = (1 - (n - 1) * q if i == 0 else q) if o % 2 else 0.75 * q
            rows.append((o, i, p, tuple(float(x) for x in rng.integers(-grid, grid, d))))
    return rows


def frame(spark, rows, d):
    return spark.createDataFrame([(o, i, p, *x) for o, i, p, x in rows], "oid long, iid long, p double, " + ", ".join(f"x{k} double" for k in range(d)))


def test_worked_example(spark):
    w = D.worked_example(spark)
    assert same(answer(exact.object_probability(w)), KNOWN)
    assert same(answer(exact.worlds_probability(w)), KNOWN)
    one = {(r["oid"], r["iid"]): r["p_sky_inst"] for r in exact.instance_probability(w).collect()}
    assert one[3, 1] == pytest.approx(0.024) and one[3, 2] == pytest.approx(0.012)
    b = answer(filters.subset_bound(w, w.where("oid = 1 and iid = 1")).withColumnRenamed("bound", "p_sky"))
    assert b[3] == pytest.approx(0.5)  # over one instance alone; out at 0.6
    cfg = SkylineConfig(threshold=0.5, sample_size=4, split_threshold=1, top_k=2, machines=2)
    for how in ("quad_pruned", "quad_plain", "pair_pruned", "pair_plain", "exact", "auto"):
        assert same(answer(probabilistic_skyline(w, cfg, how)), {1: 0.9, 4: 0.74}), how


@pytest.mark.parametrize("seed,d,most,grid", [(0, 2, 4, 8), (1, 3, 3, 30), (2, 1, 3, 50), (3, 2, 1, 6), (4, 4, 5, 100)])
def test_all_methods_agree(spark, seed, d, most, grid):
    """Ties, repeated points, negative coordinates, full and partial masses, small leaves, many groups and slices."""
    rows = random_rows(np.random.default_rng(seed), 120, most, d, grid)
    df = frame(spark, rows, d).repartition(3)
    for t in (0.05, 0.3):
        want = {o: v for o, v in brute(rows).items() if v >= t}
        cfg = SkylineConfig(threshold=t, sample_size=30, split_threshold=8, top_k=5, machines=5, max_depth=4)
        assert same(answer(quad.quad_pruned(df, cfg)), want)
        if t < 0.3:
            continue
        assert same(answer(quad.quad_plain(df, cfg)), want)
        assert same(answer(quad.quad_pruned(df, replace(cfg, engine="sql"))), want)
        for change in ({"group": False}, {"balance": False}, {"envelope": False, "chunk": None}, {"own_share": "paper"}, {"filters": frozenset({"zero", "running"})}, {"chunk": 3}):
            assert same(answer(quad.quad_pruned(df, replace(cfg, **change))), want), change
        assert same(answer(pair.pair_pruned(df, cfg)), want)
        assert same(answer(pair.pair_plain(df, cfg)), want)
        if most == 1:
            assert same(answer(affect.cand_affect(df, cfg)), want)
            assert same(answer(affect.cand_affect(df, cfg, most_broadcast=3)), want)


def test_filters_never_reject_a_member(spark):
    rows = random_rows(np.random.default_rng(9), 150, 3, 2, 20)
    df, value = frame(spark, rows, 2), brute(rows)
    cfg = SkylineConfig(threshold=0.1, sample_size=40, split_threshold=10, top_k=8)
    for r in quad.filter_report(df, cfg).collect():
        assert r["bound"] >= value[r["oid"]] - 1e-9
        assert r["candidate"] or value[r["oid"]] < 0.1
    sent = quad.transmitted(df, cfg).collect()
    assert {r["cls"] for r in sent} <= {0, 1, 2}
    few = quad.group_stats(df, cfg).agg({"comparisons": "sum"}).first()[0]
    assert few < quad.group_stats(df, replace(cfg, filters=frozenset(), envelope=False, chunk=None)).agg({"comparisons": "sum"}).first()[0]


def test_tree_and_relation():
    rng = np.random.default_rng(1)
    x = rng.random((400, 2)) * 100
    t = build_space_tree(x, np.zeros(2), np.full(2, 100.0), 20, max_depth=5)
    leaf = t.locate(x)
    assert ((t.lo[leaf] <= x) & (x < t.hi[leaf])).all()
    assert np.isclose(np.prod(t.hi - t.lo, axis=1).sum(), 100.0**2)
    r = t.relation()
    below = ((x[:, None] <= x[None]).all(2)) & ((x[:, None] < x[None]).any(2))
    a, b = np.nonzero(below)
    assert r[leaf[a], leaf[b]].all() and r.diagonal().all()
    assert len(set(t.path)) == t.leaves
    same_place = build_space_tree(np.ones((50, 2)), np.zeros(2), np.full(2, 2.0), 3, max_depth=3)
    assert same_place.leaves <= 1 + 3 * 3


def test_planner_rules():
    assert required_sample(10**7, 1000, 4e9) == 576 and pair_count(25) == 7 and pair_count(1) == 1
    assert split_threshold(0.8, 4e9, 1000, 10**7, 1000, 20) == 6400
    m = allocate_slices([4.0, 1.0, 1.0], 5)
    assert sum(m) == 5 and m[0] == 3
    home, inside = np.array([5.0, 4, 3, 2]), np.array([1.0, 2, 3, 4])
    rel = np.triu(np.ones((4, 4), bool))
    g = group_leaves(home, inside, rel, 7)
    assert all(home[g == k].sum() <= 7 for k in set(g))
    assert len(set(group_leaves(home, inside, rel, 1000))) == 1


def test_regions(spark, sf):
    b = D.settled(D.order_boxes(spark, sf).limit(200))
    want = {o: v for o, v in answer(exact.mc_region_probability(b, 2, 16)).items() if v >= 0.1}
    cfg = SkylineConfig(threshold=0.1, sample_size=40, split_threshold=100, top_k=10, machines=4)
    for how in ("quad_pruned", "quad_plain", "pair_pruned", "pair_plain"):
        assert same(answer(probabilistic_skyline(b, cfg, how)), want), how
    tri = b.selectExpr("oid", "lo", "hi", "'histogram:1,2,1' as kind")
    assert same(answer(quad.quad_pruned(tri, cfg)), answer(pair.pair_plain(tri, cfg)))


def test_region_factors():
    lo, hi = np.zeros((1, 2)), np.full((1, 2), 2.0)
    u = np.array([[1.0, 1.0], [3.0, 1.0], [0.0, 5.0]])
    assert np.allclose(box_factors(u, lo, hi, ["uniform"])[:, 0], [0.75, 0.5, 1.0])
    for kind in ("uniform", "triangular", "histogram:1,3"):
        assert np.allclose(sampled_factor(u, lo[0], hi[0], kind, 20_000), box_factors(u, lo, hi, [kind])[:, 0], atol=0.02)
    assert np.allclose(golden_steps(2), [0.7548776662466927, 0.5698402909980532])
    p = region_points(lo[0], hi[0], 50)
    assert ((p >= 0) & (p <= 2)).all()


def test_answers_shrink_and_survive_monotone_maps(spark):
    rows = random_rows(np.random.default_rng(5), 80, 3, 2, 30)
    df = frame(spark, rows, 2)
    low, high = answer(quad.quad_pruned(df, SkylineConfig(threshold=0.1))), answer(quad.quad_pruned(df, SkylineConfig(threshold=0.4)))
    assert high.keys() <= low.keys()
    mapped = df.selectExpr("oid", "iid", "p", "pow(x0 + 40, 3) as x0", "x1 * 2 - 7 as x1")
    assert same(answer(quad.quad_pruned(mapped, SkylineConfig(threshold=0.1))), low)
    more = answer(exact.object_probability(df.unionByName(frame(spark, [(999, 0, 0.5, (-50.0, -50.0))], 2))))
    assert all(more[o] <= v + 1e-9 for o, v in brute(rows).items())


def test_edges(spark):
    none = frame(spark, [], 2)
    cfg = SkylineConfig()
    for how in ("quad_pruned", "pair_pruned", "exact"):
        assert answer(probabilistic_skyline(none, cfg, how)) == {}
    one = frame(spark, [(1, 1, 0.5, (2.0, 2.0))], 2)
    assert answer(quad.quad_pruned(one, cfg)) == {1: 0.5}
    equal = frame(spark, [(k, 1, 1.0, (1.0, 1.0)) for k in range(5)], 2)
    assert len(answer(quad.quad_pruned(equal, cfg))) == 5


def test_validation(spark):
    spec = UncertainSpec("o", "i", "p", (Dim("a"), Dim("b", "max")))
    make = lambda *rows: spark.createDataFrame(rows, "o long, i long, p double, a double, b int")
    assert bind(make((1, 1, 0.5, 3.0, 7), (2, 1, 1.0, 1.0, 9)), spec).orderBy("oid").collect()[0]["x1"] == 2.0
    for bad in ((1, 1, 1.5, 1.0, 1), (1, 1, 0.0, 1.0, 1), (1, 1, 0.5, float("nan"), 1), (1, 1, 0.5, None, 1)):
        with pytest.raises(ValueError):
            bind(make(bad), spec)
    with pytest.raises(ValueError):
        bind(make((1, 1, 0.7, 1.0, 1), (1, 2, 0.7, 2.0, 1)), spec)
    with pytest.raises(ValueError):
        bind_regions(spark.createDataFrame([(1, 2.0, 1.0)], "o long, lo double, hi double"), RegionSpec("o", ("lo",), ("hi",)))
    with pytest.raises(ValueError):
        affect.cand_affect(D.worked_example(spark), SkylineConfig())
    with pytest.raises(ValueError):
        pair.pair_plain(D.worked_example(spark), SkylineConfig(), most_objects=2)


def test_nesting_and_plan_shape(spark, sf):
    f = D.order_items(spark, sf, 2)
    assert unnest(nest(f), 2).exceptAll(f).isEmpty() and f.exceptAll(unnest(nest(f), 2)).isEmpty()
    text = quad.quad_pruned(D.settled(f), SkylineConfig(threshold=0.1))._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in text and "Cartesian" not in text and text.count("MapInArrow") == 2


def test_streams_equal_batches(spark, sf, tmp_path):
    from dimhorizon.streaming import windows

    events = spark.read.parquet(f"{sf}/events.parquet")
    events.repartition(2).write.parquet(str(tmp_path / "in"))
    for k, f in enumerate((windows.tumbling, windows.sliding)):
        q = f(spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))).writeStream.format("memory").queryName(f"w{k}").outputMode("complete").trigger(availableNow=True).start()
        q.awaitTermination(120)
        kept, want = ({tuple(r)[:4]: r["load"] for r in x.collect()} for x in (spark.table(f"w{k}"), f(events)))
        assert kept.keys() == want.keys() and all(abs(kept[r] - want[r]) < 1e-6 for r in kept)  # sums in another order
    flat = D.parts(spark, sf)
    flat.where("oid <= 100").write.parquet(str(tmp_path / "objects"))
    flat.where("oid > 100").write.mode("append").parquet(str(tmp_path / "objects"))
    cfg = SkylineConfig(threshold=0.3)
    q = spark.readStream.schema(flat.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "objects")).writeStream.foreachBatch(windows.maintain(str(tmp_path / "kept"), cfg)).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    last = max(int(p.name.split("=")[1]) for p in (tmp_path / "kept" / "answer").iterdir() if p.name.startswith("batch="))
    assert same(answer(spark.read.parquet(str(tmp_path / "kept" / "answer" / f"batch={last}"))), answer(quad.quad_pruned(flat, cfg)))


def test_workloads_run_whole_at_every_size(spark, monkeypatch):
    from dimhorizon import workloads

    many = lambda *a, **k: spark.range(20_001).withColumnRenamed("id", "oid")
    for name in ("synthetic", "order_items"):
        monkeypatch.setattr(workloads.D, name, many)
    monkeypatch.setattr(workloads.D, "settled", lambda df: df)
    monkeypatch.setattr(workloads, "measured", lambda name, data, df, cfg, how, bounds, setting="", counts=False, base=None: (name, data, how, setting, 0.0, 0, 0, 0, 0, 0, None, None))
    got = {(r["data"], r["method"]) for r in workloads.vary_objects(spark, "").collect()}
    assert got == {(k, m) for k in ("COR", "IND", "ANTI") for m in ("quad_pruned", "pair_pruned", "quad_plain", "pair_plain")}
    assert workloads.vary_objects(spark, "").count() == 36
    assert {r["data"] for r in workloads.filter_ablation(spark, "").where("setting = 'none'").collect()} == {"orders", "COR", "IND", "ANTI"}


def test_entry_imports_without_llm(tmp_path):
    """The entry point in a copy of the repository without the llm folders and the pipeline script."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    for name in ("dimhorizon", "__spark_entry__.py"):
        src, dst = root / name, tmp_path / name
        shutil.copytree(src, dst, ignore=shutil.ignore_patterns("llm", "__pycache__")) if src.is_dir() else shutil.copy(src, dst)
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert len(q) > 100 and q.keys() >= o.keys() and not any(k.startswith('op') for k in q), len(q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})


def test_dominance_join_by_cells(spark, monkeypatch):
    from dimhorizon.operators import joins

    rng = np.random.default_rng(21)
    u = [(i, float(a), float(b)) for i, (a, b) in enumerate(rng.integers(0, 12, (150, 2)))]
    v = [(i, float(a), float(b)) for i, (a, b) in enumerate(rng.integers(0, 12, (90, 2)))]
    want = {(i, j) for i, a, b in u for j, c, d in v if c <= a and d <= b and (c, d) != (a, b)}
    left, right = spark.createDataFrame(u, "i long, a double, b double"), spark.createDataFrame(v, "j long, c double, d double")
    for rows in (20_000, 0):
        monkeypatch.setattr(joins, "small", lambda df, n=rows: n > 0)
        met = joins.dominance_join(left, right, ["a", "b"], ["c", "d"])
        assert sorted((r["i"], r["j"]) for r in met.select("i", "j").collect()) == sorted(want)
        strict = joins.dominance_join(left, right, ["a", "b"], ["c", "d"], strict=True).count()
        assert strict == len({(i, j) for i, a, b in u for j, c, d in v if c < a and d < b})
        assert {r["i"] for r in joins.dominance_join(left, right, ["a", "b"], ["c", "d"], how="left_anti").collect()} == {i for i, _, _ in u} - {i for i, _ in want}
    assert "NestedLoop" not in met._jdf.queryExecution().executedPlan().toString()
    assert met.columns == ["i", "a", "b", "j", "c", "d"]


def test_exact_relations_by_cells(spark, monkeypatch):
    from dimhorizon.operators import joins

    rows = random_rows(np.random.default_rng(22), 60, 4, 3, 6)
    monkeypatch.setattr(joins, "small", lambda df, n=0: False)
    assert same(answer(exact.object_probability(frame(spark, rows, 3))), brute(rows))


def test_region_integral(spark):
    """Against closed forms, and against very many points."""
    one = np.array([0.0, 0.0]), np.array([1.0, 1.0])
    # a box of the same place dominates a point u of it with u0 u1: 1 - 1/4; of two such boxes E (1 - u0 u1)^2 = 1 - 2/4 + 1/9
    assert exact.integral(*one, one[0][None], one[1][None]) == pytest.approx(0.75, abs=1e-12)
    assert exact.integral(*one, np.zeros((2, 2)), np.ones((2, 2))) == pytest.approx(1 - 0.5 + 1 / 9, abs=1e-12)
    assert exact.integral(np.array([0.0]), np.array([1.0]), np.array([[-1.0]]), np.array([[0.5]])) == pytest.approx(0.5 * (1 - 5 / 6) + 0.0, abs=1e-12)
    assert exact.integral(*one, np.array([[-2.0, -2.0]]), np.array([[0.0, 0.0]])) == 0.0 and exact.integral(*one, np.array([[2.0, 0.0]]), np.array([[3.0, 1.0]])) == 1.0
    rng = np.random.default_rng(23)
    lo = rng.random((40, 2)) * 5
    hi = lo + 0.3 + rng.random((40, 2)) * 3
    for i in range(0, 40, 7):
        others = np.arange(40) != i
        u = region_points(lo[i], hi[i], 40_000)
        f = box_factors(u, lo[others], hi[others], ["uniform"] * 39).prod(1).mean()
        assert exact.integral(lo[i], hi[i], lo[others], hi[others]) == pytest.approx(f, abs=3e-4)
    boxes = spark.createDataFrame([(i, a.tolist(), b.tolist(), "uniform") for i, (a, b) in enumerate(zip(lo, hi))], "oid long, lo array<double>, hi array<double>, kind string")
    got = answer(exact.exact_region_probability(boxes.where("oid < 12"), boxes, 2))
    assert got.keys() == set(range(12)) and all(got[i] == pytest.approx(exact.integral(lo[i], hi[i], np.delete(lo, i, 0), np.delete(hi, i, 0)), abs=1e-12) for i in got)


def test_groups_stay_within_memory(spark):
    """With the memory of a task fixed, ten times the objects make more groups and blocks, not larger ones; answers stay right."""
    rng = np.random.default_rng(24)
    most = {}
    for n in (400, 4000):
        x = rng.random((n, 2)) * 100
        x[:, 1] = 100 - x[:, 0] + rng.random(n) * 4  # hardly anything dominates anything
        flat = spark.createDataFrame([(i, 1, 0.5, float(a), float(b)) for i, (a, b) in enumerate(x)], "oid long, iid long, p double, x0 double, x1 double")
        cfg = SkylineConfig(threshold=0.2, mem_bytes=200_000, sample_size=50, machines=2)
        stats = quad.group_stats(flat, cfg, [101.0, 105.0]).groupBy("grp").agg({"candidates": "max"}).collect()
        most[n] = max(r[1] for r in stats)
        tight = replace(cfg, max_leaves=4)  # too few leaves for the memory: groups are split at run time
        blocks = quad.messages(quad.make_plan(flat, tight, [101.0, 105.0]), tight)[1].blocks
        assert n == 400 or blocks.max() > 1
        if n == 400:
            assert same(answer(quad.quad_pruned(flat, cfg)), answer(exact.object_probability(flat).where("p_sky >= 0.2")))
        else:
            assert same(answer(quad.quad_pruned(flat, tight, [101.0, 105.0])), answer(quad.quad_pruned(flat, SkylineConfig(threshold=0.2), [101.0, 105.0])))
    assert most[4000] <= 1.3 * 0.8 * 200_000 / 1024, most


def test_sample_rule_binds_with_memory():
    cfg = SkylineConfig()
    assert cfg.sample_of(10**5, 3000) == 200  # two groups a machine fit easily: no rule needed
    assert replace(cfg, mem_bytes=1 << 20).sample_of(10**5, required_sample(10**5, 1024, 1 << 20)) == 5000
    assert replace(cfg, mem_bytes=4 << 20, machines=1).sample_of(10**5, required_sample(10**5, 1024, 4 << 20, 0.8, 0.01)) == 5000
    assert replace(cfg, mem_bytes=16 << 20, machines=1).sample_of(10**5, required_sample(10**5, 1024, 16 << 20)) == required_sample(10**5, 1024, 16 << 20)


def test_large_objects_are_left_out_of_the_sample(spark):
    rows = [(1, i, 1 / 64, 1.0 + i, 1.0) for i in range(60)] + [(o, 1, 0.5, float(o), 50.0 - o) for o in range(2, 40)]
    flat = spark.createDataFrame(rows, "oid long, iid long, p double, x0 double, x1 double")
    plan = quad.make_plan(flat, SkylineConfig(sample_instances=50), [100.0, 100.0])
    assert 1 not in plan.sample.oids and 1 not in plan.strong.oids and len(plan.sample.p) <= 50
    assert same(answer(quad.quad_pruned(flat, SkylineConfig(threshold=0.1, sample_instances=50), [100.0, 100.0])), answer(exact.object_probability(flat).where("p_sky >= 0.1")))


def test_grouping_against_the_best_partition():
    """Groups within capacity whose foreign instances are near the least of all partitions of a few leaves."""
    rng = np.random.default_rng(25)

    def partitions(items):
        if not items:
            yield []
            return
        for rest in partitions(items[1:]):
            for k in range(len(rest)):
                yield rest[:k] + [[items[0], *rest[k]]] + rest[k + 1 :]
            yield [[items[0]], *rest]

    def cost(groups, rel, inside):
        return sum(inside[rel[:, g].any(1)].sum() for g in groups)

    ratio = []
    for _ in range(12):
        corner = rng.integers(0, 3, (6, 2))
        rel = (corner[:, None] <= corner[None]).all(2)
        home, inside = rng.integers(1, 6, 6).astype(float), rng.integers(1, 9, 6).astype(float)
        best = min(cost(p, rel, inside) for p in partitions(list(range(6))) if all(home[g].sum() <= 9 for g in p))
        own = group_leaves(home, inside, rel, 9)
        ours = [np.flatnonzero(own == g).tolist() for g in set(own.tolist())]
        assert all(home[g].sum() <= 9 for g in ours)
        ratio.append(cost(ours, rel, inside) / best)
    assert max(ratio) < 2 and np.mean(ratio) < 1.3, ratio


def test_late_events_and_repeats(spark, tmp_path):
    from dimhorizon.streaming import windows

    stamp = lambda h, m=0: f"2024-01-0{1 + h // 24} {h % 24:02d}:{m:02d}:00"
    batches = [[(1, 7, stamp(1), 5.0), (2, 7, stamp(2), 6.0)], [(3, 7, stamp(60), 1.0)], [(5, 8, stamp(61), 2.0)], [(4, 7, stamp(3), 9.0), (3, 7, stamp(60), 1.0)], [(6, 8, stamp(90), 2.0)]]
    for k, rows in enumerate(batches):
        f = spark.createDataFrame(rows, "event_id long, user_id long, ts string, value double").selectExpr("event_id", "user_id", "cast(ts as timestamp) ts", "value")
        f.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        import time

        time.sleep(1.1)  # files are taken in the order of their times
    source = lambda: spark.readStream.schema(f.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))

    def ran(df, name):
        q = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination(180)
        return spark.table(name).collect()

    closed = {(r["user_id"], str(r["start"])): (r["events"], r["best"]) for r in ran(windows.tumbling(source(), "1 hour"), "late_windows")}
    assert closed[7, "2024-01-01 00:00:00"] == (2, 6.0)  # event 4 came after its day had closed
    kept = [r["event_id"] for r in ran(windows.once_each(source(), "1 hour"), "late_once")]
    assert sorted(kept) in ([1, 2, 3, 5, 6], [1, 2, 3, 4, 5, 6]) and kept.count(3) == 1


def test_running_skylines(spark, tmp_path):
    """The stream's last word on each key is the skyline of its points; idle keys are closed."""
    import time

    from dimhorizon.streaming import windows

    rng = np.random.default_rng(26)
    rows = [(int(k), f"2024-01-01 {h:02d}:{m:02d}:00", float(a), float(b)) for h in range(4) for m in range(0, 60, 5) for k, a, b in rng.integers(0, 20, (3, 3))]
    end = [(-1, "2024-01-03 00:00:00", 0.0, 0.0)]
    for part in (rows[:48], rows[48:], end, end):
        spark.createDataFrame(part, "key long, ts string, x0 double, x1 double").selectExpr("key", "cast(ts as timestamp) ts", "x0", "x1").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)
    schema = spark.read.parquet(str(tmp_path / "in")).schema
    s = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = windows.running_skylines(s, ["x0", "x1"]).writeStream.format("memory").queryName("running").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(180)
    want = {}
    for k, _, a, b in rows:
        want.setdefault(k, set()).add((a, b))
    want = {k: {u for u in v if not any(w[0] <= u[0] and w[1] <= u[1] and w != u for w in v)} for k, v in want.items()}
    got = spark.table("running").collect()
    closed = {r["key"]: {tuple(p) for p in r["points"]} for r in got if r["closed"]}
    assert {k: closed.get(k) for k in want} == want
    assert {k for k in want} <= {r["key"] for r in got if not r["closed"]}


def test_maintenance_is_incremental_and_replayable(spark, tmp_path):
    from dimhorizon.streaming import windows

    rng = np.random.default_rng(27)
    rows = random_rows(rng, 90, 4, 3, 12)
    cfg = SkylineConfig(threshold=0.2)
    step = windows.maintain(str(tmp_path), cfg)
    for n in (0, 1, 1, 2):  # batch 1 is replayed
        step(frame(spark, [r for r in rows if r[0] % 3 == n], 3), n)
        want = {o: p for o, p in brute([r for r in rows if r[0] % 3 <= n]).items() if p >= 0.2}
        assert same(answer(spark.read.parquet(str(tmp_path / "answer" / f"batch={n}"))), want)
    alive = spark.read.parquet(str(tmp_path / "alive" / "batch=2")).select("oid").distinct().count()
    assert alive < 45  # only the living are kept


def test_exact_relations_join_only_what_no_whole_object_dominates(spark, monkeypatch):
    """Values as by brute force, while the join meets a small part of the instances."""
    rng = np.random.default_rng(5)
    rows = random_rows(rng, 300, 3, 2, 60)
    met = []
    join = exact.dominance_join

    def noted(u, v, *args, **kw):
        if kw.get("how", "inner") == "inner":
            met.append(u.count())
        return join(u, v, *args, **kw)

    monkeypatch.setattr(exact, "dominance_join", noted)
    assert same(answer(exact.object_probability(frame(spark, rows, 2))), brute(rows))
    assert met[0] < len(rows) / 4
    x = rng.random((400, 2)) * 100
    boxes = spark.createDataFrame([(i, a.tolist(), (a + 3).tolist()) for i, a in enumerate(x)], "oid long, lo array<double>, hi array<double>")
    points = x[:, None] + 3 * ((0.5 + np.arange(1, 5)[:, None] * golden_steps(2)[None]) % 1.0)[None]
    f = 1 - np.clip((points[:, :, None] - x[None, None]) / 3, 0, 1).prod(-1)
    f[np.arange(400), :, np.arange(400)] = 1
    f[np.abs(f) < 1e-12] = 0
    assert same(answer(exact.mc_region_probability(boxes, 2, 4)), dict(enumerate(f.prod(2).mean(1).tolist())))
    assert met[1] < 400


def test_window_probability_joins_only_what_no_whole_object_dominates(spark, monkeypatch):
    from pyspark.sql import functions as F

    from dimhorizon.streaming import windows

    rows = random_rows(np.random.default_rng(6), 400, 3, 2, 60)
    kept = []
    settled = windows.settled
    monkeypatch.setattr(windows, "settled", lambda df: (kept.append(df.count()), settled(df))[1])
    got = answer(windows.window_probability(frame(spark, rows, 2).withColumn("start", F.col("oid") % 2)))
    assert same(got, brute([r for r in rows if r[0] % 2]) | brute([r for r in rows if not r[0] % 2]))
    assert kept[1] < kept[0]


def test_points_of_value_zero_leave_the_kernel(spark):
    """Without filters and threshold, too: the answer is the same, and most points meet few witnesses."""
    rows = random_rows(np.random.default_rng(7), 1500, 3, 2, 2000)
    df = frame(spark, rows, 2)
    plain = SkylineConfig(threshold=0.2, filters=frozenset(), early_stop=False, envelope=False, machines=1)
    want = {o: p for o, p in brute(rows).items() if p >= 0.2}
    assert same(answer(quad.quad_plain(df, plain)), want) and same(answer(pair.pair_plain(df, plain)), want)
    met = quad.group_stats(df, plain).agg({"comparisons": "sum"}).first()[0] + pair.pair_stats(df, plain).agg({"comparisons": "sum"}).first()[0]
    assert met < len(rows) ** 2 / 4


def test_rules_and_examples_come_from_the_tables(spark, sf):
    from dimhorizon import registry

    rows = {n: registry.QUERIES[n](spark, sf).collect() for n in ("leaf_relation_grid", "pair_count_rule", "sample_rule", "split_threshold_rule", "worked_example", "worked_example_worlds")}
    orders, items = D.table(spark, sf, "orders"), D.table(spark, sf, "lineitem")
    assert len(rows["leaf_relation_grid"]) > 16
    assert {r["customer"]: (r["machines"], r["parts"]) for r in rows["pair_count_rule"]} == {r[0]: (r[1], pair_count(r[1])) for r in orders.groupBy("o_custkey").count().collect()}
    sizes = {r[0]: (r[1], r[2]) for r in items.selectExpr("l_suppkey k", "l_orderkey o").groupBy("k").agg({"o": "count"}).join(items.selectExpr("l_suppkey k", "l_orderkey o").distinct().groupBy("k").count(), "k").selectExpr("k", "count", "`count(o)`").collect()}
    assert {r["supplier"]: r["sample"] for r in rows["sample_rule"]} == {k: required_sample(n, 1000, 1e6) for k, (n, _) in sizes.items()}
    assert {r["supplier"]: r["rho"] for r in rows["split_threshold_rule"]} == {k: split_threshold(0.5, 65536.0, 1024, n, 128, m / n) for k, (n, m) in sizes.items()}
    flat = [(r["oid"], r["iid"], r["p"], (r["x0"], r["x1"])) for r in D.order_kinds(spark, sf).collect()]
    want = brute(flat)
    for name in ("worked_example", "worked_example_worlds"):
        assert {r["oid"]: r["p_sky"] for r in rows[name]} == pytest.approx(want, abs=1e-6)


def test_sql_definition_and_median(spark, sf):
    from dimhorizon import registry

    got = answer(registry.QUERIES["obj_prob_by_sql"](spark, sf))
    assert got == pytest.approx(answer(exact.object_probability(D.vectors(spark, sf, 2))), abs=1e-6)
    assert spark.table("open_vectors").count() < len(got)
    p = sorted(r["p"] for r in D.order_items(spark, sf, 2).collect())
    median = registry.QUERIES["approx_object_counts"](spark, sf)
    assert "percentile" not in median._jdf.queryExecution().toString().lower()
    assert median.first()["median_p"] == p[(len(p) + 1) // 2 - 1] and median.first()["near"]


def test_equal_windows_stay_together(spark):
    """Users with the same values in other orders: none dominates another by the rounding of its mean."""
    from dimhorizon.streaming import windows

    values = [0.1, 0.2, 0.3, 77.7, 1e-3, 12.34, 5.55]
    rng = np.random.default_rng(8)
    rows = [(u, float(v)) for u in range(40) for v in rng.permutation(values)]
    events = spark.createDataFrame(rows, "user_id long, value double").selectExpr("user_id", "value", "timestamp'2024-01-01 05:00:00' AS ts")
    got = windows.tumbling(events).selectExpr("*", "-best AS worst")
    assert windows.window_skyline(got, ["worst", "load"]).count() == 40


def test_equal_points_are_joined_once(spark, sf, monkeypatch):
    from dimhorizon import surface

    p = D.parts(spark, sf)
    twice = p.unionByName(p.withColumn("oid", p.oid + 1_000_000))
    monkeypatch.setattr(D, "parts", lambda s, d: twice)
    join, met = surface.dominance_join, []
    monkeypatch.setattr(surface, "dominance_join", lambda u, v, *a, **k: (met.append(u.count()), join(u, v, *a, **k))[1])
    got = {r["oid"]: r["dominators"] for r in surface.surface()["dominance_pairs_count"][0](spark, sf).collect()}
    x = np.array([(r["x0"], r["x1"]) for r in twice.collect()])
    n = ((x[None] <= x[:, None]).all(2) & (x[None] < x[:, None]).any(2)).sum(1)
    assert got == {r["oid"]: k for r, k in zip(twice.collect(), n.tolist()) if k}
    assert met[0] <= len(x) / 2


def test_windows_without_whole_objects_need_no_pairs(spark, monkeypatch):
    """where no object has full mass nothing leaves beforehand, and the values come by sums over the plane."""
    from pyspark.sql import functions as F

    from dimhorizon.streaming import windows

    rows = [r for r in random_rows(np.random.default_rng(7), 400, 4, 2, 9) if r[0] % 2 == 0]
    monkeypatch.setattr(windows, "dominates", lambda b, a, real=windows.dominates: real(b, a) & (F.raise_error(F.lit("pairs")).isNull() if b[0]._jc.toString().startswith("v_") else F.lit(True)))
    assert same(answer(windows.window_probability(frame(spark, rows, 2).withColumn("start", F.col("oid") % 4))), brute([r for r in rows if r[0] % 4]) | brute([r for r in rows if not r[0] % 4]))


def test_exact_relations_over_the_plane(spark, monkeypatch):
    """many open instances in two dimensions come without a join of pairs, ties and repeated points as by brute force, and no side of theirs is broadcast."""
    rows = random_rows(np.random.default_rng(8), 300, 4, 2, 6)
    rows = [r for r in rows if r[0] % 2 == 0] + [r for r in rows if r[0] == 1]
    join = exact.dominance_join
    monkeypatch.setattr(exact, "small", lambda df: False)
    monkeypatch.setattr(exact, "dominance_join", lambda *a, how="inner", **kw: join(*a, how=how, **kw) if how != "inner" else pytest.fail("pairs"))
    got = exact.object_probability(frame(spark, rows, 2))
    assert same(answer(got), brute(rows))
    assert "Broadcast" not in got._jdf.queryExecution().executedPlan().toString()
    one = exact.instance_probability(frame(spark, rows, 2)).groupBy("oid").sum("p_sky_inst").toDF("oid", "p_sky")
    assert same(answer(one), brute(rows))
    monkeypatch.setattr(exact, "PLANE_POINTS", 10)
    monkeypatch.setattr(exact, "dominance_join", join)
    assert same(answer(exact.object_probability(frame(spark, rows, 2))), brute(rows))  # too many for a task: by pairs, with the same values


def test_points_beyond_whole_objects_are_not_sent(spark):
    """without any filter, few of the points that are zero reach the exchange, of instances and of boxes, and the answers are as before."""
    rows = random_rows(np.random.default_rng(9), 1500, 3, 2, 2000)
    df = frame(spark, rows, 2)
    plain = SkylineConfig(threshold=0.05, filters=frozenset(), early_stop=False, envelope=False, machines=2)
    want = {o: p for o, p in brute(rows).items() if p >= 0.05}
    assert same(answer(quad.quad_plain(df, plain)), want) and same(answer(pair.pair_plain(df, plain)), want)
    assert sum(r["instances"] for r in quad.transmitted(df, plain).collect()) < len(rows) / 2
    x = np.random.default_rng(10).random((600, 2)) * 100
    boxes = spark.createDataFrame([(i, a.tolist(), (a + 8).tolist(), "uniform") for i, a in enumerate(x)], "oid long, lo array<double>, hi array<double>, kind string")
    want = {o: p for o, p in answer(exact.mc_region_probability(boxes, 2, 16)).items() if p >= 0.05}
    for how in ("quad_plain", "pair_plain", "quad_pruned", "pair_pruned"):
        assert same(answer(probabilistic_skyline(boxes, replace(plain, filters=plain.filters if "plain" in how else SkylineConfig().filters), how, [110.0, 110.0])), want)
    assert quad.group_stats(boxes, plain, [110.0, 110.0]).agg({"candidate_instances": "sum"}).first()[0] < 600 * 16 / 2


def test_points_below_rounding_leave_the_kernel(spark):
    """an object lives by one of its instances; its others, behind hundreds of objects without full mass, are dropped, with the same answer by the sums over the plane."""
    from dimhorizon.operators.plane import plane_factors

    rng = np.random.default_rng(11)
    n = 1200
    near = np.stack([np.arange(n), n - np.arange(n)], axis=1) * 1.0
    xy = np.stack([near, 5000 + 1000 * rng.random((n, 2)), 5000 + 1000 * rng.random((n, 2))], axis=1).reshape(-1, 2)
    oid, p = np.repeat(np.arange(n), 3), np.full(3 * n, 0.3)
    df = frame(spark, [(int(o), k % 3, 0.3, tuple(x)) for k, (o, x) in enumerate(zip(oid, xy.tolist()))], 2)
    cfg = SkylineConfig(threshold=0.1, filters=frozenset(), machines=1)
    want = dict(enumerate(np.bincount(oid, p * plane_factors(oid, p, xy)).tolist()))
    assert same(answer(quad.quad_pruned(df, cfg)), want)
    assert quad.group_stats(df, cfg).agg({"comparisons": "sum"}).first()[0] < (3 * n) ** 2 / 5


def test_overlaps_are_counted_without_pairs():
    """as by brute force, with touching and equal sides, while no more pairs are looked at than leaves hold."""
    from dimhorizon.operators.plane import later_overlaps

    rng = np.random.default_rng(12)
    oid, lo = rng.permutation(700), rng.integers(0, 40, (700, 2)) * 1.0
    hi = lo + rng.integers(1, 9, (700, 2))
    met = (lo[:, None] < hi[None]).all(-1) & (lo[None] < hi[:, None]).all(-1) & (oid[:, None] < oid[None])
    for leaf in (1, 16, 1000):
        assert (later_overlaps(oid, lo, hi, leaf) == met.sum(1)).all()


def test_function_sees_equal_points_once(spark, monkeypatch):
    """counts as by brute force, while the join before the function meets each of the repeated points once."""
    import pandas as pd

    from dimhorizon import surface
    from dimhorizon.functions import registered

    a, b = np.random.default_rng(13).integers(0, 3, (2, 50, 3))
    assert registered._dominates(pd.Series(list(a)), pd.Series(list(b))).tolist() == ((a <= b).all(1) & (a < b).any(1)).tolist()
    x = np.tile(np.random.default_rng(14).random((30, 4)), (4, 1))
    df, met, join = frame(spark, [(i, 1, 0.5, tuple(p)) for i, p in enumerate(x.tolist())], 4), [], surface.dominance_join
    monkeypatch.setattr(surface.D, "vectors", lambda s, d: df)
    monkeypatch.setattr(surface, "dominance_join", lambda u, *rest, **kw: (met.append(u.count()), join(u, *rest, **kw))[1])
    got = {r["oid"]: r["dominators"] for r in surface.surface()["udf_dominance"][0](spark, "").collect()}
    n = ((x[None] <= x[:, None]).all(-1) & (x[None] < x[:, None]).any(-1)).sum(1)
    assert got == {i: int(k) for i, k in enumerate(n) if k} and met == [30]


def test_boxes_beyond_a_corner_stay_out_of_python(spark):
    rows = [(i, [10.0 * i, 10.0 * i], [10.0 * i + 15, 10.0 * i + 15], "uniform") for i in range(60)]
    boxes = spark.createDataFrame(rows, "oid long, lo array<double>, hi array<double>, kind string")
    cfg = SkylineConfig(threshold=0.2)
    for how in ("quad_plain", "pair_plain"):
        assert same(answer(probabilistic_skyline(boxes, cfg, how, [700.0] * 2)), answer(probabilistic_skyline(boxes, replace(cfg, corners=0), how, [700.0] * 2)))
    plan = quad.make_plan(boxes, cfg, [700.0] * 2)
    assert plan.frame.count() == 60 and plan.near.count() == 2  # the others begin beyond the end of the first
    batch = boxes.orderBy("oid").toArrow().to_batches()[0]
    assert quad.Screen(plan, cfg).within(batch).column("oid").to_pylist() == [0, 1]


def test_objects_beyond_a_corner_send_nothing(spark):
    rows = random_rows(np.random.default_rng(31), 300, 3, 3, 40)
    df, cfg = frame(spark, rows, 3), SkylineConfig(threshold=0.05)
    plan, all_ = (quad.make_plan(df, replace(cfg, corners=k), [41.0] * 3) for k in (4096, 0))
    assert plan.near.count() < plan.frame.count() == all_.near.count()
    sent = lambda p: sorted(map(str, quad.messages(p, cfg)[0].collect()))
    whole = quad.make_plan(df, cfg, [41.0] * 3)
    whole.near = whole.frame
    assert sent(plan) == sent(whole)
    expected = {o: v for o, v in brute(rows).items() if v >= 0.05}
    nested = quad.gathered(df, [41.0] * 3)  # stored once for several runs
    for how in ("quad_pruned", "pair_plain"):
        assert same(answer(probabilistic_skyline(nested, cfg, how, [41.0] * 3)), expected)


def test_sizes_nest_each_dataset_once(spark, sf, monkeypatch):
    from dimhorizon import workloads

    given = []
    monkeypatch.setattr(workloads, "measured", lambda name, data, df, *rest: (given.append(df), (name, data, *[None] * 10))[1])
    workloads.choose_sizes(spark, sf)
    assert len(given) == 50 and len({id(df) for df in given}) == 2 and all("x" in df.columns for df in given)


def test_two_phase_products_meet_few_and_keep_what_counts(monkeypatch):
    rng, met = np.random.default_rng(32), []

    class Counted(affect.Group):
        def meet(self, rows):
            super().meet(rows)
            met.append(self.comparisons)

    monkeypatch.setattr(affect, "Group", Counted)
    x = np.round(rng.random((4000, 3)), 2)
    x[0, 1] = np.nan  # dominates nothing and is dominated by nothing
    p, oid = rng.integers(1, 65, 4000) / 64, np.arange(4000)
    f = affect._product(x, oid, p, x, p, oid, 0.3)
    dominated = (x[None] <= x[:, None]).all(-1) & (x[None] < x[:, None]).any(-1)
    real = np.where(dominated, 1 - p[None], 1.0).prod(1)
    keep = p * real >= 0.3
    assert keep.any() and np.allclose(f[keep], real[keep]) and (p * f < 0.3)[~keep].all()
    assert met[0] < 4000 * 4000 / 8


def test_plain_kernel_drops_points_too_small_for_the_answer():
    from dimhorizon.operators import kernel

    def ran(least):
        g = kernel.Group((0, 1), 2, None, 128, least)
        rows = lambda oid, p, x: kernel.Rows(oid, np.full(len(oid), -1), np.ones(len(oid), int), oid, p, x, None, [])
        g.add(rows(np.arange(2), np.ones(2), np.array([[9.0, 9.0], [0.0, 5.0]])))
        g.seal()
        n = 5000
        g.meet(rows(np.arange(2, n + 2), np.full(n, 0.5), np.c_[np.linspace(0.1, 1, n), np.linspace(0.1, 1, n)]))
        return g

    some, all_ = ran(0.3), ran(None)
    assert some.run[1] == all_.run[1] == 1.0 and max(some.run[0], all_.run[0]) < 0.3 * 2.0**-60
    assert some.comparisons < all_.comparisons


def test_region_probability_makes_its_boxes_once(spark, monkeypatch):
    rng = np.random.default_rng(7)
    lo = 1 + 99 * rng.random((400, 2))
    hi = lo + 1 + 9 * rng.random((400, 2))
    read = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            read.add(b.num_rows)
            yield b

    rows = [(i, a.tolist(), b.tolist(), "uniform") for i, (a, b) in enumerate(zip(lo, hi))]
    kind = "oid long, lo array<double>, hi array<double>, kind string"
    boxes = spark.createDataFrame(rows, kind).mapInArrow(counted, kind)
    pointed = []
    real = exact.region_points_frame
    monkeypatch.setattr(exact, "region_points_frame", lambda b, *a: pointed.append({r["oid"] for r in b.select("oid").collect()}) or real(b, *a))
    got = answer(exact.mc_region_probability(boxes, 2, 4))
    u = np.stack([region_points(a, b, 4) for a, b in zip(lo, hi)])
    f = box_factors(u.reshape(-1, 2), lo, hi, ["uniform"] * 400).reshape(400, 4, 400)
    f[np.arange(400), :, np.arange(400)] = 1.0
    assert same(got, dict(enumerate(f.prod(2).mean(1).tolist()))) and any(got.values())
    beyond = (hi[None] < lo[:, None]).all(-1).any(1)
    assert pointed == [set(np.flatnonzero(~beyond).tolist())] and beyond.mean() > 0.5
    assert read.value == 400
    assert exact.mc_region_probability(boxes.where("oid < 0"), 2, 4).isEmpty()
    monkeypatch.undo()
    monkeypatch.setattr(exact, "SMALL", 0)  # the way of many corners
    assert same(answer(exact.mc_region_probability(boxes, 2, 4)), got)
    monkeypatch.undo()
    monkeypatch.setattr(exact, "undominated", None)  # not needed for a few
    assert same(answer(exact.mc_region_probability(boxes, 2, 4)), got)
    blank = spark.createDataFrame([(1, [1.0, None], [2.0, 3.0]), (2, [5.0, 5.0], [6.0, 6.0]), (3, [1.0, 1.0], [2.0, 2.0])], "oid long, lo array<double>, hi array<double>")
    assert answer(exact.mc_region_probability(blank, 2, 4)) == {1: 1.0, 2: 0.0, 3: 1.0}


def test_point_errors_are_told_by_what_can_matter(spark, sf, monkeypatch):
    from dimhorizon import workloads

    cfg = SkylineConfig(threshold=0.05, points=4)
    every = D.settled(D.order_boxes(spark, sf))
    before, seen = answer(probabilistic_skyline(every, cfg, "quad_pruned")), []

    def noted(boxes, cfg, how):
        got = probabilistic_skyline(boxes, cfg, how)
        seen.append((boxes.count(), answer(got) if (cfg.points, cfg.rule) == (4, "lowdisc") else None))
        return got

    monkeypatch.setattr(workloads, "probabilistic_skyline", noted)
    rows = {(r["rule"], r["points"]): r for r in workloads.point_count_error(spark, sf).collect()}
    few = answer(probabilistic_skyline(every, SkylineConfig(threshold=0.2, points=64), "quad_pruned"))
    best = {o: v for o, v in answer(exact.exact_region_probability(every.where(every.oid.isin(list(few))), every, 2)).items() if v is not None}
    gaps = [before[o] - v for o, v in best.items() if o in before]
    assert len(rows) == 8 and rows["lowdisc", 4]["objects"] == len(gaps) > 0
    assert abs(rows["lowdisc", 4]["bias"] - np.mean(gaps)) < 1e-9
    assert all(abs(seen[1][1][o] - before[o]) < 1e-9 for o in best if o in before)
    assert len(seen) == 9 and all(n < every.count() / 2 for n, _ in seen)
    assert all(n <= 150 * len(best) + len(best) for n, _ in seen[1:])


def test_region_integral_with_many_others(spark):
    """Over 150 boxes before one: equal ones, whose integral is a harmonic number, and many that hardly reach in."""
    for n in (59, 160):
        boxes = spark.createDataFrame([(i, [0.0, 0.0], [1.0, 1.0]) for i in range(n + 1)], "oid long, lo array<double>, hi array<double>")
        got = answer(exact.exact_region_probability(boxes.where("oid = 7"), boxes, 2))
        assert got == {7: pytest.approx(sum(1 / k for k in range(1, n + 2)) / (n + 1), abs=1e-12)}
    assert exact.integral(np.zeros(1), np.ones(1), np.zeros((400, 1)), np.ones((400, 1))) == pytest.approx(1 / 401, abs=1e-12)
    lo = np.random.default_rng(31).random((170, 2)) * 0.3 + 0.7
    u = region_points(np.zeros(2), np.ones(2), 40_000)
    f = box_factors(u, lo, lo + 0.5, ["uniform"] * 170).prod(1).mean()
    assert exact.integral(np.zeros(2), np.ones(2), lo, lo + 0.5) == pytest.approx(f, abs=3e-4)


def test_points_behind_much_mass_stay_away(spark, monkeypatch):
    """The grid of masses: no answer changes, and what much lies before is not sent, though no object is whole and the sample knows none of it; ties and places on the grid's lines are among the points."""
    monkeypatch.setattr(quad, "GRID_OBJECTS", 0)
    rng = np.random.default_rng(33)
    rows = [(o, i, 0.375, tuple(float(x) for x in rng.integers(0, 40, 2))) for o in range(300) for i in range(2)]
    df, want = quad.gathered(frame(spark, rows, 2), [41.0, 41.0]), brute(rows)
    cfg = SkylineConfig(threshold=0.01, sample_size=20, top_k=2, machines=2)
    for how in ("quad_pruned", "quad_plain", "pair_pruned", "pair_plain"):
        assert same(answer(probabilistic_skyline(df, cfg, how, [41.0, 41.0])), {o: v for o, v in want.items() if v >= 0.01}), how
    plan = quad.make_plan(df, cfg, [41.0, 41.0])
    x, p = np.array([r[3] for r in rows]), np.array([r[2] for r in rows])
    real = [p[(x <= u).all(1) & (x != u).any(1)].sum() for u in x]
    assert (plan.grid.before(x) <= np.array(real)).all() and plan.grid.before(x).max() > 100
    plain = replace(cfg, filters=frozenset(), envelope=False)
    sent = quad.messages(quad.make_plan(df, plain, [41.0, 41.0]), plain)[0].where("slice = 0 and cls = 0").selectExpr("sum(size(p)) as n").first()["n"]
    assert 0 < sent < 0.7 * len(rows)
    assert {o for o, v in want.items() if v >= 0.01} <= {r["oid"] for r in quad.messages(plan, cfg)[0].where("cls = 0").select("oid").collect()}


def test_pair_method_sends_only_what_may_matter(spark, monkeypatch):
    """Points behind much mass, and those that lie before no candidate, are not sent to the pairs."""
    monkeypatch.setattr(quad, "GRID_OBJECTS", 0)
    monkeypatch.setattr(pair, "exchange", lambda messages, parts, slots=None: messages)
    rng = np.random.default_rng(34)
    rows = [(o, 0, 0.75, (float(a), float(b))) for o, (a, b) in enumerate(rng.integers(0, 40, (400, 2)))]
    df, cfg = quad.gathered(frame(spark, rows, 2), [41.0, 41.0]), SkylineConfig(threshold=0.3, sample_size=20, top_k=2, machines=1)
    sent = {r["oid"] for r in pair._dealt(df, cfg, [41.0, 41.0])[0].select("oid").collect()}
    assert {o for o, v in brute(rows).items() if v >= 0.3} <= sent and len(sent) < 100
