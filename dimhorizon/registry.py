"""Every registered query of the skyline engine and, where SQL can say it, its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import surface, workloads
from .config import SkylineConfig
from .dispatch import probabilistic_skyline
from .functions.dominance import dominating_power
from .operators import affect, exact, filters, pair, quad
from .plans.grouping import pair_count, required_sample, split_threshold
from .plans.tree import build_space_tree, leaf_pmin
from .sources import datasets as D
from .sql import dom, instance_sql, members_sql, power_sql, regions_sql, sky_sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def rounded(df: DataFrame) -> DataFrame:
    return df.select("oid", F.round("p_sky", 6).alias("p_sky"))


def method(name: str, how: str, make: Query, cfg: SkylineConfig, bounds: list[float] | None, sql: str | None) -> None:
    once = how.startswith(("quad", "pair")) and "region" not in name  # these write the objects once themselves
    add(name, lambda s, d: rounded(probabilistic_skyline(make(s, d) if once else D.settled(make(s, d)), cfg, how, bounds)), sql)


# ---- definitions
CERTAIN = f"SELECT oid, x0, x1 FROM ({D.PARTS_SQL}) u WHERE NOT EXISTS (SELECT 1 FROM ({D.PARTS_SQL}) v WHERE {dom('v', 'u', 2)})"
add("sky_certain_part", lambda s, d: exact.certain_skyline(D.parts(s, d).select("oid", "x0", "x1"), ["x0", "x1"]), CERTAIN)
for _name, _make, _sql, _d in (("parts", D.parts, D.PARTS_SQL, 2), ("vectors_d4", D.vectors, D.vectors_sql(4), 4), ("readings", D.readings, D.READINGS_SQL, 2)):
    add(f"inst_prob_{_name}", lambda s, d, m=_make: exact.instance_probability(m(s, d)).select("oid", "iid", F.round("p_sky_inst", 6).alias("p_sky_inst")), f"WITH inst AS MATERIALIZED ({_sql}) SELECT oid, iid, round(p_sky_inst, 6) AS p_sky_inst FROM ({instance_sql('inst', _d)})")
    add(f"obj_prob_{_name}", lambda s, d, m=_make: rounded(exact.object_probability(m(s, d))), f"WITH inst AS MATERIALIZED ({_sql}) SELECT oid, round(sum(p_sky_inst), 6) AS p_sky FROM ({instance_sql('inst', _d)}) GROUP BY oid")
add("worked_example", lambda s, d: rounded(exact.object_probability(D.order_kinds(s, d))), f"WITH inst AS MATERIALIZED ({D.KINDS_SQL}) SELECT oid, round(sum(p_sky_inst), 6) AS p_sky FROM ({instance_sql('inst', 2)}) GROUP BY oid")
add("worked_example_worlds", lambda s, d: rounded(exact.worlds_probability(D.order_kinds(s, d))), SQL["worked_example"])
add("worked_example_members", lambda s, d: rounded(quad.quad_pruned(D.worked_example(s), SkylineConfig(threshold=0.5, sample_size=2, split_threshold=1, machines=2), [100.0, 100.0])), members_sql(D.WORKED_SQL, 2, 0.5, [100.0, 100.0]))

# ---- methods
ORDERS = members_sql(D.order_items_sql(3), 3, 0.1, D.ORDER_BOUNDS[:3])
T1 = SkylineConfig(threshold=0.1)
for _how in ("quad_plain", "quad_pruned", "pair_plain", "pair_pruned"):
    method(f"{_how}_orders", _how, lambda s, d: D.order_items(s, d, 3), T1, D.ORDER_BOUNDS[:3], ORDERS)
method("quad_pruned_orders_d2", "quad_pruned", lambda s, d: D.order_items(s, d, 2), SkylineConfig(threshold=0.3), D.ORDER_BOUNDS[:2], members_sql(D.order_items_sql(2), 2, 0.3, D.ORDER_BOUNDS[:2]))
method("quad_pruned_orders_d4", "quad_pruned", lambda s, d: D.order_items(s, d, 4), SkylineConfig(threshold=0.3), D.ORDER_BOUNDS, members_sql(D.order_items_sql(4), 4, 0.3, D.ORDER_BOUNDS))
method("quad_running_orders", "quad_pruned", lambda s, d: D.order_items(s, d, 3), SkylineConfig(threshold=0.1, filters=frozenset({"zero", "bound", "running"})), D.ORDER_BOUNDS[:3], ORDERS)
method("quad_own_share_orders", "quad_pruned", lambda s, d: D.order_items(s, d, 3), SkylineConfig(threshold=0.1, own_share="paper"), D.ORDER_BOUNDS[:3], ORDERS)
method("quad_join_engine_parts", "quad_pruned", D.parts, SkylineConfig(threshold=0.3, engine="sql"), [1001.0, 51.0], members_sql(D.PARTS_SQL, 2, 0.3, [1001.0, 51.0]))
method("auto_readings", "auto", D.readings, T1, [1001.0, 86401.0], members_sql(D.READINGS_SQL, 2, 0.1, [1001.0, 86401.0]))
method("quad_pruned_part_items", "quad_pruned", D.part_items, SkylineConfig(threshold=0.01), [110000.0, 51.0, 1.0], members_sql(D.PART_ITEMS_SQL, 3, 0.01, [110000.0, 51.0, 1.0]))
method("quad_pruned_readings", "quad_pruned", D.readings, T1, [1001.0, 86401.0], SQL["auto_readings"])
for _n in (2, 4, 6, 8):
    method(f"quad_pruned_vectors_d{_n}", "quad_pruned", lambda s, d, n=_n: D.vectors(s, d, n), SkylineConfig(threshold=0.3, max_depth=4), [2.0] * _n, members_sql(D.vectors_sql(_n), _n, 0.3, [2.0] * _n))
method("cand_affect_vectors", "cand_affect", D.vectors, SkylineConfig(threshold=0.3), None, SQL["quad_pruned_vectors_d4"])
method("cand_affect_parts", "cand_affect", D.parts, SkylineConfig(threshold=0.3), None, SQL["quad_join_engine_parts"])
for _kind in ("COR", "IND", "ANTI"):
    method(f"quad_pruned_{_kind.lower()}", "quad_pruned", lambda s, d, k=_kind: D.synthetic(s, d, k), SkylineConfig(threshold=0.3), [10200.0] * 4, members_sql(D.synthetic_sql(_kind), 4, 0.3, [10200.0] * 4, 1000 if _kind == "ANTI" else 300))
    method(f"pair_pruned_{_kind.lower()}", "pair_pruned", lambda s, d, k=_kind: D.synthetic(s, d, k), SkylineConfig(threshold=0.3), [10200.0] * 4, SQL[f"quad_pruned_{_kind.lower()}"])

# ---- regions
BOXES = regions_sql(D.ORDER_BOXES_SQL, 0.2, 10100.0)
for _how in ("quad_pruned", "quad_plain", "pair_pruned", "pair_plain"):
    method(f"{_how}_region", _how, D.order_boxes, SkylineConfig(threshold=0.2), [10100.0] * 2, BOXES)
for _kind in ("COR", "ANTI"):
    method(f"quad_pruned_region_{_kind.lower()}", "quad_pruned", lambda s, d, k=_kind: D.key_boxes(s, d, k), SkylineConfig(threshold=0.3), [10200.0] * 2, regions_sql(f"SELECT oid, min(x0) AS a0, min(x1) AS a1, max(x0) + 20 AS b0, max(x1) + 20 AS b1 FROM ({D.synthetic_sql(_kind, 2)}) GROUP BY oid", 0.3, 10200.0))
method("quad_pruned_region_triangular", "quad_pruned", lambda s, d: D.order_boxes(s, d).withColumn("kind", F.lit("triangular")), SkylineConfig(threshold=0.2), [10100.0] * 2, regions_sql(D.ORDER_BOXES_SQL, 0.2, 10100.0, kind="triangular"))
method("quad_pruned_region_random_points", "quad_pruned", D.order_boxes, SkylineConfig(threshold=0.2, rule="random", points=64), [10100.0] * 2, None)
add("region_power", lambda s, d: quad.dominating_set_region(D.order_boxes(s, d), [10100.0, 10100.0], 50).select("oid", F.round("power", 2).alias("power")), f"SELECT oid, round((10100e0 - (a0 + b0) / 2) * (10100e0 - (a1 + b1) / 2), 2) AS power FROM ({D.ORDER_BOXES_SQL}) ORDER BY (10100e0 - (a0 + b0) / 2) * (10100e0 - (a1 + b1) / 2) DESC, oid LIMIT 50")

# ---- filters
PICK = "(oid * 7919) % 10007"


def _sample(flat: DataFrame, n: int = 50) -> DataFrame:
    """Whole objects by an arithmetic hash, so that SQL draws the same."""
    return flat.join(F.broadcast(flat.select("oid").distinct().orderBy(F.expr(PICK), "oid").limit(n)), "oid")


def _corner(d: int, bounds: list[float], cells: int = 4) -> list:
    return [F.floor(F.col(f"x{k}") / (b / cells)) * (b / cells) for k, b in enumerate(bounds[:d])]


ITEMS = f"WITH inst AS MATERIALIZED ({D.order_items_sql(2)}), s AS MATERIALIZED (SELECT * FROM inst WHERE oid IN (SELECT oid FROM (SELECT DISTINCT oid FROM inst) ORDER BY {PICK}, oid LIMIT 50))"
_FACTOR = "CASE WHEN abs(m) < 1e-12 THEN 0e0 ELSE m END"
add(
    "bound_subset",
    lambda s, d: (lambda f: filters.subset_bound(f, _sample(f)).select("oid", F.round("bound", 6).alias("bound")))(D.settled(D.order_items(s, d, 2))),
    f"{ITEMS} SELECT i.oid, round(sum(i.p * coalesce(f, 1e0)), 6) AS bound FROM inst i LEFT JOIN (SELECT oid, iid, product({_FACTOR}) AS f FROM (SELECT u.oid, u.iid, v.oid AS w, 1 - sum(v.p) AS m FROM inst u JOIN s v ON u.oid <> v.oid AND {dom('v', 'u', 2)} GROUP BY u.oid, u.iid, v.oid) GROUP BY oid, iid) g ON i.oid = g.oid AND i.iid = g.iid GROUP BY i.oid",
)
CORNER = f"""{ITEMS}, c AS (SELECT oid, iid, p, floor(x0 / 2500e0) * 2500e0 AS x0, floor(x1 / 2500e0) * 2500e0 AS x1 FROM inst),
b AS (SELECT c.oid, c.iid, c.p, coalesce(g.a, 1e0) AS corner_product, coalesce(g.f, 1e0) AS beta FROM c LEFT JOIN (
  SELECT oid, iid, product({_FACTOR}) AS a, product(CASE WHEN w = oid THEN 1e0 ELSE {_FACTOR} END) AS f FROM (SELECT u.oid, u.iid, v.oid AS w, 1 - sum(v.p) AS m FROM c u JOIN s v ON {dom('v', 'u', 2)} GROUP BY u.oid, u.iid, v.oid) GROUP BY oid, iid) g ON c.oid = g.oid AND c.iid = g.iid)"""


def _corners(s, d):
    f = D.settled(D.order_items(s, d, 2))
    return filters.corner_bound(f, _sample(f), _corner(2, D.ORDER_BOUNDS))


add("bound_corner", lambda s, d: _corners(s, d).select("oid", "iid", F.round("corner_product", 6).alias("corner_product"), F.round("beta", 6).alias("beta"), F.round("up", 6).alias("up")), f"{CORNER} SELECT oid, iid, round(corner_product, 6) AS corner_product, round(beta, 6) AS beta, round(p * beta, 6) AS up FROM b")
add("filter_upper_bound", lambda s, d: filters.filter_upper_bound(_corners(s, d), 0.3).select("oid", F.round("bound", 6).alias("bound")), f"{CORNER} SELECT oid, round(sum(p * beta), 6) AS bound FROM b GROUP BY oid HAVING sum(p * beta) >= 0.3e0 - 1e-12")
add("filter_zero", lambda s, d: filters.filter_zero(_corners(s, d)).select("oid", "iid"), f"{CORNER} SELECT oid, iid FROM b WHERE abs(corner_product) >= 1e-12")
TOP = f"WITH inst AS MATERIALIZED ({D.order_items_sql(3)}), f AS MATERIALIZED (SELECT oid, power FROM ({power_sql('inst', D.ORDER_BOUNDS[:3])}) ORDER BY power DESC, oid LIMIT 50)"
add("top_power_objects", lambda s, d: quad.dominating_set(D.order_items(s, d, 3), D.ORDER_BOUNDS[:3], 50).select("oid", F.round(F.col("power") / 1e9, 6).alias("power")), f"{TOP} SELECT oid, round(power / 1e9, 6) AS power FROM f")


def _power_flags(s, d):
    f = D.settled(D.order_items(s, d, 3))
    top = f.join(F.broadcast(quad.dominating_set(f, D.ORDER_BOUNDS[:3], 50).select("oid")), "oid")
    return filters.filter_power(f, top, 0.1).select("oid", F.round("bound", 6).alias("bound"), "cand")


add("filter_power_flags", _power_flags, f"{TOP}, v AS MATERIALIZED (SELECT inst.* FROM inst JOIN f USING (oid)) SELECT i.oid, round(sum(i.p * coalesce(g.f, 1e0)), 6) AS bound, sum(i.p * coalesce(g.f, 1e0)) >= 0.1e0 - 1e-12 AS cand FROM inst i LEFT JOIN (SELECT oid, iid, product({_FACTOR}) AS f FROM (SELECT u.oid, u.iid, v.oid AS w, 1 - sum(v.p) AS m FROM inst u JOIN v ON u.oid <> v.oid AND {dom('v', 'u', 3)} GROUP BY u.oid, u.iid, v.oid) GROUP BY oid, iid) g ON i.oid = g.oid AND i.iid = g.iid GROUP BY i.oid")
SINGLE = f"WITH inst AS MATERIALIZED ({D.PARTS_SQL}), s AS MATERIALIZED (SELECT * FROM inst ORDER BY {PICK}, oid LIMIT 50), b AS (SELECT i.oid, i.p, coalesce(g.f, 1e0) AS beta FROM inst i LEFT JOIN (SELECT u.oid, product(CASE WHEN abs(1 - v.p) < 1e-12 THEN 0e0 ELSE 1 - v.p END) AS f FROM inst u JOIN s v ON u.oid <> v.oid AND {dom('v', 'u', 2)} GROUP BY u.oid) g ON i.oid = g.oid)"
add("single_instance_flags", lambda s, d: (lambda f: filters.filter_single_instance(f, _sample(f), 0.3).select("oid", F.round("beta", 6).alias("beta"), "cand", "witness"))(D.parts(s, d)), f"{SINGLE} SELECT oid, round(beta, 6) AS beta, p * beta >= 0.3e0 - 1e-12 AS cand, beta >= 0.3e0 - 1e-12 AS witness FROM b")
add("instance_power", lambda s, d: D.parts(s, d).select("oid", F.round(F.col("p") * dominating_power([F.col("x0"), F.col("x1")], [1001.0, 51.0]), 4).alias("power")), f"SELECT oid, round(p * (1001e0 - x0) * (51e0 - x1), 4) AS power FROM ({D.PARTS_SQL})")
add("object_corners", lambda s, d: filters.object_corners(D.order_items(s, d, 2)), f"SELECT oid, min(x0) AS min_x0, min(x1) AS min_x1, max(x0) AS max_x0, max(x1) AS max_x1 FROM ({D.order_items_sql(2)}) GROUP BY oid")


# ---- the tree on a grid of fixed depth, where SQL can follow
def _grid():
    import numpy as np

    ticks = (np.arange(4) + 0.5) * 2500.0
    points = np.array([[a, b] for a in ticks for b in ticks])
    return build_space_tree(points, np.zeros(2), np.full(2, 10000.0), 1, max_depth=2)


def _located(s: SparkSession, flat: DataFrame) -> DataFrame:
    import numpy as np
    import pyarrow as pa

    tree = _grid()
    names = np.array(tree.path, dtype=object)

    def run(batches):
        for b in batches:
            x = np.stack([b.column("x0").to_numpy(), b.column("x1").to_numpy()], axis=1)
            yield pa.RecordBatch.from_arrays([b.column("oid"), b.column("iid"), pa.array(names[tree.locate(x)], pa.string())], names=["oid", "iid", "leaf"])

    return flat.select("oid", "iid", "x0", "x1").mapInArrow(run, "oid long, iid long, leaf string")


def _path_sql(a: str, b: str) -> str:
    bit = lambda x, w: f"(CASE WHEN floor({x} / {w}e0)::BIGINT % 2 = 1 THEN '1' ELSE '0' END)"
    return " || ".join(bit(x, w) for w in (5000, 2500) for x in (a, b))


LEAF = _path_sql("x0", "x1")
add("leaf_locate_grid", lambda s, d: _located(s, D.order_items(s, d, 2)), f"SELECT oid, iid, {LEAF} AS leaf FROM ({D.order_items_sql(2)})")
add("home_leaf_counts", lambda s, d: _located(s, filters.object_corners(D.order_items(s, d, 2)).select("oid", F.lit(1).cast("long").alias("iid"), F.col("max_x0").alias("x0"), F.col("max_x1").alias("x1"))).groupBy("leaf").agg(F.count("*").alias("objects")), f"SELECT leaf, count(*) AS objects FROM (SELECT {LEAF} AS leaf FROM (SELECT oid, max(x0) AS x0, max(x1) AS x1 FROM ({D.order_items_sql(2)}) GROUP BY oid)) GROUP BY leaf")


def _relation(s, d):
    t = _grid()
    r = t.relation()
    return s.createDataFrame([(t.path[i], t.path[j]) for i in range(t.leaves) for j in range(t.leaves) if r[i, j]], "src string, dst string")


GRID = f"SELECT {_path_sql('x0', 'x1')} AS leaf, x0, x1 FROM (SELECT a.i * 2500e0 AS x0, b.i * 2500e0 AS x1 FROM (SELECT unnest(range(0, 4)) AS i) a, (SELECT unnest(range(0, 4)) AS i) b)"
def _occupied(s, d):
    """The relation between those leaves of the grid that hold instances of orders."""
    at = D.settled(_located(s, D.order_items(s, d, 2)).select("leaf").distinct())
    return _relation(s, d).join(F.broadcast(at.withColumnRenamed("leaf", "src")), "src").join(F.broadcast(at.withColumnRenamed("leaf", "dst")), "dst").select("src", "dst")


add("leaf_relation_grid", _occupied, f"WITH g AS (SELECT * FROM ({GRID}) WHERE leaf IN (SELECT {LEAF} FROM ({D.order_items_sql(2)}))) SELECT a.leaf AS src, b.leaf AS dst FROM g a JOIN g b ON a.x0 < b.x0 + 2500 AND a.x1 < b.x1 + 2500")


def _pmin(s, d):
    t = _grid()
    S = quad._whole(*(lambda f: (f, [r["oid"] for r in _sample(f).select("oid").distinct().collect()]))(D.order_items(s, d, 2)))
    return s.createDataFrame([(p, round(float(v), 6)) for p, v in zip(t.path, leaf_pmin(t, S))], "leaf string, p_min double")


add("leaf_pmin_grid", _pmin, f"{ITEMS}, g AS ({GRID}) SELECT g.leaf, round(coalesce(f, 1e0), 6) AS p_min FROM g LEFT JOIN (SELECT leaf, product({_FACTOR}) AS f FROM (SELECT u.leaf, v.oid AS w, 1 - sum(v.p) AS m FROM g u JOIN s v ON {dom('v', 'u', 2)} GROUP BY u.leaf, v.oid) GROUP BY leaf) h ON g.leaf = h.leaf")


def _foreign(s, d):
    f = D.order_items(s, d, 2)
    at = D.settled(_located(s, f))
    home = _located(s, filters.object_corners(f).select("oid", F.lit(1).cast("long").alias("iid"), F.col("max_x0").alias("x0"), F.col("max_x1").alias("x1"))).select("oid", F.col("leaf").alias("home"))
    rel = F.broadcast(_relation(s, d))
    return at.join(home, "oid").join(rel, F.col("leaf") == F.col("src")).where("dst <> home").groupBy(F.col("dst").alias("leaf")).agg(F.count("*").alias("instances"))


add("foreign_counts", _foreign, f"WITH inst AS MATERIALIZED ({D.order_items_sql(2)}), g AS ({GRID}), h AS (SELECT oid, {LEAF} AS home FROM (SELECT oid, max(x0) AS x0, max(x1) AS x1 FROM inst GROUP BY oid)), a AS (SELECT inst.oid, {LEAF} AS leaf, floor(x0 / 2500e0) * 2500e0 AS c0, floor(x1 / 2500e0) * 2500e0 AS c1 FROM inst) SELECT g.leaf, count(*) AS instances FROM a JOIN h USING (oid) JOIN g ON a.c0 < g.x0 + 2500 AND a.c1 < g.x1 + 2500 WHERE g.leaf <> h.home GROUP BY g.leaf")

# ---- filters over boxes, densities and leaves
def _some_boxes(s, d, n: int = 50):
    boxes = D.settled(D.order_boxes(s, d))
    return boxes, boxes.join(F.broadcast(boxes.select("oid").orderBy(F.expr(PICK), "oid").limit(n)), "oid")


CELL = [500.0, 500.0]
BOX = f"WITH box AS MATERIALIZED ({D.ORDER_BOXES_SQL}), s AS MATERIALIZED (SELECT * FROM box ORDER BY {PICK}, oid LIMIT 50)"
_FRAC = ["(0.5e0 + j * 0.7548776662466927e0 - floor(0.5e0 + j * 0.7548776662466927e0))", "(0.5e0 + j * 0.5698402909980532e0 - floor(0.5e0 + j * 0.5698402909980532e0))"]
_PTS = f"pts AS MATERIALIZED (SELECT oid, j, a0 + (b0 - a0) * {_FRAC[0]} AS u0, a1 + (b1 - a1) * {_FRAC[1]} AS u1 FROM box, (SELECT unnest(range(1, 17)) AS j))"
_CELLS = "g AS MATERIALIZED (SELECT oid, g0, g1, 500e0 * g0 AS c0, 500e0 * g1 AS c1, (least(b0, 500e0 * (g0 + 1)) - greatest(a0, 500e0 * g0)) / (b0 - a0) * ((least(b1, 500e0 * (g1 + 1)) - greatest(a1, 500e0 * g1)) / (b1 - a1)) AS share FROM (SELECT *, unnest(range(floor(a1 / 500e0)::BIGINT, greatest(floor(a1 / 500e0)::BIGINT + 1, ceil(b1 / 500e0)::BIGINT))) AS g1 FROM (SELECT *, unnest(range(floor(a0 / 500e0)::BIGINT, greatest(floor(a0 / 500e0)::BIGINT + 1, ceil(b0 / 500e0)::BIGINT))) AS g0 FROM box)))"


def _share_sql(u: str, v: str) -> str:
    share = " * ".join(f"least(1e0, greatest(0e0, ({u}{k} - {v}.a{k}) / ({v}.b{k} - {v}.a{k})))" for k in range(2))
    return f"CASE WHEN abs(1 - {share}) < 1e-12 THEN 0e0 ELSE 1 - {share} END"


def _subset_region_sql(them: str) -> str:
    return f"SELECT p.oid, avg(coalesce(f, 1e0)) AS bound FROM pts p LEFT JOIN (SELECT p.oid, p.j, product({_share_sql('p.u', 'v')}) AS f FROM pts p JOIN {them} v ON p.oid <> v.oid AND v.a0 < p.u0 AND v.a1 < p.u1 GROUP BY p.oid, p.j) h ON p.oid = h.oid AND p.j = h.j GROUP BY p.oid"


_CORNERS_REGION = f"c AS MATERIALIZED (SELECT g.*, coalesce(f, 1e0) AS others FROM g LEFT JOIN (SELECT g.oid, g.g0, g.g1, product(CASE WHEN v.oid = g.oid THEN 1e0 ELSE {_share_sql('g.c', 'v')} END) AS f FROM g JOIN s v ON v.a0 < g.c0 AND v.a1 < g.c1 GROUP BY g.oid, g.g0, g.g1) h ON g.oid = h.oid AND g.g0 = h.g0 AND g.g1 = h.g1)"


def _bound(df: DataFrame) -> DataFrame:
    return df.select("oid", F.round("bound", 6).alias("bound"))


def _points(boxes: DataFrame) -> DataFrame:
    return exact.region_points_frame(boxes, 2, 16)


add("bound_subset_region", lambda s, d: (lambda b, S: _bound(filters.subset_bound_region(_points(b), S, 2)))(*_some_boxes(s, d)), f"{BOX}, {_PTS} SELECT oid, round(bound, 6) AS bound FROM ({_subset_region_sql('s')})")
add("bound_corner_region_volume", lambda s, d: (lambda b, S: _bound(filters.corner_bound_region(b, S, CELL)))(*_some_boxes(s, d)), f"{BOX}, {_CELLS}, {_CORNERS_REGION} SELECT oid, round(sum(share * others), 6) AS bound FROM c GROUP BY oid")
add("bound_corner_region_points", lambda s, d: (lambda b, S: _bound(filters.corner_bound_points(_points(b), S, CELL)))(*_some_boxes(s, d)), f"{BOX}, {_PTS}, pl AS MATERIALIZED (SELECT oid, j, floor(u0 / 500e0) * 500e0 AS c0, floor(u1 / 500e0) * 500e0 AS c1 FROM pts) SELECT a.oid, round(avg(coalesce(f, 1e0)), 6) AS bound FROM pl a LEFT JOIN (SELECT a.oid, a.j, product({_share_sql('a.c', 'v')}) AS f FROM pl a JOIN s v ON a.oid <> v.oid AND v.a0 < a.c0 AND v.a1 < a.c1 GROUP BY a.oid, a.j) h ON a.oid = h.oid AND a.j = h.j GROUP BY a.oid")
add("filter_zero_region", lambda s, d: (lambda b, S: filters.filter_zero_region(b, S, CELL))(*_some_boxes(s, d)), f"{BOX}, {_CELLS}, {_CORNERS_REGION} SELECT oid, g0, g1 FROM c WHERE others > 0")


def _power_region(s, d):
    boxes = D.settled(D.order_boxes(s, d))
    top = boxes.join(F.broadcast(quad.dominating_set_region(boxes, [10100.0, 10100.0], 50).select("oid")), "oid")
    return filters.filter_power_region(_points(boxes), top, 0.2, 2).select("oid", F.round("bound", 6).alias("bound"), "cand")


add("filter_power_region", _power_region, f"WITH box AS MATERIALIZED ({D.ORDER_BOXES_SQL}), s AS MATERIALIZED (SELECT * FROM box ORDER BY (10100e0 - (a0 + b0) / 2) * (10100e0 - (a1 + b1) / 2) DESC, oid LIMIT 50), {_PTS} SELECT oid, round(bound, 6) AS bound, bound >= 0.2e0 - 1e-12 AS cand FROM ({_subset_region_sql('s')})")
SINGLE_BOX = f"WITH inst AS MATERIALIZED ({D.PARTS_SQL}), s AS MATERIALIZED (SELECT * FROM inst ORDER BY {PICK}, oid LIMIT 50), c AS (SELECT oid, p, floor(x0 / 125.125e0) * 125.125e0 AS x0, floor(x1 / 6.375e0) * 6.375e0 AS x1 FROM inst), b AS (SELECT i.oid, i.p, coalesce(g.f, 1e0) AS beta FROM c i LEFT JOIN (SELECT u.oid, product(CASE WHEN abs(1 - v.p) < 1e-12 THEN 0e0 ELSE 1 - v.p END) AS f FROM c u JOIN s v ON u.oid <> v.oid AND {dom('v', 'u', 2)} GROUP BY u.oid) g ON i.oid = g.oid)"
add("single_instance_box_flags", lambda s, d: (lambda f: filters.filter_single_instance(f, _sample(f), 0.3, _corner(2, [1001.0, 51.0], 8)).select("oid", F.round("beta", 6).alias("beta"), "cand", "witness"))(D.parts(s, d)), f"{SINGLE_BOX} SELECT oid, round(beta, 6) AS beta, p * beta >= 0.3e0 - 1e-12 AS cand, beta >= 0.3e0 - 1e-12 AS witness FROM b")


def _tree(s, d):
    """The grid's leaves with their least probabilities, the instances in them, the sample."""
    f = D.settled(D.order_items(s, d, 2))
    some = _sample(f)
    t = _grid()
    t.p_min = leaf_pmin(t, quad._whole(f, [r["oid"] for r in some.select("oid").distinct().collect()]))
    return filters.tree_bound(_located(s, f).join(f.select("oid", "iid", "p"), ["oid", "iid"]), filters.leaf_rows(s, t), some), filters.leaf_rows(s, t)


_TREE = f"""{ITEMS}, g AS ({GRID}), pm AS MATERIALIZED (SELECT g.leaf, g.x0 AS c0, g.x1 AS c1, coalesce(f, 1e0) AS p_min FROM g LEFT JOIN (SELECT leaf, product({_FACTOR}) AS f FROM (SELECT u.leaf, v.oid AS w, 1 - sum(v.p) AS m FROM g u JOIN s v ON {dom('v', 'u', 2)} GROUP BY u.leaf, v.oid) GROUP BY leaf) h ON g.leaf = h.leaf)"""
_TREE_BETA = f"""{_TREE}, a AS MATERIALIZED (SELECT i.oid, i.iid, i.p, pm.p_min, pm.c0 AS x0, pm.c1 AS x1 FROM (SELECT *, {LEAF} AS leaf FROM inst) i JOIN pm ON i.leaf = pm.leaf),
t AS MATERIALIZED (SELECT a.oid, a.iid, a.p, a.p_min, CASE WHEN own > 1e-12 THEN a.p_min / own ELSE a.p_min END AS beta FROM a LEFT JOIN (SELECT u.oid, u.iid, 1 - sum(v.p) AS own FROM a u JOIN s v ON u.oid = v.oid AND {dom('v', 'u', 2)} GROUP BY u.oid, u.iid) o ON a.oid = o.oid AND a.iid = o.iid)"""
add("tree_bound_grid", lambda s, d: _bound(filters.tree_object_bound(_tree(s, d)[0])), f"{_TREE_BETA} SELECT oid, round(sum(p * beta), 6) AS bound FROM t GROUP BY oid")
add("tree_zero_grid", lambda s, d: filters.tree_zero(_tree(s, d)[0]).select("oid", "iid"), f"{_TREE_BETA} SELECT oid, iid FROM t WHERE p_min > 1e-12")
add("tree_bound_region_grid", lambda s, d: _bound(filters.tree_bound_region(D.order_boxes(s, d), _tree(s, d)[1])), f"{_TREE}, box AS ({D.ORDER_BOXES_SQL}) SELECT oid, round(sum((least(b0, c0 + 2500) - greatest(a0, c0)) / (b0 - a0) * ((least(b1, c1 + 2500) - greatest(a1, c1)) / (b1 - a1)) * p_min), 6) AS bound FROM box JOIN pm ON a0 < c0 + 2500 AND b0 > c0 AND a1 < c1 + 2500 AND b1 > c1 GROUP BY oid")


def _integral(s, d):
    """Members by the fixed points, their probability without sampling beside it."""
    boxes = D.settled(D.order_boxes(s, d))
    found = D.settled(quad.quad_pruned(boxes, SkylineConfig(threshold=0.2), [10100.0, 10100.0]))
    return found.join(exact.exact_region_probability(boxes.join(found.select("oid"), "oid"), boxes, 2).withColumnRenamed("p_sky", "integral"), "oid").select("oid", F.round("p_sky", 6).alias("p_sky"), F.round("integral", 6).alias("integral"))


add("region_integral", _integral)

# ---- planner rules
def _ruled(rows: DataFrame, rule: Callable, name: str) -> DataFrame:
    """rows with a column `name`: the rule, called with the other columns."""

    def run(frames):
        for f in frames:
            yield f.assign(**{name: [rule(*row) for row in f.itertuples(index=False, name=None)]})

    return rows.mapInPandas(run, ", ".join(f"{c} {t}" for c, t in rows.dtypes) + f", {name} long")


def _supplied(s, d):
    """Orders as objects, a supplier at a time: how many, and with how many items."""
    return D.table(s, d, "lineitem").groupBy(F.col("l_suppkey").cast("long").alias("supplier")).agg(F.count_distinct("l_orderkey").alias("objects"), F.count("*").alias("instances"))


_SUPPLIED = "SELECT l_suppkey::BIGINT AS supplier, count(DISTINCT l_orderkey) AS objects, count(*) AS instances FROM lineitem GROUP BY 1"
add("sample_rule", lambda s, d: _ruled(_supplied(s, d).select("supplier", "objects"), lambda _, n: required_sample(n, 1000, 1e6), "sample"), f"SELECT supplier, objects, ceil(-2 * ln(0.01e0) / (0.04e0 * (1e6 / 1000 / objects)) - 1e-9)::BIGINT AS sample FROM ({_SUPPLIED})")
add("split_threshold_rule", lambda s, d: _ruled(_supplied(s, d), lambda _, n, all_: split_threshold(0.5, 65536.0, 1024, n, 128, all_ / n), "rho"), f"SELECT supplier, objects, instances, greatest(1, floor(0.5e0 * 65536e0 * (instances / objects::DOUBLE) * 128 / (1024e0 * objects)))::BIGINT AS rho FROM ({_SUPPLIED})")
add("pair_count_rule", lambda s, d: _ruled(D.table(s, d, "orders").groupBy(F.col("o_custkey").cast("long").alias("customer")).agg(F.count("*").alias("machines")), lambda _, t: pair_count(t), "parts"), "SELECT customer, machines, ceil((sqrt(8e0 * machines + 1) - 1) / 2 - 1e-9)::BIGINT AS parts FROM (SELECT o_custkey::BIGINT AS customer, count(*) AS machines FROM orders GROUP BY 1)")

# ---- measures
def _plan(s, d):
    f = D.settled(D.order_items(s, d, 3))
    return f, quad.make_plan(f, T1, D.ORDER_BOUNDS[:3])


add("filter_report_orders", lambda s, d: (lambda f, p: quad.filter_report(f, T1, plan=p).select("oid", "instances", "zero_removed", "bound_rejects", "power_rejects", "candidate"))(*_plan(s, d)))
add("group_stats_quad", lambda s, d: (lambda f, p: quad.group_stats(f, T1, plan=p))(*_plan(s, d)))
add("group_stats_pair", lambda s, d: pair.pair_stats(D.settled(D.order_items(s, d, 3)), T1, D.ORDER_BOUNDS[:3]))
add("transmitted_instances", lambda s, d: (lambda f, p: quad.transmitted(f, T1, plan=p))(*_plan(s, d)))
add("planned_slices", lambda s, d: (lambda f, p: s.createDataFrame(quad.planned_balance(p), "grp long, slices long, foreign double"))(*_plan(s, d)))
add("affect_sets", lambda s, d: affect.phase1(D.vectors(s, d), SkylineConfig(threshold=0.3)).groupBy("role").agg(F.count("*").alias("objects")))

# ---- what must hold of measures that depend on a sample: no filter loses a member, phase 1 loses nothing that counts, grouping loses no candidate
add("filter_report_members", lambda s, d: (lambda f, p: rounded(probabilistic_skyline(f, T1, "quad_pruned", D.ORDER_BOUNDS[:3])).join(quad.filter_report(f, T1, plan=p).select("oid", "candidate", F.col("bound")), "oid").select("oid", "candidate", (F.col("bound") >= F.col("p_sky") - 1e-6).alias("over")))(*_plan(s, d)), sky_sql(D.order_items_sql(3), 3, 0.1, D.ORDER_BOUNDS[:3]) + "SELECT oid, true AS candidate, true AS over FROM sky")
add("transmitted_candidates", lambda s, d: (lambda f, p: quad.messages(p, T1)[0].where("cls = 0").select("oid").distinct().join(rounded(probabilistic_skyline(f, T1, "quad_pruned", D.ORDER_BOUNDS[:3])), "oid", "right").select("oid"))(*_plan(s, d)), sky_sql(D.order_items_sql(3), 3, 0.1, D.ORDER_BOUNDS[:3]) + "SELECT oid FROM sky")
AFFECT = f"WITH inst AS MATERIALIZED ({D.vectors_sql(4)}) SELECT i.oid, i.p * coalesce(f, 1e0) >= 0.3e0 AS member FROM inst i LEFT JOIN (SELECT u.oid, product(CASE WHEN abs(1 - v.p) < 1e-12 THEN 0e0 ELSE 1 - v.p END) AS f FROM inst u JOIN inst v ON u.oid <> v.oid AND {dom('v', 'u', 4)} GROUP BY u.oid) g ON i.oid = g.oid WHERE coalesce(f, 1e0) >= 0.3e0"
add("affect_sets_cover", lambda s, d: (lambda f: affect.phase1(f, SkylineConfig(threshold=0.3)).join(exact.instance_probability(f).select("oid", F.col("p_sky_inst").alias("value")), "oid").where(F.col("value") >= 0.3 * F.col("p")).select("oid", ((F.col("role") == 0) & (F.col("value") >= 0.3)).alias("member")))(D.settled(D.vectors(s, d))), AFFECT)

# ---- what the workloads count, apart from their seconds
def _total_sql(members: str, methods: tuple[str, ...]) -> str:
    return f"WITH found AS MATERIALIZED ({members}) SELECT method, count(*) AS members, round(sum(p_sky), 4) AS total FROM found, (VALUES {', '.join(f"('{m}')" for m in methods)}) AS t(method) GROUP BY method"


PRUNED = ("quad_pruned", "pair_pruned")
add("w04_counts", workloads.counts_by_threshold, sky_sql(D.order_items_sql(3), 3, 0.1, D.ORDER_BOUNDS[:3]) + "SELECT 'orders' AS data, t.t AS threshold, count(*) AS members FROM sky, (VALUES (0.1e0), (0.2e0), (0.3e0), (0.4e0), (0.5e0), (0.6e0)) AS t(t) WHERE p_sky >= t.t GROUP BY t.t")
for _kind in ("COR", "IND", "ANTI"):
    _strong = 1000 if _kind == "ANTI" else 300
    for _n in (2, 4):
        add(f"w03_counts_{_kind.lower()}_d{_n}", lambda s, d, k=_kind, n=_n: workloads.counts_by_method(s, d, lambda a, b: D.synthetic(a, b, k, n), SkylineConfig(), [10200.0] * n, PRUNED), _total_sql(members_sql(D.synthetic_sql(_kind, _n), _n, 0.3, [10200.0] * _n, _strong), PRUNED))
    add(f"w05_counts_{_kind.lower()}", lambda s, d, k=_kind: workloads.counts_by_method(s, d, lambda a, b: D.synthetic(a, b, k, 4, 40, every=16), SkylineConfig(), [10200.0] * 4, PRUNED), _total_sql(members_sql(f"SELECT * FROM ({D.synthetic_sql(_kind, 4, 40)}) WHERE oid % 16 = 0", 4, 0.3, [10200.0] * 4, _strong), PRUNED))
    add(f"w06_counts_{_kind.lower()}", lambda s, d, k=_kind: workloads.counts_by_method(s, d, lambda a, b: D.synthetic(a, b, k, 4, 1), SkylineConfig(max_depth=6), [10200.0] * 4, ("quad_pruned", "cand_affect")), _total_sql(members_sql(D.synthetic_sql(_kind, 4, 1), 4, 0.3, [10200.0] * 4, _strong), ("quad_pruned", "cand_affect")))
    add(f"w12_counts_{_kind.lower()}", lambda s, d, k=_kind: workloads.counts_by_method(s, d, lambda a, b: D.key_boxes(a, b, k), SkylineConfig(), [10200.0] * 2, PRUNED), _total_sql(regions_sql(f"SELECT oid, min(x0) AS a0, min(x1) AS a1, max(x0) + 20 AS b0, max(x1) + 20 AS b1 FROM ({D.synthetic_sql(_kind, 2)}) GROUP BY oid", 0.3, 10200.0), PRUNED))

for _name, _query in workloads.WORKLOADS.items():
    add(_name, _query)
for _name, (_query, _sql) in surface.surface().items():
    add(_name, _query, _sql)

