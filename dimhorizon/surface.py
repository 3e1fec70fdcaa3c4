"""What surrounds the methods: building objects, using answers, windows, JSON, maps, registered functions."""

from __future__ import annotations

import tempfile

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .config import SkylineConfig, nest, unnest
from .functions.dominance import array_dominates
from .functions.registered import dominates_arrays, prob_product, register
from .operators import exact, quad
from .operators.joins import dominance_join
from .operators.plane import later_overlaps
from .sources import datasets as D
from .sources.store import load_instances, write_objects
from .sql import dom, instance_sql, regions_sql, sky_sql
from .streaming import windows

BOUNDS = D.ORDER_BOUNDS[:3]
ITEMS = D.order_items_sql(3)


def members(s: SparkSession, d: str, threshold: float = 0.1) -> DataFrame:
    return quad.quad_pruned(D.settled(D.order_items(s, d, 3)), SkylineConfig(threshold=threshold), BOUNDS)


def _sky(tail: str, threshold: float = 0.1) -> str:
    return sky_sql(ITEMS, 3, threshold, BOUNDS) + tail


def placed(s: SparkSession, d: str) -> DataFrame:
    """Members with their order, customer, nation and region."""
    t = lambda n: D.table(s, d, n)
    return members(s, d).join(t("orders"), F.col("oid") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))


_PLACED = "FROM sky JOIN orders ON oid = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _sets(s, d, how):
    a, b = members(s, d, 0.1).select("oid"), members(s, d, 0.3).select("oid")
    return {"except": a.exceptAll(b), "intersect": a.intersect(b), "union": a.withColumn("tag", F.lit("low")).unionByName(b.withColumn("tag", F.lit("high")))}[how]


def _sets_sql(tail: str) -> str:
    return _sky(f", high AS (SELECT oid FROM sky WHERE p_sky >= 0.3) {tail}")


def _constrained(s, d, before: bool):
    f = D.settled(D.order_items(s, d, 3))
    box = (F.col("x0") >= 1000) & (F.col("x1") >= 1000)
    if before:
        return quad.quad_pruned(f.where(box), SkylineConfig(threshold=0.1), BOUNDS).select("oid", F.round("p_sky", 6).alias("p_sky"))
    inside = f.groupBy("oid").agg(F.bool_and(box).alias("inside")).where("inside")
    return quad.quad_pruned(f, SkylineConfig(threshold=0.1), BOUNDS).join(inside, "oid").select("oid", F.round("p_sky", 6).alias("p_sky"))


def _events(s, d):
    return D.table(s, d, "events")


def _window_sql(start: str) -> str:
    return f"SELECT {start} AS start, user_id, count(*) AS events, max(value) AS best, round(avg(value), 6) AS load FROM events"


def _best_sql(rows: str) -> str:
    return f"WITH r AS MATERIALIZED ({rows}) SELECT start, user_id, best, round(load, 6) AS load FROM r u WHERE NOT EXISTS (SELECT 1 FROM r v WHERE v.start = u.start AND v.best >= u.best AND v.load <= u.load AND (v.best > u.best OR v.load < u.load))"


def _shown(df: DataFrame) -> DataFrame:
    return df.withColumns({"load": F.round("load", 6), "start": F.unix_timestamp("start")})


def _asof(s, d):
    e = _events(s, d).select("event_id", "user_id", "ts", "value", F.col("event_type").alias("kind"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last_value", F.last(F.when(F.col("kind") != "error", F.col("value")), ignorenulls=True).over(w)).where("kind = 'error'").select("event_id", "last_value")


def _roundtrip(s, d, fmt):
    p = D.parts(s, d)
    with tempfile.TemporaryDirectory() as tmp:
        write_objects(p, f"{tmp}/{fmt}", nested=False, fmt=fmt)
        back = load_instances(s, f"{tmp}/{fmt}", fmt=fmt, schema="oid long, iid long, p double, x0 double, x1 double")
        rows = quad.quad_pruned(D.settled(back), SkylineConfig(threshold=0.3), [1001.0, 51.0]).select("oid", F.round("p_sky", 6).alias("p_sky")).collect()
    return s.createDataFrame(rows, "oid long, p_sky double")


def _docs(s, d):
    docs, labels = D.table(s, d, "documents"), D.table(s, d, "labels")
    words = F.when(F.length(F.trim("text")) > 0, F.size(F.split(F.trim("text"), " "))).otherwise(0)
    return docs.join(labels, "doc_id").groupBy("source").agg(F.count("*").alias("instances"), F.min("n_chars").alias("least_chars"), F.max(words).cast("long").alias("most_words"), F.avg(F.col("quality").cast("double")).alias("quality"))


def surface() -> dict[str, tuple]:
    """name -> (query, SQL or None)."""
    q: dict[str, tuple] = {}
    inst = f"WITH inst AS MATERIALIZED ({ITEMS})"
    q["objects_profile"] = (lambda s, d: D.order_items(s, d, 3).groupBy("oid").agg(F.count("*").alias("instances"), F.round(F.sum("p"), 9).alias("mass"), F.min("x0").alias("least"), F.max("x0").alias("most")), f"{inst} SELECT oid, count(*) AS instances, round(sum(p), 9) AS mass, min(x0) AS least, max(x0) AS most FROM inst GROUP BY oid")
    q["objects_nested_roundtrip"] = (lambda s, d: unnest(nest(D.order_items(s, d, 3)), 3), f"{inst} SELECT * FROM inst")
    q["domain_bounds"] = (lambda s, d: D.order_items(s, d, 3).agg(F.min("x0").alias("lo0"), F.max("x0").alias("hi0"), F.min("x1").alias("lo1"), F.max("x1").alias("hi1"), F.greatest(F.max("x0"), F.max("x1"), F.max("x2")).alias("widest")), f"{inst} SELECT min(x0) AS lo0, max(x0) AS hi0, min(x1) AS lo1, max(x1) AS hi1, greatest(max(x0), max(x1), max(x2)) AS widest FROM inst")
    q["constrained_sky_before"] = (lambda s, d: _constrained(s, d, True), sky_sql(f"SELECT * FROM ({ITEMS}) WHERE x0 >= 1000 AND x1 >= 1000", 3, 0.1, BOUNDS) + "SELECT oid, round(p_sky, 6) AS p_sky FROM sky")
    q["constrained_sky_after"] = (lambda s, d: _constrained(s, d, False), _sky("SELECT oid, round(p_sky, 6) AS p_sky FROM sky WHERE oid IN (SELECT oid FROM inst GROUP BY oid HAVING bool_and(x0 >= 1000 AND x1 >= 1000))"))
    q["sky_by_nation"] = (lambda s, d: placed(s, d).select("oid", F.col("n_name").alias("nation"), F.col("r_name").alias("region"), F.round("p_sky", 6).alias("p_sky")), _sky(f"SELECT oid, n_name AS nation, r_name AS region, round(p_sky, 6) AS p_sky {_PLACED}"))
    q["sky_rollup_region"] = (lambda s, d: placed(s, d).rollup(F.col("r_name").alias("region"), F.col("n_name").alias("nation")).agg(F.count("*").alias("members")), _sky(f"SELECT r_name AS region, n_name AS nation, count(*) AS members {_PLACED} GROUP BY ROLLUP (r_name, n_name)"))
    q["sky_cube_priority"] = (lambda s, d: placed(s, d).cube(F.col("o_orderpriority").alias("priority"), F.col("r_name").alias("region")).agg(F.count("*").alias("members"), F.grouping_id().alias("level")), _sky(f"SELECT o_orderpriority AS priority, r_name AS region, count(*) AS members, GROUPING(o_orderpriority, r_name)::BIGINT AS level {_PLACED} GROUP BY CUBE (o_orderpriority, r_name)"))

    def by_sets(s, d):
        placed(s, d).createOrReplaceTempView("placed_members")
        return s.sql("SELECT c_mktsegment AS segment, o_orderstatus AS status, count(*) AS members FROM placed_members GROUP BY GROUPING SETS ((c_mktsegment), (o_orderstatus))")

    q["sky_grouping_sets_segment"] = (by_sets, _sky(f"SELECT c_mktsegment AS segment, o_orderstatus AS status, count(*) AS members {_PLACED} GROUP BY GROUPING SETS ((c_mktsegment), (o_orderstatus))"))
    order = lambda: Window.orderBy(F.desc("p"), "oid")  # noqa: E731  windows and columns need a session, so they are made when asked for
    q["sky_rank"] = (lambda s, d: members(s, d).select("oid", F.round("p_sky", 6).alias("p")).select("oid", F.rank().over(Window.orderBy(F.desc("p"))).cast("long").alias("rank"), F.dense_rank().over(Window.orderBy(F.desc("p"))).cast("long").alias("dense"), F.ntile(4).over(order()).cast("long").alias("quarter"), F.sum(F.round(F.col("p") * 1e6).cast("long")).over(order().rowsBetween(Window.unboundedPreceding, 0)).alias("upto_millionths")), _sky(", r AS (SELECT oid, round(p_sky, 6) AS p FROM sky) SELECT oid, rank() OVER (ORDER BY p DESC) AS rank, dense_rank() OVER (ORDER BY p DESC) AS dense, ntile(4) OVER (ORDER BY p DESC, oid) AS quarter, (sum(round(p * 1e6)::BIGINT) OVER (ORDER BY p DESC, oid ROWS UNBOUNDED PRECEDING))::BIGINT AS upto_millionths FROM r"))
    q["sky_topk"] = (lambda s, d: members(s, d).select("oid", F.round("p_sky", 6).alias("p_sky")).orderBy(F.desc("p_sky"), "oid").limit(10), _sky("SELECT oid, round(p_sky, 6) AS p_sky FROM sky ORDER BY round(p_sky, 6) DESC, oid LIMIT 10"))
    top = lambda: Window.partitionBy("nation").orderBy(F.desc("p"), "oid")
    q["sky_topk_per_nation"] = (lambda s, d: placed(s, d).select("oid", F.col("n_name").alias("nation"), F.round("p_sky", 6).alias("p")).withColumn("place", F.row_number().over(top()).cast("long")).where("place <= 2"), _sky(f"SELECT * FROM (SELECT oid, nation, p, row_number() OVER (PARTITION BY nation ORDER BY p DESC, oid) AS place FROM (SELECT oid, n_name AS nation, round(p_sky, 6) AS p {_PLACED})) WHERE place <= 2"))
    steps = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6)
    q["tp_sweep_pivot"] = (lambda s, d: members(s, d).agg(*(F.count_if(F.col("p_sky") >= t).alias(f"t{int(10 * t)}") for t in steps)), _sky("SELECT " + ", ".join(f"count(*) FILTER (WHERE p_sky >= {t}) AS t{int(10 * t)}" for t in steps) + " FROM sky"))
    q["sky_pivot_priority"] = (lambda s, d: placed(s, d).groupBy(F.col("r_name").alias("region")).pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0), _sky("SELECT r_name AS region, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O, count(*) FILTER (WHERE o_orderstatus = 'P') AS P " + _PLACED + " GROUP BY r_name"))
    q["tp_set_difference"] = (lambda s, d: _sets(s, d, "except"), _sets_sql("SELECT oid FROM sky EXCEPT SELECT oid FROM high"))
    q["tp_intersect"] = (lambda s, d: _sets(s, d, "intersect"), _sets_sql("SELECT oid FROM sky INTERSECT SELECT oid FROM high"))
    q["tp_union_tagged"] = (lambda s, d: _sets(s, d, "union"), _sets_sql("SELECT oid, 'low' AS tag FROM sky UNION ALL SELECT oid, 'high' FROM high"))
    q["sky_semi_lineitems"] = (lambda s, d: D.table(s, d, "lineitem").join(members(s, d), F.col("l_orderkey") == F.col("oid"), "left_semi").groupBy("l_orderkey").agg(F.count("*").alias("items")), _sky("SELECT l_orderkey, count(*) AS items FROM lineitem WHERE l_orderkey IN (SELECT oid FROM sky) GROUP BY l_orderkey"))
    q["sky_anti_orders"] = (lambda s, d: D.table(s, d, "orders").join(members(s, d), F.col("o_orderkey") == F.col("oid"), "left_anti").groupBy("o_orderpriority").agg(F.count("*").alias("others")), _sky("SELECT o_orderpriority, count(*) AS others FROM orders WHERE o_orderkey NOT IN (SELECT oid FROM sky) GROUP BY o_orderpriority"))

    def pairs(s, d):
        p = D.parts(s, d)
        # equal points have the same dominators: each is joined once and counts for as many
        at = D.settled(p.groupBy("x0", "x1").agg(F.count("*").alias("n")))
        v = at.select(F.col("x0").alias("v0"), F.col("x1").alias("v1"), F.col("n").alias("m"))
        hit = dominance_join(at.select("x0", "x1"), v, ["x0", "x1"], ["v0", "v1"]).groupBy("x0", "x1").agg(F.sum("m").alias("dominators"))
        return p.join(hit, ["x0", "x1"]).select("oid", "dominators")

    q["dominance_pairs_count"] = (pairs, f"SELECT u.oid, count(*) AS dominators FROM ({D.PARTS_SQL}) u JOIN ({D.PARTS_SQL}) v ON {dom('v', 'u', 2)} GROUP BY u.oid")

    def by_exists(s, d):
        D.parts(s, d).createOrReplaceTempView("uncertain_parts")
        return s.sql(f"SELECT oid FROM uncertain_parts u WHERE NOT EXISTS (SELECT 1 FROM uncertain_parts v WHERE {dom('v', 'u', 2)})")

    q["dominance_exists"] = (by_exists, f"SELECT oid FROM ({D.PARTS_SQL}) u WHERE NOT EXISTS (SELECT 1 FROM ({D.PARTS_SQL}) v WHERE {dom('v', 'u', 2)})")
    point = lambda t: F.array(*(f"{t}.x{k}" for k in range(4)))
    arrays = f"SELECT u.oid, count(*) AS dominators FROM ({D.vectors_sql(4)}) u JOIN ({D.vectors_sql(4)}) v ON {dom('v', 'u', 4)} GROUP BY u.oid"
    q["array_dominance"] = (lambda s, d: D.vectors(s, d).alias("u").join(D.vectors(s, d).alias("v"), array_dominates(point("v"), point("u"))).groupBy(F.col("u.oid").alias("oid")).agg(F.count("*").alias("dominators")), arrays)

    def by_udf(s, d):
        # the join on cells leaves to the function what dominates, so that it need not look at every pair; equal points are joined once and count for as many
        xs, vs = ([f"{c}{k}" for k in range(4)] for c in "xv")
        rows = D.vectors(s, d)
        at = D.settled(rows.groupBy(*xs).agg(F.count("*").alias("n")))
        hit = dominance_join(at.select(*xs), at.toDF(*vs, "m"), xs, vs).where(dominates_arrays()(F.array(*vs), F.array(*xs)))
        return rows.join(hit.groupBy(*xs).agg(F.sum("m").alias("dominators")), xs).select("oid", "dominators")

    q["udf_dominance"] = (by_udf, arrays)
    q["udaf_product"] = (lambda s, d: D.order_items(s, d, 2).groupBy("oid").agg(F.round(prob_product()("p"), 9).alias("none")), f"WITH inst AS ({D.order_items_sql(2)}) SELECT oid, round(product(1 - p), 9) AS none FROM inst GROUP BY oid")

    def by_udtf(s, d):
        register(s)
        D.order_items(s, d, 2).createOrReplaceTempView("points2")
        return s.sql("SELECT level, path, count(*) AS points FROM points2, LATERAL scatter_leaves(x0, x1, 10000D, 2) GROUP BY level, path")

    bit = lambda x, w: f"(floor({x} / {w}e0)::BIGINT % 2)::VARCHAR"
    first, second = bit("x0", 5000) + " || " + bit("x1", 5000), bit("x0", 2500) + " || " + bit("x1", 2500)
    q["udtf_leaves"] = (by_udtf, f"WITH inst AS ({D.order_items_sql(2)}), l AS (SELECT 1 AS level, {first} AS path FROM inst UNION ALL SELECT 2, {first} || {second} FROM inst) SELECT level, path, count(*) AS points FROM l GROUP BY level, path")
    q["leaf_id_strings"] = (lambda s, d: D.order_items(s, d, 2).select("oid", "iid", F.concat_ws("-", *(F.lpad(F.conv(F.floor(F.col(c) / 1250).cast("string"), 10, 2), 3, "0") for c in ("x0", "x1"))).alias("cell")), f"SELECT oid, iid, lpad(bin(floor(x0 / 1250)::BIGINT), 3, '0') || '-' || lpad(bin(floor(x1 / 1250)::BIGINT), 3, '0') AS cell FROM ({D.order_items_sql(2)})")
    q["instance_map_dims"] = (lambda s, d: D.order_items(s, d, 2).select("oid", "iid", F.map_from_arrays(F.array(F.lit("a"), F.lit("b")), F.array("x0", "x1")).alias("m")).select("oid", "iid", F.element_at("m", "b").alias("b")), f"SELECT oid, iid, x1 AS b FROM ({D.order_items_sql(2)})")

    def overlaps(s, d):
        x = D.key_boxes(s, d, "COR")
        g = lambda c, k: F.get(c, F.lit(k))
        rows = x.select("oid", g("lo", 0).alias("a0"), g("lo", 1).alias("a1"), g("hi", 0).alias("b0"), g("hi", 1).alias("b1"))
        # a box is in every cell that it spans; a pair counts in the first cell that it shares: all pairs of a cell but those that both began before it
        cell = 250.0
        cells = rows.withColumn("c", F.explode(F.sequence(F.floor(F.col("a0") / cell), F.floor(F.col("b0") / cell)))).withColumn("begun", F.floor(F.col("a0") / cell) < F.col("c"))

        def count(own: pd.DataFrame) -> pd.DataFrame:
            of = lambda f: later_overlaps(f["oid"].to_numpy(), f[["a0", "a1"]].to_numpy(float), f[["b0", "b1"]].to_numpy(float))
            n = of(own)
            begun = own["begun"].to_numpy(bool)
            n[begun] -= of(own[begun])
            return pd.DataFrame({"oid": own["oid"].to_numpy(), "n": n})

        return cells.groupBy("c").applyInPandas(count, "oid long, n long").where("n > 0").groupBy("oid").agg(F.sum("n").alias("overlaps"))

    boxes = f"SELECT oid, min(x0) AS a0, min(x1) AS a1, max(x0) + 20 AS b0, max(x1) + 20 AS b1 FROM ({D.synthetic_sql('COR', 2)}) GROUP BY oid"
    q["region_overlap_pairs"] = (overlaps, f"WITH r AS MATERIALIZED ({boxes}) SELECT u.oid, count(*) AS overlaps FROM r u JOIN r v ON u.oid < v.oid AND u.a0 < v.b0 AND v.a0 < u.b0 AND u.a1 < v.b1 AND v.a1 < u.b1 GROUP BY u.oid")
    q["readings_asof"] = (_asof, "SELECT event_id, last_value FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type <> 'error' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_value FROM events) WHERE event_type = 'error'")
    w = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
    q["readings_lag"] = (lambda s, d: _events(s, d).select("event_id", F.round(F.col("value") - F.lag("value").over(w()), 6).alias("change"), F.lead("event_id").over(w()).alias("next_id")), "SELECT event_id, round(value - lag(value) OVER w, 6) AS change, lead(event_id) OVER w AS next_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
    span = lambda: Window.partitionBy("user_id").orderBy("t").rangeBetween(-6 * 3600, 0)
    q["readings_range_avg"] = (lambda s, d: _events(s, d).withColumn("t", F.unix_timestamp("ts")).select("event_id", F.round(F.avg("value").over(span()), 5).alias("six_hours")), "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 21600 PRECEDING AND CURRENT ROW), 5) AS six_hours FROM events")
    q["events_tumbling"] = (lambda s, d: _shown(windows.tumbling(_events(s, d))), _window_sql("epoch(date_trunc('day', ts))::BIGINT") + " GROUP BY 1, 2")
    q["events_sliding"] = (lambda s, d: _shown(windows.sliding(_events(s, d))), "SELECT start, user_id, count(*) AS events, max(value) AS best, round(avg(value), 6) AS load FROM (SELECT user_id, value, unnest([(floor(epoch(ts))::BIGINT // 21600 - k) * 21600 for k in range(4)]) AS start FROM events) GROUP BY 1, 2")
    q["events_session"] = (lambda s, d: _shown(windows.sessions(_events(s, d))), "SELECT floor(epoch(min(ts)))::BIGINT AS start, user_id, count(*) AS events, max(value) AS best, round(avg(value), 6) AS load FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS part FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, part")
    q["events_json_dims"] = (lambda s, d: _events(s, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("again")), "SELECT event_id, (props::JSON ->> 'k')::BIGINT AS k, (props::JSON ->> 'k')::BIGINT AS again FROM events")
    q["doc_objects"] = (_docs, "SELECT source, count(*) AS instances, min(n_chars) AS least_chars, max(CASE WHEN length(trim(text)) > 0 THEN len(string_split(trim(text), ' ')) ELSE 0 END)::BIGINT AS most_words, avg(quality::DOUBLE) AS quality FROM documents JOIN labels USING (doc_id) GROUP BY source")

    def counts(s, d):
        """The approximate number of objects against the real one, and the exact median of p: by the number of instances of each value, of which there are few, and how many come before it."""
        each = D.settled(D.order_items(s, d, 2).groupBy("oid", "p").agg(F.count("*").alias("n")))
        near = each.agg(F.approx_count_distinct("oid").alias("about")).crossJoin(each.select("oid").distinct().agg(F.count("*").alias("real")))
        values = each.groupBy("p").agg(F.sum("n").alias("n"))
        upto = values.alias("u").join(F.broadcast(values.alias("v")), F.col("v.p") <= F.col("u.p")).groupBy("u.p").agg(F.sum("v.n").alias("upto"))
        median = upto.crossJoin(values.agg(F.sum("n").alias("all"))).where(2 * F.col("upto") >= F.col("all")).agg(F.min("p").alias("median_p"))
        return near.select((F.abs(F.col("about") / F.col("real") - 1) <= 0.15).alias("near")).crossJoin(median)

    q["approx_object_counts"] = (counts, f"SELECT true AS near, quantile_disc(p, 0.5) AS median_p FROM ({D.order_items_sql(2)})")
    parts = sky_sql(D.PARTS_SQL, 2, 0.3, [1001.0, 51.0]) + "SELECT oid, round(p_sky, 6) AS p_sky FROM sky"
    for fmt in ("csv", "json", "orc"):
        q[f"{fmt}_roundtrip"] = (lambda s, d, f=fmt: _roundtrip(s, d, f), parts)

    def by_sql(s, d):
        """Definition M04-M06 as one SQL text over a view."""
        D.vectors(s, d, 2).createOrReplaceTempView("uncertain_vectors")
        # what a whole object of full mass dominates is zero, and dominates nothing that is not zero, so the definition is applied to the rest
        s.sql("SELECT oid, max(x0) AS x0, max(x1) AS x1 FROM uncertain_vectors GROUP BY oid HAVING abs(1 - sum(p)) < 1e-12D").createOrReplaceTempView("whole_vectors")
        D.settled(s.sql("SELECT * FROM (SELECT x0, x1, min(x1) OVER (PARTITION BY floor(64 * x0) ORDER BY x0) AS least FROM whole_vectors) WHERE x1 <= least")).createOrReplaceTempView("near_vectors")
        D.settled(s.sql(f"SELECT x0, x1 FROM near_vectors u WHERE NOT EXISTS (SELECT 1 FROM near_vectors v WHERE {dom('v', 'u', 2)})")).createOrReplaceTempView("least_vectors")
        D.settled(s.sql(f"SELECT * FROM uncertain_vectors u WHERE NOT EXISTS (SELECT 1 FROM least_vectors v WHERE {dom('v', 'u', 2)})")).createOrReplaceTempView("open_vectors")
        text = instance_sql("open_vectors", 2, "aggregate(collect_list({}), 1D, (a, b) -> a * b)").replace("0e0", "0D").replace("1e0", "1D")
        return s.sql(f"SELECT i.oid, round(sum(coalesce(p_sky_inst, 0D)), 6) AS p_sky FROM uncertain_vectors i LEFT JOIN ({text}) o ON i.oid = o.oid AND i.iid = o.iid GROUP BY i.oid")

    q["obj_prob_by_sql"] = (by_sql, f"WITH inst AS MATERIALIZED ({D.vectors_sql(2)}) SELECT oid, round(sum(p_sky_inst), 6) AS p_sky FROM ({instance_sql('inst', 2)}) GROUP BY oid")
    q["region_probability_key_boxes"] = (lambda s, d: exact.mc_region_probability(D.key_boxes(s, d, "COR"), 2, 4).where("p_sky >= 0.2").select("oid", F.round("p_sky", 6).alias("p_sky")), regions_sql(boxes, 0.2, 10200.0, 4))
    q["events_tumbling_sky"] = (lambda s, d: _shown(windows.window_skyline(windows.tumbling(_events(s, d)).withColumn("worst", -F.col("best")), ["worst", "load"])).select("start", "user_id", "best", "load"), _best_sql(_window_sql("epoch(date_trunc('day', ts))::BIGINT").replace("round(avg(value), 6)", "avg(value)") + " GROUP BY 1, 2"))
    q["events_sliding_sky"] = (lambda s, d: _shown(windows.window_skyline(windows.sliding(_events(s, d)).withColumn("worst", -F.col("best")), ["worst", "load"])).select("start", "user_id", "best", "load"), _best_sql(q["events_sliding"][1].replace("round(avg(value), 6)", "avg(value)")))
    day = "SELECT oid, iid, p, x0, x1, oid % 100 AS start FROM inst"
    inner = f"SELECT u.oid, u.iid, v.oid AS w, 1 - sum(v.p) AS m FROM t u JOIN t v ON v.start = u.start AND v.oid <> u.oid AND {dom('v', 'u', 2)} GROUP BY u.oid, u.iid, v.oid"
    q["events_window_probability"] = (lambda s, d: windows.window_probability(D.readings(s, d).withColumn("start", F.col("oid") % 100)).select("start", "oid", F.round("p_sky", 6).alias("p_sky")), f"WITH inst AS MATERIALIZED ({D.READINGS_SQL}), t AS MATERIALIZED ({day}) SELECT t.start, t.oid, round(sum(t.p * coalesce(f, 1e0)), 6) AS p_sky FROM t LEFT JOIN (SELECT oid, iid, product(CASE WHEN abs(m) < 1e-12 THEN 0e0 ELSE m END) AS f FROM ({inner}) GROUP BY oid, iid) g ON t.oid = g.oid AND t.iid = g.iid GROUP BY t.start, t.oid")
    return q
