"""Uncertain datasets derived from the given tables, each with the SQL that makes the same rows."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def settled(df: DataFrame) -> DataFrame:
    """df written once to the shared checkpoint folder, for methods that read it several times."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoint-"))
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """df written once as Parquet beside the checkpoints and read back: later reads take the columns they need."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="checkpoint-"))
    path = f"{context.getCheckpointDir()}/objects-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def with_masses(df: DataFrame, n: str = "n") -> DataFrame:
    """Adds p: dyadic shares of n instances; odd objects have full mass, even ones three quarters at most."""
    q = F.floor(F.lit(1024) / F.col(n)) / F.lit(1024.0)
    p = F.when(F.col("oid") % 2 == 0, 0.75 * q).otherwise(F.when(F.col("iid") == 1, 1 - (F.col(n) - 1) * q).otherwise(q))
    return df.withColumn("p", p)


_ROW = "l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity, l_discount, l_tax, l_returnflag, l_linestatus"


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    return p.select(F.col("p_partkey").cast("long").alias("oid"), F.lit(1).cast("long").alias("iid"), (((37 * F.col("p_partkey")) % 64 + 1) / F.lit(64.0)).alias("p"), F.col("p_retailprice").cast("double").alias("x0"), F.col("p_size").cast("double").alias("x1"))


PARTS_SQL = "SELECT p_partkey::BIGINT AS oid, 1::BIGINT AS iid, ((37 * p_partkey) % 64 + 1) / 64e0 AS p, p_retailprice::DOUBLE AS x0, p_size::DOUBLE AS x1 FROM part"


def order_items(spark: SparkSession, sf_dir: str, d: int = 3) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderdate")
    rows = table(spark, sf_dir, "lineitem").join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    w = Window.partitionBy("l_orderkey").orderBy(*_ROW.split(", "))
    xs = [
        9000 * F.col("o_totalprice") / 500000 + 400 * F.col("l_discount") / 0.1,
        9000 * F.datediff("o_orderdate", F.lit("1995-01-01")) / 2405 + 400 * F.col("l_tax") / 0.08,
        180 * (50 - F.col("l_quantity")),
        F.col("l_extendedprice") / 11,
    ]
    out = rows.select(F.col("l_orderkey").cast("long").alias("oid"), F.row_number().over(w).cast("long").alias("iid"), F.count("*").over(Window.partitionBy("l_orderkey")).alias("n"), *(x.cast("double").alias(f"x{k}") for k, x in enumerate(xs[:d])))
    return with_masses(out).select("oid", "iid", "p", *(f"x{k}" for k in range(d)))


ORDER_BOUNDS = [10000.0, 10000.0, 9000.0, 10000.0]


def _masses_sql(inner: str, xs: str) -> str:
    return f"""SELECT oid, iid, CASE WHEN oid % 2 = 0 THEN 0.75e0 * (floor(1024 / n::DOUBLE) / 1024e0) WHEN iid = 1 THEN 1 - (n - 1) * (floor(1024 / n::DOUBLE) / 1024e0) ELSE floor(1024 / n::DOUBLE) / 1024e0 END AS p, {xs} FROM ({inner})"""


def order_items_sql(d: int = 3) -> str:
    xs = ["9000 * o_totalprice / 500000 + 400 * l_discount / 0.1e0 AS x0", "9000 * date_diff('day', DATE '1995-01-01', o_orderdate::DATE) / 2405e0 + 400 * l_tax / 0.08e0 AS x1", "180 * (50 - l_quantity) AS x2", "l_extendedprice / 11 AS x3"][:d]
    inner = f"SELECT l_orderkey::BIGINT AS oid, row_number() OVER (PARTITION BY l_orderkey ORDER BY {_ROW})::BIGINT AS iid, count(*) OVER (PARTITION BY l_orderkey) AS n, {', '.join(xs)} FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
    return _masses_sql(inner, ", ".join(f"x{k}" for k in range(d)))


def part_items(spark: SparkSession, sf_dir: str, key: str = "l_partkey") -> DataFrame:
    rows = table(spark, sf_dir, "lineitem")
    w = Window.partitionBy(key).orderBy("l_orderkey", *_ROW.split(", "))
    out = rows.select(F.col(key).cast("long").alias("oid"), F.row_number().over(w).cast("long").alias("iid"), F.count("*").over(Window.partitionBy(key)).alias("n"), F.col("l_extendedprice").cast("double").alias("x0"), (50 - F.col("l_quantity")).cast("double").alias("x1"), F.col("l_tax").cast("double").alias("x2"))
    return with_masses(out).select("oid", "iid", "p", "x0", "x1", "x2")


PART_ITEMS_SQL = _masses_sql(f"SELECT l_partkey::BIGINT AS oid, row_number() OVER (PARTITION BY l_partkey ORDER BY l_orderkey, {_ROW})::BIGINT AS iid, count(*) OVER (PARTITION BY l_partkey) AS n, l_extendedprice::DOUBLE AS x0, (50 - l_quantity)::DOUBLE AS x1, l_tax::DOUBLE AS x2 FROM lineitem", "x0, x1, x2")


def vectors(spark: SparkSession, sf_dir: str, d: int = 4) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").cast("long").alias("oid"), F.lit(1).cast("long").alias("iid"), (((37 * F.col("vec_id")) % 64 + 1) / F.lit(64.0)).alias("p"), *((F.get("embedding", F.lit(k)).cast("double") + 1).alias(f"x{k}") for k in range(d)))


def vectors_sql(d: int = 4) -> str:
    return "SELECT vec_id::BIGINT AS oid, 1::BIGINT AS iid, ((37 * vec_id) % 64 + 1) / 64e0 AS p, " + ", ".join(f"embedding[{k + 1}]::DOUBLE + 1 AS x{k}" for k in range(d)) + " FROM embeddings"


def readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects are a user's day, instances its events."""
    e = table(spark, sf_dir, "events")
    oid = 100 * F.col("user_id") + F.dayofmonth("ts")
    keyed = e.select(oid.cast("long").alias("oid"), "event_id", (1000 - F.col("value")).cast("double").alias("x0"), (F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")).cast("double").alias("x1"))
    w = Window.partitionBy("oid")
    return with_masses(keyed.select("oid", F.row_number().over(w.orderBy("event_id")).cast("long").alias("iid"), F.count("*").over(w).alias("n"), "x0", "x1")).select("oid", "iid", "p", "x0", "x1")


READINGS_SQL = _masses_sql("SELECT oid, row_number() OVER (PARTITION BY oid ORDER BY event_id)::BIGINT AS iid, count(*) OVER (PARTITION BY oid) AS n, x0, x1 FROM (SELECT (100 * user_id + day(ts))::BIGINT AS oid, event_id, (1000 - value)::DOUBLE AS x0, (hour(ts) * 3600 + minute(ts) * 60 + second(ts))::DOUBLE AS x1 FROM events)", "x0, x1")


def _unit(a, b):
    return ((7919 * a + 104729 * b + 101 * ((31 * a + 17 * b) % 1009) * ((13 * a + 7 * b) % 997)) % 1000003) / F.lit(1000003.0)


def synthetic(spark: SparkSession, sf_dir: str, kind: str = "IND", d: int = 4, instances: int = 8, every: int = 1) -> DataFrame:
    """Correlated, independent or anti-correlated centres with 1 to `instances` instances in a box around each, from order keys; every: of how many keys one is taken, for experiments that vary the number of objects."""
    k = F.col("k")
    keys = table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("k"))
    keys = keys.where(F.col("k") % every == 0) if every > 1 else keys
    keys = keys.repartition("k")  # the keys, rather than their instances, go through the shuffle, however few splits their file has
    lit = lambda v: F.lit(v).cast("long")
    if kind == "IND":
        c = [1 + 9998 * _unit(k, lit(i)) for i in range(d)]
    elif kind == "COR":
        c = [1 + 9998 * (0.9 * _unit(k, lit(99)) + 0.1 * _unit(k, lit(i))) for i in range(d)]
    else:
        total = sum((_unit(k, lit(i)) for i in range(1, d)), _unit(k, lit(0)))
        c = [F.least(F.lit(9999.0), 1 + 9998 * _unit(k, lit(i)) * d * (0.45 + 0.1 * _unit(k, lit(98))) / F.greatest(F.lit(1e-6), total)) for i in range(d)]
    step = 64 if instances <= 63 else 1024
    rows = keys.select(k.alias("oid"), k, (1 + F.floor(instances * _unit(k, lit(77)))).cast("long").alias("n"), (1 + 199 * _unit(k, lit(55))).alias("w"), *(x.alias(f"c{i}") for i, x in enumerate(c)))
    j = rows.withColumn("iid", F.explode(F.sequence(F.lit(1).cast("long"), "n")))
    out = j.select("oid", "iid", "n", *(F.greatest(F.lit(0.0), F.col(f"c{i}") + F.col("w") * (_unit(step * k + F.col("iid"), lit(200 + i)) - 0.5)).alias(f"x{i}") for i in range(d)))
    return with_masses(out).select("oid", "iid", "p", *(f"x{i}" for i in range(d)))


def _unit_sql(a: str, b: str) -> str:
    return f"(((7919 * {a} + 104729 * {b} + 101 * ((31 * {a} + 17 * {b}) % 1009) * ((13 * {a} + 7 * {b}) % 997)) % 1000003) / 1000003e0)"


def synthetic_sql(kind: str = "IND", d: int = 4, instances: int = 8) -> str:
    if kind == "IND":
        c = [f"1 + 9998 * {_unit_sql('k', str(i))}" for i in range(d)]
    elif kind == "COR":
        c = [f"1 + 9998 * (0.9e0 * {_unit_sql('k', '99')} + 0.1e0 * {_unit_sql('k', str(i))})" for i in range(d)]
    else:
        total = " + ".join(_unit_sql("k", str(i)) for i in range(d))
        c = [f"least(9999e0, 1 + 9998 * {_unit_sql('k', str(i))} * {d} * (0.45e0 + 0.1e0 * {_unit_sql('k', '98')}) / greatest(1e-6, {total}))" for i in range(d)]
    step = 64 if instances <= 63 else 1024
    rows = f"SELECT o_orderkey::BIGINT AS k, (1 + floor({instances} * {_unit_sql('o_orderkey', '77')}))::BIGINT AS n, 1 + 199 * {_unit_sql('o_orderkey', '55')} AS w FROM orders"
    centred = f"SELECT k, n, w, {', '.join(f'{x} AS c{i}' for i, x in enumerate(c))} FROM ({rows})"
    each = f"SELECT *, unnest(range(1, n + 1)) AS iid FROM ({centred})"
    inner = f"SELECT k AS oid, iid, n, {', '.join(f'greatest(0e0, c{i} + w * ({_unit_sql(f'({step} * k + iid)', str(200 + i))} - 0.5e0)) AS x{i}' for i in range(d))} FROM ({each})"
    return _masses_sql(inner, ", ".join(f"x{i}" for i in range(d)))


def order_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uniform boxes round each order's items in two dimensions."""
    g = order_items(spark, sf_dir, 2).groupBy("oid").agg(F.array(F.min("x0"), F.min("x1")).alias("lo"), F.array(F.max("x0") + 50, F.max("x1") + 50).alias("hi"))
    return g.withColumn("kind", F.lit("uniform"))


ORDER_BOXES_SQL = f"SELECT oid, min(x0) AS a0, min(x1) AS a1, max(x0) + 50 AS b0, max(x1) + 50 AS b1 FROM ({order_items_sql(2)}) GROUP BY oid"


def key_boxes(spark: SparkSession, sf_dir: str, kind: str = "IND", d: int = 2, every: int = 1) -> DataFrame:
    """Uniform boxes of the synthetic kinds: centre and edge of each order key."""
    flat = synthetic(spark, sf_dir, kind, d, 8, every)
    g = flat.groupBy("oid").agg(*(F.min(f"x{i}").alias(f"a{i}") for i in range(d)), *(F.max(f"x{i}").alias(f"b{i}") for i in range(d)))
    return g.select("oid", F.array(*(F.col(f"a{i}") for i in range(d))).alias("lo"), F.array(*((F.col(f"b{i}") + 20) for i in range(d))).alias("hi"), F.lit("uniform").alias("kind"))


def order_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three objects with few enough worlds to enumerate: an order status, with an instance for each priority, as likely as it is among the status's orders; its point holds how far the cheapest and the
    first of those orders lie from the least price and the first day."""
    o = table(spark, sf_dir, "orders")
    oid = F.when(F.col("o_orderstatus") == "F", 1).when(F.col("o_orderstatus") == "O", 2).otherwise(3).cast("long")
    day = F.datediff("o_orderdate", F.lit("1992-01-01")) + F.col("o_totalprice") / 1000
    g = o.groupBy(oid.alias("oid"), F.substring("o_orderpriority", 1, 1).cast("long").alias("iid")).agg(F.count("*").alias("n"), F.min("o_totalprice").cast("double").alias("x0"), F.min(day).cast("double").alias("x1"))
    return g.select("oid", "iid", (F.floor(1024 * F.col("n") / F.sum("n").over(Window.partitionBy("oid"))) / F.lit(1024.0)).alias("p"), "x0", "x1")


KINDS_SQL = "SELECT oid, iid, floor(1024 * n::DOUBLE / sum(n) OVER (PARTITION BY oid)::DOUBLE) / 1024e0 AS p, x0, x1 FROM (SELECT CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 ELSE 3 END::BIGINT AS oid, substr(o_orderpriority, 1, 1)::BIGINT AS iid, count(*) AS n, min(o_totalprice)::DOUBLE AS x0, min(date_diff('day', DATE '1992-01-01', o_orderdate::DATE) + o_totalprice / 1000) AS x1 FROM orders GROUP BY 1, 2)"


def worked_example(spark: SparkSession) -> DataFrame:
    """Four objects with known answers: 0.9, 0.4, 0.036 and 0.74."""
    rows = [(1, 1, 0.5, 30.0, 40.0), (1, 2, 0.4, 5.0, 48.0), (2, 1, 0.2, 55.0, 20.0), (2, 2, 0.2, 65.0, 30.0), (3, 1, 0.8, 80.0, 60.0), (3, 2, 0.2, 66.0, 60.0), (4, 1, 0.4, 10.0, 70.0), (4, 2, 0.5, 70.0, 10.0)]
    return spark.createDataFrame(rows, "oid long, iid long, p double, x0 double, x1 double")


WORKED_SQL = "SELECT * FROM (VALUES (1::BIGINT, 1::BIGINT, 0.5e0, 30e0, 40e0), (1, 2, 0.4e0, 5e0, 48e0), (2, 1, 0.2e0, 55e0, 20e0), (2, 2, 0.2e0, 65e0, 30e0), (3, 1, 0.8e0, 80e0, 60e0), (3, 2, 0.2e0, 66e0, 60e0), (4, 1, 0.4e0, 10e0, 70e0), (4, 2, 0.5e0, 70e0, 10e0)) AS t(oid, iid, p, x0, x1)"
