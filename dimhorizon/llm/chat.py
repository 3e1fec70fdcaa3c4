"""Chat formatting by perspective rotation, with built-in functions only.

For every participant of a conversation the dialogue is rendered once with that speaker as the assistant, every other as a user under
its own name, and the loss mask covering that speaker's words. Roles of `context` (system) set the scene: they are rendered under their role, never rotated and never
trained on. A long conversation is rendered in units of at most `span` turns: by blocks of `span` turn numbers, and within a block, should turn numbers repeat, by parts of `span` rows. The context
turns that open a conversation come first in every unit, so none lacks its scene.

Masks are code-point ranges [start, end) of the rendered text. Nulls: a null text is empty; a null role is the participant 'unknown'; a null turn comes first,
in block 0; a null conv_id is a conversation of its own. Turns that tie are ordered by role, then text; repeated rows are repeated turns. A conversation of context turns alone gives no row.
Marks in a text are parted by a space so they can't close a turn. In a name, per cent signs, angle brackets and white space are written as per cent and two hex digits, so that different names
stay different and none can open a turn. Other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import table

OPEN, CLOSE = "<|im_start|>", "<|im_end|>"
ESCAPED = ("%", "<", ">", " ", "\t", "\n", "\v", "\f", "\r", "\u0085", "\u2028", "\u2029")  # the per cent sign first


def _code(mark: str) -> str:
    return "".join(f"%{b:02X}" for b in mark.encode())


def _safe(text: Column) -> Column:
    return F.replace(F.coalesce(text.cast("string"), F.lit("")), F.lit("<|"), F.lit("< |"))


def _name(role: Column) -> Column:
    return reduce(lambda c, m: F.replace(c, F.lit(m), F.lit(_code(m))), ESCAPED, role)


def rotate(turns: DataFrame, context: tuple[str, ...] = ("system",), span: int = 64) -> DataFrame:
    """(conv_id, perspective, block, part, n_turns, n_target_turns, rendered, mask)"""
    t = turns.select(F.col("conv_id"), F.floor(F.coalesce(F.col("turn"), F.lit(0)) / span).cast("long").alias("block"), F.col("turn").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("unknown")).alias("role"), _safe(F.col("text")).alias("text"))
    order = Window.partitionBy("conv_id", "block").orderBy(F.asc_nulls_first("turn"), "role", "text")
    t = t.withColumn("part", F.floor((F.row_number().over(order) - 1) / span).cast("long"))
    units = t.groupBy("conv_id", "block", "part").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    speakers = F.filter(F.array_distinct(F.transform("turns", lambda x: x["role"])), lambda r: ~r.isin(*context))
    # the speakers of a conversation are those of any of its units; partial sets, then one row each
    who = units.select("conv_id", F.explode(speakers).alias("perspective")).distinct().withColumnRenamed("conv_id", "conv")
    # its opening: the context turns before anyone speaks, at most a unit of them
    speaks = F.array_position(F.transform("turns", lambda x: ~x["role"].isin(*context)), F.lit(True))
    opening = F.when(speaks > 0, F.slice("turns", F.lit(1), (speaks - 1).cast("int"))).otherwise(F.col("turns"))
    opens = units.groupBy(F.col("conv_id").alias("conv")).agg(F.min_by(opening, F.struct("block", "part")).alias("opening"), F.min(F.struct("block", "part")).alias("first"))
    scene = who.join(opens.withColumnRenamed("conv", "c"), F.col("conv").eqNullSafe(F.col("c"))).drop("c")
    each = units.join(scene, F.col("conv_id").eqNullSafe(F.col("conv")))
    me = F.col("perspective")

    def head(x: Column) -> Column:
        name = F.when(x["role"] == me, F.lit("assistant")).when(x["role"].isin(*context), x["role"]).otherwise(F.concat(F.lit("user name="), _name(x["role"])))
        return F.concat(F.lit(OPEN), name, F.lit("\n"))

    ahead = F.when(F.struct("block", "part") == F.col("first"), F.slice("opening", 1, 0)).otherwise(F.col("opening"))
    parts = F.transform(F.concat(ahead, F.col("turns")), lambda x: F.struct(head(x).alias("head"), F.concat(x["text"], F.lit(CLOSE)).alias("body"), (x["role"] == me).alias("mine")))
    empty = F.struct(F.lit(0).cast("long").alias("at"), F.expr("cast(array() as array<struct<start:bigint,end:bigint>>)").alias("spans"))

    def add(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["head"])
        end = start + F.length(x["body"])
        more = F.when(x["mine"], F.concat(acc["spans"], F.array(F.struct(start.alias("start"), end.alias("end"))))).otherwise(acc["spans"])
        return F.struct((end + 1).alias("at"), more.alias("spans"))

    out = each.withColumn("parts", parts)
    return out.select(
        "conv_id", "perspective", "block", "part", F.size("turns").cast("long").alias("n_turns"), F.size(F.filter("parts", lambda x: x["mine"])).cast("long").alias("n_target_turns"),
        F.array_join(F.transform("parts", lambda x: F.concat(x["head"], x["body"], F.lit("\n"))), "").alias("rendered"),
        F.aggregate("parts", empty, add, lambda acc: acc["spans"]).alias("mask"),
    )


def op4_perspective_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = rotate(table(spark, sf_dir, "conversations"))
    spans = F.array_join(F.transform("mask", lambda m: F.concat_ws(":", m["start"].cast("string"), m["end"].cast("string"))), ",")
    return out.select("conv_id", "perspective", "block", "part", "n_turns", "n_target_turns", "rendered", spans.alias("mask"))


_NAME = reduce(lambda c, m: f"replace({c}, chr({ord(m)}), '{_code(m)}')", ESCAPED, "t.role")
OP4_SQL = f"""
WITH rows_ AS (
  SELECT conv_id, floor(coalesce(turn, 0) / 64e0)::BIGINT AS block, turn, coalesce(role, 'unknown') AS role, replace(coalesce(text, ''), '<|', '< |') AS text
  FROM conversations
), t AS (
  SELECT *, row_number() OVER (PARTITION BY conv_id, block ORDER BY turn NULLS FIRST, role, text) AS rn, (rn - 1) // 64 AS part FROM rows_
), firsts AS (
  SELECT conv_id, min(block) AS block, coalesce(min(CASE WHEN role <> 'system' THEN rn END), 65) AS speaks
  FROM (SELECT *, min(block) OVER (PARTITION BY conv_id) AS least FROM t) WHERE block = least AND part = 0 GROUP BY conv_id
), opening AS (
  SELECT t.conv_id, t.rn, t.role, t.text, f.block FROM t JOIN firsts f ON t.conv_id IS NOT DISTINCT FROM f.conv_id AND t.block = f.block AND t.part = 0 AND t.rn < f.speaks
), units AS (SELECT DISTINCT conv_id, block, part FROM t
), every AS (
  SELECT conv_id, block, part, 1 AS own, rn, role, text FROM t
  UNION ALL SELECT u.conv_id, u.block, u.part, 0, o.rn, o.role, o.text FROM units u JOIN opening o ON u.conv_id IS NOT DISTINCT FROM o.conv_id AND (u.block <> o.block OR u.part <> 0)
), who AS (SELECT DISTINCT conv_id, role AS perspective FROM t WHERE role <> 'system'
), parts AS (
  SELECT t.conv_id, w.perspective, t.block, t.part, t.own, t.rn,
    '<|im_start|>' || CASE WHEN t.role = w.perspective THEN 'assistant' WHEN t.role = 'system' THEN 'system' ELSE 'user name=' || {_NAME} END || chr(10) AS head,
    t.text || '<|im_end|>' AS body, t.role = w.perspective AS mine
  FROM every t JOIN who w ON t.conv_id IS NOT DISTINCT FROM w.conv_id
), placed AS (
  SELECT *, sum(length(head) + length(body) + 1) OVER (PARTITION BY conv_id, perspective, block, part ORDER BY own, rn ROWS UNBOUNDED PRECEDING) - length(body) - 1 AS start
  FROM parts
)
SELECT conv_id, perspective, block, part, sum(own)::BIGINT AS n_turns, count(*) FILTER (WHERE mine)::BIGINT AS n_target_turns,
  string_agg(head || body || chr(10), '' ORDER BY start) AS rendered,
  coalesce(string_agg(start::BIGINT::VARCHAR || ':' || (start + length(body))::BIGINT::VARCHAR, ',' ORDER BY start) FILTER (WHERE mine), '') AS mask
FROM placed GROUP BY conv_id, perspective, block, part
"""
