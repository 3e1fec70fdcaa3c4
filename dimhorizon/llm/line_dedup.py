"""Line dedup by distinct-site spread.

A HyperLogLog sketch of the sites of every line hash merges by aggregation. Lines whose estimate is clearly over the
limit are boilerplate; those near it get an exact distinct count; the rest are left. A boilerplate line stays
in the document with the least doc_id that has it and is taken out of every other, so no passage is lost altogether.

A line is text between newlines, compared without outer spaces; those under `least_chars` characters are never boilerplate. A null
text stays null and has no line; a null site counts as one site; a null doc_id is no keeper unless nothing else has the line. Repeated rows are
treated alike. Other columns pass through; n_chars, where there is one, is made to fit the new text. Documents are never dropped, even if their text becomes empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, table

REGISTERS = 10  # log2; relative error 1.04 / sqrt(1024)
SALTS = 16
ERROR = 3 * 1.04 / 2 ** (REGISTERS / 2)


def _lines(docs: DataFrame, site: str, least_chars: int) -> DataFrame:
    d = docs.select(F.col("doc_id").alias("doc"), F.coalesce(F.col(site).cast("string"), F.lit("")).alias("site"), F.xxhash64("text").alias("copy"), F.posexplode(F.split("text", "\n", -1)).alias("pos", "line"))
    d = d.withColumn("line", F.trim("line")).where(F.length("line") >= least_chars)
    return d.select("doc", "copy", "pos", "site", F.xxhash64("line").alias("hash"), F.length("line").alias("size"))


def boilerplate(docs: DataFrame, site: str = "source", least_sites: int = 10, least_chars: int = 20) -> DataFrame:
    """(hash, size, keeper) of each line on at least least_sites sites."""
    lines = _lines(docs, site, least_chars)
    spread = lines.groupBy("hash", "size").agg(F.hll_sketch_estimate(F.hll_sketch_agg("site", F.lit(REGISTERS))).alias("sites"), F.min("doc").alias("keeper"))
    found = durable(spread.where(F.col("sites") >= least_sites * (1 - ERROR) - 1))
    clear = F.col("sites") > least_sites * (1 + ERROR) + 1
    near = found.where(~clear)
    if not near.isEmpty():
        exact = lines.join(near.select("hash", "size"), ["hash", "size"], "left_semi").groupBy("hash", "size", "site").agg(F.lit(1).alias("one")).groupBy("hash", "size").agg(F.count("*").alias("exact")).where(F.col("exact") >= least_sites)
        near = near.join(exact.select("hash", "size"), ["hash", "size"], "left_semi")
    return found.where(clear).unionByName(near).select("hash", "size", "keeper")


def _without(lines: Column, gone: Column) -> Column:
    """lines but those at the places gone, joined again: the runs between the places are sliced out, in time linear in lines and places."""
    cuts = F.concat(F.array(F.lit(-1)), F.array_sort(gone), F.array(F.size(lines)))
    runs = F.transform(F.sequence(F.lit(1), F.size(cuts) - 1), lambda i: F.slice(lines, F.get(cuts, i - 1) + 2, F.get(cuts, i) - F.get(cuts, i - 1) - 1))
    return F.array_join(F.flatten(runs), "\n")


def dedup_lines(docs: DataFrame, site: str = "source", least_sites: int = 10, least_chars: int = 20, counts: bool = False) -> DataFrame:
    """docs with boilerplate lines taken out of their texts; counts adds n_lines and n_removed."""
    bad = boilerplate(docs, site, least_sites, least_chars)
    # a line may make up much of all rows, so its rows go to SALTS tasks, with a copy of the line's own row in each
    salted = bad.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    lines = _lines(docs, site, least_chars).withColumn("salt", F.pmod(F.hash("doc", "pos"), F.lit(SALTS)))
    hit = lines.join(salted, ["hash", "size", "salt"]).where(~F.col("doc").eqNullSafe(F.col("keeper")))
    hit = hit.groupBy("doc", "copy").agg(F.collect_set("pos").alias("gone"))
    d = docs.alias("d").join(hit.alias("h"), F.col("d.doc_id").eqNullSafe(F.col("h.doc")) & (F.xxhash64("d.text") == F.col("h.copy")), "left")
    whole = F.split("d.text", "\n", -1)
    text = F.when(F.col("h.gone").isNull(), F.col("d.text")).otherwise(_without(whole, F.col("h.gone")))
    kept = [text.alias("text") if c == "text" else F.when(F.col("h.gone").isNull(), F.col("d.n_chars")).otherwise(F.length(text)).cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(f"d.`{c}`") for c in docs.columns]
    more = [F.coalesce(F.size(whole), F.lit(0)).cast("long").alias("n_lines"), F.coalesce(F.size("h.gone"), F.lit(0)).cast("long").alias("n_removed")] if counts else []
    return d.select(*kept, *more)


def op10_line_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return dedup_lines(docs, counts=True).select("doc_id", "n_lines", "n_removed", F.sha2("text", 256).alias("clean_sha256"))


OP10_SQL = """
WITH pieces AS (
  SELECT doc_id, text, source, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pos FROM documents
), bad AS (
  SELECT trim(line) AS line, min(doc_id) AS keeper FROM pieces WHERE length(trim(line)) >= 20
  GROUP BY 1 HAVING count(DISTINCT coalesce(source, '')) >= 10
), marked AS (
  SELECT p.doc_id, p.line, p.pos, b.line IS NOT NULL AND p.doc_id IS DISTINCT FROM b.keeper AS gone FROM pieces p LEFT JOIN bad b ON trim(p.line) = b.line
)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE gone)::BIGINT AS n_removed,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS clean_sha256
FROM marked GROUP BY doc_id
"""
