"""Document fingerprints from content-defined chunks.

A rolling gear hash over the UTF-8 bytes puts a chunk's end where its top bits are zero: more bits are asked for before the normal
chunk size and fewer after it, within a least and a largest size, so sizes gather round the normal one and an edit moves only boundaries near it.
A fingerprint is the sorted set of chunk digests with their lengths (base64 of 8 + 2 bytes each). Containment is the length of the
digests that both have over the length of the first's.

Nulls: a null text is the empty text, whose fingerprint is empty; containment of it in an empty fingerprint is 1, in any other 0, like that of any in an empty one.
Rows of one doc_id are ordered by text; a null doc_id comes last in descending order.
"""

from __future__ import annotations

import base64
import hashlib
from bisect import bisect_left

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slots, table, texts

LEAST, NORMAL, MOST = 16, 64, 256
GEAR = np.random.default_rng(64).integers(0, 1 << 32, 256, dtype=np.uint32)
HARD, EASY = 8, 4  # leading zero bits asked for before and after the normal size
_RECORD = np.dtype([("digest", "<u8"), ("length", "<u2")])


def boundaries(data: bytes) -> list[int]:
    """Ends of the chunks of data."""
    n = len(data)
    if n <= LEAST:
        return [n] if n else []
    h = GEAR[np.frombuffer(data, np.uint8)]
    for step in (1, 2, 4, 8, 16):  # a window of 32 bytes by doubling
        h[step:] = h[step:] + (h[:-step] << np.uint32(step))
    easy = np.flatnonzero(h < np.uint32(1 << (32 - EASY)))
    hard = (easy[h[easy] < np.uint32(1 << (32 - HARD))] + 1).tolist()
    easy = (easy + 1).tolist()
    ends, at = [], 0
    while n - at > LEAST:
        i = bisect_left(hard, at + LEAST)
        if i < len(hard) and hard[i] < at + NORMAL:
            at = hard[i]
        else:
            i = bisect_left(easy, at + NORMAL)
            at = min(easy[i] if i < len(easy) else n, at + MOST, n)
        ends.append(at)
    if at < n:
        ends.append(n)
    return ends


def chunk_set(text: str) -> dict[int, int]:
    """digest -> length of the distinct chunks of a text."""
    data = text.encode("utf-8", "surrogatepass")
    out, at, digest = {}, 0, xxhash.xxh64_intdigest
    for end in boundaries(data):
        out[digest(data[at:end])] = end - at
        at = end
    return out


def encode(chunks: dict[int, int]) -> str:
    flat = np.empty(len(chunks), _RECORD)
    flat["digest"], flat["length"] = list(chunks), list(chunks.values())
    return base64.b64encode(np.sort(flat).tobytes()).decode()


def decode(fingerprint: str) -> dict[int, int]:
    flat = np.frombuffer(base64.b64decode(fingerprint), _RECORD)
    return dict(zip(flat["digest"].tolist(), flat["length"].tolist()))


def containment(a: dict[int, int], b: dict[int, int]) -> float:
    if not a:
        return float(not b)
    return sum(n for d, n in a.items() if d in b) / sum(a.values())


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint) of each whole text."""

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([encode(chunk_set(t)) for t in texts(b.column("text"))], pa.string())], names=["doc_id", "fingerprint"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, fingerprint string")


def in_descending_runs(docs: DataFrame) -> DataFrame:
    """docs(doc_id, text) in ranges of ids, each sorted downwards and closed by a copy (`after`) of the row that follows its last.

    One shuffle of the texts and no global window: the driver holds one id a range.
    """
    ids = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("key"))
    count = ids.count()
    parts = max(2 * slots(docs.sparkSession), count // 20_000)
    cuts = sorted({int(x) for x in ids.select(F.col("key").cast("double").alias("key")).approxQuantile("key", [i / parts for i in range(1, parts)], 0.2 / parts)}) if count else []
    bounds = np.array(cuts, np.int64)

    @F.pandas_udf("int")
    def place(key: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(bounds, key.to_numpy(), "right").astype("i4"))

    tops = {r["part"]: r["top"] for r in ids.groupBy(place("key").alias("part")).agg(F.max("key").alias("top")).collect()}
    used = sorted(tops)
    above = {p: q for p, q in zip(used, [*used[1:], used[0]])} if used else {}  # the highest range is followed by the lowest
    rule = docs.sparkSession.createDataFrame([(p, tops[p], q) for p, q in above.items()], "part int, top long, above int")
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("key", F.coalesce("doc_id", F.lit(-(1 << 63)))).withColumn("part", place("key"))
    both = keyed.join(F.broadcast(rule), "part").select("doc_id", "text", "key", F.explode(F.when(F.col("key") == F.col("top"), F.array(F.struct(F.col("part").alias("to"), F.lit(False).alias("after")), F.struct(F.col("above").alias("to"), F.lit(True).alias("after")))).otherwise(F.array(F.struct(F.col("part").alias("to"), F.lit(False).alias("after"))))).alias("x"))
    dealt = both.select("doc_id", "text", "key", "x.to", "x.after").repartitionById(len(cuts) + 1, F.col("to"))
    return dealt.sortWithinPartitions("to", "after", F.desc("key"), "text")


def edited_neighbours(docs: DataFrame) -> DataFrame:
    """Each text's fingerprint, that of its edited text and how far they and the next document's contain it."""
    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]

    def row(doc, text, own, following, other):
        n = len(text)
        edited = text[: n - n // 2] + following[: n // 2]
        changed = chunk_set(edited)
        return (doc, n, hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), encode(own), encode(changed), containment(own, changed), containment(own, other))

    def run(batches):
        last = None
        for b in batches:
            rows = []
            for doc, text, to, after in zip(b.column("doc_id").to_pylist(), texts(b.column("text")), b.column("to").to_pylist(), b.column("after").to_pylist()):
                now = (doc, text, None, to, after)
                if last and last[3] == to and not last[4]:
                    own = last[2] if last[2] is not None else chunk_set(last[1])
                    other = own if text == last[1] else chunk_set(text)
                    rows.append(row(last[0], last[1], own, text, other))
                    now = (doc, text, other, to, after)
                last = now
            if rows:
                kinds = [pa.int64(), pa.int64(), *[pa.string()] * 3, pa.float64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

    return in_descending_runs(docs).select("doc_id", "text", "to", "after").mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")


def op2_gear_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edited_neighbours(table(spark, sf_dir, "documents"))
