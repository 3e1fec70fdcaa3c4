"""SimHash near-duplicates: pivot distance tables discard pairs by their largest coordinate difference.

A document is a 64-bit fingerprint. Two fingerprints within `max_distance` bits agree on all but `max_distance` of any
`bands` bands, so every such pair meets under one of the C(bands, max_distance) keys made of the agreeing bands.
The number of bands follows the number of fingerprints, so that keys stay selective. Among
the fingerprints of a key the distances to reference fingerprints (pivots) are tabulated; by the triangle
inequality a pair whose distances to any pivot differ by more than `max_distance` is discarded, the first pivot as a sorted
window, the others as a maximum over coordinates; survivors are verified bit by bit. A key gives back
a spanning forest of its links, not all pairs, so a group of copies costs rows in proportion to its size. A key shared by very many is split over tasks
on its free bits.

Nulls: a null text is the empty text (fingerprint zero, linked like any other); a null doc_id gets a fingerprint and a
component, which is null only if no document of the component has an id. Repeated rows stay repeated. Extra columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, slots, table, texts
from .components import connected_components

PIVOTS = 16
RUN = 2048  # a key with more fingerprints is keyed again, for other tasks, on the bits it does not fix
LEVELS = 5


def shingle_hashes(text: str, width: int, distinct: bool) -> np.ndarray:
    words = text.encode().lower().split()  # bytes: only A-Z are lowered, only ASCII white space parts words
    parts = words if width == 1 or not words else [b" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    if distinct:
        parts = set(parts)
    digest = xxhash.xxh64_intdigest
    return np.array([digest(p, 42) for p in parts], dtype="<u8")


def viewed(hashes: np.ndarray, view: int) -> np.ndarray:
    """Hashes as drawn by another function: view 0 is the hashes themselves, the others are mixed by shifts and odd factors."""
    if not view:
        return hashes
    z = hashes + np.uint64(view * 0x9E3779B97F4A7C15 % (1 << 64))
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def majority_bits(hashes: np.ndarray) -> int:
    """A bit is 1 if it is set in over half of the hashes; signed."""
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 16):
        ones += np.unpackbits(hashes[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, width: int = 3, distinct: bool = False, views: int = 1) -> DataFrame:
    """(doc_id, fp0, fp1, ...): a signed 64-bit SimHash of each whole text in each view."""
    names = [f"fp{i}" for i in range(views)]

    def run(batches):
        for b in batches:
            rows = []
            for t in texts(b.column("text")):
                h = shingle_hashes(t, width, distinct)
                rows.append([majority_bits(viewed(h, v)) for v in range(views)])
            cols = list(zip(*rows)) or [()] * views
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array(c, pa.int64()) for c in cols)], names=["doc_id", *names])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, " + ", ".join(f"{n} long" for n in names))


def band_masks(bands: int, agree: int, free: int = (1 << 64) - 1) -> list[int]:
    """Masks of `agree` out of `bands` bands over the free bits."""
    bits = [1 << i for i in range(64) if free >> i & 1]
    cut = np.linspace(0, len(bits), bands + 1).astype(int)
    band = [sum(bits[a:b]) for a, b in zip(cut, cut[1:])]
    return [sum(c) for c in combinations(band, agree)]


def bands_for(n: int, max_distance: int) -> int:
    """The fewest bands by which a key holds few of n evenly spread fingerprints."""
    for extra in range(1, 5):
        bands = max_distance + extra
        if n / 2.0 ** (64 * extra / bands) <= 4:
            return bands
    return max_distance + 4


def _pivots() -> np.ndarray:
    return np.random.default_rng(20240229).integers(0, 1 << 64, PIVOTS, dtype=np.uint64)


def spanning_links(x: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of the distinct fingerprints x that link them up exactly as all pairs within `most` bits would."""
    far = np.bitwise_count(x[:, None] ^ _pivots()[None]).astype(np.int8)
    order = np.argsort(far[:, 0], kind="stable")
    x, far = x[order], far[order]
    first = far[:, 0]
    low, high = np.searchsorted(first, first - most), np.searchsorted(first, first + most, "right")
    alive = np.ones(len(x), bool)
    left, right = [], []
    for start in range(len(x)):
        if not alive[start]:
            continue
        alive[start] = False
        todo = [start]
        while todo:
            i = todo.pop()
            near = low[i] + np.flatnonzero(alive[low[i] : high[i]])
            near = near[np.abs(far[near] - far[i]).max(1, initial=0) <= most]
            near = near[np.bitwise_count(x[near] ^ x[i]) <= most]
            alive[near] = False
            left += [x[i]] * len(near)
            right += x[near].tolist()
            todo += near.tolist()
    return np.array(left, np.uint64), np.array(right, np.uint64)


def rekeyed(group: np.ndarray, used: np.ndarray, fp: np.ndarray, most: int, extra: int) -> tuple[np.ndarray, ...]:
    """(row, group, used): the keys of each fingerprint on `extra` of `most + extra` bands of the bits that are not in use, one key a mask."""
    rows, groups, marks = [], [], []
    for mark in np.unique(used):
        own = np.flatnonzero(used == mark)
        for combo, mask in enumerate(band_masks(most + extra, extra, ~int(mark) & (1 << 64) - 1)):
            rows.append(own)
            groups.append(viewed(viewed(group[own] + np.uint64(combo + 1), 1) ^ (fp[own] & np.uint64(mask)), 2))
            marks.append(np.full(len(own), mark | np.uint64(mask), np.uint64))
    return tuple(np.concatenate(c) if c else np.zeros(0, np.uint64) for c in (rows, groups, marks))


def links(prints: DataFrame, max_distance: int = 3) -> DataFrame:
    """prints(view, fp): distinct fingerprints of one view or more. (view, a, b): enough of a view's pairs within max_distance to connect what all of them connect.

    Fingerprints that agree on a key form a group. A group of over RUN is not solved where it is met: its rows go out again under keys on the
    bits that are still free, dealt to all tasks anew, up to LEVELS times; nothing but RUN rows of a group is held before that.
    """
    spark, names = prints.sparkSession, ["hot", "view", "grp", "used", "a", "b"]
    schema = "hot boolean, view int, grp long, used long, a long, b long"
    sizes = prints.groupBy("view").count().agg(F.max("count").alias("most"), F.sum("count").alias("all")).first()
    extra = bands_for(sizes["most"] or 0, max_distance) - max_distance

    def rows(hot, view, grp, used, a, b):
        kinds = (np.int32, np.int64, np.int64, np.int64, np.int64)
        cols = [pa.array(np.ascontiguousarray(c).astype(k) if c.dtype.itemsize != np.dtype(k).itemsize else np.ascontiguousarray(c).view(k)) for c, k in zip((view, grp, used, a, b), kinds)]
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(view), hot)), *cols], names=names)

    def key(batches, extra: int):
        for b in batches:
            view, grp, used, fp = (b.column(n).to_numpy(zero_copy_only=False) for n in ("view", "grp", "used", "a"))
            for at in range(0, len(fp), 20_000):
                v, g, u, f = (c[at : at + 20_000] for c in (view, grp.view(np.uint64), used.view(np.uint64), fp.view(np.uint64)))
                row, group, mark = rekeyed(g, u, f, max_distance, extra)
                yield rows(True, v[row], group, mark, f[row], f[row])

    def solve(batches, last: bool):
        held, hot = None, None  # rows of the group at the end of the last batch; the group that is too large

        def done(view, grp, used, fp):
            edge = np.flatnonzero((np.diff(grp) != 0) | (np.diff(view) != 0)) + 1
            starts, ends = np.r_[0, edge], np.r_[edge, len(fp)]
            out = [(view[s], *spanning_links(fp[s:e].view(np.uint64), max_distance)) for s, e in zip(starts, ends) if e - s > 1]
            out = [o for o in out if len(o[1])]
            if out:
                v = np.repeat([o[0] for o in out], [len(o[1]) for o in out])
                a, b = (np.concatenate(x) for x in list(zip(*out))[1:])
                yield rows(False, v, np.zeros(len(v), np.int64), np.zeros(len(v), np.int64), a, b)

        for batch in batches:
            if not batch.num_rows:
                continue
            now = [batch.column(n).to_numpy(zero_copy_only=False) for n in ("view", "grp", "used", "a")]
            if held:
                now = [np.concatenate(c) for c in zip(held, now)]
            view, grp, used, fp = now
            edge = np.r_[0, np.flatnonzero((np.diff(grp) != 0) | (np.diff(view) != 0)) + 1, len(fp)]
            size = np.repeat(np.diff(edge), np.diff(edge))
            out = (size > RUN) & (not last)
            if hot is not None:
                out |= (grp == hot[1]) & (view == hot[0])
            rest = ~out
            rest[edge[-2] :] = False  # the group at the end may go on
            if out.any():
                yield rows(True, view[out], grp[out], used[out], fp[out], fp[out])
            if rest.any():
                yield from done(view[rest], grp[rest], used[rest], fp[rest])
            hot = (view[-1], grp[-1]) if out[-1] else None
            held = None if out[-1] else [c[edge[-2] :] for c in now]
        if held:
            yield from done(*held)

    parts = max(slots(spark), (sizes["all"] or 0) * len(band_masks(max_distance + extra, extra)) // 2_000_000 + 1)
    zero = F.lit(0).cast("long")
    todo = prints.select(F.lit(True).alias("hot"), F.col("view").cast("int").alias("view"), zero.alias("grp"), zero.alias("used"), F.col("fp").alias("a"), F.col("fp").alias("b"))
    found = []
    for level in range(LEVELS):
        step, final = (extra if not level else 1), level == LEVELS - 1
        keyed = todo.mapInArrow(lambda it, e=step: key(it, e), schema).drop("hot", "b")
        dealt = keyed.repartition(parts, "view", "grp").sortWithinPartitions("view", "grp")
        out = durable(dealt.mapInArrow(lambda it, f=final: solve(it, f), schema))
        found.append(out.where("not hot").select("view", "a", "b"))
        todo = out.where("hot")
        if final or todo.isEmpty():
            break
    every = found[0]
    for more in found[1:]:
        every = every.unionByName(more)
    return every.distinct()


def near_duplicates(docs: DataFrame, width: int = 3, max_distance: int = 3) -> DataFrame:
    """(doc_id, fingerprint, component_id) for each row of docs(doc_id, text); exact over all pairs."""
    prints = durable(fingerprints(docs, width).withColumnRenamed("fp0", "fp"))
    # fingerprints are the nodes: copies never become pairs
    nodes = durable(prints.groupBy("fp").agg(F.min("doc_id").alias("low")))
    roots = connected_components(links(nodes.select(F.lit(0).alias("view"), "fp"), max_distance).select("a", "b"))
    joined = nodes.join(roots, nodes.fp == roots.node, "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    ids = joined.groupBy("root").agg(F.min("low").alias("component_id"))
    named = joined.join(ids, "root").select("fp", "component_id")
    return prints.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_simhash_pivots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
