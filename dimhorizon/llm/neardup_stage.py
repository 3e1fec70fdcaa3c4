"""Near-duplicate removal for a corpus: SimHash candidates and an exact search over rare shingles, each link confirmed on five-word shingles.

Texts that are the same are one from the start. Fingerprints of the distinct words of a text, in VIEWS hash functions, link through the pivot search of simhash.py; that finds
copies with scattered changes. Similar sets of shingles that it leaves apart are found by their rarest shingles: of two sets whose Jaccard similarity is at least t, each has a
shingle of the other's among all but its ceil(t n) - 1 commonest, and the first one they share stands early enough in both for the rest to reach the overlap asked for. Any one order of shingles is
right; ours goes by a sketch of all shingles' counts, so that what many texts share comes last.

No link is thinned out before it is confirmed. In a first pass, each text of a shingle's group is held against the one in which the shingle stands earliest, and all pairs of small groups are tried;
in the second, the pairs of larger groups that confirmed links have left apart. Together they test every pair that could be similar and isn't connected yet, so the groups are those of all pairs at the
threshold (shingles being 56-bit hashes). Members of a very common shingle are dealt to several tasks, larger groups are solved in pairs of blocks, and a much-compared text goes to several tasks.

One document, that of the least id, stays of each connected group.
Nulls: null texts are copies of each other and of the empty text; a null doc_id stays only if its group has no other. Of repeated rows one stays. Other columns pass through.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, slots, texts
from .components import connected_components
from .shingles import jaccard, shingle_sets, word_and_shingle_sets
from .simhash import links, majority_bits, viewed

VIEWS = 2
WIDTH, PART = 1 << 18, 1 << 12  # counters of the sketch, and of a row of it
SMALL = 16  # all pairs of a group of so many are tried at once
HOT = 512  # a shingle the sketch puts in more texts than this is dealt to several tasks
BLOCK = 1024  # members of a larger group in a block
SHARE = 256  # partners of a text that are tested in one task
BITS = 26  # of a number of shingles where a row's numbers share a word, as they do in the largest shuffle


def similarity(a: str, b: str) -> float:
    return jaccard(*shingle_sets([a, b]))


def overlap(n, m, least: float):
    """Shingles that sets of n and m have to share."""
    return np.ceil(least / (1 + least) * (n + m) - 1e-9)


def _once(batches):
    """(copy, text) of each batch, each copy once a task."""
    seen: set[int] = set()
    for b in batches:
        copy, text = b.column("copy").to_pylist(), texts(b.column("text"))
        new = []
        for i, c in enumerate(copy):
            if c not in seen:
                seen.add(c)
                new.append(i)
        for at in range(0, len(new), 512):
            own = new[at : at + 512]
            yield [copy[i] for i in own], [text[i] for i in own]


def drawn(one: DataFrame) -> DataFrame:
    """(copy, fp, part, counts): fingerprints of each text, and each task's counts of shingles in WIDTH counters, in parts."""

    def run(batches):
        counts = np.zeros(WIDTH, np.int64)
        names = ["copy", "fp", "part", "counts"]
        for copy, text in _once(batches):
            words, shingles = word_and_shingle_sets(text)
            prints = [[majority_bits(viewed(w, 7 + v)) for v in range(VIEWS)] for w in words]
            np.add.at(counts, (np.concatenate(shingles) % np.uint64(WIDTH)).astype(np.int64), 1)
            yield pa.RecordBatch.from_arrays([pa.array(copy, pa.int64()), pa.array(prints, pa.list_(pa.int64())), pa.nulls(len(copy), pa.int32()), pa.nulls(len(copy), pa.binary())], names=names)
        if counts.any():
            rows = counts.reshape(-1, PART).astype("<u4")
            yield pa.RecordBatch.from_arrays([pa.nulls(len(rows), pa.int64()), pa.nulls(len(rows), pa.list_(pa.int64())), pa.array(np.arange(len(rows)), pa.int32()), pa.array([r.tobytes() for r in rows], pa.binary())], names=names)

    return one.mapInArrow(run, "copy long, fp array<long>, part int, counts binary")


def ranks(sketch: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """For each counter its rank, higher the more its count stands out, and the number of tasks to which its shingles are dealt; the tables of all tasks are summed part by part, rows streaming."""

    def add(batches):
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for part, row in zip(b.column("part").to_pylist(), b.column("counts").to_pylist()):
                sums[part] = sums.get(part, 0) + np.frombuffer(row, "<u4").astype(np.int64)
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([s.tobytes() for s in sums.values()], pa.binary())], names=["part", "counts"])

    total = np.zeros(WIDTH, np.int64)
    for r in sketch.repartition(min(slots(sketch.sparkSession), WIDTH // PART), "part").mapInArrow(add, "part int, counts binary").collect():  # WIDTH numbers, whatever the input
        total[r["part"] * PART : (r["part"] + 1) * PART] = np.frombuffer(r["counts"], np.int64)
    mean = np.median(total)
    noise = 4 * np.sqrt(mean)
    rank = np.minimum(255, 8 * np.log2(1 + np.maximum(0, total - mean) / (noise + 4))).astype(np.uint8)
    return rank, np.clip(np.ceil((total - mean - noise) / HOT), 1, 2000).astype(np.int16)


def _confirmed(pairs: DataFrame, held: DataFrame, least: float) -> DataFrame:
    """pairs(hub, other), held(copy, text) -> (a, b): the pairs that are similar. A hub's partners are tested in shares, each with the hub's text once."""
    spark = pairs.sparkSession
    many = pairs.groupBy("hub").agg(F.ceil(F.count("*") / SHARE).cast("int").alias("shares"))
    dealt = durable(pairs.join(many, "hub").select("hub", "other", F.pmod(F.hash("other"), F.col("shares")).alias("share")))
    hubs = dealt.select("hub", "share").distinct().join(held, F.col("hub") == F.col("copy")).select("hub", "share", F.lit(0).alias("kind"), "copy", "text")
    others = dealt.join(held, F.col("other") == F.col("copy")).select("hub", "share", F.lit(1).alias("kind"), "copy", "text")
    rows = hubs.unionByName(others).repartition(slots(spark), "hub", "share").sortWithinPartitions("hub", "share", "kind")

    def test(batches):
        own = None
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                b = batch.slice(at, 256)
                a, c = [], []
                for hub, kind, copy, s in zip(*(b.column(n).to_pylist() for n in ("hub", "kind", "copy")), shingle_sets(texts(b.column("text")))):
                    if not kind:
                        own = s
                    elif jaccard(own, s) >= least - 1e-12:
                        a.append(hub)
                        c.append(copy)
                if a:
                    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(c, pa.int64())], names=["a", "b"])

    return rows.mapInArrow(test, "a long, b long")


def _unique(pairs: DataFrame) -> DataFrame:
    """pairs(hub, other), each unordered pair once."""
    low, high = F.least("hub", "other"), F.greatest("hub", "other")
    one = pairs.where("hub <> other").groupBy(low.alias("low"), high.alias("high")).agg(F.min("hub").alias("hub"))
    return one.select("hub", F.when(F.col("hub") == F.col("low"), F.col("high")).otherwise(F.col("low")).alias("other"))


def rare_keys(one: DataFrame, tables: tuple[np.ndarray, np.ndarray], least: float) -> DataFrame:
    """(key, copy, size): the shingles of each text that a similar one may share first; size holds, from its high bits on, the tasks its group is dealt to, the text's number n of shingles, and how many are left from this one on."""
    tables = one.sparkSession.sparkContext.broadcast(tables)

    def run(batches):
        for copy, text in _once(batches):
            rank, salt = tables.value
            keys, copies, sizes, left = [], [], [], []
            for c, s in zip(copy, shingle_sets(text)):
                n = len(s)
                order = np.sort(s | rank[(s % np.uint64(WIDTH)).astype(np.int64)].astype(np.uint64) << np.uint64(56))
                key = order[: n - math.ceil(least * n - 1e-9) + 1] if n else np.array([(1 << 64) - 1], np.uint64)
                keys.append(key)
                copies.append(np.full(len(key), c))
                sizes.append(np.full(len(key), n))
                left.append(n - np.arange(len(key)))
            key, c, n, m = (np.concatenate(x) for x in (keys, copies, sizes, left))
            many = salt[(key % np.uint64(WIDTH)).astype(np.int64)].astype(np.int64)
            size = many << 2 * BITS | n.astype(np.int64) << BITS | m
            for at in range(0, len(key), 50_000):
                s = slice(at, at + 50_000)
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)[s]), pa.array(c[s], pa.int64()), pa.array(size[s])], names=["key", "copy", "size"])

    return one.mapInArrow(run, "key long, copy long, size long")


def _unpacked(size):
    """(salts, n, left) of a size, a number or an array."""
    return size >> 2 * BITS, size >> BITS & (1 << BITS) - 1, size & (1 << BITS) - 1


def fits(n, left, m, left_m, least: float):
    """Whether sets that first share the shingle at hand can still be similar."""
    need = overlap(n, m, least)
    return (left >= need) & (left_m >= need)


def first_pass(keys: DataFrame, least: float) -> DataFrame:
    """(salts, key, copy, n, left, other): pairs to test (other is set), and the members of larger groups (salts is set; over 1, the group is in several tasks and has no pairs yet)."""
    salts, n, left = F.shiftright("size", 2 * BITS), F.shiftright("size", BITS).bitwiseAND(F.lit((1 << BITS) - 1)), F.col("size").bitwiseAND(F.lit((1 << BITS) - 1))
    salt, late = F.pmod(F.hash("copy"), salts), (n - left) / F.greatest(n, F.lit(1))
    dealt = keys.repartition(slots(keys.sparkSession), "key", salt).sortWithinPartitions("key", salt, late, "copy")
    schema, names = "salts short, key long, copy long, n int, left int, other long", ["salts", "key", "copy", "n", "left", "other"]
    none = np.zeros(0, np.int64)

    def run(batches):
        rest, head, count, last = None, None, 0, None  # rows of the group at the end; of a larger one, its first row, and what has come of it

        def members(g):
            return pa.RecordBatch.from_arrays([pa.array(g[4], pa.int16()), pa.array(g[0]), pa.array(g[1]), pa.array(g[2], pa.int32()), pa.array(g[3], pa.int32()), pa.nulls(len(g[0]), pa.int64())], names=names)

        def pairs(a, b):
            return pa.RecordBatch.from_arrays([pa.nulls(len(a), pa.int16()), pa.nulls(len(a), pa.int64()), pa.array(a), pa.nulls(len(a), pa.int32()), pa.nulls(len(a), pa.int32()), pa.array(b)], names=names)

        def against(first, g):  # the others of a group against its first
            ok = fits(first[2], first[3], g[2], g[3], least) & (g[1] != first[1])
            return np.full(ok.sum(), first[1], np.int64), g[1][ok]

        for batch in batches:
            if not batch.num_rows:
                continue
            now = [batch.column(n).to_numpy(zero_copy_only=False).astype(np.int64) for n in ("key", "copy", "size")]
            salts, n, left = _unpacked(now[2])
            now = [now[0], now[1], n, left, salts]
            split = now[4] > 1
            if split.any():  # dealt to several tasks; the order within a task keeps repeats together
                g = [c[split] for c in now]
                new = np.r_[True, (np.diff(g[0]) != 0) | (np.diff(g[1]) != 0)]
                yield members([c[new] for c in g])
                now = [c[~split] for c in now]
                if not len(now[0]):
                    continue
            if rest:
                now = [np.concatenate(c) for c in zip(rest, now)]
            key = now[0]
            # copies of a text in several tasks came more than once
            new = np.r_[True, (np.diff(key) != 0) | (np.diff(now[1]) != 0)]
            now = [c[new] for c in now]
            key = now[0]
            edge = np.r_[0, np.flatnonzero(np.diff(key)) + 1, len(key)]
            if head and head[0] == key[0]:  # a larger group goes on
                g = [c[: edge[1]] for c in now]
                g = [c[1:] for c in g] if g[1][0] == last else g
                if len(g[0]):
                    last = g[1][-1]
                    yield members(g)
                    a, b = against(head, g)
                    if len(a):
                        yield pairs(a, b)
                now, edge = [c[edge[1] :] for c in now], edge[1:] - edge[1]
                if len(edge) == 1:
                    rest = None
                    continue
            head = None
            size = np.diff(edge)
            left, right = [], []
            for k in range(1, SMALL):  # members k places apart in groups of SMALL at most
                i = np.flatnonzero(now[0][k:] == now[0][:-k]) if len(now[0]) > k else none
                whose = np.searchsorted(edge, i, "right") - 1
                i = i[(size[whose] <= SMALL) & (whose < len(size) - 1)]
                if not len(i):
                    break
                ok = fits(now[2][i], now[3][i], now[2][i + k], now[3][i + k], least)
                left.append(now[1][i[ok]])
                right.append(now[1][i[ok] + k])
            for w in np.flatnonzero(size > SMALL):
                g = [c[edge[w] : edge[w + 1]] for c in now]
                a, b = against([c[0] for c in g], g)
                left.append(a)
                right.append(b)
                yield members(g)
            if left and sum(map(len, left)):
                yield pairs(np.concatenate(left), np.concatenate(right))
            g = [c[edge[-2] :] for c in now]
            if size[-1] > SMALL:
                head, last, rest = [c[0] for c in g], g[1][-1], None
            else:
                rest = g
        if rest and len(rest[0]) > 1:
            i, j = np.triu_indices(len(rest[0]), 1)
            ok = fits(rest[2][i], rest[3][i], rest[2][j], rest[3][j], least)
            yield pairs(rest[1][i[ok]], rest[1][j[ok]])

    return dealt.mapInArrow(run, schema)


def against_heads(members: DataFrame, least: float) -> DataFrame:
    """members(salts, key, copy, n, left) of groups in several tasks -> (hub, other): each with the one of its group in which the shingle stands earliest."""
    late = (F.col("n") - F.col("left")) / F.greatest("n", F.lit(1))
    heads = members.groupBy("key", "salts").agg(F.min(F.struct(late.alias("late"), "copy", "n", "left")).alias("head"))
    each = heads.select(F.col("key").alias("k"), F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("s"), F.col("head.copy").alias("hub"), F.col("head.n").alias("m"), F.col("head.left").alias("rest"))
    need = F.ceil(least / (1 + least) * (F.col("n") + F.col("m")) - 1e-9)
    met = members.join(each, (F.col("key") == F.col("k")) & (F.pmod(F.hash("copy"), F.col("salts")).cast("int") == F.col("s")))
    return met.where((F.col("left") >= need) & (F.col("rest") >= need)).select("hub", F.col("copy").alias("other"))


def second_pass(members: DataFrame, roots: DataFrame, least: float) -> DataFrame:
    """members(key, copy, n, left), roots(node, root) -> (hub, other): pairs of larger groups that are still apart and may be similar."""
    own = members.join(roots, F.col("copy") == F.col("node"), "left").select("key", "copy", "n", "left", F.coalesce("root", "copy").alias("root"))
    open_ = own.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks")).where("low <> high").select("key", "blocks")
    each = own.join(open_, "key").withColumn("block", F.pmod(F.hash("copy"), F.col("blocks"))).withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = each.select("key", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), (F.col("block") > F.col("with")).alias("second"), "copy", "n", "left", "root")
    dealt = met.repartition(slots(members.sparkSession), "key", "i", "j").sortWithinPartitions("key", "i", "j")
    cols = ("key", "i", "j", "second", "copy", "n", "left", "root")

    def solve(g):
        _, i, j, second, copy, n, left, root = g
        most = (left * (1 + least) / least + 1e-6).astype(np.int64) - n  # the largest partner
        x = np.arange(len(n)) if i[0] == j[0] else np.flatnonzero(~second)
        y = x if i[0] == j[0] else np.flatnonzero(second)
        y = y[np.argsort(n[y], kind="stable")]
        low, high = np.searchsorted(n[y], np.ceil(least * n[x] - 1e-9)), np.searchsorted(n[y], np.minimum(most[x], n[x] / least + 1e-6), "right")
        a, b = [], []
        for k in range(len(x)):
            near = y[low[k] : high[k]]
            near = near[(most[near] >= n[x[k]]) & (root[near] != root[x[k]])]
            if i[0] == j[0]:
                near = near[copy[near] > copy[x[k]]]
            a.append(np.full(len(near), copy[x[k]]))
            b.append(copy[near])
            if sum(map(len, a[-64:])) > 100_000:
                yield np.concatenate(a), np.concatenate(b)
                a, b = [], []
        if a:
            yield np.concatenate(a), np.concatenate(b)

    def run(batches):
        held = None
        for batch in batches:
            if not batch.num_rows:
                continue
            now = [batch.column(n).to_numpy(zero_copy_only=False) for n in cols]
            now = [np.concatenate(c) for c in zip(held, now)] if held else now
            edge = np.flatnonzero((np.diff(now[0]) != 0) | (np.diff(now[1]) != 0) | (np.diff(now[2]) != 0)) + 1
            for s, e in zip(np.r_[0, edge], edge):
                for a, b in solve([c[s:e] for c in now]):
                    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["hub", "other"])
            held = [c[edge[-1] if len(edge) else 0 :] for c in now]
        if held:
            for a, b in solve(held):
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["hub", "other"])

    return dealt.mapInArrow(run, "hub long, other long")


def print_pairs(prints: DataFrame, max_distance: int) -> DataFrame:
    """prints(copy, fp array) -> (hub, other): the texts of a fingerprint with the least of them, and the least ones of near fingerprints."""
    each = prints.select("copy", F.posexplode("fp").alias("view", "fp"))
    own = durable(each.groupBy("view", "fp").agg(F.min("copy").alias("node"), F.count("*").alias("n")))
    equal = each.join(own.where("n > 1").select("view", "fp", "node"), ["view", "fp"]).select(F.col("node").alias("hub"), F.col("copy").alias("other"))
    near = links(own.select("view", "fp"), max_distance)
    side = lambda fp, name: own.select("view", F.col("fp").alias(fp), F.col("node").alias(name))
    close = near.join(side("a", "hub"), ["view", "a"]).join(side("b", "other"), ["view", "b"]).select("hub", "other")
    return equal.unionByName(close)


def similar_links(one: DataFrame, texts_of, least: float = 0.8, max_distance: int = 3) -> DataFrame:
    """one(copy, text), copies of a text under one id -> (node, root): the connected groups of all pairs of at least that similarity.

    texts_of(ids): (copy, text) of the ids, each once.
    """
    first = durable(drawn(one))
    prints = first.where("copy is not null").select("copy", "fp").dropDuplicates(["copy"])
    keys = rare_keys(one, ranks(first.where("part is not null").select("part", "counts")), least)
    met = durable(first_pass(keys, least))
    members = met.where("salts is not null").select("salts", "key", "copy", "n", "left")
    tried = met.where("salts is null").select(F.col("copy").alias("hub"), "other")
    maybe = durable(_unique(print_pairs(prints, max_distance).unionByName(tried).unionByName(against_heads(members.where("salts > 1"), least))))

    def confirmed(pairs):
        return _confirmed(pairs, durable(texts_of(pairs.select(F.explode(F.array("hub", "other")).alias("copy")).distinct())), least)

    sure = durable(confirmed(maybe))
    roots = durable(connected_components(sure))
    done = maybe.select(F.least("hub", "other").alias("low"), F.greatest("hub", "other").alias("high"))
    again = _unique(second_pass(members.dropDuplicates(["key", "copy"]), roots, least)).withColumns({"low": F.least("hub", "other"), "high": F.greatest("hub", "other")})
    again = durable(again.join(done, ["low", "high"], "left_anti").select("hub", "other"))
    return roots if again.isEmpty() else connected_components(sure.unionByName(confirmed(again)))


def drop_near_duplicates(docs: DataFrame, least: float = 0.8, max_distance: int = 3) -> DataFrame:
    """docs without all but one document of each group."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    keyed = docs.withColumn("__copy", F.xxhash64(text))
    rows = durable(keyed.groupBy("__copy", "doc_id").agg(F.count("*").alias("times")))
    firsts = rows.groupBy("__copy").agg(F.min("doc_id").alias("low"))

    def texts_of(ids):  # of copies only the one with the least id brings its text
        asked = ids.join(firsts, F.col("copy") == F.col("__copy")).select(F.col("copy").alias("__c"), F.col("low").alias("__i"))
        return keyed.join(asked, (F.col("__copy") == F.col("__c")) & F.col("doc_id").eqNullSafe(F.col("__i")), "left_semi").groupBy(F.col("__copy").alias("copy")).agg(F.min(text).alias("text"))

    roots = similar_links(docs.select(F.xxhash64(text).alias("copy"), text.alias("text")), texts_of, least, max_distance)
    low = firsts.join(roots, firsts["__copy"] == roots["node"], "left").select("__copy", "low", F.coalesce("root", "__copy").alias("root"))
    best = low.groupBy("root").agg(F.min(F.struct(F.col("low").isNull().alias("none"), "low", "__copy")).alias("best")).select(F.col("best.low").alias("keep_id"), F.col("best.__copy").alias("keep_copy"))
    ok = rows.join(best, (F.col("__copy") == F.col("keep_copy")) & F.col("doc_id").eqNullSafe(F.col("keep_id")), "left").select("__copy", F.col("doc_id").alias("id"), "times", F.col("keep_copy").isNotNull().alias("kept"))
    ok = durable(ok)
    out = ok.where("not kept or times > 1").select(F.col("__copy").alias("__c"), F.col("id").alias("__i"))
    match = (F.col("__copy") == F.col("__c")) & F.col("doc_id").eqNullSafe(F.col("__i"))
    kept = keyed.join(out, match, "left_anti")
    again = ok.where("kept and times > 1").select(F.col("__copy").alias("__c"), F.col("id").alias("__i"))
    if not again.isEmpty():  # repeated rows: one of them
        kept = kept.unionByName(keyed.join(again, match, "left_semi").dropDuplicates(["__copy", "doc_id"]))
    return kept.select(*(F.col(f"`{c}`") for c in docs.columns))
