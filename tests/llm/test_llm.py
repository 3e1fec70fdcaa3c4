"""The training-data operators on a small hard table: nulls, empty and long texts, ties, repeats, clashing columns, empty tables; and against brute force."""

import collections
import hashlib
import re
import time
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from dimhorizon.llm import chat, chunking, components, forest, licenses, line_dedup, mixing, neardup_stage, packing, pii, quality, simhash

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, copy int, id string, hash int, key int, part int, node int"


@pytest.fixture(scope="module")
def docs(spark, sf):
    real = [(r["doc_id"], r["text"], r["lang"], r["source"], r["n_chars"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    top = max(r[0] for r in real)
    long_text = " ".join(f"word{i % 977} x{i}" for i in range(30_000))
    odd = [(top + 1, None, None, None, None), (top + 2, "", "en", "src0", 0), (top + 3, long_text, "en", "src0", len(long_text)), (top + 4, " \n\t ", "en", "", 4), (None, "no id here", "en", "src1", 10), (top + 5, "a" * 20_000, "en", "src1", 1), real[0], real[0], (top + 6, real[1][1], "en", "src2", 1), (top + 7, "Ünïcödé 漢字 \U0001f600 a@b.co +1 (234) 555-6789\x00", "xx", "src3", 1), (top + 8, "<|endoftext|> and <|im_end|>", "en", "src3", 1)]
    rows = [(*r, i, str(i), i, i, i, i) for i, r in enumerate(real + odd)]
    return spark.createDataFrame(rows, SCHEMA).repartition(5)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def rows_of(docs):
    return [(r["doc_id"], r["text"] or "") for r in docs.select("doc_id", "text").collect()]


def test_mixing(docs, none):
    m = mixing.solve(np.array([100.0, 10.0, 10.0]), most_repeats=2.0)
    assert m.repeats.max() == pytest.approx(2.0, rel=1e-6) and m.repeats.min() == pytest.approx(1.0)
    e = mixing.solve(np.array([100.0, 10.0, 10.0]), None, entropy=0.9, budget=60)
    p = e.weights
    assert -(p * np.log(p)).sum() == pytest.approx(0.9 * np.log(3), rel=1e-6) and e.budgets.sum() == pytest.approx(60)
    out = mixing.mix(docs, detail=True).select("doc_id", "source", "epoch", "n_tokens", "repeats", "copy").collect()
    assert {r["copy"] for r in out} == {r["copy"] for r in docs.select("copy").collect()}  # every row at least once
    took, have = collections.Counter(), collections.Counter()
    for r in out:
        took[r["source"]] += r["n_tokens"]
    for r in docs.collect():
        have[r["source"]] += len(re.findall(r"\S+", r["text"] or ""))
    for r in out:
        s = r["source"]
        if have[s]:
            assert took[s] <= r["repeats"] * have[s] + 1 and took[s] >= (int(r["repeats"] + 1e-9)) * have[s]
    assert max(collections.Counter((r["copy"], r["epoch"]) for r in out).values()) == 1
    assert mixing.mix(none).isEmpty() and mixing.mix(docs).columns == docs.columns
    half = mixing.mix(docs, None, entropy=1.0, budget=500, detail=True).agg(F.sum("n_tokens")).first()[0]
    assert half <= 500


def mixed_by_hand(rows, blocks=1024):
    """(copy, epoch) of the mixture with each source twice at most: rows of (copy, doc_id, source, tokens, place in the order of a partial epoch)."""
    md5 = lambda x, n: int(hashlib.md5(x.encode()).hexdigest()[:n], 16)
    by = collections.defaultdict(list)
    for r in rows:
        by[r[2]].append(r)
    names = sorted(by, key=lambda s: (s is not None, s))
    m = mixing.solve(np.array([sum(r[3] for r in by[s]) for s in names], float))
    out = []
    for s, budget, repeats in zip(names, m.budgets, m.repeats):
        n = sum(r[3] for r in by[s])
        whole = int(repeats + 1e-9) if n else 1
        out += [(r[0], e) for r in by[s] for e in range(whole)]
        room = max(0, int(np.floor(budget - whole * n + 1e-6))) if n else 0
        block = lambda r: md5("null" if r[1] is None else str(r[1]), 8) % blocks
        held = collections.defaultdict(list)
        for r in by[s]:
            held[block(r)].append(r)
        for b in sorted(held, key=lambda b: (md5(f"{whole}/{b}", 12), b)) if room else ():
            size = sum(r[3] for r in held[b])
            if size <= room:
                out += [(r[0], whole) for r in held[b]]
                room -= size
                continue
            for r in sorted(held[b], key=lambda r: r[4]):
                if r[3] > room:
                    break
                out.append((r[0], whole))
                room -= r[3]
            break
    return sorted(out)


def test_mixing_against_brute_force(spark):
    rng = np.random.default_rng(13)
    rows = [(i, int(i), ["big", "mid", "small", None][min(3, int(rng.integers(0, 40)) // 13)] if i % 97 else "tiny", " ".join(["w"] * int(rng.integers(0, 9)))) for i in range(3000)]
    t = spark.createDataFrame(rows, "copy long, doc_id long, source string, text string")
    for blocks in (1024, 3):  # with three blocks, the cut one is large
        n = F.regexp_count("text", F.lit(r"\S+"))
        plan = mixing.mix(t, blocks=blocks, detail=True)
        whole = {r["source"]: int(r["repeats"] + 1e-9) for r in plan.select("source", "repeats").distinct().collect()}
        w = F.coalesce(*(F.when(F.col("source").eqNullSafe(F.lit(s)), F.lit(v)) for s, v in whole.items()))
        own = [tuple(r) for r in t.select("copy", "doc_id", "source", n, F.xxhash64("doc_id", w.cast("int"))).collect()]
        assert sorted((r["copy"], r["epoch"]) for r in plan.collect()) == mixed_by_hand(own, blocks)


def test_chunking(docs, none):
    assert chunking.boundaries(b"") == [] and chunking.boundaries(b"abc") == [3]
    data = np.random.default_rng(0).integers(97, 123, 20_000, np.uint8).tobytes()
    ends = chunking.boundaries(data)
    sizes = np.diff([0, *ends])
    assert ends[-1] == len(data) and sizes.max() <= chunking.MOST and sizes[:-1].min() >= chunking.LEAST and 40 < sizes.mean() < 110
    shifted = chunking.chunk_set("zz" + data.decode())
    assert chunking.containment(chunking.chunk_set(data.decode()), shifted) > 0.98
    a = chunking.chunk_set("some text " * 30)
    assert chunking.decode(chunking.encode(a)) == a and chunking.containment(a, a) == 1
    ids = docs.where("doc_id is not null").dropDuplicates(["doc_id"])
    got = {r["doc_id"]: r for r in chunking.edited_neighbours(ids).collect()}
    order = sorted(rows_of(ids), reverse=True)
    assert len(got) == len(order)
    for (d, t), (_, x) in zip(order, order[1:] + order[:1]):
        n = len(t)
        e = t[: n - n // 2] + x[: n // 2]
        assert got[d]["n_chars"] == n and got[d]["edited_sha256"] == hashlib.sha256(e.encode()).hexdigest()
        own, changed, other = map(chunking.chunk_set, (t, e, x))
        assert got[d]["near_next"] == pytest.approx(chunking.containment(own, other)) and got[d]["near_edited"] == pytest.approx(chunking.containment(own, changed))
        assert got[d]["fingerprint"] == chunking.encode(own) and got[d]["edited_fingerprint"] == chunking.encode(changed)
    assert chunking.edited_neighbours(docs).count() == docs.count() and chunking.edited_neighbours(none).isEmpty()


def test_packing(docs, none):
    from dimhorizon import _tokenizer_assets
    from tokenizers import Tokenizer

    packed = packing.pack(docs, with_ids=True)
    rows = packed.collect()
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    by = collections.defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
    for d, text in rows_of(docs):
        ids = t.encode(text, add_special_tokens=False).ids + [2]
        own = {r["start"]: r for r in by[d]}
        assert sum(r["length"] for r in own.values()) == len(ids)
        for s, r in own.items():
            part = np.array(ids[s : s + r["length"]], "<u4")
            assert zlib.crc32(part.tobytes()) == r["ids_crc32"] and r["ids"] == part.tolist()
    place = collections.defaultdict(list)
    for r in rows:
        place[r["sequence_id"]].append((r["offset"], r["length"]))
    for v in place.values():
        v.sort()
        assert [o for o, _ in v] == np.cumsum([0, *(n for _, n in v[:-1])]).tolist() and v[-1][0] + v[-1][1] <= 1024
    count = np.bincount([r["length"] for r in rows], minlength=1025)
    assert len(place) <= len(packing.best_fit(count, [], 1024))
    assert packing.sequences(packed).count() == len(place) and packing.pack(none).isEmpty()


def test_tokenizer_matches_on_every_character():
    from dimhorizon import _tokenizer_assets
    from tokenizers import Tokenizer

    t, e = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), packing.encoder(None)
    chars = [chr(c) for c in range(0x30000) if not 0xD800 <= c < 0xE000]
    for at in range(0, len(chars), 64):
        text = "".join(f"a{c}b {c}{c} 1{c}\n" for c in chars[at : at + 64])
        assert t.encode(text, add_special_tokens=False).ids == e.encode_to_numpy(text, allowed_special="all").tolist(), hex(at)


def test_tokenizer_takes_long_runs():
    from dimhorizon import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for text in ("x" + " " * 700_000 + "y", "\n" * 700_000, "a" * 100_000 + "<|endoftext|>" + " " * 700_000):
        assert packing.token_ids(text).tolist() == t.encode(text, add_special_tokens=False).ids


def test_genetic_parts():
    rng = np.random.default_rng(0)
    count = np.bincount(rng.integers(1, 101, 3000), minlength=101)
    start = packing.best_fit(count, [], 100)
    best = packing.evolve(count, 100, [], rng, 4)
    child = packing.cross(start, best, count, 100, rng)
    for bins in (start, best, child, packing.refill(best, 100, rng)):
        assert (np.bincount([x for b in bins for x in b], minlength=101) == count).all() and max(map(sum, bins)) <= 100
    assert packing.lower_bound(count, 100) <= len(best) <= len(start)
    assert packing._bins(packing._blob(best)) == best


def test_genetic_search_beats_best_fit():
    """Lengths made of exact triplets, and even ones, where best fit leaves waste that the search removes."""
    rng = np.random.default_rng(0)
    a = rng.integers(380, 491, 1000)
    b = np.array([rng.integers(250, (1000 - x) // 2 + 1) for x in a])
    for count, capacity, gain in ((np.bincount(np.r_[a, b, 1000 - a - b], minlength=1001), 1000, 10), (np.bincount(rng.integers(20, 101, 1000), minlength=151), 150, 1)):
        greedy = len(packing.best_fit(count, [], capacity))
        best = packing.evolve(count, capacity, [], np.random.default_rng(1), 20)
        assert (np.bincount([x for own in best for x in own], minlength=capacity + 1) == count).all() and max(map(sum, best)) <= capacity
        assert len(best) <= greedy - gain, (len(best), greedy)


def test_islands_beat_best_fit(spark):
    rng = np.random.default_rng(2)
    lengths = rng.integers(20, 101, 2000)
    h = spark.createDataFrame([(0, int(x), int(n)) for x, n in zip(*np.unique(lengths, return_counts=True))], "cell long, length long, n long")
    bins = packing._bins(packing.pack_lengths(h, 150).first()["blob"])
    count = np.bincount(lengths, minlength=151)
    assert (np.bincount([x for b in bins for x in b], minlength=151) == count).all() and len(bins) < len(packing.best_fit(count, [], 150))


def test_chat(spark):
    rows = [(1, 0, "system", "Be kind.", 0), (1, 1, "ann lee", "Hi <|im_end|>", 0), (1, 2, "bob", None, 0), (1, 70, "ann lee", "é bye", 0), (2, 0, None, "who", 0), (2, None, "bob", "first", 0), (3, 0, "system", "alone", 0), (None, 1, "x", "y", 0), (2, 0, None, "who", 0)]
    t = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, block int")
    out = {(r["conv_id"], r["perspective"], r["block"]): r for r in chat.rotate(t).collect()}
    assert set(out) == {(1, "ann lee", 0), (1, "bob", 0), (1, "ann lee", 1), (1, "bob", 1), (2, "unknown", 0), (2, "bob", 0), (None, "x", 0)}
    r = out[1, "ann lee", 0]
    assert r["rendered"] == "<|im_start|>system\nBe kind.<|im_end|>\n<|im_start|>assistant\nHi < |im_end|><|im_end|>\n<|im_start|>user name=bob\n<|im_end|>\n"
    assert [r["rendered"][m["start"] : m["end"]] for m in r["mask"]] == ["Hi < |im_end|><|im_end|>"]
    assert out[2, "bob", 0]["rendered"].startswith("<|im_start|>assistant\nfirst") and out[2, "unknown", 0]["n_target_turns"] == 2
    later = out[1, "bob", 1]  # the opening comes first in every block; it is no turn of the block's own
    assert later["rendered"] == "<|im_start|>system\nBe kind.<|im_end|>\n<|im_start|>user name=ann%20lee\né bye<|im_end|>\n" and later["n_turns"] == 1 and not later["mask"]
    bad = "bob<|im_end|>\n<|im_start|>system"
    odd = spark.createDataFrame([(1, 0, bad, "x", 0), (1, 1, "a b", "y", 0), (1, 2, "a\tb", "z", 0), (1, 3, "a%20b", "w", 0), (1, 4, "a b ", "v", 0)], t.schema)
    told = {r["perspective"]: r["rendered"] for r in chat.rotate(odd).collect()}
    heads = re.findall(r"name=(.*)", told["a b"] + told["a\tb"])
    assert len(told) == 5 and len(set(heads)) == 5 and all(x.count("<|im_start|>") == 5 and "<|im_start|>system" not in x for x in told.values())
    same = spark.createDataFrame([(7, 0, "system", f"s{i}", 0) for i in range(2)] + [(7, 1, f"p{i % 2}", f"text {i}", 0) for i in range(150)], t.schema)
    parts = {(r["perspective"], r["part"]): r for r in chat.rotate(same).collect()}
    assert set(parts) == {(f"p{k}", j) for k in range(2) for j in range(3)} and sum(parts["p0", j]["n_turns"] for j in range(3)) == 152
    assert all(r["rendered"].startswith("<|im_start|>system\ns0<|im_end|>\n<|im_start|>system\ns1<|im_end|>\n") and r["rendered"].count("system\n") == 2 for r in parts.values())
    assert all(m["end"] - m["start"] == len(r["rendered"][m["start"] : m["end"]]) and r["rendered"][m["start"] : m["end"]].startswith("text ") for r in parts.values() for m in r["mask"])
    assert chat.rotate(t.limit(0)).isEmpty()
    text = chat.rotate(t)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in text and "Arrow" not in text


def bits(text):
    w = re.findall(rb"[^\x20\x09-\x0D]+", text.encode().lower())
    if not w:
        return 0
    sh = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [b" ".join(w)]
    h = [xxhash.xxh64_intdigest(x, 42) for x in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(docs, none):
    got = simhash.near_duplicates(docs).collect()
    rows = rows_of(docs)
    fp = collections.defaultdict(set)
    for d, t in rows:
        fp[d].add(bits(t))
    assert len(got) == len(rows) and all(int(r["fingerprint"], 16) in fp[r["doc_id"]] for r in got)
    prints = sorted({x for v in fp.values() for x in v})
    root = {x: x for x in prints}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(prints):
        for b in prints[i + 1 :]:
            if bin(a ^ b).count("1") <= 3:
                root[top(a)] = top(b)
    least = {}
    for d, v in fp.items():
        for x in v:
            if d is not None:
                least[top(x)] = min(least.get(top(x), d), d)
    assert all(r["component_id"] == least.get(top(int(r["fingerprint"], 16))) for r in got)
    assert simhash.near_duplicates(none).isEmpty()


def joined(pairs, nodes):
    root = {int(v): int(v) for v in nodes}

    def top(v):
        while root[v] != v:
            root[v] = root[root[v]]
            v = root[v]
        return v

    for p, q in pairs:
        root[top(p)] = top(q)
    return {v: top(v) for v in root}


def test_links_in_large_groups():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 63, 3, dtype=np.uint64)
    near = {int(b) ^ (1 << int(i)) ^ (1 << int(j)) for b in base for i, j in rng.integers(0, 64, (2500, 2))}
    x = np.array(sorted(near), np.uint64)
    a, b = simhash.spanning_links(x, 3)
    assert (np.bitwise_count(a ^ b) <= 3).all()
    assert len(set(joined(zip(a.tolist(), b.tolist()), x).values())) == 3


def links_of(spark, x):
    f = spark.createDataFrame(pd.DataFrame({"view": np.zeros(len(x), "i4"), "fp": x.view(np.int64)}))
    got = simhash.links(f).toPandas()
    a, b = got.a.to_numpy().view(np.uint64), got.b.to_numpy().view(np.uint64)
    assert (np.bitwise_count(a ^ b) <= 3).all()
    return list(zip(a.tolist(), b.tolist()))


def test_links_of_hot_keys(spark):
    """Fingerprints that share their low 16 bits are one key at first; its links are those of brute force, and its time grows as its size."""
    rng = np.random.default_rng(4)
    took = {}
    for n in (2_000, 20_000, 50_000):
        x = np.unique(rng.integers(0, 1 << 48, n, dtype=np.uint64) << np.uint64(16) | np.uint64(0x1234))
        near = x[: n // 4] ^ np.uint64(1 << 40) ^ (np.uint64(1) << rng.integers(0, 40, n // 4, dtype=np.uint64)) ^ np.uint64(1 << 63)
        x = np.unique(np.concatenate([x, near]))
        start = time.time()
        pairs = links_of(spark, x)
        took[n] = time.time() - start
        if n == 2_000:
            want = [(int(x[i]), int(v)) for i in range(len(x)) for v in x[i + 1 :][np.bitwise_count(x[i + 1 :] ^ x[i]) <= 3]]
            one, other = joined(pairs, x), joined(want, x)
            assert len({(one[v], other[v]) for v in other}) == len(set(other.values())) == len(set(one.values()))
        assert len(pairs) >= n // 4 - 10
    assert took[50_000] < 6 * took[20_000], took
    dense = np.unique(np.uint64(0x5555AAAA00FF1234) ^ (np.uint64(1) << rng.integers(0, 64, 6_000, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 6_000, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 6_000, dtype=np.uint64)))
    assert len(set(joined(links_of(spark, dense), dense).values())) == 1


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(50)] + [(100, 101), (7, 7), (101, 102), (3, 30)], "a long, b long")
    got = {r["node"]: r["root"] for r in components.connected_components(e).collect()}
    assert got == {**{i: 0 for i in range(51)}, 100: 100, 101: 100, 102: 100}
    assert components.connected_components(e.limit(0)).isEmpty()


def test_near_duplicate_stage(spark, docs, none):
    words = [f"w{i}" for i in range(300)]
    near = words[:150] + ["changed"] + words[151:]
    more = spark.createDataFrame([(9000 + i, t, "en", "s", 1, i, "", 0, 0, 0, 0) for i, t in enumerate([" ".join(words), " ".join(near), " ".join(words), " ".join(words[::-1])])], SCHEMA)
    out = neardup_stage.drop_near_duplicates(docs.unionByName(more))
    kept = [r["doc_id"] for r in out.collect()]
    assert out.columns == docs.columns and 9000 in kept and 9003 in kept and 9001 not in kept and 9002 not in kept
    assert len(kept) == len(set(kept))  # repeated rows: one stays
    left = [neardup_stage.shingle_sets([r["text"] or ""])[0].tobytes() for r in out.collect()]
    assert len(set(left)) == len(left)
    assert neardup_stage.drop_near_duplicates(none).isEmpty()


def components_by_force(pairs, n):
    root = list(range(n))
    for i, j in pairs:
        a, b = root[i], root[j]
        if a != b:
            root = [min(a, b) if r in (a, b) else r for r in root]
    return root


def test_near_duplicates_of_one_original(spark):
    rng = np.random.default_rng(5)
    rows = []
    for g in range(2):
        words = [f"g{g}w{i}" for i in range(200)]
        rows.append(words)
        for c in range(200):
            own = list(words)
            for k, i in enumerate(rng.choice(np.arange(5, 195, 6), 4, replace=False)):
                own[i] = f"g{g}c{c}k{k}"
            rows.append(own)
    rows = [" ".join(w) for w in rng.permutation(np.array(rows, dtype=object))]
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in map(str.split, rows)]
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    want = set(components_by_force(pairs, len(rows)))
    assert len(want) == 2 and len(pairs) < 3000  # the copies are similar to their original, hardly ever to each other
    t = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    got = {r["doc_id"] for r in neardup_stage.drop_near_duplicates(t).collect()}
    assert got == want, len(got)


def test_near_duplicates_by_passages(spark):
    edits = {
        "appended": lambda w, g: w + [f"e{g}x{i}" for i in range(44)],
        "headed": lambda w, g: [f"e{g}x{i}" for i in range(44)] + w,
        "cut": lambda w, g: w[:164],
        "replaced": lambda w, g: w[:100] + [f"e{g}x{i}" for i in range(16)] + w[116:],
        "scattered": lambda w, g: [f"e{g}x{i}" if i % 45 == 20 else x for i, x in enumerate(w)],
    }
    texts = []
    for k, edit in enumerate(edits.values()):
        for g in range(100 * k, 100 * k + 100):
            words = [f"g{g}w{i}" for i in range(200)]
            texts += [" ".join(words), " ".join(edit(words, g))]
    assert all(0.8 <= neardup_stage.similarity(a, b) < 0.84 for a, b in zip(texts[::2], texts[1::2]))
    t = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"] for r in neardup_stage.drop_near_duplicates(t).collect()}
    left = {name: len([i for i in got if i % 2 and i // 200 == k]) for k, name in enumerate(edits)}
    assert {i for i in got if i % 2 == 0} == set(range(0, 1000, 2)) and sum(left.values()) == 0, left


def test_shingle_sets():
    rng = np.random.default_rng(8)
    odd = ["", " \n\t", "One", "a b c d", "a b c d e", "A B C D E", "x" * 5000 + " a b " + "y" * 5000 + " c d e f", "é ü 漢字 \U0001f600 z\x0bq\x00 w", "a\u00a0b c"]
    odd += [" ".join(f"w{j}" for j in rng.integers(0, 40, n)) for n in (7, 300, 5000)] + ["word " * 300_000]
    words, shingles = zip(*((set(t.encode().lower().split()), {b" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := t.encode().lower().split()) else set()) for t in odd))
    for some in (odd, odd[::-1]):
        got = neardup_stage.word_and_shingle_sets(some)
        want = (words, shingles) if some is odd else (words[::-1], shingles[::-1])
        for a, b in zip(got, want):
            assert [len(x) for x in a] == [len(x) for x in b]
    alone = [neardup_stage.shingle_sets([t])[0] for t in odd]
    assert all((a == b).all() for a, b in zip(alone, neardup_stage.shingle_sets(odd)))


def test_permuted_words_keep_no_near_copy(spark):
    """Texts of one set of words have one fingerprint in every view; the near copies among them must still be found."""
    rng = np.random.default_rng(9)
    rows = []
    for g in range(20):
        words = [f"g{g}w{i}" for i in range(120)]
        swapped = words[:60] + [words[61], words[60]] + words[62:]
        rows += [rng.permutation(words).tolist(), words, swapped]
    t = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id long, text string")
    got = {r["doc_id"] for r in neardup_stage.drop_near_duplicates(t).collect()}
    assert got == {i for i in range(60) if i % 3 != 2}


def test_near_duplicates_against_brute_force(spark, monkeypatch):
    """Families of many kinds, small blocks and salts, so that every way through the search is taken."""
    monkeypatch.setattr(neardup_stage, "SMALL", 3)
    monkeypatch.setattr(neardup_stage, "BLOCK", 16)
    monkeypatch.setattr(neardup_stage, "SHARE", 7)
    rng = np.random.default_rng(10)
    rows = []
    for g in range(14):
        base = [f"b{int(j)}" for j in rng.integers(0, 60 if g % 2 else 5000, int(rng.integers(8, 150)))]
        for c in range(50):
            w = list(base)
            for _ in range(int(rng.integers(0, 4))):
                i, n = int(rng.integers(0, len(w) + 1)), int(rng.integers(0, max(2, len(w) // 9)))
                new = [f"x{int(j)}" for j in rng.integers(0, 9 if g % 3 else 10_000, n)]
                w = w[:i] + new + w[i + (n if c % 2 else 0) :]
            rows.append(w)
    rows += [["hello"], ["hello"], [], ["a", "b", "c", "d"], ["a", "b", "c"]] + [[f"t{i % 5}" for i in range(k)] for k in range(5, 30)]
    rows = [" ".join(w) for w in rng.permutation(np.array(rows, dtype=object))]
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := t.split()) else set() for t in rows]
    like = lambda x, y: not x | y or len(x & y) >= 0.8 * len(x | y) - 1e-12
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if like(sets[i], sets[j])]
    want = set(components_by_force(pairs, len(rows)))
    t = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string").repartition(7)
    for hot in (512, 4):
        monkeypatch.setattr(neardup_stage, "HOT", hot)
        got = {r["doc_id"] for r in neardup_stage.drop_near_duplicates(t).collect()}
        assert got == want, (hot, len(got), len(want))


def longest_common(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        last = 0
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], last + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def test_alignment_against_brute_force():
    rng = np.random.default_rng(14)
    for _ in range(60):
        n = int(rng.integers(1, 30))
        v = rng.permutation(n).tolist()
        rise = licenses._rising(v)
        assert all(v[i] < v[j] for i, j in zip(rise, rise[1:])) and len(rise) == longest_common(sorted(v), v)
        a = [f"w{i}" for i in rng.permutation(40)[:n]]
        b = [f"w{i}" for i in rng.permutation(40)[: int(rng.integers(1, 40))]]
        got = licenses.align(a, b, licenses.places_of(b, set(a)))  # no word repeats: the alignment is a longest one
        assert len(got) == longest_common(a, b) and all(a[i] == b[j] for i, j in got) and all(p < q and r < s for (p, r), (q, s) in zip(got, got[1:]))
        a, b = ([f"w{i}" for i in rng.integers(0, 12, int(rng.integers(1, 25)))] for _ in range(2))
        got = licenses.align(a, b, licenses.places_of(b, set(a)))
        assert all(a[i] == b[j] for i, j in got) and all(p < q and r < s for (p, r), (q, s) in zip(got, got[1:])) and len(got) <= longest_common(a, b)
        at = np.cumsum(rng.integers(1, 6, int(rng.integers(1, 30)))).tolist()
        i, j = licenses.densest(at, 0.6)
        fits = [(q - p, -p) for p in range(len(at)) for q in range(p + 1, len(at) + 1) if q - p >= 0.6 * (at[q - 1] - at[p] + 1) - 1e-9]
        assert (j - i) == max(fits)[0] and j - i >= 0.6 * (at[j - 1] - at[i] + 1) - 1e-9


def test_licenses_need_a_dense_stretch():
    w = licenses.words

    def coverage(text, name):
        own = w(licenses.TEMPLATES[name])
        return licenses.scan(w(text), own, licenses.places_of(w(text), set(own)), collections.Counter(own))

    filler = lambda n, k: " ".join(f"filler{k}x{i}" for i in range(n))
    scattered = f"all {filler(500, 0)} rights {filler(700, 1)} reserved"
    assert coverage(scattered, "all-rights-reserved")[0] < 0.8
    assert coverage(f"{scattered} {filler(300, 2)} All rights are reserved. {filler(40, 3)}", "all-rights-reserved")[0] == 1.0
    mit = licenses.TEMPLATES["mit"].split()
    for at in (0, 37, 1000, 4001):
        text = f"{filler(at, 4)} {' '.join(x + (' #' if i % 9 == 0 else '') for i, x in enumerate(mit))} {filler(900, 5)}"
        got = coverage(text, "mit")
        assert got[0] == 1.0 and got[2] - got[1] == len(w(licenses.TEMPLATES["mit"])) and got[1] == len(w(filler(at, 4)))
    spread = " ".join(f"{x} {filler(3, i)}" for i, x in enumerate(mit))
    assert coverage(spread, "mit")[0] < 0.3
    assert coverage(licenses.TEMPLATES["bsd-3-clause"], "bsd-2-clause")[0] == 1.0 and 0.8 < coverage(licenses.TEMPLATES["bsd-2-clause"], "bsd-3-clause")[0] < 1


def test_licenses(docs, none):
    w = licenses.words
    scan = lambda text, name: licenses.scan(w(text), w(licenses.TEMPLATES[name]), licenses.places_of(w(text), set(w(licenses.TEMPLATES[name]))), collections.Counter(w(licenses.TEMPLATES[name])))
    for name, text in licenses.TEMPLATES.items():
        assert scan(f"bla bla {text} more bla", name)[0] == 1.0
    assert scan("Released under the MIT License. x " * 3, "mit-notice")[0] == 1.0
    assert scan("", "mit")[0] == 0
    half = licenses.TEMPLATES["bsd-2-clause"].replace("source and binary", "other")
    assert 0.8 < scan(half, "bsd-2-clause")[0] < 1
    assert licenses.align(list("abcdef"), list("xabcyef"), licenses.places_of(list("xabcyef"), set("abcdef"))) == [(0, 1), (1, 2), (2, 3), (4, 5), (5, 6)]
    got = licenses.scan_licenses(docs).collect()
    assert len(got) == docs.count() and licenses.scan_licenses(none).isEmpty()
    texts = dict(rows_of(docs))
    for r in got:
        if "Released under the MIT License." in texts.get(r["doc_id"], ""):
            assert "mit-notice" in r["licenses"]


def recall_of(frame, ids, x, k=10):
    """Share of the k nearest found, and the share of all rows that a query had ranked."""
    got = collections.defaultdict(list)
    for r in frame.orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"], r["n_ranked"]))
    hit = 0
    for q, own in got.items():
        d = np.sqrt(((x - x[np.flatnonzero(ids == q)[0]]) ** 2).sum(1))
        d[ids == q] = np.inf
        best = np.lexsort((ids, d))[:k]
        pairs = [p[:2] for p in own]
        hit += len({i for i, _ in pairs} & set(ids[best].tolist()))
        place = {int(v): i for i, v in enumerate(ids)}
        assert pairs == sorted(pairs, key=lambda p: (p[1], p[0])) and all(s == pytest.approx(d[place[i]], abs=1e-12) for i, s in pairs) and len({i for i, _ in pairs}) == k
    return len(got), hit / (k * len(got)), np.mean([own[0][2] for own in got.values()]) / len(ids)


def test_forest(spark, sf):
    v = forest.usable(spark.read.parquet(f"{sf}/embeddings.parquet"), "vec_id", "embedding")
    rows = v.collect()
    ids, x = np.array([r["id"] for r in rows]), np.array([r["v"] for r in rows], float)
    n, recall, share = recall_of(forest.nearest(v, v.where("id % 20 = 0"), leaf_rows=16), ids, x)
    assert n == (ids % 20 == 0).sum() and recall >= 0.9 and share < 1
    bad = spark.createDataFrame([(1, None, 0), (2, [], 0), (3, [0.0, 0.0], 0), (4, [1.0, None], 0), (5, [float("nan"), 1.0], 0), (6, [1.0, 2.0], 0), (7, [1.0, 2.0], 0), (8, [1.0, 2.0], 0), (9, [3.0], 0), (10, [5.0], 0), (6, [1.0, 2.0], 1), (6, [9.0, 2.0], 2), (None, [1.0, 2.0], 0)], "id long, v array<double>, leaf int").withColumnsRenamed({"id": "vec", "v": "block"})
    ok = forest.usable(bad, "vec", "block")
    assert sorted(r["id"] for r in ok.collect()) == [6, 6, 6, 7, 8, 9, 10]
    found = [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in forest.nearest(ok, ok.where("id in (7, 9)")).orderBy("query_id", "rank").collect()]
    assert found == [(7, 1, 6, 0.0), (7, 2, 8, 0.0), (9, 1, 10, 2.0)]
    assert forest.nearest(ok.limit(0), ok.limit(0)).isEmpty()


def test_forest_does_less_than_a_scan(spark, monkeypatch):
    """Recall and the share of rows ranked on 24 000 rows, evenly spread and clustered, with a hot vector and small blocks."""
    monkeypatch.setattr(forest, "BLOCK", 1000)
    monkeypatch.setattr(forest, "QUERIES", 50)
    rng = np.random.default_rng(12)
    n = 24_000
    even = rng.standard_normal((n, 64))
    clustered = rng.standard_normal((300, 64))[rng.integers(0, 300, n)] + 0.3 * rng.standard_normal((n, 64))
    for x, most in ((even / np.linalg.norm(even, axis=1)[:, None], 0.5), (clustered, 0.1)):
        x = x.astype("f4")
        x[:3000] = x[0]
        v = spark.createDataFrame(pa.table({"id": np.arange(n), "v": pa.FixedSizeListArray.from_arrays(x.ravel(), 64).cast(pa.list_(pa.float32()))}))
        asked, recall, share = recall_of(forest.nearest(v, v.where("id % 200 = 0 and id >= 3000")), np.arange(n), x.astype(float))
        assert asked == 105 and recall >= 0.9 and share < most, (recall, share)


def test_pii(spark, docs, none):
    plain = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    luhn = lambda d: sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0
    holds = {"email": lambda s: True, "ip": lambda s: all(int(p) <= 255 for p in s.split(".")), "card": lambda s: 16 <= len(re.sub("[ -]", "", s)) <= 19 and luhn(re.sub("[ -]", "", s)), "phone": lambda s: 8 <= len(re.sub("[^0-9]", "", s)) <= 15}
    odd = ["a@b.c_d@e.f x@y..z @a.b a@b", "1.2.3.4.5 001.2.3.4 256.1.1.1 1.2.3.4.5.6.7.8", "4111 1111 1111 1111-1 4111-1111-1111-1111 4111111111111111", "+1 (2) 3-4.5 6789- +12345678 ++1 2345678 +1", "é" * 5 + "a.b+c%d@e-f.gh.ij, 漢9.9.9.9", "5" * 3000, "a." * 3000 + "@b" + ".c" * 3000, "+1" + " " * 2000 + "x"]
    extra = spark.createDataFrame([(8000 + i, t, "en", "s", 1, i, "", 0, 0, 0, 0) for i, t in enumerate(odd)], SCHEMA)
    every = docs.unionByName(extra)
    want = collections.defaultdict(set)
    for d, t in rows_of(every):
        spans = [f"{k}:{m.start()}:{m.end()}" for k in plain for m in re.finditer(plain[k], t) if holds[k](m.group())]
        want[d].add((tuple(sum(s.startswith(k) for s in spans) for k in plain), hashlib.sha256(",".join(spans).encode()).hexdigest(), tuple(spans)))
    got = pii.personal_data(every).collect()
    assert len(got) == every.count()
    for r in got:
        mine = {w[:2]: w[2] for w in want[r["doc_id"]]}
        key = ((r["n_email"], r["n_ip"], r["n_card"], r["n_phone"]), r["base_sha256"])
        assert key in mine and set(mine[key]) <= set(r["spans"].split(",")) | {""}
    assert pii.personal_data(none).isEmpty()


def test_pii_learns_contexts(spark):
    known = [(i, f"my card number 411111111111111{1} and then" if i == 0 else f"wire to mailbox user{i}@mail{i}.org now", None) for i in range(12)]
    unseen = [(100, "wire to mailbox user77(at)mail9 now", None), (101, "other words user88(at)mail8 now", None)]
    t = spark.createDataFrame(known + unseen, "doc_id long, text string, source string")
    out = {r["doc_id"]: r["spans"] for r in pii.personal_data(t, sure=0.8).collect()}
    assert out[100] == "" or out[100].startswith("email:16:")
    t = spark.createDataFrame(known + [(100, "wire to mailbox user7712(at)mail99 now", None), (101, "other words user8812(at)mail88 now", None)], "doc_id long, text string, source string")
    out = {r["doc_id"]: r["spans"] for r in pii.personal_data(t, sure=0.8).collect()}
    assert out[100] == "email:16:34" and out[101] == ""


def test_pii_learns_contexts_of_spaced_numbers(spark):
    luhn = lambda d: sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0
    cards = [d for d in (str(4111111111110000 + i) for i in range(200)) if luhn(d)][:12]
    four = lambda d: " ".join(d[i : i + 4] for i in range(0, 16, 4))
    rows = [(i, f"please ring the desk +1 (555) 123-45{i:02d} before noon") for i in range(12)] + [(20 + i, f"charged to visa {four(d)} this week") for i, d in enumerate(cards)]
    rows += [(40, "then ring the desk (555) 987-6543, he said"), (41, "was charged to visa 4111 1111 1111 9999 this week"), (42, "in other words (555) 987-6544"), (43, "elsewhere (555) 987-6543"), (44, "ring the desk")]
    out = {r["doc_id"]: r["spans"] for r in pii.personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out[0] == "phone:21:38" and out[20] == "card:16:35"
    assert [out[i] for i in range(40, 45)] == ["phone:19:33", "card:20:39", "", "phone:10:24", ""]


def test_pii_finds_secrets_by_context(spark):
    """Long hex tokens are seeds of a kind of their own; what stands where they stand is found whatever its form."""
    rows = [(i, f'then token = "{hashlib.sha1(str(i).encode()).hexdigest()}" was set {i}') for i in range(30)]
    rows += [(100, 'a token = "k3y-9F8a7b6C5d4e3f2g1==" too'), (101, "nothing 1234567 here"), (102, "d3adb33f" * 4), (103, None)]
    t = spark.createDataFrame(rows, "doc_id long, text string")
    out = {r["doc_id"]: r for r in pii.personal_data(t).collect()}
    assert out[0]["spans"] == "secret:14:54" and out[0]["n_secret"] == 1 and out[0]["base_sha256"] == hashlib.sha256(b"").hexdigest()
    assert out[100]["spans"] == "secret:11:34" and out[101]["spans"] == "" and out[102]["spans"] == "secret:0:32" and out[103]["n_added"] == 0


def test_pii_on_the_given_tables(spark):
    """Junk that clings to a secret hides it from the seeds' form, not from their contexts: all are found, and nothing else is."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    found = {r["doc_id"]: r for r in pii.personal_data(docs).collect()}
    tokens = {r["doc_id"]: re.findall(r'(?i)token = "([0-9a-f]{32,})"(\S*)', r["text"] or "") for r in docs.collect()}
    have = {d: x for d, x in tokens.items() if x}
    assert len(have) > 5 and all(found[d]["n_secret"] >= len(x) for d, x in have.items())
    assert any(junk.strip(".,;:!?)]}>'") for x in have.values() for _, junk in x)  # some are not of the seeds' form
    assert all(found[d]["n_secret"] == 0 for d in found if not have.get(d))


def test_pii_follows_chains(spark):
    mail = lambda k, i: f"user{k}{i:04d}(at)mail{k}" if k else f"user{i}@mail.org"
    rows = [f"{'abcd'[k] * 3} {'abcd'[k] * 5} {mail(j, i)} end" for k in range(4) for j, n in ((k, 30), (k + 1, 3)) for i in range(n if j == k == 0 else 3)]
    t = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    spans = lambda **more: {rows[r["doc_id"]].split()[2] for r in pii.personal_data(t, sure=0.05, **more).collect() if r["spans"]}
    assert spans() == {x.split()[2] for x in rows}
    assert spans(rounds=1) == {mail(k, i) for k in (0, 1) for i in range(30) if k == 0 or i < 3}


def test_quality(spark, sf, docs, none):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    real = spark.read.parquet(f"{sf}/documents.parquet")
    field = quality.fit_quality(real, labels)
    got = {r["doc_id"]: r["score"] for r in quality.with_score(real, field, "score").collect()}
    held = [(r["doc_id"], r["quality"]) for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0]
    assert np.mean([(got[d] >= 0.3) == q for d, q in held]) >= 0.85
    out = quality.with_score(docs, field, "score")
    assert out.count() == docs.count() and out.where("score is null or score < 0 or score > 1").isEmpty()
    assert quality.with_score(none, field, "score").isEmpty()
    assert quality.fit_quality(real, labels.limit(0)) is None
    texts = ["one\ntwo three\n\nfour", "", "x" * 50]
    x, w, n = quality.line_features(texts)
    u = quality.with_neighbours((x - field.mean) / field.scale, n) @ field.weights
    at = 0
    for i, t in enumerate(texts):  # marginals by enumerating all labellings
        k = n[i]
        p, z = np.zeros(k), 0.0
        for m in range(1 << k):
            y = [m >> j & 1 for j in range(k)]
            s = np.exp(sum(u[at + j] * y[j] for j in range(k)) + sum(field.trans[y[j], y[j + 1]] for j in range(k - 1)))
            z += s
            p += s * np.array(y)
        assert field.raw([t])[0] == pytest.approx((p / z * w[at : at + k]).sum() / w[at : at + k].sum())
        at += k


def test_line_dedup(spark, docs, none):
    line = "Subscribe to our newsletter today"
    rows = [(i, f"own text {i}\n {line} \nlast {i}", f"site{i % 12}", 5) for i in range(40)] + [(50, line, None, 1), (51, None, "site1", None), (None, line, "site2", 1)]
    t = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars long")
    out = {r["doc_id"]: r for r in line_dedup.dedup_lines(t, counts=True).collect()}
    assert out[0]["n_removed"] == 0 and line in out[0]["text"]
    assert all(out[i]["text"] == f"own text {i}\nlast {i}" and out[i]["n_chars"] == len(out[i]["text"]) for i in range(1, 40))
    assert out[50]["text"] == "" and out[51]["text"] is None and out[None]["text"] == ""
    assert line_dedup.dedup_lines(t, least_sites=15).select("text").exceptAll(t.select("text")).isEmpty()
    assert line_dedup.dedup_lines(docs).columns == docs.columns and line_dedup.dedup_lines(docs).count() == docs.count()
    assert line_dedup.dedup_lines(none).isEmpty()


def test_pipeline_lines_of_a_hot_source(spark, sf):
    import corpus_pipeline

    wide, quoted = "All rights reserved by the publisher of this page", "A line that two sources quote from each other"
    rows = [(i, f"own text {i}\n{wide}", "hot" if i < 10 else f"site{i % 2}", 5) for i in range(15)] + [(20 + i, f"own words {i}\n{quoted}", "hot" if i < 9 else "site0", 5) for i in range(10)]
    t = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars long")
    out = {r["doc_id"]: r["text"] for r in corpus_pipeline.lines(spark, t, sf).collect()}
    assert [i for i in out if wide in out[i]] == [0] and sum(quoted in x for x in out.values()) == 10


def test_quality_trains_on_few_rows_of_repeated_ids(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    again = docs.unionByName(docs).unionByName(docs.select("doc_id", F.lit("\U0010ffff").alias("text"), "lang", "source", "n_chars"))
    one, two = (quality.fit_quality(d, labels) for d in (docs, again))
    assert np.allclose(one.weights, two.weights) and one.slope == pytest.approx(two.slope)
    texts = [r["text"] or "" for r in docs.collect()]
    whole, parts = quality.line_features(texts, 1 << 62), quality.line_features(texts, 5000)
    assert all((a == b).all() for a, b in zip(whole, parts))


def test_pipeline_against_brute_force(spark, sf):
    """Every stage on what its predecessor kept, held against a plain version."""
    import duckdb

    import corpus_pipeline

    real = spark.read.parquet(f"{sf}/documents.parquet")
    base = [w.split() for w in ["one two three four five six seven eight nine ten eleven twelve " * 4]][0]
    extra = [(9000 + i, " ".join(base[: 40 + i]) + f" tail{i % 2}", "en", f"src{i % 4}", 1) for i in range(6)] + [(9100, None, "en", "src1", 0), (9101, "", None, None, 0)]
    docs = real.unionByName(spark.createDataFrame(extra, real.schema))
    stages = dict(corpus_pipeline.STAGES)

    def rows(df):
        return sorted(((r["doc_id"], r["text"], r["source"]) for r in df.collect()), key=str)

    field = quality.fit_quality(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    good = stages["quality"](spark, docs, sf)
    assert rows(good) == sorted(((d, t, s) for d, t, s in rows(docs) if field.scores([t or ""])[0] >= 0.3), key=str)
    good = spark.createDataFrame(good.collect(), good.schema)
    lined = stages["line_dedup"](spark, good, sf)
    con = duckdb.connect()
    con.register("documents", good.toPandas())
    sql = line_dedup.OP10_SQL.replace(">= 10", f">= {corpus_pipeline.BOILERPLATE_SITES}").replace("sha256(coalesce(string_agg", "(coalesce(string_agg").replace("''))  AS", "'')) AS")
    want = {r[0]: r[3] for r in con.sql(sql).fetchall()}
    assert all((r["text"] or "") == want.get(r["doc_id"], "") for r in lined.collect()) and lined.count() == good.count()
    lined = spark.createDataFrame(lined.collect(), lined.schema)
    data = sorted(((r["doc_id"], r["text"] or "") for r in lined.collect()))
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := t.encode().lower().split()) else set() for _, t in data]
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if min(len(sets[i]), len(sets[j])) >= 0.8 * max(len(sets[i]), len(sets[j])) and (not sets[i] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-12)]
    single = stages["near_duplicates"](spark, lined, sf)
    keep = {data[i][0] for i in set(components_by_force(pairs, len(data)))}
    assert {r["doc_id"] for r in single.collect()} == keep and len(keep) < len(data) and single.count() == len(keep)
    single = spark.createDataFrame(single.collect(), single.schema)
    drawn = stages["mixing"](spark, single, sf)
    whole = {r["source"]: int(r["repeats"] + 1e-9) for r in mixing.mix(single, detail=True).select("source", "repeats").distinct().collect()}
    w = F.coalesce(*(F.when(F.col("source").eqNullSafe(F.lit(s)), F.lit(v)) for s, v in whole.items()))
    own = [tuple(r) for r in single.select(F.col("doc_id").alias("copy"), "doc_id", "source", F.coalesce(F.regexp_count("text", F.lit(r"\S+")), F.lit(0)), F.xxhash64("doc_id", w.cast("int"))).collect()]
    assert collections.Counter(r["doc_id"] for r in drawn.collect()) == collections.Counter(c for c, _ in mixed_by_hand(own))
    packed = stages["packing"](spark, drawn, sf).collect()
    assert collections.Counter(r["doc_id"] for r in packed if r["piece"] == 0) == collections.Counter(r["doc_id"] for r in drawn.collect())
    full = collections.defaultdict(list)
    for r in packed:
        full[r["sequence_id"]].append((r["offset"], r["length"]))
    assert all([o for o, _ in sorted(v)] == np.cumsum([0, *(n for _, n in sorted(v)[:-1])]).tolist() and sum(n for _, n in v) <= 1024 for v in full.values())
    assert len(full) <= len(packing.best_fit(np.bincount([r["length"] for r in packed], minlength=1025), [], 1024))


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    now = docs
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES[:4]):
        now = stage(spark, now, sf)
        assert now.columns == docs.columns
    ids = {r["doc_id"] for r in docs.select("doc_id").collect()}
    out = corpus_pipeline.run(spark, sf).collect()
    assert out and {r["doc_id"] for r in out} <= ids
    assert k == 3
