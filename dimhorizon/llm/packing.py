"""Best-fit packing by a grouping genetic algorithm on islands.

A document becomes token ids and an end id; longer ones are cut into whole sequences with the remainder first. Only remainders need
packing, and a packing depends on their lengths alone: remainders are dealt to cells of about `cell_pieces`, and a
cell is its histogram of lengths. A chromosome is a list of bins. Crossover injects whole well-filled bins of one parent into the other, bins that
would use a length more often than the cell has it are taken apart, and displaced lengths are put back by best fit, longest first. Islands evolve
apart and send their best to the next island between rounds. The best packing of a cell becomes numbered slots for each length, and pieces, ranked within their length, are joined to the slots.

Nulls: a null text is the empty text: one piece, the end id alone. A null doc_id is carried as null. Repeated rows are packed each. Other columns are ignored.
"""

from __future__ import annotations

import base64
import zlib
from collections import Counter
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import durable, slots, table, texts

END = 2
RANKS = 64  # parts in which equal lengths of a cell are ranked


@lru_cache(2)
def encoder(path: str | None):
    """Byte-level BPE from a file of ranks; the end-of-text mark in a text is its special id."""
    from dimhorizon import _tokenizer_assets
    import tiktoken

    with open(path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={"<|endoftext|>": len(ranks)})


@lru_cache(2)
def _plain_encoder(path: str | None):
    from dimhorizon import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path or _tokenizer_assets.path("byte_bpe_50k.json"))


def token_ids(text: str, vocabulary: str | None = None, plain: str | None = None) -> np.ndarray:
    """Ids of the whole text. The fast encoder's pattern gives up on runs of millions of spaces; the tokenizers file of the same vocabulary takes those."""
    try:
        return encoder(vocabulary).encode_to_numpy(text, allowed_special="all").astype("<u4")
    except ValueError:
        return np.array(_plain_encoder(plain).encode(text, add_special_tokens=False).ids, "<u4")


def pieces(docs: DataFrame, capacity: int = 1024, vocabulary: str | None = None, with_ids: bool = False, plain: str | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]); vocabulary is a file of ranks, plain the same as a tokenizers file."""
    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids

    def run(batches):
        for b in batches:
            rows = []
            for doc, text in zip(b.column("doc_id").to_pylist(), texts(b.column("text"))):
                ids = np.append(token_ids(text, vocabulary, plain), np.uint32(END))
                at = 0
                for k, size in enumerate([(len(ids) - 1) % capacity + 1] + [capacity] * ((len(ids) - 1) // capacity)):
                    own = ids[at : at + size].astype("<u4")
                    rows.append((doc, k, at, size, zlib.crc32(own.tobytes())) + ((own.astype("i8").tolist(),) if with_ids else ()))
                    at += size
            cols = list(zip(*rows)) or [()] * len(names)
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64())]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<long>" * with_ids)


def best_fit(need: np.ndarray, bins: list[tuple[int, ...]], capacity: int) -> list[tuple[int, ...]]:
    """The lengths counted in need, longest first, each put into the fullest bin that takes it."""
    open_bins: dict[int, list[list[int]]] = {}
    done, mask = [], 0
    for b in bins:
        room = capacity - sum(b)
        if room:
            open_bins.setdefault(room, []).append(list(b))
            mask |= 1 << room
        else:
            done.append(b)
    for size in np.flatnonzero(need)[::-1].tolist():
        for _ in range(int(need[size])):
            fit = mask >> size
            if fit:
                room = size + (fit & -fit).bit_length() - 1
                own = open_bins[room]
                b = own.pop()
                if not own:
                    mask &= ~(1 << room)
            else:
                room, b = capacity, []
            b.append(size)
            if room == size:
                done.append(tuple(b))
            else:
                open_bins.setdefault(room - size, []).append(b)
                mask |= 1 << (room - size)
    return done + [tuple(b) for own in open_bins.values() for b in own]


def lower_bound(count: np.ndarray, capacity: int) -> int:
    """Least bins by volume, or with lengths over capacity - k kept from those of k at least."""
    size = np.arange(len(count))
    best = -(-int((count * size).sum()) // capacity)
    for k in range(1, capacity // 2 + 1):
        large, middle = count[capacity - k + 1 :].sum(), (size > capacity // 2) & (size <= capacity - k)
        small = (size >= k) & (size <= capacity // 2)
        spare = (count * (capacity - size))[middle].sum()
        best = max(best, int(large + count[middle].sum() + max(0, -(-int((count * size)[small].sum() - spare) // capacity))))
    return best


def fitness(bins: list[tuple[int, ...]], capacity: int) -> float:
    return sum((sum(b) / capacity) ** 2 for b in bins) / max(1, len(bins))


def cross(into: list, giver: list, count: np.ndarray, capacity: int, rng: np.random.Generator) -> list:
    """into with whole well-filled bins of giver injected."""
    well = [b for b in giver if sum(b) >= 0.995 * capacity]
    take = rng.random(len(well)) < rng.uniform(0.2, 0.6)
    kept = [b for b, t in zip(well, take) if t]
    need = count.tolist()
    for b in kept:
        for s in b:
            need[s] -= 1
    for b in sorted(into, key=sum, reverse=True)[: max(1, int(0.98 * len(into)))]:  # the emptiest are taken apart
        own = Counter(b) if len(set(b)) < len(b) else None
        if all(need[s] >= n for s, n in own.items()) if own else all(need[s] > 0 for s in b):
            for s in b:
                need[s] -= 1
            kept.append(b)
    return best_fit(np.array(need), kept, capacity)


def refill(bins: list, capacity: int, rng: np.random.Generator, slack: int = 16) -> list:
    """Mutation: some whole bins of many lengths are taken apart, badly filled bins take pairs or single lengths that fill them best, the rest is best-fitted."""
    poor = [i for i, b in enumerate(bins) if capacity - sum(b) > slack]
    many = [i for i, b in enumerate(bins) if len(b) > 2 and capacity - sum(b) <= slack]
    if not poor or not many:
        return bins
    apart = set(rng.choice(many, min(len(many), int(len(poor) * rng.uniform(0.5, 4)) + 1), replace=False).tolist())
    need = np.zeros(capacity + 1, np.int64)
    for i in apart:
        np.add.at(need, list(bins[i]), 1)
    kept = [b for i, b in enumerate(bins) if i not in apart and i not in set(poor)]
    for i in rng.permutation(poor).tolist():
        room = capacity - sum(bins[i])
        # other[j]: the longest length that is left and goes with j into the room
        left = np.where(need > 0, np.arange(capacity + 1), 0)
        longest = np.maximum.accumulate(left)
        first = np.flatnonzero(need[: room + 1])
        if not len(first):
            kept.append(bins[i])
            continue
        second = longest[room - first]
        second = np.where((second == first) & (need[first] < 2), 0, second)
        best = int(np.argmax(first + second))
        add = [int(x) for x in (first[best], second[best]) if x]
        need[add] -= 1 if len(set(add)) == len(add) else 2
        kept.append((*bins[i], *add))
    return best_fit(need, kept, capacity)


def evolve(count: np.ndarray, capacity: int, start: list[list], rng: np.random.Generator, generations: int, population: int = 4) -> list:
    """The best packing after some generations; ends at the lower bound."""
    bound = lower_bound(count, capacity)
    herd = start or [best_fit(count, [], capacity)]
    rank = lambda b: (len(b), -fitness(b, capacity))
    while len(herd) < population and min(map(len, herd)) > bound:
        # others begin from a random part put together in random order
        part = rng.binomial(count, 0.3)
        lengths = rng.permutation(np.repeat(np.arange(len(part)), part))
        first: list = []
        for group in np.array_split(lengths, max(1, len(lengths) // 8)):
            first += best_fit(np.bincount(group, minlength=len(count)), [], capacity)
        whole = [b for b in first if sum(b) >= 0.98 * capacity]
        herd.append(best_fit(count - np.bincount(np.array([s for b in whole for s in b], int), minlength=len(count)), whole, capacity))
    for _ in range(generations):
        herd.sort(key=rank)
        if len(herd[0]) <= bound:
            break
        i, j = rng.choice(len(herd), 2, replace=False) if len(herd) > 1 else (0, 0)
        child = cross(herd[i], herd[j], count, capacity, rng)
        herd += [child, refill(herd[0], capacity, rng), refill(child, capacity, rng)]
        herd = sorted(herd, key=rank)[:population]
    return min(herd, key=rank)


def _blob(bins: list) -> bytes:
    return np.array([x for b in bins for x in (*b, 0)], "<i4").tobytes()


def _bins(blob: bytes) -> list:
    flat = np.frombuffer(blob, "<i4")
    return [tuple(x[:-1].tolist()) for x in np.split(flat, np.flatnonzero(flat == 0) + 1) if len(x)]


def pack_lengths(histogram: DataFrame, capacity: int, islands: int = 2, rounds: int = 2, generations: int = 6) -> DataFrame:
    """histogram(cell, length, n) -> (cell, blob): each cell's best packing after the islands' rounds."""
    seeds = histogram.select("cell", "length", "n", F.explode(F.sequence(F.lit(0), F.lit(islands - 1))).alias("island"))
    elite = None
    for turn in range(rounds):
        both = seeds.select("cell", "island", "length", "n", F.lit(None).cast("binary").alias("blob"))
        if elite is not None:
            # an island's best stays and goes to the next one
            sent = elite.unionByName(elite.withColumn("island", (F.col("island") + 1) % islands)) if islands > 1 else elite
            both = both.unionByName(sent.select("cell", "island", F.lit(0).cast("long").alias("length"), F.lit(0).cast("long").alias("n"), "blob"))

        def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
            count = np.zeros(capacity + 1, np.int64)
            own = frame[frame.blob.isna()]
            np.add.at(count, own.length.to_numpy(int), own.n.to_numpy(int))
            start = [_bins(b) for b in frame.blob.dropna()]
            best = evolve(count, capacity, start, np.random.default_rng([turn, int(key[1]), int(key[0])]), generations)
            return pd.DataFrame({"cell": [key[0]], "island": [key[1]], "blob": [_blob(best)], "n_bins": [len(best)]})

        # an explicit number of partitions, else small histograms of many islands meet in one task; durable() runs it while turn is this round's
        elite = durable(both.repartition(slots(histogram.sparkSession), "cell", "island").groupBy("cell", "island").applyInPandas(run, "cell long, island int, blob binary, n_bins long"))
    return elite.groupBy("cell").agg(F.min_by("blob", F.struct("n_bins", "island")).alias("blob"))


def pack(docs: DataFrame, capacity: int = 1024, vocabulary: str | None = None, cell_pieces: int = 1 << 17, with_ids: bool = False, plain: str | None = None) -> DataFrame:
    """Each piece with its sequence_id and offset."""
    cut = durable(pieces(docs, capacity, vocabulary, with_ids, plain))
    full = cut.where(F.col("length") == capacity).withColumns({"sequence_id": -1 - F.monotonically_increasing_id(), "offset": F.lit(0).cast("long")})
    rest = cut.where(F.col("length") < capacity)
    cells = rest.count() // cell_pieces + 1
    rest = rest.withColumns({"cell": F.pmod(F.xxhash64("doc_id", "ids_crc32", "start"), F.lit(cells)), "part": F.pmod(F.hash("doc_id", "piece", "length"), F.lit(RANKS))})
    sizes = durable(rest.groupBy("cell", "length", "part").agg(F.count("*").alias("n")))
    best = pack_lengths(sizes.groupBy("cell", "length").agg(F.sum("n").alias("n")), capacity)

    def places(batches):
        for b in batches:
            for cell, blob in zip(b.column("cell").to_pylist(), b.column("blob").to_pylist()):
                flat = np.frombuffer(blob, "<i4").astype(np.int64)
                sequence = np.cumsum(np.r_[0, flat[:-1] == 0])
                run = np.cumsum(flat) - flat
                head = np.r_[True, flat[:-1] == 0]
                at, size = run - run[head][sequence], flat
                use = flat > 0
                sequence, at, size = sequence[use], at[use], size[use]
                order = np.argsort(size, kind="stable")
                sequence, at, size = sequence[order], at[order], size[order]
                rank = np.arange(len(size)) - np.searchsorted(size, size)
                for i in range(0, len(size), 10_000):
                    s = slice(i, i + 10_000)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(size[s]), cell)), pa.array(size[s]), pa.array(rank[s]), pa.array((cell << 32) + sequence[s]), pa.array(at[s])], names=["cell", "length", "rank", "sequence_id", "offset"])

    spots = best.mapInArrow(places, "cell long, length long, rank long, sequence_id long, offset long")
    before = sizes.withColumn("before", F.sum("n").over(Window.partitionBy("cell", "length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))).select("cell", "length", "part", F.coalesce("before", F.lit(0)).alias("before"))
    inside = F.row_number().over(Window.partitionBy("cell", "length", "part").orderBy("doc_id", "piece", "ids_crc32"))
    ranked = rest.withColumn("inside", inside).join(before, ["cell", "length", "part"]).withColumn("rank", F.col("before") + F.col("inside") - 1)
    put = ranked.join(spots, ["cell", "length", "rank"])
    names = [*cut.columns, "sequence_id", "offset"]
    return full.select(names).unionByName(put.select(names))


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids): whole sequences from pack(with_ids=True), at most `capacity` ids each."""
    return packed.groupBy("sequence_id").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"])).alias("ids"))


def op3_grouping_genetic(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
