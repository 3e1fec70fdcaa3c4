"""Evaluation of one group of candidates against a stream of witnesses, in numpy blocks over Arrow batches.

Rows come sorted: by group and slice, then class (0 candidates, 1 witnesses of surviving objects, 2 of pruned ones), then power, so the candidates
are all that is held and strong witnesses come first. Candidates are also witnesses for each other, in slice 0 only.
An object whose value can no longer reach the threshold is dropped from the block at once, and so is a point whose value is exactly zero, as no witness
changes it any more, or, where there is a threshold, so small that no sum that reaches the threshold has a digit for it.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from ..config import EPS
from ..functions.dominance import box_factors, point_factors, snapped

MESSAGE = "part int, grp int, slice int, cls int, power double, oid long, side int, iid array<long>, p array<double>, x array<double>, box array<double>, kind string"
FLAT = "oid long, iid long, p double, partial double"
STATS = "grp int, slice int, candidates long, candidate_instances long, witness_instances long, comparisons long, stopped long"
CELLS = 4_000_000
WITNESSES = 8192  # points met at a time; the first and strongest come in fewer, as most points fall to them


def _boxes(x: np.ndarray, size: int) -> list[np.ndarray]:
    """Indices of x in parts of `size` at most, split at the median of the widest dimension: parts that lie close together."""
    todo, out = [np.arange(len(x))], []
    while todo:
        own = todo.pop()
        if len(own) <= size:
            out.append(own)
        else:
            k = int(np.argmax(np.ptp(x[own], axis=0)))
            order = own[np.argsort(x[own, k], kind="stable")]
            todo += [order[: len(own) // 2], order[len(own) // 2 :]]
    return out


def _all_below(columns: np.ndarray, top: np.ndarray) -> np.ndarray:
    """Which points, a column each, are nowhere over top."""
    out = columns[0] <= top[0]
    for c, t in zip(columns[1:], top[1:]):
        out &= c <= t
    return out


@dataclass
class Rows:
    """Objects as columns: n points each of iid, p and x; boxes instead of points for regions as witnesses."""

    oid: np.ndarray
    side: np.ndarray
    n: np.ndarray
    iid: np.ndarray
    p: np.ndarray
    x: np.ndarray
    box: np.ndarray | None
    kind: list

    @classmethod
    def joined(cls, parts: list[Rows]) -> Rows:
        cat = lambda name: np.concatenate([getattr(r, name) for r in parts])
        return cls(*(cat(c) for c in ("oid", "side", "n", "iid", "p", "x")), cat("box") if parts[0].box is not None else None, [k for r in parts for k in r.kind])

    def part(self, i: int, j: int, ends: np.ndarray) -> Rows:
        s = slice(ends[i] - self.n[i], ends[j - 1])
        if self.box is not None:
            return Rows(self.oid[i:j], self.side[i:j], self.n[i:j], self.iid[:0], self.p[:0], self.x[:0], self.box[i:j], self.kind[i:j])
        return Rows(self.oid[i:j], self.side[i:j], self.n[i:j], self.iid[:0], self.p[s], self.x[s], None, self.kind[:0])


class Group:
    """Candidates of a group with their running products.

    With a chunk size they are held in parts that lie close together, and a part meets only those witnesses that can dominate anything in its box.
    """

    def __init__(self, key: tuple[int, int], d: int, threshold: float | None, chunk: int | None, least: float | None = None):
        self.key, self.d, self.threshold, self.chunk = key, d, threshold, chunk
        self.rows: list[Rows] = []
        self.sealed = False
        self.parts: list[np.ndarray] = []
        self.p = np.zeros(0)
        self.comparisons = self.witnesses = self.stopped = self.objects = self.points = 0
        self.step, self.formed = 64, 0
        self.tiny = (least or threshold or 0.0) * 2.0**-60  # less than that of a point is lost in the rounding of any sum that reaches the threshold

    def add(self, rows: Rows) -> None:
        self.rows.append(rows)

    def seal(self) -> None:
        self.sealed = True
        if not self.rows:
            return
        own = Rows.joined(self.rows)
        self.rows = []
        self.oid, self.side = own.oid, own.side
        self.of = np.repeat(np.arange(len(own.n)), own.n)
        self.iid, self.p, self.x = own.iid, own.p, own.x
        self.run = np.ones(len(self.p))
        self.objects, self.points = len(own.n), len(self.p)
        self.alive = np.ones(len(own.n), bool)
        self.parts = [np.arange(len(self.p))]
        if len(self.p) <= 200_000:
            self.form()
        if self.key[1] == 0:
            self.meet(own)

    def form(self) -> None:
        """Parts anew, of the points that are left."""
        if self.chunk and self.parts:
            left = np.concatenate(self.parts)
            self.parts = [left[b] for b in _boxes(self.x[left], self.chunk)]
            self.formed = len(left)

    def meet(self, rows: Rows) -> None:
        """Multiplies in the factors of witnesses, so many at a time."""
        n = rows.n if rows.box is None else np.maximum(rows.n, 1)  # a box may come without points
        ends = np.cumsum(n)
        at = 0
        while at < len(n) and self.parts:
            end = max(at + 1, int(np.searchsorted(ends, ends[at] - n[at] + self.step, "right")))
            self.meet_some(rows.part(at, end, ends))
            self.stop()
            self.step = min(WITNESSES, 2 * self.step)
            at = end

    def meet_some(self, rows: Rows) -> None:
        boxes = rows.box is not None
        if boxes:
            v, hi, kinds = rows.box[:, : self.d], rows.box[:, self.d :], rows.kind
        else:
            v, p = rows.x, rows.p
            of = np.repeat(np.arange(len(rows.n)), rows.n)
        columns = np.ascontiguousarray(v.T)
        met = []
        for part in self.parts:
            if self.chunk:
                pick = np.flatnonzero(_all_below(columns, self.x[part].max(0)))
                if len(pick) and not boxes and len(part) > 1:
                    pick = self.meet_whole(part, rows, columns, pick, of)
            else:
                pick = np.arange(len(v))
            met.append(pick.astype(np.int32))
        if self.threshold is not None and self.chunk and not boxes:
            self.drop()
        for part, pick in zip(self.parts, met):
            part = self.living(part)
            if not len(pick) or not len(part):
                continue
            self.comparisons += len(part) * len(pick)
            if boxes:
                who = pick
            else:
                ids = of[pick]
                starts = np.flatnonzero(np.r_[True, np.diff(ids) != 0])
                who = ids[starts]
            step = max(1, CELLS // len(pick))
            for i in range(0, len(part), step):
                own = part[i : i + step]
                u = self.x[own]
                f = box_factors(u, v[pick], hi[pick], [kinds[k] for k in pick]) if boxes else point_factors(u, v[pick], p[pick], starts)
                skip = self.oid[self.of[own]][:, None] == rows.oid[who][None]
                if (rows.side >= 0).any():
                    skip |= (self.side[self.of[own]][:, None] == rows.side[who][None]) & (rows.side[who] >= 0)[None]
                f[skip] = 1.0
                self.run[own] *= f.prod(axis=1)

    def meet_whole(self, part: np.ndarray, rows: Rows, columns: np.ndarray, pick: np.ndarray, of: np.ndarray) -> np.ndarray:
        """Multiplies in, once for the whole part, the factors of objects all of whose picked points dominate the least corner of the part; returns the points that are left to meet one by one."""
        least = self.x[part].min(0)
        some = columns[:, pick]
        whole = _all_below(some, least) & (some < least[:, None]).any(0)
        if not whole.any():
            return pick
        ids = of[pick]
        starts = np.flatnonzero(np.r_[True, np.diff(ids) != 0])
        sizes = np.diff(np.r_[starts, len(ids)])
        who = ids[starts]
        once = (np.add.reduceat(whole, starts, dtype=np.int64) == sizes) & ~np.isin(rows.oid[who], self.oid[self.of[part]])
        if not once.any():
            return pick
        f = snapped(1.0 - np.add.reduceat(rows.p[pick], starts))[once]
        side, mine = rows.side[who[once]], self.side[self.of[part]]
        self.comparisons += int(sizes[once].sum())
        for s in np.unique(mine):
            self.run[part[mine == s]] *= f[(side != s) | (side < 0)].prod()
        return pick[np.repeat(~once, sizes)]

    def living(self, part: np.ndarray) -> np.ndarray:
        return part[self.alive[self.of[part]] & (np.abs(self.run[part]) > self.tiny)]

    def drop(self) -> None:
        """Marks the objects that can't reach the threshold any more."""
        value = np.bincount(self.of, self.p * self.run, minlength=len(self.oid))
        dead = self.alive & (value < self.threshold - EPS)
        self.stopped += int(dead.sum())
        self.alive &= ~dead

    def stop(self) -> None:
        if self.threshold is not None:
            self.drop()
        self.parts = [x for x in map(self.living, self.parts) if len(x)]
        left = sum(len(x) for x in self.parts)
        if self.step >= 1024 and (not self.formed or left < self.formed / 2):
            self.form()

    def finish(self, stats: bool):
        if not self.sealed:
            self.seal()
        if stats:
            yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip((*self.key, self.objects, self.points, self.witnesses, self.comparisons, self.stopped), [pa.int32()] * 2 + [pa.int64()] * 5)], names=["grp", "slice", "candidates", "candidate_instances", "witness_instances", "comparisons", "stopped"])
        elif self.objects:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in (self.oid[self.of], self.iid, self.p, self.run)], names=["oid", "iid", "p", "partial"])


def _lists(column) -> tuple[np.ndarray, np.ndarray]:
    n = column.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
    return np.r_[0, np.cumsum(n)], column.flatten().to_numpy(zero_copy_only=False)


def evaluator(d: int, threshold: float | None, stats: bool = False, chunk: int | None = None, least: float | None = None):
    """The function for mapInArrow over sorted messages. threshold: objects stop early that can't reach it; least: the threshold of the answer where they don't, for its points that are too small."""

    def run(batches):
        state = None
        for b in batches:
            if not b.num_rows:
                continue
            get = lambda name: b.column(b.schema.get_field_index(name))
            grp, slc, cls, oid, side = (get(c).to_numpy(zero_copy_only=False) for c in ("grp", "slice", "cls", "oid", "side"))
            (ai, iid), (ap, p), (ax, x), (ab, box) = (_lists(get(c)) for c in ("iid", "p", "x", "box"))
            kind = get("kind").to_pylist()
            region = kind[0] is not None

            def rows(i: int, j: int) -> Rows:
                own = x[ax[i] : ax[j]].reshape(-1, d)
                return Rows(oid[i:j], side[i:j], np.diff(ap[i : j + 1]), iid[ai[i] : ai[j]], p[ap[i] : ap[j]], own, box[ab[i] : ab[j]].reshape(-1, 2 * d) if region else None, kind[i:j] if region else [])

            edge = np.r_[0, np.flatnonzero((np.diff(grp) != 0) | (np.diff(slc) != 0)) + 1, b.num_rows]
            for s, e in zip(edge.tolist(), edge.tolist()[1:]):
                key = (int(grp[s]), int(slc[s]))
                if state is None or state.key != key:
                    if state:
                        yield from state.finish(stats)
                    state = Group(key, d, threshold, chunk, least)
                first = s + int(np.searchsorted(cls[s:e], 1))
                if first > s:
                    state.add(rows(s, first))
                if first < e:
                    if not state.sealed:
                        state.seal()
                    state.witnesses += int(ap[e] - ap[first])
                    state.meet(rows(first, e))
        if state:
            yield from state.finish(stats)

    return run


def messages_batch(rows: dict[str, list]) -> pa.RecordBatch:
    """A batch of messages from columns of numpy arrays; list columns are (lengths, values)."""

    def lists(parts, kind):
        n = np.concatenate([a for a, _ in parts])
        return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(n)], pa.int32()), pa.array(np.concatenate([v for _, v in parts]), kind))

    flat = {"part": pa.int32(), "grp": pa.int32(), "slice": pa.int32(), "cls": pa.int32(), "power": pa.float64(), "oid": pa.int64(), "side": pa.int32()}
    cols = [pa.array(np.concatenate(rows[c]), t) for c, t in flat.items()]
    cols += [lists(rows["iid"], pa.int64()), lists(rows["p"], pa.float64()), lists(rows["x"], pa.float64()), lists(rows["box"], pa.float64()), pa.array([k for part in rows["kind"] for k in part], pa.string())]
    return pa.RecordBatch.from_arrays(cols, names=[*flat, "iid", "p", "x", "box", "kind"])
