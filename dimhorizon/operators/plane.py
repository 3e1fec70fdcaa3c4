"""Two dimensions without pairs: sums of weights over the quarter plane below a point, and by them the factors of instances."""

from __future__ import annotations

import numpy as np

from ..config import EPS


def quarter_sums(x: np.ndarray, y: np.ndarray, w: np.ndarray, qx: np.ndarray, qy: np.ndarray) -> np.ndarray:
    """For each query the sum of w (a row a point) over the points with x <= qx and y <= qy.

    Points and queries lie in order of y and are dealt, a bit of their rank by x at a time, to the halves of ever smaller ranges; a query in an upper half gets what lies before it in the lower one.
    """
    n, size = len(x), len(x) + len(qx)
    late = np.r_[np.zeros(n, bool), np.ones(len(qx), bool)]  # at equal places points come before queries
    rank = np.empty(size, np.int64)
    rank[np.lexsort((late, np.r_[x, qx]))] = np.arange(size)
    order = np.lexsort((late, np.r_[y, qy]))
    r, v = rank[order], np.concatenate([w, np.zeros((len(qx), w.shape[1]), w.dtype)])[order]
    out, place = np.zeros_like(v), np.arange(size)
    for level in reversed(range(max(0, size - 1).bit_length())):
        upper = (r >> level & 1).astype(bool)
        start = r >> (level + 1) << (level + 1)
        before = np.concatenate([np.zeros((1, v.shape[1]), v.dtype), np.cumsum(np.where(upper[:, None], 0, v), axis=0)])
        out[r[upper]] += before[place[upper]] - before[start[upper]]
        lower = np.r_[0, np.cumsum(~upper)]
        lower = lower[place] - lower[start]
        to = np.where(upper, (1 << level) + place - lower, start + lower)
        r[to], v[to] = r.copy(), v.copy()
    return out[rank[n:]]


def _logs(mass: np.ndarray) -> np.ndarray:
    """(..., 2): the logarithm of 1 - mass, and whether that is zero, which has none."""
    left = 1.0 - mass
    zero = left < EPS
    return np.stack([np.log(np.where(zero, 1.0, left)), zero.astype(float)], axis=-1)


def plane_factors(oid: np.ndarray, p: np.ndarray, xy: np.ndarray) -> np.ndarray:
    """For each instance the product, over the other objects, of 1 - the mass of theirs that dominates it.

    An object's logarithm is a step function over the plane, so it is a sum over points: one for each of its instances in order of x and each height of those so far. Its work is N log N for objects
    of few instances. The own object's part is taken out again, and so is what instances at the very same place add, as they don't dominate.
    """
    xy = np.where(np.isnan(xy), np.inf, xy)
    order = np.lexsort((xy[:, 1], xy[:, 0], oid))
    o, q, z = oid[order], p[order], xy[order]
    first = np.flatnonzero(np.r_[True, o[1:] != o[:-1]])
    n = np.diff(np.r_[first, len(o)])
    at, weight = [], []
    own, strict = np.zeros(len(o)), np.zeros(len(o))  # mass of the own object at or below an instance's place; without what lies at that place
    for size in np.unique(n).tolist():
        rows = first[n == size][:, None] + np.arange(size)[None]
        a, b, m = z[rows, 0], z[rows, 1], q[rows]
        for k in range(size):
            here = (a <= a[:, k : k + 1]) & (b <= b[:, k : k + 1])
            same = (a == a[:, k : k + 1]) & (b == b[:, k : k + 1])
            own[rows[:, k]] = (m * here).sum(1)
            strict[rows[:, k]] = (m * (here & ~same)).sum(1)
            up = np.argsort(b[:, : k + 1], axis=1, kind="stable")
            mass = np.take_along_axis(m[:, : k + 1], up, 1)
            rise = _logs(np.cumsum(mass, 1)) - _logs(np.cumsum(np.where(up == k, 0.0, mass), 1))
            rise = np.diff(rise, axis=1, prepend=0.0)
            some = rise.any(-1)
            at.append(np.stack([np.broadcast_to(a[:, k : k + 1], up.shape), np.take_along_axis(b, up, 1)], axis=-1)[some])
            weight.append(rise[some])
    at, weight = np.concatenate(at), np.concatenate(weight)
    total = quarter_sums(at[:, 0], at[:, 1], weight, z[:, 0], z[:, 1]) - _logs(own)
    place = np.lexsort((o, z[:, 1], z[:, 0]))
    moved = (np.diff(z[place], axis=0) != 0).any(1)
    where = np.r_[0, np.cumsum(moved)]
    each = np.r_[True, moved | (np.diff(o[place]) != 0)]  # an object once a place
    extra = (_logs(strict) - _logs(own))[place]
    at_place = np.stack([np.bincount(where[each], extra[each, k]) for k in range(2)], axis=-1)
    total[place] += at_place[where] - extra
    out = np.empty(len(o))
    out[order] = np.where(total[:, 1] > 0.5, 0.0, np.exp(total[:, 0]))
    return out


def _overlapping(a: np.ndarray, b: np.ndarray, c: np.ndarray, d: np.ndarray) -> np.ndarray:
    """How many of the boxes (c, d) each box (a, b) overlaps: all but those beside it in one dimension, of which those beside it in both were taken off twice."""
    out = np.full(len(a), len(c), np.int64)
    sides = [[(d[:, k], a[:, k]), (-c[:, k], -b[:, k])] for k in range(2)]  # before it, after it
    for x, u in (*sides[0], *sides[1]):
        out -= np.searchsorted(np.sort(x), u, "right")
    one = np.ones((len(c), 1), np.int64)
    for x, u in sides[0]:
        for y, w in sides[1]:
            out += quarter_sums(x, y, one, u, w)[:, 0]
    return out


def later_overlaps(oid: np.ndarray, lo: np.ndarray, hi: np.ndarray, leaf: int = 512) -> np.ndarray:
    """How many boxes of a greater oid each box overlaps: halves by oid, each box of the lower one counted against the upper one without pairs; pairs where few are left."""
    order = np.argsort(oid, kind="stable")
    a, b, out, todo = lo[order], hi[order], np.zeros(len(oid), np.int64), [(0, len(oid))]
    while todo:
        i, j = todo.pop()
        if j - i <= leaf:
            met = np.triu(np.ones((j - i, j - i), bool), 1)
            for k in range(2):
                met &= (a[i:j, None, k] < b[None, i:j, k]) & (a[None, i:j, k] < b[i:j, None, k])
            out[i:j] += met.sum(1)
        else:
            m = (i + j) // 2
            out[i:m] += _overlapping(a[i:m], b[i:m], a[m:j], b[m:j])
            todo += [(i, m), (m, j)]
    back = np.empty_like(out)
    back[order] = out
    return back
