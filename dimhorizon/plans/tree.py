"""SpaceTree: boxes split into 2^d equal parts where a sample is dense."""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np

from ..functions.dominance import box_factors, point_factors


@dataclass
class Sample:
    """Whole objects drawn from the data: instances in object order, or boxes."""

    oids: np.ndarray
    starts: np.ndarray
    p: np.ndarray
    x: np.ndarray
    boxes: tuple[np.ndarray, np.ndarray, list[str]] | None = None

    @property
    def objects(self) -> int:
        return len(self.oids)

    def of(self, i: int) -> slice:
        return slice(self.starts[i], self.starts[i + 1] if i + 1 < len(self.starts) else len(self.p))

    def factors(self, u: np.ndarray) -> np.ndarray:
        """(len(u), objects): probability that no instance of the object dominates u."""
        if not self.objects:
            return np.ones((len(u), 0))
        if self.boxes:
            return box_factors(u, *self.boxes)
        return np.concatenate([point_factors(b, self.x, self.p, self.starts) for b in np.array_split(u, max(1, len(u) * len(self.x) // 4_000_000))])


@dataclass
class SpaceTree:
    lo: np.ndarray  # leaves
    hi: np.ndarray
    path: list[str]
    centre: np.ndarray  # nodes
    child: np.ndarray  # first child of a node, or -1 - leaf
    p_min: np.ndarray | None = None

    @property
    def leaves(self) -> int:
        return len(self.lo)

    def locate(self, x: np.ndarray) -> np.ndarray:
        """Leaf of each point; a point beyond the root goes to the nearest leaf."""
        node = np.zeros(len(x), np.int64)
        while True:
            first = self.child[node]
            inner = first >= 0
            if not inner.any():
                return -1 - first
            code = ((x >= self.centre[node]) << np.arange(x.shape[1])).sum(1)
            node = np.where(inner, first + code, node)

    def relation(self) -> np.ndarray:
        """[a, b]: leaf a may hold dominators of points in leaf b (reflexive)."""
        out = np.ones((self.leaves, self.leaves), bool)
        for k in range(self.lo.shape[1]):
            out &= self.lo[:, None, k] < self.hi[None, :, k]
        return out


def build_space_tree(points: np.ndarray, lo: np.ndarray, hi: np.ndarray, rho: int, max_depth: int = 12, max_leaves: int = 1024) -> SpaceTree:
    """Splits the densest box while it holds more than rho points, down to max_depth, up to max_leaves; half-open boxes, so hi lies over all points."""
    lo, hi = np.asarray(lo, float), np.asarray(hi, float)
    d = len(lo)
    nodes = [(lo, hi, "", np.arange(len(points)))]
    child, centre = [-1], [(lo + hi) / 2]
    queue, leaves = [(-len(points), 0)], 1
    while queue:
        n, i = heapq.heappop(queue)
        a, b, path, own = nodes[i]
        if -n <= rho or len(path) >= max_depth * d or leaves + (1 << d) - 1 > max_leaves:
            continue
        child[i] = len(nodes)
        leaves += (1 << d) - 1
        mid = (a + b) / 2
        code = ((points[own] >= mid) << np.arange(d)).sum(1)
        for c in range(1 << d):
            up = (c >> np.arange(d) & 1).astype(bool)
            nodes.append((np.where(up, mid, a), np.where(up, b, mid), path + format(c, f"0{d}b")[::-1], own[code == c]))
            child.append(-1)
            centre.append((nodes[-1][0] + nodes[-1][1]) / 2)
            heapq.heappush(queue, (-int((code == c).sum()), len(nodes) - 1))
    ends = [i for i, c in enumerate(child) if c < 0]
    for leaf, i in enumerate(ends):
        child[i] = -1 - leaf
    return SpaceTree(np.array([nodes[i][0] for i in ends]), np.array([nodes[i][1] for i in ends]), [nodes[i][2] for i in ends], np.array(centre), np.array(child))


def leaf_pmin(tree: SpaceTree, sample: Sample) -> np.ndarray:
    """Upper bound, by the sample alone, on the probability that nothing dominates any point of a leaf."""
    return sample.factors(tree.lo).prod(axis=1)
