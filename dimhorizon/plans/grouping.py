"""Groups of leaves within memory, slices of heavy groups, and the rules for sample and split sizes."""

from __future__ import annotations

import heapq
import math

import numpy as np

from .tree import Sample, SpaceTree


def required_sample(objects: int, obj_bytes: float, mem_bytes: float, alpha: float = 0.8, delta: float = 0.01, group_size: float | None = None) -> int:
    """Objects to draw so that, but for a chance of delta, a group estimated to fill alpha of memory fits into it."""
    share = group_size / objects if group_size else mem_bytes / obj_bytes / objects
    return math.ceil(-2 * math.log(delta) / ((1 - alpha) ** 2 * share))


def split_threshold(alpha: float, mem_bytes: float, obj_bytes: float, objects: int, sample_size: int, instances_per_object: float) -> int:
    """Sample points over which a box is split, so that a leaf's share of the data fits."""
    return max(1, math.floor(alpha * mem_bytes * instances_per_object * sample_size / (obj_bytes * objects)))


def pair_count(machines: int) -> int:
    """Least m whose m(m+1)/2 pairs keep all machines busy."""
    m = 1
    while m * (m + 1) // 2 < machines:
        m += 1
    return m


def estimate_leaf_stats(sample: Sample, tree: SpaceTree, objects: int) -> tuple[np.ndarray, np.ndarray]:
    """Estimated home objects of each leaf and instances lying in it, scaled to all the data."""
    scale = objects / max(1, sample.objects)
    top = np.array([sample.x[sample.of(i)].max(0) for i in range(sample.objects)]).reshape(sample.objects, -1)
    home = np.bincount(tree.locate(top), minlength=tree.leaves) if sample.objects else np.zeros(tree.leaves)
    inside = np.bincount(tree.locate(sample.x), minlength=tree.leaves) if sample.objects else np.zeros(tree.leaves)
    return home * scale, inside * scale


def foreign_size(members: np.ndarray, relation: np.ndarray, inside: np.ndarray) -> float:
    return float(inside[relation[:, members].any(1)].sum())


def group_leaves(home: np.ndarray, inside: np.ndarray, relation: np.ndarray, capacity: float) -> np.ndarray:
    """leaf -> group: a leaf joins the group within capacity whose foreign instances grow least, or founds a new one."""
    groups: list[tuple[np.ndarray, float]] = []  # (sources, home objects)
    out = np.zeros(len(home), np.int64)
    for leaf in np.argsort(-home, kind="stable"):
        best = None
        for g, (sources, size) in enumerate(groups):
            if size + home[leaf] <= capacity:
                growth = float(inside[relation[:, leaf] & ~sources].sum())
                if best is None or growth < best[0]:
                    best = (growth, g)
        if best is None:
            groups.append((relation[:, leaf].copy(), float(home[leaf])))
            out[leaf] = len(groups) - 1
        else:
            sources, size = groups[best[1]]
            groups[best[1]] = (sources | relation[:, leaf], size + float(home[leaf]))
            out[leaf] = best[1]
    return out


def allocate_slices(foreign: list[float], machines: int) -> list[int]:
    """Slices of each group: the largest share is cut further until whole waves of tasks are full."""
    g = len(foreign)
    m = [1] * g
    heap = [(-f, i) for i, f in enumerate(foreign)]
    heapq.heapify(heap)
    for _ in range(math.ceil(g / machines) * machines - g if g else 0):
        _, i = heapq.heappop(heap)
        m[i] += 1
        heapq.heappush(heap, (-foreign[i] / m[i], i))
    return m
