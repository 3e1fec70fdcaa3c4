"""Dominance as column expressions and as numpy blocks."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..config import EPS


def dominates(a: list[Column], b: list[Column]) -> Column:
    """a is nowhere larger and somewhere smaller than b."""
    nowhere = reduce(lambda p, q: p & q, (x <= y for x, y in zip(a, b)))
    somewhere = reduce(lambda p, q: p | q, (x < y for x, y in zip(a, b)))
    return nowhere & somewhere


def array_dominates(a: Column, b: Column) -> Column:
    return F.forall(F.zip_with(a, b, lambda x, y: x <= y), lambda t: t) & F.exists(F.zip_with(a, b, lambda x, y: x < y), lambda t: t)


def dominating_power(xs: list[Column], bounds: list[float]) -> Column:
    """Volume of the space that a point dominates."""
    return reduce(lambda p, q: p * q, (F.lit(float(b)) - x for x, b in zip(xs, bounds)))


def uniform_factor(u: list[Column], lo: list[Column], hi: list[Column]) -> Column:
    """1 - the share of a uniform box that dominates u."""
    share = [F.least(F.lit(1.0), F.greatest(F.lit(0.0), (x - a) / (b - a))) for x, a, b in zip(u, lo, hi)]
    return F.lit(1.0) - reduce(lambda p, q: p * q, share)


def snapped(x: np.ndarray) -> np.ndarray:
    """x with rounding dust set to zero."""
    return np.where(np.abs(x) < EPS, 0.0, x)


def below(v: np.ndarray, u: np.ndarray) -> np.ndarray:
    """(len(u), len(v)): which v dominates which u."""
    le = np.ones((len(u), len(v)), bool)
    lt = np.zeros_like(le)
    for k in range(u.shape[1]):
        le &= v[None, :, k] <= u[:, None, k]
        lt |= v[None, :, k] < u[:, None, k]
    return le & lt


def point_factors(u: np.ndarray, v: np.ndarray, p: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """(len(u), objects): 1 - mass of each object (instances v[starts[i]:starts[i+1]]) that dominates each u."""
    if len(starts) == len(v):  # an instance each
        return np.where(below(v, u), snapped(1.0 - p)[None], 1.0)
    return snapped(1.0 - np.add.reduceat(below(v, u) * p[None], starts, axis=1))


def shares(t: np.ndarray, kind: str) -> np.ndarray:
    """Distribution function of a density on [0, 1]."""
    t = np.clip(t, 0.0, 1.0)
    if kind == "uniform":
        return t
    if kind == "triangular":
        return np.where(t < 0.5, 2 * t * t, 1 - 2 * (1 - t) ** 2)
    if kind.startswith("histogram:"):  # weights of equal bins, parted by commas
        w = np.array([float(x) for x in kind[10:].split(",")])
        return np.interp(t, np.linspace(0, 1, len(w) + 1), np.r_[0, np.cumsum(w) / w.sum()])
    raise ValueError(f"unknown density {kind}")


def density(t: np.ndarray, kind: str) -> np.ndarray:
    """Density on [0, 1] times 1: uniform is 1."""
    if kind == "uniform":
        return np.ones_like(t)
    if kind == "triangular":
        return np.where(t < 0.5, 4 * t, 4 * (1 - t))
    w = np.array([float(x) for x in kind[10:].split(",")])
    return w[np.minimum((t * len(w)).astype(int), len(w) - 1)] / w.mean()


def box_factors(u: np.ndarray, lo: np.ndarray, hi: np.ndarray, kinds: list[str]) -> np.ndarray:
    """(len(u), boxes): 1 - mass of each box that dominates each u."""
    mass = np.ones((len(u), len(lo)))
    one = kinds[0] if len(set(kinds)) == 1 else None
    for k in range(u.shape[1]):
        t = (u[:, None, k] - lo[None, :, k]) / (hi - lo)[None, :, k]
        mass *= shares(t, one) if one else np.stack([shares(t[:, j], kinds[j]) for j in range(len(lo))], axis=1)
    return snapped(1.0 - mass)


def sampled_factor(u: np.ndarray, lo: np.ndarray, hi: np.ndarray, kind: str, inner: int, seed: int = 0) -> np.ndarray:
    """The same by inner Monte-Carlo points of one box, for densities without a distribution function."""
    t = np.random.default_rng(seed).random((inner, len(lo)))
    w = density(t, kind).prod(axis=1)
    return 1.0 - (below(lo + t * (hi - lo), u) * w[None]).sum(1) / w.sum()


def golden_steps(d: int) -> np.ndarray:
    """Steps of an additive recurrence in d dimensions: powers of the inverse root of y^(d+1) = y + 1."""
    y = 2.0
    for _ in range(200):
        y = (1 + y) ** (1.0 / (d + 1))
    return y ** -np.arange(1.0, d + 1)


def unit_points(d: int, q: int, rule: str = "lowdisc", oid: int = 0, seed: int = 0) -> np.ndarray:
    """The evaluation points of the unit box: fixed ones, or random ones of the object's own."""
    if rule == "lowdisc":
        return (0.5 + np.arange(1, q + 1)[:, None] * golden_steps(d)[None]) % 1.0
    return np.random.default_rng([seed, oid & 0xFFFFFFFF, oid >> 32 & 0xFFFFFFFF]).random((q, d))


def region_points(lo: np.ndarray, hi: np.ndarray, q: int, rule: str = "lowdisc", oid: int = 0, seed: int = 0) -> np.ndarray:
    """q evaluation points of a box: the same ones whoever computes them."""
    return lo + (hi - lo) * unit_points(len(lo), q, rule, oid, seed)
