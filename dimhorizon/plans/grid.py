"""A grid over all instances: how much mass lies before a cell, and so how little a point in it can be worth."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

LEAST_CELLS = 1 << 18
MOST_CELLS = 1 << 21


def grid_edges(x: np.ndarray, cells: int = LEAST_CELLS) -> list[np.ndarray]:
    """Places to cut each dimension at, from a sample's points: all its values where they are few, else quantiles of it; dimensions of few values leave more cells for the others."""
    values = [np.unique(c) for c in x.T]
    out: list[np.ndarray] = [np.zeros(0)] * len(values)
    left = cells
    for done, k in enumerate(sorted(range(len(values)), key=lambda k: len(values[k]))):
        n = max(2, int(left ** (1 / (len(values) - done)) + 1e-9))
        out[k] = values[k] if len(values[k]) <= n else np.unique(np.quantile(x[:, k], np.linspace(0, 1, n), method="lower"))
        left = max(1, left // len(out[k]))
    return out


@dataclass
class MassGrid:
    """mass: of a cell's lower corner, the mass of all points nowhere over it, but for those that lie on it: it dominates whatever is in the cell, and the cells to which it is over a limit are closed upwards."""

    edges: list[np.ndarray]
    mass: np.ndarray | None = None  # flat
    wanted: np.ndarray | None = None  # flat: whether a candidate's point lies in the cell or beyond

    @property
    def shape(self) -> tuple[int, ...]:
        return tuple(len(e) for e in self.edges)

    def counted(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(cell, on): the least cell before whose lower corner a point counts, -1 if there is none, and whether the point is that corner."""
        at = [np.searchsorted(e, x[:, k], "left") for k, e in enumerate(self.edges)]
        there = np.logical_and.reduce([a < len(e) for a, e in zip(at, self.edges)])
        at = [np.minimum(a, len(e) - 1) for a, e in zip(at, self.edges)]
        on = np.logical_and.reduce([e[a] == x[:, k] for k, (a, e) in enumerate(zip(at, self.edges))])
        return np.where(there, np.ravel_multi_index(at, self.shape), -1), on & there

    def cell(self, x: np.ndarray) -> np.ndarray:
        """The cell that a point lies in, -1 below the first of a dimension."""
        at = [np.searchsorted(e, x[:, k], "right") - 1 for k, e in enumerate(self.edges)]
        there = np.logical_and.reduce([a >= 0 for a in at]) & ~np.isnan(x).any(1)
        return np.where(there, np.ravel_multi_index([np.maximum(a, 0) for a in at], self.shape), -1)

    def fill(self, cell: np.ndarray, mass: np.ndarray, on: np.ndarray) -> None:
        """From the mass counted from each cell on, and of that what lies on its corner."""
        sums, corner = np.zeros(int(np.prod(self.shape))), np.zeros(int(np.prod(self.shape)))
        sums[cell], corner[cell] = mass, on
        sums = sums.reshape(self.shape)
        for k in range(len(self.edges)):
            sums = np.cumsum(sums, axis=k)
        self.mass = np.maximum(0.0, (sums.ravel() - corner) * (1 - 1e-9) - 1e-6)  # less than any rounding of the sums

    def before(self, x: np.ndarray) -> np.ndarray:
        """Mass that surely dominates each point, its own object's too."""
        at = self.cell(x)
        return np.where(at >= 0, self.mass[at], 0.0)

    def want(self, marked: np.ndarray) -> np.ndarray:
        """Whether one of the marked cells is a cell or beyond it."""
        out = marked.reshape(self.shape)
        for k in range(len(self.edges)):
            out = np.flip(np.logical_or.accumulate(np.flip(out, k), axis=k), k)
        return out.ravel()

    def matters(self, x: np.ndarray) -> np.ndarray:
        """Points that may dominate a candidate's."""
        at = self.cell(x)
        return np.where(at >= 0, self.wanted[at], True)
