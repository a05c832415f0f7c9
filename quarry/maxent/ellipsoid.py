"""Interval solver: an ellipsoid in the free directions that always holds the optimum and shrinks by half-space cuts.

Every step gives an interval for the last cell (the count of all words). A feasible centre is cut along the negative entropy's
gradient, an infeasible one along the row of its most negative cell. Formulas are those of the central-cut ellipsoid method;
``deep`` uses the violated row's own distance for a deeper cut. State is batched: (B, g) centres and (B, g, g) matrices.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np

from quarry.maxent.cells import CellSystem
from quarry.maxent.ipf import ipf


def cell_box(c: np.ndarray, A: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of each cell: at most the least target of its rows; at least what a row's other cells can't make up."""
    c = np.atleast_2d(np.asarray(c, float))
    marks = A.astype(bool)
    high = np.where(marks[None], c[:, :, None], np.inf).min(1)
    rest = c[:, :, None] - ((high @ A.T)[:, :, None] - high[:, None, :])
    return np.maximum(np.where(marks[None], rest, -np.inf).max(1), 0), high


def lambda_box(low: np.ndarray, high: np.ndarray, q: np.ndarray, free: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of the free coordinates: each is its basis vector's product with the cells, less that with q."""
    plus, minus = np.maximum(free, 0), np.minimum(free, 0)
    shift = q @ free
    return low @ plus + high @ minus - shift, high @ plus + low @ minus - shift


def start_ellipsoid(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Centre and matrix of the smallest ellipsoid around a box."""
    g = low.shape[1]
    return (low + high) / 2, (g * (high - low) ** 2 / 4)[:, :, None] * np.eye(g)


def cut(centre: np.ndarray, matrix: np.ndarray, normal: np.ndarray, depth: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The next ellipsoid around the half with normal.(x - centre) >= 0 (or >= depth); also where the cut was void."""
    g = centre.shape[1]
    image = np.einsum("bij,bj->bi", matrix, normal)
    length = np.einsum("bi,bi->b", normal, image)
    void = ~(length > 1e-300)
    width = np.sqrt(np.where(void, 1, length))
    along = image / width[:, None]
    if g == 1:
        share = np.zeros(len(centre)) if depth is None else np.clip(depth / width, 0, 0.999)
        next_centre, next_matrix = centre + along * ((1 + share) / 2)[:, None], matrix * (((1 - share) / 2) ** 2)[:, None, None]
    else:
        a = np.zeros(len(centre)) if depth is None else np.clip(depth / width, 0, 0.999)
        next_centre = centre + along * ((1 + g * a) / (g + 1))[:, None]
        shrink = 2 * (1 + g * a) / ((g + 1) * (1 + a))
        next_matrix = (g * g / (g * g - 1) * (1 - a * a))[:, None, None] * (matrix - shrink[:, None, None] * along[:, :, None] * along[:, None, :])
        next_matrix = (next_matrix + next_matrix.transpose(0, 2, 1)) / 2
    return np.where(void[:, None], centre, next_centre), np.where(void[:, None, None], matrix, next_matrix), void


@dataclass
class Intervals:
    """State of a batch: right-hand sides, particular solutions, ellipsoids and intervals of the last cell."""

    system: CellSystem
    c: np.ndarray
    q: np.ndarray
    centre: np.ndarray
    matrix: np.ndarray
    low: np.ndarray
    high: np.ndarray
    steps: np.ndarray
    done: np.ndarray
    gradient: Callable[[np.ndarray], np.ndarray] | None = None
    coordinate: int = -1
    deep: bool = False

    @classmethod
    def start(cls, c: np.ndarray, system: CellSystem, gradient=None, coordinate: int = -1, deep: bool = False, bounds: tuple[np.ndarray, np.ndarray] | None = None) -> Intervals:
        """From the cell box; ``bounds`` are further valid bounds of the coordinate."""
        c = np.asarray(c, float)
        q = c @ system.particular.T
        low, high = cell_box(c, system.A)
        lo, hi = low[:, coordinate].copy(), high[:, coordinate].copy()
        if bounds is not None:
            lo, hi = np.maximum(lo, bounds[0]), np.minimum(hi, bounds[1])
        if system.g:
            centre, matrix = start_ellipsoid(*lambda_box(low, high, q, system.free))
        else:
            centre, matrix = np.zeros((len(c), 0)), np.zeros((len(c), 0, 0))
            lo = hi = q[:, coordinate].copy()
        state = cls(system, c, q, centre, matrix, lo, hi, np.zeros(len(c), int), hi - lo <= 0, gradient, coordinate, deep)
        state.high = np.maximum(state.high, state.low)
        return state

    def advance(self, rows: np.ndarray) -> None:
        """One step for the given rows."""
        rows = rows[~self.done[rows]]
        if not len(rows):
            return
        free = self.system.free
        p = self.q[rows] + self.centre[rows] @ free.T
        worst = p.argmin(1)
        least = p[np.arange(len(rows)), worst]
        outside = least <= 0
        if self.gradient is None:
            with np.errstate(divide="ignore", invalid="ignore"):
                inside_normal = -np.log(np.where(p > 0, p, 1.0)) @ free
        else:
            inside_normal = -self.gradient(p) @ free
        normal = np.where(outside[:, None], free[worst], inside_normal)
        depth = np.where(outside, -least, 0.0) if self.deep else None
        centre, matrix, void = cut(self.centre[rows], self.matrix[rows], normal, depth)
        self.centre[rows], self.matrix[rows] = centre, matrix
        self.steps[rows] += 1
        d = free[self.coordinate]
        middle = self.q[rows, self.coordinate] + centre @ d
        half = np.sqrt(np.maximum(np.einsum("i,bij,j->b", d, matrix, d), 0))
        half = np.where(void, 0, half)
        low, high = np.maximum(self.low[rows], middle - half), np.minimum(self.high[rows], middle + half)
        crossed = low > high  # rounding at the very end
        point = np.clip(middle, self.low[rows], self.high[rows])
        self.low[rows], self.high[rows] = np.where(crossed, point, low), np.where(crossed, point, high)
        self.done[rows] = void | (self.high[rows] <= self.low[rows])

    def log_volume(self) -> np.ndarray:
        return np.linalg.slogdet(self.matrix)[1] / 2


def interval_solve(c: np.ndarray, system: CellSystem, tol: float = 1e-6, max_steps: int = 20_000, gradient=None, coordinate: int = -1, deep: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(low, high, steps) with high - low < tol; what the cap leaves open gets the fitted value plus or minus tol. ``gradient``
    replaces that of the negative entropy by another convex function's, ``coordinate`` the last cell by another."""
    state = Intervals.start(c, system, gradient, coordinate, deep)
    for _ in range(max_steps):
        rows = np.flatnonzero(~state.done & (state.high - state.low >= tol))
        if not len(rows):
            break
        state.advance(rows)
    rest = np.flatnonzero(~state.done & (state.high - state.low >= tol))
    if len(rest) and gradient is None:
        p = ipf(state.c[rest], system, tol=tol / 100)[0][:, coordinate]
        state.low[rest], state.high[rest] = np.maximum(state.low[rest], p - tol), np.minimum(state.high[rest], p + tol)
    return state.low, state.high, state.steps
