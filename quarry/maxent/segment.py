"""Word-sets of three words: one free direction, so the optimum is a point of a segment and bisection finds it.

With t the count of all three words, each cell is t or -t plus a constant. At the optimum the product of the four cells that
grow with t equals the product of the four that shrink; the difference of their logarithms grows with t.
"""

from __future__ import annotations

import numpy as np


def segment(c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least and greatest feasible t for rows (N, a, b, c, ab, ac, bc)."""
    n, a, b, d, ab, ac, bc = c.T
    low = np.maximum.reduce([np.zeros_like(n), ab + ac - a, ab + bc - b, ac + bc - d])
    high = np.minimum.reduce([ab, ac, bc, n - a - b - d + ab + ac + bc])
    return low, high


def slope(c: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Log of the growing cells over log of the shrinking ones at t; -inf and inf at the ends."""
    n, a, b, d, ab, ac, bc = c.T
    grow = (t, a - ab - ac + t, b - ab - bc + t, d - ac - bc + t)
    shrink = (ab - t, ac - t, bc - t, n - a - b - d + ab + ac + bc - t)
    with np.errstate(divide="ignore", invalid="ignore"):
        return sum(np.log(np.maximum(x, 0)) for x in grow) - sum(np.log(np.maximum(x, 0)) for x in shrink)


def bisect(c: np.ndarray, steps: int = 60, low: np.ndarray | None = None, high: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Interval around the optimal t after so many halvings of the segment (or of a narrower interval already known)."""
    c = np.asarray(c, float)
    if low is None or high is None:
        low, high = segment(c)
    low, high = low.copy(), np.maximum(high, low)
    for _ in range(steps):
        middle = (low + high) / 2
        up = slope(c, middle) < 0
        low, high = np.where(up, middle, low), np.where(up, high, middle)
    return low, high
