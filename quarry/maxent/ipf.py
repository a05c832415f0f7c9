"""Iterative proportional fitting over a batch of word-sets.

The start matters: fitting keeps to the distribution nearest to where it starts, so only a uniform start (or another one of
independent words) gives the maximum-entropy distribution. ``start`` exists to show this.
"""

from __future__ import annotations

import numpy as np

from quarry.maxent.cells import CellSystem


def ipf(c: np.ndarray, system: CellSystem, tol: float = 1e-6, max_sweeps: int = 10_000, start: np.ndarray | None = None, fixed: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(cells, sweeps, residual) for right-hand sides c (batch, m). tol is in the unit of c; a word-set is done when no cell
    moved by more over a sweep. With ``fixed`` exactly max_sweeps sweeps are made."""
    c = np.asarray(c, float)
    marks = system.A.astype(bool)
    p = np.repeat(c[:, :1] / system.n, system.n, axis=1) if start is None else np.array(np.broadcast_to(start, (len(c), system.n)), float)
    sweeps = np.zeros(len(c), int)
    live = np.arange(len(c))
    for _ in range(max_sweeps):
        now = p[live]
        before = now.copy()
        for row, mark in enumerate(marks):
            current = now[:, mark].sum(1)
            want = c[live, row]
            ratio = np.divide(want, current, out=np.ones_like(current), where=current > 0)
            now[:, mark] *= ratio[:, None]
        p[live] = now
        sweeps[live] += 1
        if not fixed:
            live = live[np.abs(now - before).max(1) > tol]
            if not len(live):
                break
    return p, sweeps, np.abs(p @ system.A.T - c).max(1)
