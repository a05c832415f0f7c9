"""The linear system of a word-set: which outcomes each known count sums over, and what it leaves free.

An outcome of a word-set of size r is a cell, numbered by the bits of its words with the first word highest, so that the last
cell has all words. A row of ``A`` belongs to a subset of at most ``known_order`` words and marks the cells that hold them.
Products of +1/-1 codes over larger subsets are orthogonal to all rows and to each other, which gives an orthonormal basis of
the free directions without any decomposition; the last cell has the same entry in every one.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache
from itertools import combinations

import numpy as np


@dataclass(frozen=True, eq=False)
class CellSystem:
    r: int
    subsets: tuple[tuple[int, ...], ...]
    A: np.ndarray
    free: np.ndarray
    particular: np.ndarray

    @property
    def n(self) -> int:
        return self.A.shape[1]

    @property
    def m(self) -> int:
        return self.A.shape[0]

    @property
    def g(self) -> int:
        return self.free.shape[1]

    @property
    def d(self) -> np.ndarray:
        """Row of the last cell in the free basis."""
        return self.free[-1]


@lru_cache(maxsize=16)
def cells(r: int, known_order: int = 2) -> CellSystem:
    """The system for word-sets of size r whose subsets up to known_order words have known counts."""
    if not 1 <= r <= 6:
        raise ValueError("word-sets have 1 to 6 words")
    order = min(known_order, r)
    holds = (np.arange(2**r)[:, None] >> np.arange(r - 1, -1, -1)) & 1
    subsets = tuple(s for size in range(order + 1) for s in combinations(range(r), size))
    A = np.array([holds[:, list(s)].all(1) for s in subsets], float)
    codes = 2.0 * holds - 1
    free = np.array([codes[:, list(s)].prod(1) for size in range(order + 1, r + 1) for s in combinations(range(r), size)], float)
    free = free.T / np.sqrt(2**r) if len(free) else np.zeros((2**r, 0))
    return CellSystem(r, subsets, A, free, np.linalg.pinv(A))


def targets(total: np.ndarray, singles: np.ndarray, pairs: np.ndarray, system: CellSystem) -> np.ndarray:
    """Rows of right-hand sides (batch, m) from totals (batch,), single counts (batch, r) and pair counts (batch, r(r-1)/2)."""
    return np.concatenate([np.asarray(total, float).reshape(-1, 1), singles, pairs], axis=1)[:, : system.m]
