"""Worked examples and invariants of the estimates."""

import numpy as np
import pytest

from quarry.functions.scores import average_bounds, bounds_batch, frechet_batch, score_batch, surprise_bounds, variance_bounds
from quarry.maxent.cells import cells
from quarry.maxent.ellipsoid import Intervals, cell_box, cut, interval_solve, start_ellipsoid
from quarry.maxent.ipf import ipf
from quarry.maxent.segment import bisect
from quarry.operators.solve import estimate_batch

N = 250_000.0
CAR = np.array([[N, 5000, 2000, 10000, 1000, 200, 80.0]])


def draw(r, n=30, seed=1):
    p = np.random.default_rng(seed).random((n, 2**r))
    return p / p.sum(1, keepdims=True) @ cells(r).A.T


@pytest.mark.parametrize(("r", "n", "m", "g"), [(3, 8, 7, 1), (4, 16, 11, 5), (5, 32, 16, 16)])
def test_dimensions_and_basis(r, n, m, g):
    s = cells(r)
    assert (s.n, s.m, s.g) == (n, m, g)
    assert np.abs(s.A @ s.free).max() < 1e-12
    assert np.allclose(s.free.T @ s.free, np.eye(g))
    assert np.allclose(s.d, 1 / np.sqrt(n))
    c = draw(r)
    for _ in range(3):
        cell = c @ s.particular.T + np.random.default_rng(2).normal(size=(len(c), g)) @ s.free.T
        assert np.allclose(cell @ s.A.T, c)


def test_constraint_rows_of_three_words():
    rows = {tuple(map(int, row)) for row in cells(3).A}
    assert rows == {(0, 0, 0, 0, 0, 0, 1, 1), (0, 0, 0, 0, 0, 1, 0, 1), (0, 0, 0, 1, 0, 0, 0, 1), (0, 0, 0, 0, 1, 1, 1, 1), (0, 0, 1, 1, 0, 0, 1, 1), (0, 1, 0, 1, 0, 1, 0, 1), (1,) * 8}


def test_independent_word_gives_forty():
    low, high = bisect(CAR)
    assert low[0] == pytest.approx(40, abs=1e-6) and high[0] == pytest.approx(40, abs=1e-6)
    assert score_batch("surprise", np.array([[40.0]]), CAR[:, 1:4], N, None)[0] == pytest.approx(25)


def test_surprise_of_reported_counts():
    singles = np.array([[5000, 2000, 1000.0]])
    assert score_batch("surprise", np.array([[462.0]]), singles, N, None)[0] == pytest.approx(2887.5)
    assert score_batch("surprise", np.array([[500.0]]), singles, N, None)[0] == pytest.approx(3125)
    assert score_batch("surprise", np.array([[1000.0]]), singles[:, :2], N, None)[0] == pytest.approx(25)


def test_cell_box_example():
    low, high = cell_box(np.array([[2, 4]]), np.array([[1, 1, 0], [0, 1, 1]]))
    assert low.tolist() == [[0, 0, 2]] and high.tolist() == [[2, 2, 4]]


@pytest.mark.parametrize("r", [3, 4])
def test_solvers_agree(r):
    c, s = draw(r), cells(r)
    p, sweeps, residual = ipf(c, s, 1e-11)
    low, high, steps = interval_solve(c, s, 1e-6)
    assert residual.max() < 1e-9
    assert np.abs((low + high) / 2 - p[:, -1]).max() < 1e-6
    if r == 3:
        assert np.abs(bisect(c)[0] - p[:, -1]).max() < 1e-8


def test_random_start_gives_another_distribution():
    c, s = draw(3), cells(3)
    start = np.random.default_rng(5).random(8)
    assert np.abs(ipf(c, s, 1e-10)[0] - ipf(c, s, 1e-10, start=start)[0]).max() > 1e-3


@pytest.mark.parametrize("r", [3, 4])
def test_scaling_permutation_and_bounds(r):
    c, s = draw(r), cells(r)
    p = ipf(c, s, 1e-11)[0][:, -1]
    assert np.allclose(ipf(c * 1000, s, 1e-8)[0][:, -1], p * 1000, atol=1e-5)
    pairs = c[:, 1 + r :]
    assert (p <= pairs.min(1) + 1e-9).all()
    low, high = frechet_batch(c[:, 0], c[:, 1 : 1 + r], pairs)
    assert ((low - 1e-9 <= p) & (p <= high + 1e-9)).all()


@pytest.mark.parametrize("r", [3, 4])
def test_intervals_always_hold_the_optimum_and_nest(r):
    c, s = draw(r, 10), cells(r)
    best = ipf(c, s, 1e-12)[0][:, -1]
    for deep in (False, True):
        state = Intervals.start(c, s, deep=deep)
        volume = state.log_volume()
        for _ in range(40):
            low, high = state.low.copy(), state.high.copy()
            state.advance(np.arange(len(c)))
            assert (state.low >= low - 1e-15).all() and (state.high <= high + 1e-15).all()
            assert ((state.low <= best + 1e-8) & (best - 1e-8 <= state.high)).all()
            after = state.log_volume()
            assert (after[~state.done] <= volume[~state.done] - 1 / (2 * (s.g + 1)) + 1e-6).all()
            volume = after


def test_start_ellipsoid_has_corners_on_its_border():
    low, high = np.array([[-1.0, 0, 2]]), np.array([[1.0, 3, 4]])
    centre, matrix = start_ellipsoid(low, high)
    for corner in np.array(np.meshgrid(*zip(low[0], high[0]))).reshape(3, -1).T:
        x = corner - centre[0]
        assert x @ np.linalg.inv(matrix[0]) @ x == pytest.approx(1)


def test_cut_keeps_the_half():
    r = np.random.default_rng(0)
    centre, matrix = np.zeros((1, 3)), np.eye(3)[None]
    normal = r.normal(size=(1, 3))
    new_centre, new_matrix, _ = cut(centre, matrix, normal)
    points = r.normal(size=(500, 3))
    points /= np.maximum(np.linalg.norm(points, axis=1, keepdims=True), 1)
    for x in points[points @ normal[0] >= 0]:
        y = x - new_centre[0]
        assert y @ np.linalg.inv(new_matrix[0]) @ y <= 1 + 1e-9


def test_other_convex_objective():
    """Least squares over the same polytope, any coordinate."""
    c, s = draw(3, 5), cells(3)
    low, high, _ = interval_solve(c, s, 1e-7, gradient=lambda p: 2 * p, coordinate=2)
    q = c @ s.particular.T
    lam = -(q @ s.free)  # where the norm is least, if it is inside
    best = q + lam @ s.free.T
    inside = (best > 1e-6).all(1)
    assert np.allclose(((low + high) / 2)[inside], best[inside, 2], atol=1e-6)


@pytest.mark.parametrize("domain", [(0.0, 1.0, 2.0), (-1.0, 0.0, 3.0), (1.0, 2.0, 3.0, 4.0, 5.0)])
def test_score_bounds_hold_for_random_boxes(domain):
    r = np.random.default_rng(3)
    low = r.integers(0, 20, (200, len(domain))).astype(float)
    high = low + r.integers(0, 20, low.shape)
    counts = low + (high - low) * r.random(low.shape)
    some = counts.sum(1) > 0
    singles = np.full((200, 3), 100.0)
    for measure, bounds in (("avg", average_bounds), ("var", variance_bounds)):
        score = score_batch(measure, counts, singles, 1000, domain)
        wide, tight = bounds(low, high, domain, "interval"), bounds(low, high, domain, "tight")
        for lo, hi in (wide, tight):
            assert ((lo <= score + 1e-9) & (score <= hi + 1e-9))[some].all()
        if measure == "avg":
            assert (tight[0] >= wide[0] - 1e-9).all() and (tight[1] <= wide[1] + 1e-9).all()
    lo, hi = surprise_bounds(low[:, :1], high[:, :1], singles, 1000)
    score = score_batch("surprise", counts[:, :1], singles, 1000, None)
    assert ((lo <= score + 1e-9) & (score <= hi + 1e-9)).all()
    assert bounds_batch("surprise", low, high, singles, 1000, None)[0].shape == (200,)


def test_cells_forced_to_zero():
    """Every word in the same five of ten units: the fit must not creep towards its zeros."""
    for solver in ("ipf", "auto"):
        out, _ = estimate_batch(10.0, np.full((1, 4), 5.0), np.full((1, 6), 5.0), solver)
        assert out[0] == pytest.approx(5)
    assert estimate_batch(10.0, np.full((1, 3), 5.0), np.array([[2, 0, 1.0]]))[0][0] == 0
