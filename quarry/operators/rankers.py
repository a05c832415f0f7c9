"""The k best expansions by estimated counts.

*Direct*: every candidate is estimated in full and scored. *Bounded*: every candidate has intervals for its counts and so for
its score; intervals are tightened a step at a time, and a candidate is dropped as soon as its best possible score is below
the k-th best certain one. Scores that remain are then solved to the same precision as in the direct ranker, so both give the
same rows. Candidates are independent given a threshold: each task keeps its own, all start from one found on a small seed.

Rows are ordered by rounded score, larger rounded estimate, words. A score without documents (0/0) is no score.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quarry.functions import scores
from quarry.functions.scores import bounds_batch, frechet_batch, rounded_batch, score_batch
from quarry.maxent.cells import cells, targets
from quarry.maxent.ellipsoid import Intervals
from quarry.maxent.segment import bisect
from quarry.operators.exact import top, with_added
from quarry.operators.index import PairIndex
from quarry.operators.candidates import candidates
from quarry.sources.scratch import staged
from quarry.operators.solve import estimate_batch, flat_counts, frechet_columns, unpack

DECIMALS = 6
WINNERS = "words array<string>, score double, est double, lo double, hi double, iters int, exit_reason string"
STATS = "partition int, candidates bigint, pruned bigint, iterations bigint, solved bigint, cpu_ns bigint"


@dataclass(frozen=True)
class Task:
    """What a ranker is asked for; shared by all batches."""

    measure: str
    direction: str
    k: int
    r: int
    totals: tuple[int, ...]
    domain: tuple[float, ...] | None = None
    min_support: float = 0.0
    solver: str = "auto"
    tol: float = 1e-9
    stop: float = 1e-6
    mode: str = "tight"
    pre_bounds: bool = True
    max_rounds: int = 2_000
    threshold: float | None = None

    @property
    def which(self) -> range:
        return range(1) if self.measure == "surprise" else range(1, len(self.totals))

    @property
    def sign(self) -> float:
        return 1.0 if self.direction == "max" else -1.0


class Best:
    """The k best rows so far, in the order of the result."""

    def __init__(self, task: Task):
        self.task, self.rows = task, []

    def add(self, words: list, score: np.ndarray, est: np.ndarray, lo: np.ndarray, hi: np.ndarray, iters: np.ndarray, reason: str) -> None:
        key, size = rounded_batch(score, DECIMALS) * -self.task.sign, rounded_batch(est, DECIMALS)
        keep = np.flatnonzero(~np.isnan(score) & (est >= self.task.min_support))
        if len(keep) > self.task.k:
            keep = keep[key[keep] <= np.partition(key[keep], self.task.k - 1)[self.task.k - 1]]
        self.rows += [(key[i], -size[i], words[i], score[i], est[i], lo[i], hi[i], int(iters[i]), reason) for i in keep]
        self.rows.sort(key=lambda row: row[:3])
        del self.rows[self.task.k :]

    @property
    def threshold(self) -> float:
        """Score (times the direction's sign) that a row must reach to get in."""
        return -self.rows[-1][0] if len(self.rows) == self.task.k else -np.inf

    def batch(self) -> pa.RecordBatch:
        columns = list(zip(*self.rows, strict=True))[2:] if self.rows else [[]] * 7
        kinds = (pa.list_(pa.string()), pa.float64(), pa.float64(), pa.float64(), pa.float64(), pa.int32(), pa.string())
        return pa.RecordBatch.from_arrays([pa.array(list(c), kind) for c, kind in zip(columns, kinds, strict=True)], names=["words", "score", "est", "lo", "hi", "iters", "exit_reason"])


def direct_batch(task: Task, best: Best, words: list, singles: np.ndarray, pairs: np.ndarray, tally: dict) -> None:
    found = [estimate_batch(task.totals[i], singles[:, :, i], pairs[:, :, i], task.solver, task.tol) for i in task.which]
    counts = np.stack([x for x, _ in found], 1)
    steps = sum(n for _, n in found)
    score = score_batch(task.measure, counts, singles[:, :, 0], task.totals[0], task.domain)
    tally["iterations"] += int(steps.sum())
    tally["solved"] += len(words)
    best.add(words, score, counts.sum(1), score, score, steps, "solved")


def bounded_batch(task: Task, best: Best, words: list, singles: np.ndarray, pairs: np.ndarray, tally: dict) -> None:
    """Tighten intervals round by round; only rows that could still be among the best are solved."""
    b, r, problems = len(words), task.r, len(task.which)
    low, high = np.zeros((b, problems)), np.zeros((b, problems))
    c = []
    for place, i in enumerate(task.which):
        one, two = singles[:, :, i], pairs[:, :, i]
        lo, hi = frechet_batch(np.full(b, task.totals[i]), one, two) if task.pre_bounds or r == 3 else (np.zeros(b), two.min(1))
        zero = (two <= 0).any(1)
        low[:, place], high[:, place] = np.where(zero, 0, lo), np.where(zero, 0, hi)
        c.append(targets(np.full(b, task.totals[i]), one, two, cells(r)) if r > 2 else None)
    if r == 2:
        low = high = pairs[:, 0, :][:, list(task.which)]
    steps = np.zeros(b, int)
    states: list[Intervals | None] = [None] * problems
    place_in: list[np.ndarray] = [np.full(b, -1)] * problems
    live = np.arange(b)
    floor = best.threshold if task.threshold is None else max(best.threshold, task.threshold * task.sign)
    scale = [max(float(task.totals[i]), 1.0) for i in task.which]
    resolved, rounds = [], 0
    while len(live):
        lo_s, hi_s = bounds_batch(task.measure, low[live], high[live], singles[live, :, 0], task.totals[0], task.domain, task.mode)
        sure, hope = (lo_s, hi_s) if task.sign > 0 else (-hi_s, -lo_s)
        firm = sure[low[live].sum(1) >= task.min_support]
        if len(firm) >= task.k:
            floor = max(floor, float(np.partition(firm, len(firm) - task.k)[len(firm) - task.k]))
        margin = 2 * 10.0**-DECIMALS * max(1.0, abs(floor)) if np.isfinite(floor) else 0.0
        keep = (hope >= floor - margin) & (high[live].sum(1) >= task.min_support) & (high[live].sum(1) > 0)
        tally["pruned"] += int((~keep).sum())
        live = live[keep]
        if not len(live):
            break
        width = (high[live] - low[live]) / np.array(scale)
        tight = (width < task.stop).all(1) | (rounds >= task.max_rounds)
        resolved.append(live[tight])
        live = live[~tight]
        rounds += 1
        for place in range(problems):
            rows = live[(high[live, place] - low[live, place]) / scale[place] >= task.stop]
            if not len(rows):
                continue
            steps[rows] += 1
            if r == 3:
                low[rows, place], high[rows, place] = bisect(c[place][rows], 1, low[rows, place], high[rows, place])
            else:
                if states[place] is None:
                    own = np.flatnonzero(high[:, place] > low[:, place])
                    own = own[np.isin(own, live)]
                    bounds = (low[own, place] / scale[place], high[own, place] / scale[place]) if task.pre_bounds else None
                    states[place] = Intervals.start(c[place][own] / scale[place], cells(r), bounds=bounds)
                    place_in[place] = np.full(b, -1)
                    place_in[place][own] = np.arange(len(own))
                state, at = states[place], place_in[place][rows]
                state.advance(at)
                low[rows, place] = np.maximum(low[rows, place], state.low[at] * scale[place])
                high[rows, place] = np.maximum(np.minimum(high[rows, place], state.high[at] * scale[place]), low[rows, place])
    tally["iterations"] += int(steps.sum())
    left = np.concatenate(resolved) if resolved else np.zeros(0, int)
    if not len(left):
        return
    lo_s, hi_s = bounds_batch(task.measure, low[left], high[left], singles[left, :, 0], task.totals[0], task.domain, task.mode)
    hope = hi_s if task.sign > 0 else -lo_s
    near = hope >= floor - (2 * 10.0**-DECIMALS * max(1.0, abs(floor)) if np.isfinite(floor) else 0.0)
    left, lo_s, hi_s = left[near], lo_s[near], hi_s[near]
    counts = np.stack([estimate_batch(task.totals[i], singles[left][:, :, i], pairs[left][:, :, i], task.solver, task.tol)[0] for i in task.which], 1)
    tally["solved"] += len(left)
    score = score_batch(task.measure, counts, singles[left, :, 0], task.totals[0], task.domain)
    best.add([words[i] for i in left], score, counts.sum(1), lo_s, hi_s, steps[left], "tight" if rounds <= task.max_rounds else "cap")


def _pass(cands: DataFrame, task: Task, batch_fn, batch_rows: int, stats: bool) -> DataFrame:
    """Run a ranker over the candidates: each task yields its own best rows, or a row of what it did."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best, tally, rows = Best(task), {"pruned": 0, "iterations": 0, "solved": 0}, 0
        spent = 0
        for whole in batches:
            for at in range(0, whole.num_rows, batch_rows):
                batch = whole.slice(at, batch_rows)
                singles, pairs = unpack(batch, task.r, len(task.totals))
                words = batch.column(0).to_pylist()
                rows += len(words)
                began = time.thread_time_ns()
                batch_fn(task, best, words, singles, pairs, tally)
                spent += time.thread_time_ns() - began
        if stats:
            part = TaskContext.get().partitionId() if TaskContext.get() else 0
            yield pa.RecordBatch.from_pydict({"partition": pa.array([part], pa.int32()), "candidates": [rows], "pruned": [tally["pruned"]], "iterations": [tally["iterations"]], "solved": [tally["solved"]], "cpu_ns": [spent]})
        else:
            yield best.batch()

    return flat_counts(cands).mapInArrow(run, STATS if stats else WINNERS)


def _promising(cands: DataFrame, task: Task, seeds: int) -> DataFrame:
    """The candidates that promise most, at most ``seeds``, in one partition."""
    if task.measure == "surprise":
        low, high = frechet_columns(float(task.totals[0]), F.col("c1"), F.col("c2"), task.r)
        promise = scores.surprise(high if task.r > 2 else F.col("c2")[0][0], F.transform("c1", lambda v: v[0]), task.totals[0])
    else:
        promise = F.array_min(F.transform("c2", lambda v: v[0])).cast("double")
    return cands.withColumn("promise", promise).orderBy(F.col("promise").desc(), "words").limit(seeds).drop("promise").coalesce(1)


def seed_threshold(cands: DataFrame, task: Task, seeds: int) -> float | None:
    """Score of the k-th best among the candidates that promise most: a bound for the k-th best of all. At most ``seeds`` rows
    are solved."""
    few = _promising(cands, task, seeds)
    rows = top(_pass(few, task, direct_batch, 8192, False), task.k, task.direction).select("score").collect()  # k rows
    if len(rows) < task.k:
        return None
    return float(min(row["score"] * task.sign for row in rows)) * task.sign


def prune(cands: DataFrame, task: Task) -> DataFrame:
    """Candidates that can reach the threshold by counts alone, as a column filter; for surprise."""
    if task.threshold is None or task.measure != "surprise" or task.r < 3:
        return cands
    _, high = frechet_columns(float(task.totals[0]), F.col("c1"), F.col("c2"), task.r)
    hope = scores.surprise(high, F.transform("c1", lambda v: v[0]), task.totals[0])
    return cands.where(hope >= task.threshold * (1 - 1e-9) - 2 * 10.0**-DECIMALS)


def rank(cands: DataFrame, task: Task, query: list[str], ranker: str = "direct", batch_rows: int = 4096, seeds: int = 500, faithful: bool = False) -> DataFrame:
    """(rank, words, added, score, est, lo, hi, iters, exit_reason). faithful: one candidate at a time, one task, no bounds from
    counts alone and no seed, as a yardstick."""
    scores.check(task.measure, task.direction)
    if task.k < 1:
        raise ValueError("k must be positive")
    if ranker == "direct":
        rows = _pass(cands, task, direct_batch, batch_rows, False)
    elif faithful:
        rows = _pass(cands.coalesce(1), _with(task, pre_bounds=False), bounded_batch, 1, False)
    else:
        task, cands = _seeded(cands, task, seeds)
        rows = _pass(cands, task, bounded_batch, batch_rows, False)
    return with_added(top(rows, task.k, task.direction), query).select("rank", "words", "added", "score", "est", "lo", "hi", "iters", "exit_reason")


def rank_stats(cands: DataFrame, task: Task, ranker: str = "direct", batch_rows: int = 4096, seeds: int = 500, faithful: bool = False) -> DataFrame:
    """A row for each task: candidates, pruned, iterations, solved in full, CPU nanoseconds in the solver. All candidates go to
    the tasks, so that pruning by counts alone is paid for there; the seeds' work is a row of its own, whose candidates are not
    counted again."""
    if ranker == "direct":
        return _pass(cands, task, direct_batch, batch_rows, True)
    if faithful:
        return _pass(cands.coalesce(1), _with(task, pre_bounds=False), bounded_batch, 1, True)
    if not seeds or not task.pre_bounds:
        return _pass(cands, task, bounded_batch, batch_rows, True)
    cands = staged(cands, "candidates")
    started = _pass(_promising(cands, task, seeds), task, direct_batch, 8192, True).select("partition", F.lit(0).cast("bigint").alias("candidates"), "pruned", "iterations", "solved", "cpu_ns")
    return _pass(cands, _with(task, threshold=seed_threshold(cands, task, seeds)), bounded_batch, batch_rows, True).unionByName(started)


def _with(task: Task, **changes) -> Task:
    from dataclasses import replace

    return replace(task, **changes)


def _seeded(cands: DataFrame, task: Task, seeds: int) -> tuple[Task, DataFrame]:
    if seeds and task.pre_bounds:
        cands = staged(cands, "candidates")  # two passes over them
        task = _with(task, threshold=seed_threshold(cands, task, seeds))
    return task, prune(cands, task)


def expand(index: PairIndex, query: list[str], measure: str = "surprise", k: int = 10, direction: str | None = None, r: int | None = None, ranker: str = "bounded", linkage: str = "clique", min_support: float | None = None, **options) -> DataFrame:
    """The k best expansions of a query on an index. r = 2 needs no estimate: pairs are stored."""
    direction = direction or scores.MEASURES[measure][0]
    scores.check(measure, direction)
    if measure != "surprise" and index.domain is None:
        raise ValueError(f"{measure} needs a rated collection")
    query = list(query)
    r = len(query) + 1 if r is None else r
    cands = candidates(index, query, r, linkage)
    support = (0.0 if measure == "surprise" else 5.0) if min_support is None else min_support
    task = Task(measure, direction, k, r, tuple(index.totals), index.domain, support, **options)
    return rank(cands, task, query, ranker)
