"""Cost and accuracy measures of the methods."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.functions import scores
from quarry.maxent.cells import cells
from quarry.maxent.ellipsoid import Intervals, interval_solve
from quarry.maxent.ipf import ipf


def dimensions(spark: SparkSession, sizes: tuple[int, ...] = (3, 4, 5)) -> DataFrame:
    """(r, n, m, g): cells, known counts and free directions of word-sets."""
    return spark.createDataFrame([(r, cells(r).n, cells(r).m, cells(r).g) for r in sizes], "r int, n int, m int, g int")


def estimate_error(estimated: DataFrame, exact: DataFrame, singles: dict[str, int] | None = None) -> DataFrame:
    """(candidates, mean_abs_error, mean_rel_error, correlation) of est against the true counts; word-sets that never occur
    count 0, and relative errors are over sets that occur."""
    both = estimated.select(F.array_sort("words").alias("words"), F.col("est")[0].alias("est")).join(exact.select(F.array_sort("words").alias("words"), F.col("cnt").cast("double").alias("cnt")), "words", "left").withColumn("cnt", F.coalesce("cnt", F.lit(0.0)))
    gap = F.abs(F.col("est") - F.col("cnt"))
    return both.agg(F.count("*").alias("candidates"), F.avg(gap).alias("mean_abs_error"), F.avg(F.when(F.col("cnt") > 0, gap / F.col("cnt"))).alias("mean_rel_error"), F.corr("est", "cnt").alias("correlation"))


def overlap(first: DataFrame, second: DataFrame) -> DataFrame:
    """(k, shared, tau): word-sets that two rankings share, and Kendall's tau over the shared ones."""
    a, b = first.select("words", F.col("rank").alias("ra")), second.select("words", F.col("rank").alias("rb"))
    both = a.join(b, "words")
    left, right = both.select(F.col("ra").alias("a1"), F.col("rb").alias("b1")), both.select(F.col("ra").alias("a2"), F.col("rb").alias("b2"))
    pairs = left.join(right, F.col("a1") < F.col("a2")).agg(F.sum(F.signum((F.col("b2") - F.col("b1")).cast("double"))).alias("net"), F.count("*").alias("pairs"))
    size = first.agg(F.count("*").alias("k"))
    shared = both.agg(F.count("*").alias("shared"))
    return size.crossJoin(shared).crossJoin(pairs).select("k", "shared", (F.coalesce("net", F.lit(0.0)) / F.nullif(F.col("pairs").cast("double"), F.lit(0.0))).alias("tau"))  # one row each


def over_vectors(vectors: DataFrame, work, names: list[str], sizes: tuple[int, ...] = (3, 4, 5), rows: int = 2_000) -> DataFrame:
    """(r, candidates, names...): sums of work(r, p) over all vectors, for cell shares p (B, 2**r) made of their first values. Each
    task works on its own rows, so many at a time."""
    from quarry.sources.synthetic import cell_shares, vector_draws

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in (whole.slice(at, rows) for at in range(0, whole.num_rows, rows)):
                for r in sizes:
                    p, _ = cell_shares(batch.column(1), 2**r)
                    if len(p):
                        yield pa.RecordBatch.from_pydict({"r": pa.array([r], pa.int32()), "candidates": [len(p)], **{k: [float(x)] for k, x in zip(names, work(r, p), strict=True)}})

    spread = vector_draws(vectors).repartition(4 * vectors.sparkSession.sparkContext.defaultParallelism, "cand_id")
    sums = spread.mapInArrow(run, "r int, candidates bigint, " + ", ".join(f"{k} double" for k in names))
    return sums.groupBy("r").agg(*(F.sum(k).alias(k) for k in ("candidates", *names)))


def volume_curve(r: int, p: np.ndarray, steps: int = 20) -> tuple[float]:
    """Sum over candidates of the mean share of the ellipsoid's volume that one step removes."""
    state = Intervals.start(p @ cells(r).A.T, cells(r))
    first = state.log_volume().copy()
    for _ in range(steps):
        state.advance(np.arange(len(p)))
    return (float((1 - np.exp((state.log_volume() - first) / np.maximum(state.steps, 1))).sum()),)


def guaranteed_reduction(r: int) -> float:
    g = cells(r).g
    return 1 - float(np.exp(-1 / (2 * (g + 1)))) if g > 1 else 0.5


def solver_cost(r: int, p: np.ndarray, steps: int = 10) -> tuple[float, float, float]:
    """Microseconds of CPU for starting the candidates and for their steps in a batch, and the number of steps."""
    system = cells(r)
    c = p @ system.A.T
    began = time.thread_time_ns()
    state = Intervals.start(c, system)
    started = time.thread_time_ns()
    for _ in range(steps):
        state.advance(np.arange(len(p)))
    ended = time.thread_time_ns()
    return (started - began) / 1e3, (ended - started) / 1e3, float(state.steps.sum())


def convergence(r: int, p: np.ndarray, tol: float = 1e-6) -> tuple[float, float, float, float]:
    """Sums of sweeps of iterative fitting and of steps of the intervals until each stops at tol, of the fit's distance from a fit
    at 1e-12, and of the width of the interval left."""
    system = cells(r)
    c = p @ system.A.T
    fitted, sweeps, _ = ipf(c, system, tol=tol)
    exact = ipf(c, system, tol=1e-12)[0][:, -1]
    low, high, steps = interval_solve(c, system, tol=tol)
    return float(np.sum(sweeps)), float(np.sum(steps)), float(np.abs(fitted[:, -1] - exact).sum()), float(np.sum(high - low))


def totals(stats: DataFrame) -> DataFrame:
    """A ranker's statistics over all tasks: candidates, pruned, solved, iterations, CPU milliseconds."""
    return stats.agg(F.sum("candidates").alias("candidates"), F.sum("pruned").alias("pruned"), F.sum("solved").alias("solved"), F.sum("iterations").alias("iterations"), (F.sum("cpu_ns") / 1e6).alias("cpu_ms"))


def score_true(sets: DataFrame, measure: str, totals: list[int], domain=None) -> DataFrame:
    """Adds true_score to exact sets (words, cnt, by_rating[, singles])."""
    if measure == "surprise":
        return sets.withColumn("true_score", scores.surprise(F.col("cnt"), F.col("singles"), totals[0]))
    counts = [F.col("by_rating")[i] for i in range(len(domain))]
    return sets.withColumn("true_score", (scores.average if measure == "avg" else scores.variance)(counts, domain))
