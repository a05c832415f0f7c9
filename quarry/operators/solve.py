"""Estimated counts of candidate word-sets, in Spark: stored, by a column expression, or by NumPy batches in workers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quarry.functions.scores import frechet, frechet_batch
from quarry.maxent.cells import CellSystem, cells, targets
from quarry.maxent.ellipsoid import interval_solve
from quarry.maxent.ipf import ipf
from quarry.maxent.segment import bisect

SOLVERS = ("auto", "ipf", "interval", "bisect")


def flat_counts(cands: DataFrame) -> DataFrame:
    """Candidates with their count vectors flattened, the form that goes to workers."""
    return cands.select("words", F.flatten("c1").alias("c1"), F.flatten("c2").alias("c2"))


def unpack(batch: pa.RecordBatch, r: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(B, r, width) single counts and (B, pairs, width) pair counts of a batch of flat candidates."""
    arrays = [batch.column(batch.schema.get_field_index(name)).flatten().to_numpy(zero_copy_only=False).astype(float) for name in ("c1", "c2")]
    return arrays[0].reshape(-1, r, width), arrays[1].reshape(-1, r * (r - 1) // 2, width)


def forced_zero(c: np.ndarray, system: CellSystem) -> np.ndarray:
    """Cells (B, n) that must be 0 because a subset and a larger one have the same count."""
    out = np.zeros((len(c), system.n), bool)
    row = {s: i for i, s in enumerate(system.subsets)}
    marks = system.A.astype(bool)
    for s, i in row.items():
        for extra in range(system.r):
            if extra not in s and (t := tuple(sorted((*s, extra)))) in row:
                out |= (c[:, i] <= c[:, row[t]])[:, None] & (marks[i] & ~marks[row[t]])[None]
    return out


def estimate_batch(total: float, singles: np.ndarray, pairs: np.ndarray, solver: str = "auto", tol: float = 1e-9) -> tuple[np.ndarray, np.ndarray]:
    """(counts of all words, iterations) for single counts (B, r) and pair counts (B, pairs). A zero pair count gives 0 at once,
    and so does a segment of no length its end. tol is in probability units."""
    b, r = singles.shape
    if r == 2:
        return pairs[:, 0].copy(), np.zeros(b, int)
    out, steps = np.zeros(b), np.zeros(b, int)
    low, high = frechet_batch(np.full(b, total), singles, pairs)
    some = (pairs > 0).all(1) & (total > 0)
    fixed = some & (high <= low)
    out[fixed] = low[fixed]
    rows = np.flatnonzero(some & ~fixed)
    if not len(rows):
        return out, steps
    system = cells(r)
    c = targets(np.full(len(rows), total), singles[rows], pairs[rows], system)
    if r == 3 and solver in ("auto", "bisect"):
        lo, hi = bisect(c)
        out[rows], steps[rows] = (lo + hi) / 2, 60
    elif solver == "interval":
        lo, hi, n = interval_solve(c / total, system, tol=max(tol, 1e-9))
        out[rows], steps[rows] = (lo + hi) / 2 * total, n
    else:
        start = np.where(forced_zero(c, system), 0.0, 1.0 / system.n)
        p, n, _ = ipf(c / total, system, tol=tol, start=start)
        out[rows], steps[rows] = p[:, -1] * total, n
    return out, steps


def estimate(cands: DataFrame, totals: list[int], r: int, rated: bool = False, solver: str = "auto", tol: float = 1e-9) -> DataFrame:
    """Adds est array<double> (one count, or one for each rating) and iters to candidates (words, c1, c2)."""
    if solver not in SOLVERS:
        raise ValueError(f"unknown solver {solver}")
    width = len(totals)
    which = range(1, width) if rated else range(1)
    if r == 2:
        return cands.withColumn("est", F.array(*(F.col("c2")[0][i].cast("double") for i in which))).withColumn("iters", F.lit(0))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            singles, pairs = unpack(batch, r, width)
            found = [estimate_batch(totals[i], singles[:, :, i], pairs[:, :, i], solver, tol) for i in which]
            est = np.stack([x for x, _ in found], 1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.FixedSizeListArray.from_arrays(pa.array(est.ravel()), est.shape[1]).cast(pa.list_(pa.float64())), pa.array(sum(n for _, n in found), pa.int32())], names=[*batch.schema.names, "est", "iters"])

    flat = flat_counts(cands).mapInArrow(run, "words array<string>, c1 array<bigint>, c2 array<bigint>, est array<double>, iters int")
    nest = lambda name, n: F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.slice(name, i * width + 1, width)).alias(name)
    return flat.select("words", nest("c1", r), nest("c2", r * (r - 1) // 2), "est", "iters")


def with_triples(cands: DataFrame, triples: DataFrame, width: int) -> DataFrame:
    """Adds c3 to candidates: a count vector for each three of their words, in lexicographic order of positions, from stored
    counts (words sorted, cnt, by_rating); a three that never occurs counts 0."""
    vector = F.concat(F.array("cnt"), F.coalesce("by_rating", F.array().cast("array<bigint>"))).alias("cv")
    known = triples.select(F.array_join("words", " ").alias("name"), vector)
    zero = F.array(*[F.lit(0)] * width).cast("array<bigint>")
    places = F.transform("words", lambda w, i: i)
    threes = F.flatten(F.transform(places, lambda i: F.flatten(F.transform(F.filter(places, lambda j: j > i), lambda j: F.transform(F.filter(places, lambda k: k > j), lambda k: F.array(i, j, k))))))
    rows = cands.withColumn("key", F.array_join("words", " ")).select("*", F.posexplode(threes).alias("at", "three"))
    rows = rows.withColumn("name", F.array_join(F.array_sort(F.transform("three", lambda i: F.element_at("words", i + 1))), " "))
    found = rows.join(known, "name", "left").groupBy("key").agg(F.first("words").alias("words"), F.first("c1").alias("c1"), F.first("c2").alias("c2"), F.array_sort(F.collect_list(F.struct("at", F.coalesce("cv", zero).alias("cv")))).alias("c3"))
    return found.select("words", "c1", "c2", F.transform("c3", lambda x: x.cv).alias("c3"))


def estimate_known(cands: DataFrame, totals: list[int], r: int, tol: float = 1e-9) -> DataFrame:
    """(words, est, iters) of candidates with stored counts of three words (c3), which are constraints like the others."""
    width, system = len(totals), cells(r, 3)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            singles, pairs = unpack(batch, r, width)
            threes = batch.column(batch.schema.get_field_index("c3")).flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(singles), -1, width)
            c = np.concatenate([np.full((len(singles), 1), float(totals[0])), singles[:, :, 0], pairs[:, :, 0], threes[:, :, 0]], axis=1)
            est, steps = np.zeros(len(c)), np.zeros(len(c), int)
            rows = np.flatnonzero((c > 0).all(1))
            if len(rows):
                start = np.where(forced_zero(c[rows], system), 0.0, 1.0 / system.n)
                p, steps[rows], _ = ipf(c[rows] / totals[0], system, tol=tol, start=start)
                est[rows] = p[:, -1] * totals[0]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(est), pa.array(steps, pa.int32())], names=["words", "est", "iters"])

    flat = cands.select("words", F.flatten("c1").alias("c1"), F.flatten("c2").alias("c2"), F.flatten("c3").alias("c3"))
    return flat.mapInArrow(run, "words array<string>, est double, iters int")


def frechet_columns(total: Column | float, c1: Column, c2: Column, r: int, at: int = 0) -> tuple[Column, Column]:
    """Bounds from counts alone as columns; ``at`` picks the place in the count vectors."""
    total = F.lit(float(total)) if not isinstance(total, Column) else total
    return frechet(total, [c1[i][at].cast("double") for i in range(r)], [c2[i][at].cast("double") for i in range(r * (r - 1) // 2)])


def bisect_column(total: Column | float, c1: Column, c2: Column, at: int = 0, steps: int = 60) -> Column:
    """Three words: the estimated count as one column expression, by halving the feasible segment. No worker is needed; the
    batch form is faster for many rows."""
    n = F.lit(float(total)) if not isinstance(total, Column) else total
    a, b, c = (c1[i][at].cast("double") for i in range(3))
    ab, ac, bc = (c2[i][at].cast("double") for i in range(3))
    low, high = frechet_columns(n, c1, c2, 3, at)

    def rising(t: Column) -> Column:
        grow = F.log(t) + F.log(a - ab - ac + t) + F.log(b - ab - bc + t) + F.log(c - ac - bc + t)
        return grow < F.log(ab - t) + F.log(ac - t) + F.log(bc - t) + F.log(n - a - b - c + ab + ac + bc - t)

    def halve(state: Column, _: Column) -> Column:
        middle = (state.lo + state.hi) / 2
        return F.when(rising(middle), F.struct(middle.alias("lo"), state.hi.alias("hi"))).otherwise(F.struct(state.lo.alias("lo"), middle.alias("hi")))

    ends = F.aggregate(F.sequence(F.lit(1), F.lit(steps)), F.struct(low.alias("lo"), high.alias("hi")), halve)
    return F.when(F.least(ab, ac, bc) <= 0, F.lit(0.0)).when(high <= low, low).otherwise((ends.lo + ends.hi) / 2)


def estimate_fixed(cands: DataFrame, totals: list[int], r: int, sweeps: int) -> DataFrame:
    """Adds est (unrated) after exactly so many sweeps of iterative fitting from a uniform start, whatever its residual."""
    width = len(totals)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            singles, pairs = unpack(batch, r, width)
            c = targets(np.full(len(singles), float(totals[0])), singles[:, :, 0], pairs[:, :, 0], cells(r))
            p = ipf(c, cells(r), 0.0, sweeps, fixed=True)[0] if len(c) else np.zeros((0, 2**r))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p[:, -1])], names=["words", "est"])

    return flat_counts(cands).mapInArrow(run, "words array<string>, est double")
