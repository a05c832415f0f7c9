"""Interest measures and their bounds, as columns over arrays of counts and as NumPy twins over batches.

Surprise compares the count of a word-set with what independent words would give. Average and variance are those of the
ratings of its documents, from one count per rating. With an interval for every count each measure has an interval too.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

MEASURES = {"surprise": ("max",), "avg": ("max", "min"), "var": ("min",)}


def check(measure: str, direction: str) -> None:
    if direction not in MEASURES.get(measure, ()):
        raise ValueError(f"{measure} has no direction {direction}")


def rounded(x: Column, decimals: int = 6) -> Column:
    """Rounded as SQL rounds a double: the scaled value goes to the nearest integer, halves away from 0. Spark's own rounding
    goes by the decimal digits, and NumPy's takes halves to even numbers, so values near a half could be ordered otherwise."""
    return F.round(x * 10.0**decimals, 0) / 10.0**decimals


def rounded_batch(x: np.ndarray, decimals: int = 6) -> np.ndarray:
    scaled = np.asarray(x, float) * 10.0**decimals
    whole = np.trunc(scaled)
    return (whole + np.where(np.abs(scaled - whole) >= 0.5, np.sign(scaled), 0)) / 10.0**decimals


def _sum(items: Sequence[Column]) -> Column:
    out = items[0]
    for item in items[1:]:
        out = out + item
    return out


def log_surprise(count: Column, singles: Column, n: Column | float) -> Column:
    """Natural logarithm of surprise; null for a count of 0. singles is an array of counts."""
    total = F.lit(float(n)) if not isinstance(n, Column) else n
    logs = F.aggregate(singles, F.lit(0.0), lambda t, x: t + F.log(x.cast("double")))
    return F.log(count) + (F.size(singles) - 1) * F.log(total) - logs


def surprise(count: Column, singles: Column, n: Column | float) -> Column:
    total = F.lit(float(n)) if not isinstance(n, Column) else n
    return F.aggregate(singles, count.cast("double") / total, lambda t, x: t * total / x)


def independent(singles: Column, n: Column | float) -> Column:
    """The count that independent words would have."""
    total = F.lit(float(n)) if not isinstance(n, Column) else n
    return F.aggregate(singles, total, lambda t, x: t * x / total)


def average(counts: Sequence[Column], domain: Sequence[float]) -> Column:
    """Null if there are no documents."""
    return _sum([c * float(s) for c, s in zip(counts, domain, strict=True)]) / F.nullif(_sum(list(counts)).cast("double"), F.lit(0.0))


def variance(counts: Sequence[Column], domain: Sequence[float]) -> Column:
    mean = average(counts, domain)
    square = _sum([c * float(s) * float(s) for c, s in zip(counts, domain, strict=True)]) / F.nullif(_sum(list(counts)).cast("double"), F.lit(0.0))
    return F.greatest(square - mean * mean, F.lit(0.0))


def pair_position(r: int, i: int, j: int) -> int:
    """Place of the pair of positions i < j in lexicographic order."""
    return i * r - i * (i + 1) // 2 + j - i - 1


def frechet(n, singles: Sequence, pairs: Sequence, least=F.least, greatest=F.greatest, zero=None) -> tuple:
    """(low, high) of the count of all words that single and pair counts alone allow; sequences in word order and in
    lexicographic pair order. Works on columns and, with NumPy's minimum and maximum, on arrays."""
    r = len(singles)
    zero = F.lit(0.0) if zero is None else zero
    pair = lambda i, j: pairs[pair_position(r, min(i, j), max(i, j))]
    lows = [zero, *(_sum([pair(i, j) for j in range(r) if j != i]) - singles[i] * (r - 2) for i in range(r))]
    highs = list(pairs)
    if r >= 3:
        for i in range(r):
            for j in range(i + 1, r):
                for k in range(j + 1, r):
                    highs.append(n - singles[i] - singles[j] - singles[k] + pair(i, j) + pair(i, k) + pair(j, k))
    low = greatest(*lows)
    return low, greatest(least(*highs) if len(highs) > 1 else highs[0], low)


def average_bounds_columns(lows: list[Column], highs: list[Column], domain: Sequence[float]) -> tuple[Column, Column]:
    """Bounds of the average from intervals of the counts, as columns: ends of the weighted sum over ends of the plain one."""
    sums = [_sum(parts) for parts in (lows, highs)]
    top = _sum([F.greatest(F.lit(float(s)) * lo, F.lit(float(s)) * hi) for s, lo, hi in zip(domain, lows, highs, strict=True)])
    bottom = _sum([F.least(F.lit(float(s)) * lo, F.lit(float(s)) * hi) for s, lo, hi in zip(domain, lows, highs, strict=True)])
    least, most = float(min(domain)), float(max(domain))
    clip = lambda x: F.greatest(F.lit(least), F.least(F.lit(most), x))
    corners = [x / F.nullif(y, F.lit(0.0)) for x in (bottom, top) for y in sums]
    known = sums[0] > 0
    return F.when(known, clip(F.least(*corners))).otherwise(least), F.when(known, clip(F.greatest(*corners))).otherwise(most)


def variance_bounds_columns(lows: list[Column], highs: list[Column], domain: Sequence[float]) -> tuple[Column, Column]:
    """Bounds of the variance as columns: those of the second moment less those of the squared average, about the domain's middle."""
    middle, spread = (min(domain) + max(domain)) / 2, (max(domain) - min(domain)) ** 2 / 4
    moved = [s - middle for s in domain]
    square_low, square_high = average_bounds_columns(lows, highs, [s * s for s in moved])
    low, high = average_bounds_columns(lows, highs, moved)
    most = F.greatest(low * low, high * high)
    least = F.when((low <= 0) & (high >= 0), F.lit(0.0)).otherwise(F.least(low * low, high * high))
    clip = lambda x: F.greatest(F.lit(0.0), F.least(F.lit(float(spread)), x))
    return clip(square_low - most), clip(square_high - least)


def frechet_batch(n: np.ndarray, singles: np.ndarray, pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    many = lambda f: lambda *xs: f.reduce(xs)
    return frechet(np.asarray(n, float), list(np.asarray(singles, float).T), list(np.asarray(pairs, float).T), many(np.minimum), many(np.maximum), np.zeros(len(singles)))


def surprise_bounds(low: np.ndarray, high: np.ndarray, singles: np.ndarray, n: float) -> tuple[np.ndarray, np.ndarray]:
    scale = np.exp((singles.shape[1] - 1) * np.log(n) - np.log(singles).sum(1))
    return low[:, 0] * scale, high[:, 0] * scale


def average_bounds(low: np.ndarray, high: np.ndarray, domain: Sequence[float], mode: str = "interval") -> tuple[np.ndarray, np.ndarray]:
    """Bounds of the average from boxes (B, b) of the counts. "interval" divides interval ends; "tight" is the exact extreme
    over the box: counts above a threshold rating at one end of their interval, the others at the other end."""
    s = np.asarray(domain, float)
    lowest, highest = s.min(), s.max()
    with np.errstate(divide="ignore", invalid="ignore"):
        if mode == "tight":
            order = np.argsort(s)
            lo, hi, t = low[:, order], high[:, order], s[order]
            ends = []
            for up, down in ((hi, lo), (lo, hi)):
                values = []
                for k in range(len(t) + 1):
                    c = np.concatenate([down[:, :k], up[:, k:]], axis=1)
                    values.append((c * t).sum(1) / c.sum(1))
                ends.append(np.array(values))
            high_end, low_end = np.nanmax(np.where(np.isnan(ends[0]), -np.inf, ends[0]), 0), np.nanmin(np.where(np.isnan(ends[1]), np.inf, ends[1]), 0)
        else:
            top = np.maximum(s * low, s * high).sum(1)
            bottom = np.minimum(s * low, s * high).sum(1)
            corners = np.array([x / y for x in (bottom, top) for y in (low.sum(1), high.sum(1))])
            low_end, high_end = corners.min(0), corners.max(0)
    low_end = np.where(np.isfinite(low_end), low_end, lowest)
    high_end = np.where(np.isfinite(high_end), high_end, highest)
    empty = low.sum(1) <= 0
    if mode != "tight":
        low_end, high_end = np.where(empty, lowest, low_end), np.where(empty, highest, high_end)
    return np.clip(low_end, lowest, highest), np.clip(high_end, lowest, highest)


def variance_bounds(low: np.ndarray, high: np.ndarray, domain: Sequence[float], mode: str = "interval") -> tuple[np.ndarray, np.ndarray]:
    """Bounds of the variance: those of the second moment less those of the squared average, after the ratings were moved to
    the middle of their domain, which changes no variance and tightens the bounds."""
    s = np.asarray(domain, float)
    moved = s - (s.min() + s.max()) / 2
    square_low, square_high = average_bounds(low, high, moved * moved, mode)
    mean_low, mean_high = average_bounds(low, high, moved, mode)
    most = np.maximum(mean_low**2, mean_high**2)
    least = np.where((mean_low <= 0) & (mean_high >= 0), 0, np.minimum(mean_low**2, mean_high**2))
    spread = (s.max() - s.min()) ** 2 / 4
    return np.clip(square_low - most, 0, spread), np.clip(square_high - least, 0, spread)


def score_batch(measure: str, counts: np.ndarray, singles: np.ndarray, n: float, domain: Sequence[float] | None) -> np.ndarray:
    """Scores of a batch from counts (B, 1) or (B, b); nan where there are no documents."""
    if measure == "surprise":
        return counts[:, 0] * np.exp((singles.shape[1] - 1) * np.log(n) - np.log(singles).sum(1))
    s, total = np.asarray(domain, float), counts.sum(1)
    with np.errstate(divide="ignore", invalid="ignore"):
        mean = (counts * s).sum(1) / total
        if measure == "avg":
            return mean
        return np.maximum((counts * s * s).sum(1) / total - mean * mean, 0)


def bounds_batch(measure: str, low: np.ndarray, high: np.ndarray, singles: np.ndarray, n: float, domain: Sequence[float] | None, mode: str = "tight") -> tuple[np.ndarray, np.ndarray]:
    if measure == "surprise":
        return surprise_bounds(low, high, singles, n)
    return (average_bounds if measure == "avg" else variance_bounds)(low, high, domain, mode)
