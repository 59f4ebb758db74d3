"""The perturbation baseline: additive noise, attribute by attribute, and reconstruction of distributions.

Only a histogram of the perturbed values leaves the table, so the iterations cost the number of bins squared."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from anonspark.functions.hashing import uniform


def noise(dist: str, scale: float, seed: int | str, key: Column, name: str) -> Column:
    """A draw of Y: uniform on [-scale, scale], or Gaussian of standard deviation scale (Box and Muller)."""
    u = uniform(seed, name, key, 1)
    if dist == "uniform":
        return F.lit(float(scale)) * (2 * u - 1)
    if dist == "gaussian":
        return F.lit(float(scale)) * F.sqrt(-2 * F.ln(1 - u)) * F.cos(2 * math.pi * uniform(seed, name, key, 2))
    raise ValueError(f"no distribution {dist}")


def perturb(df: DataFrame, key: str, columns: list[str], dist: str, scale: float, seed: int | str = 0) -> DataFrame:
    return df.withColumns({c: F.col(c) + noise(dist, scale, seed, F.col(key), c) for c in columns})


def perturb_points(points: DataFrame, d: int, dist: str, scale: float, seed: int | str = 0) -> DataFrame:
    return points.withColumn("vec", F.array(*[F.get("vec", i) + noise(dist, scale, seed, F.col("id"), str(i)) for i in range(d)]))


def histogram(df: DataFrame, column: str, lo: float, width: float, bins: int) -> np.ndarray:
    """Counts by bin; values outside go to the first or last one."""
    b = F.least(F.greatest(F.floor((F.col(column) - lo) / width), F.lit(0)), F.lit(bins - 1)).cast("int")
    out = np.zeros(bins)
    for r in df.filter(F.col(column).isNotNull()).groupBy(b.alias("b")).agg(F.count("*").alias("n")).collect():
        out[r.b] = r.n
    return out


@dataclass(frozen=True)
class Density:
    """Probabilities of equal bins from ``lo``."""

    lo: float
    width: float
    p: np.ndarray

    def middle(self) -> np.ndarray:
        return self.lo + self.width * (np.arange(len(self.p)) + 0.5)


def _cdf(dist: str, scale: float, y: np.ndarray) -> np.ndarray:
    if dist == "uniform":
        return np.clip((y + scale) / (2 * scale), 0, 1)
    return 0.5 * (1 + np.vectorize(math.erf)(y / (scale * math.sqrt(2))))


def kernel(variant: str, dist: str, scale: float, x: Density, w_lo: float, width: float, w_bins: int) -> np.ndarray:
    """Weights (w bin, x bin): ``bayes`` takes the noise density between the bins' middles, ``em`` the probability that a value
    uniform in the x bin is perturbed into the w bin."""
    w = w_lo + width * (np.arange(w_bins) + 0.5)
    if variant == "bayes":
        y = w[:, None] - x.middle()[None, :]
        return (np.abs(y) <= scale) / (2 * scale) if dist == "uniform" else np.exp(-0.5 * (y / scale) ** 2) / (scale * math.sqrt(2 * math.pi))
    if variant == "em":
        inner = x.lo + x.width * (np.arange(len(x.p))[:, None] + (np.arange(16) + 0.5)[None, :] / 16)
        edge = w_lo + width * np.arange(w_bins + 1)
        up = _cdf(dist, scale, edge[:, None, None] - inner[None, :, :])
        return (up[1:] - up[:-1]).mean(2)
    raise ValueError(f"no variant {variant}")


def iterate(counts: np.ndarray, k: np.ndarray, iters: int = 100, tol: float = 1e-6) -> tuple[np.ndarray, int]:
    """Probabilities of the x bins from counts of the w bins; stops when they hardly move."""
    p = np.full(k.shape[1], 1 / k.shape[1])
    share = counts / max(1.0, counts.sum())
    for i in range(1, iters + 1):
        mixed = k @ p
        q = p * (k.T @ np.divide(share, mixed, out=np.zeros_like(share), where=mixed > 0))
        q /= q.sum() or 1.0
        if np.abs(q - p).sum() < tol:
            return q, i
        p = q
    return p, iters


def reconstruct(df: DataFrame, column: str, dist: str, scale: float, lo: float, hi: float, bins: int, variant: str = "bayes", iters: int = 100, tol: float = 1e-6) -> Density:
    """Density of x from perturbed values x + y."""
    width = (hi - lo) / bins
    reach = math.ceil((scale if dist == "uniform" else 4 * scale) / width)
    x = Density(lo, width, np.full(bins, 1 / bins))
    w_lo, w_bins = lo - reach * width, bins + 2 * reach
    counts = histogram(df, column, w_lo, width, w_bins)
    p, _ = iterate(counts, kernel(variant, dist, scale, x, w_lo, width, w_bins), iters, tol)
    return Density(lo, width, p)


def entropy(x: Density) -> float:
    """Differential entropy in bits."""
    p = x.p[x.p > 0]
    return float(-(p * np.log2(p / x.width)).sum())


def privacy(x: Density) -> float:
    """2 to the entropy: the length of a uniform distribution that is as uncertain."""
    return 2 ** entropy(x)


def conditional_privacy(x: Density, dist: str, scale: float) -> float:
    """2 to the entropy of x given the perturbed value."""
    reach = math.ceil((scale if dist == "uniform" else 4 * scale) / x.width)
    k = kernel("em", dist, scale, x, x.lo - reach * x.width, x.width, len(x.p) + 2 * reach)
    joint = k * x.p[None, :]
    total = joint.sum(1, keepdims=True)
    rate = np.divide(joint, total * x.width, out=np.ones_like(joint), where=(joint > 0) & (total > 0))
    return float(2 ** -(joint * np.log2(rate)).sum())


def information_loss(true: Density, found: Density) -> float:
    """Half the L1 distance of two densities on the same bins: 0 if they are the same, 1 if they don't meet."""
    return float(0.5 * np.abs(true.p - found.p).sum())


@dataclass(frozen=True)
class Stump:
    """A single-attribute split by densities of each class."""

    column: str
    cut: float
    below: str
    above: str
    error: float

    def predict(self, column: Column) -> Column:
        return F.when(column <= self.cut, self.below).otherwise(self.above)


def stump_classifier(df: DataFrame, label: str, columns: dict[str, tuple[float, float]], dist: str, scale: float, bins: int = 50, variant: str = "em") -> Stump:
    """The best split of one attribute, from each class's reconstructed density; rows of ``df`` are perturbed."""
    sizes = {r[0]: r[1] for r in df.groupBy(F.col(label).cast("string")).count().collect()}
    total, best = sum(sizes.values()), None
    for c, (lo, hi) in columns.items():
        cum = {}
        for name in sizes:
            x = reconstruct(df.filter(F.col(label).cast("string") == name), c, dist, scale, lo, hi, bins, variant)
            cum[name] = np.cumsum(x.p) * sizes[name]
        for b in range(bins - 1):
            below = max(sorted(sizes), key=lambda n: cum[n][b])
            above = max(sorted(sizes), key=lambda n: sizes[n] - cum[n][b])
            wrong = 1 - (cum[below][b] + sizes[above] - cum[above][b]) / total
            if best is None or wrong < best.error - 1e-12:
                best = Stump(c, lo + (hi - lo) / bins * (b + 1), below, above, float(wrong))
    return best
