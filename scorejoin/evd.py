"""The extreme-value model of a block pair's best score (as a share of its bound).

Location mu, scale sigma, shape kappa; with kappa below 0 the support ends at mu - sigma / kappa.
"""

from __future__ import annotations

import itertools
import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import stored


def _base(s: Column, kappa: float, mu: float, sigma: float) -> Column:
    return F.lit(1.0) + F.lit(kappa) * (s - F.lit(mu)) / F.lit(sigma)


def _check(sigma: float) -> None:
    if not sigma > 0:
        raise ValueError("sigma must be positive")


def cdf(s: Column, kappa: float, mu: float, sigma: float) -> Column:
    """Chance of a best score of at most s; beyond the support 0 or 1."""
    _check(sigma)
    if kappa == 0:
        return F.exp(-F.exp(-(s - F.lit(mu)) / F.lit(sigma)))
    t = _base(s, kappa, mu, sigma)
    return F.when(t > 0, F.exp(-F.pow(t, F.lit(-1 / kappa)))).otherwise(F.lit(1.0 if kappa < 0 else 0.0))


def pdf(s: Column, kappa: float, mu: float, sigma: float) -> Column:
    """Density; 0 outside the support."""
    _check(sigma)
    if kappa == 0:
        e = F.exp(-(s - F.lit(mu)) / F.lit(sigma))
        return e * F.exp(-e) / F.lit(sigma)
    t = _base(s, kappa, mu, sigma)
    return F.when(t > 0, F.pow(t, F.lit(-1 / kappa - 1)) * F.exp(-F.pow(t, F.lit(-1 / kappa))) / F.lit(sigma)).otherwise(F.lit(0.0))


def endpoint(kappa: float, mu: float, sigma: float) -> float:
    return mu - sigma / kappa if kappa < 0 else math.inf


def mean(kappa: float, mu: float, sigma: float) -> float:
    """Expected best score; infinite for kappa of 1 and more."""
    if kappa >= 1:
        return math.inf
    if abs(kappa) < 1e-9:
        return mu + 0.5772156649015329 * sigma
    return mu + sigma * (math.gamma(1 - kappa) - 1) / kappa


def deviation(kappa: float, mu: float, sigma: float) -> float:
    if kappa >= 0.5:
        return math.inf
    if abs(kappa) < 1e-9:
        return sigma * math.pi / math.sqrt(6)
    return sigma * math.sqrt(math.gamma(1 - 2 * kappa) - math.gamma(1 - kappa) ** 2) / abs(kappa)


def l_moments(maxima: DataFrame, column: str = "m") -> tuple[float, float, float]:
    """First two L-moments and L-skewness, by ranks: the maxima (one a block pair) are stored in order in
    ranges, and ranks go on from the counts of the ranges before (a number for each task)."""
    from pyspark.sql.window import Window

    m = maxima.where(F.col(column).isNotNull()).select(F.col(column).cast("double").alias("m"))
    m = stored(m.repartitionByRange("m").withColumn("part", F.spark_partition_id()), "maxima")
    sizes = {r.part: r.n for r in m.groupBy("part").agg(F.count("*").alias("n")).collect()}
    n = sum(sizes.values())
    if not n:
        raise ValueError("no maxima")
    before = list(itertools.accumulate((sizes[p] for p in sorted(sizes)), initial=0))
    offsets = F.broadcast(m.sparkSession.createDataFrame(list(zip(sorted(sizes), before)), "part int, before long"))
    j = F.col("before") + F.row_number().over(Window.partitionBy("part").orderBy("m")) - 1
    ranked = m.join(offsets, "part").withColumn("j", j.cast("double"))
    got = ranked.agg(F.avg("m").alias("b0"), F.avg(F.col("m") * F.col("j") / max(n - 1, 1)).alias("b1"), F.avg(F.col("m") * F.col("j") * (F.col("j") - 1) / max((n - 1) * (n - 2), 1)).alias("b2")).first()
    l1, l2, l3 = got.b0, 2 * got.b1 - got.b0, 6 * got.b2 - 6 * got.b1 + got.b0
    return l1, l2, l3 / l2 if l2 else 0.0


def fit_moments(l1: float, l2: float, skew: float) -> tuple[float, float, float]:
    """(kappa, mu, sigma) of the distribution with these L-moments, by the usual approximation."""
    c = 2 / (3 + skew) - math.log(2) / math.log(3)
    k = 7.8590 * c + 2.9554 * c * c
    if l2 <= 0:
        return 0.0, l1, 1e-12
    if abs(k) < 1e-9:
        sigma = l2 / math.log(2)
        return 0.0, l1 - 0.5772156649015329 * sigma, sigma
    g = math.gamma(1 + k)
    sigma = l2 * k / ((1 - 2**-k) * g)
    return -k, l1 - sigma * (1 - g) / k, sigma


def fit(maxima: DataFrame, column: str = "m") -> tuple[float, float, float]:
    """(kappa, mu, sigma) fitted to observed best scores by L-moments."""
    return fit_moments(*l_moments(maxima, column))


def draw(n: int, kappa: float, mu: float, sigma: float, seed: int = 1) -> np.ndarray:
    u = np.random.default_rng(seed).uniform(size=n)
    return mu + sigma * ((-np.log(u)) ** -kappa - 1) / kappa if kappa else mu - sigma * np.log(-np.log(u))
