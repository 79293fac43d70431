"""Cost measures: predicted cost, survival of pairs, traces, counters."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .cells import meet
from .model import PointSet, ScoreParams
from .score import can_match, scored, segment_keys
from .threshold import floor_filter, kernel_counters, placed
from .topk import Run


def sweep_cost(n: int, m: int, k: float) -> float:
    """(n + m) (log n + k): steps of a threshold sweep with k results a probe."""
    return (n + m) * (math.log2(max(n, 2)) + k)


def schedule_sort_cost(n: int, m: int, r: int) -> float:
    """Sorting all block pairs."""
    blocks = n * m / (r * r)
    return blocks * math.log2(max(blocks, 2))


def predicted_cost(n: int, m: int, r: int, rho: float, k: float) -> float:
    """Sorting plus joining the share ``rho`` of block pairs that survives."""
    blocks = n * m / (r * r)
    return blocks * (math.log2(max(blocks, 2)) + rho * r * math.log2(max(r, 2)) + rho * r * k)


def cost_grid(spark: SparkSession, sizes: list[int], block_rows: list[int], rho: float, k: float) -> DataFrame:
    """The predicted costs over a grid of sizes (n = m) and block sizes, as column expressions."""
    n = spark.createDataFrame([(x,) for x in sizes], "n long")
    r = spark.createDataFrame([(x,) for x in block_rows], "r long")
    blocks = F.col("n").cast("double") * F.col("n") / (F.col("r").cast("double") * F.col("r"))
    out = n.crossJoin(r).withColumn("block_pairs", blocks)
    log = lambda x: F.log2(F.greatest(x, F.lit(2.0)))
    sort = F.col("block_pairs") * log(F.col("block_pairs"))
    rows = F.col("r").cast("double")
    join = F.col("block_pairs") * (F.lit(rho) * rows * log(rows) + F.lit(rho) * rows * F.lit(float(k)))
    sweep = 2 * F.col("n").cast("double") * (log(F.col("n").cast("double")) + F.lit(float(k)))
    return out.select("n", "r", F.round("block_pairs", 6).alias("block_pairs"), F.round(sort, 3).alias("sort_cost"), F.round(sort + join, 3).alias("total_cost"), F.round(sweep, 3).alias("sweep_cost"))


def ordered_spread(xa, pa, na, xb, pb, nb, lam: float, tau: float, most: int = 8_000_000):
    """Number, variance and widest gap between neighbours of the scores (one dimension) of at least ``tau``; a row
    stands for ``na``, ``nb`` points. None without a pair; variance and gap None for one. If there are more than
    ``most`` scores, they are made again for each of several ranges of the score, the lowest first."""
    order = np.argsort(xb, kind="stable")
    xb, pb, nb = xb[order], pb[order], nb[order]
    r = np.maximum((np.log(pa) + math.log(lam) - math.log(tau)) / lam, 0) + 1e-9 * (1 + np.abs(xa))
    lo, hi = np.searchsorted(xb, xa - r), np.searchsorted(xb, xa + r, "right")

    def scores():
        ends, first = np.cumsum(hi - lo), 0
        while first < len(xa):
            done = int(ends[first - 1]) if first else 0
            last = max(first + 1, int(np.searchsorted(ends, done + (1 << 21), "right")))
            i = np.repeat(np.arange(first, last), (hi - lo)[first:last])
            j = np.arange(len(i)) - np.repeat(ends[first:last] - (hi - lo)[first:last] - done, (hi - lo)[first:last]) + lo[i]
            s = pa[i] * pb[j] * lam * np.exp(-lam * np.abs(xa[i] - xb[j]))
            ok = s >= tau
            yield s[ok], (na[i] * nb[j])[ok]
            first = last

    cuts = np.append(np.geomspace(tau, max(lam, tau) * (1 + 1e-9), 4097)[:-1], np.inf)
    cuts[0] = 0.0
    counts, n, plain, square = np.zeros(4096, np.int64), 0, 0.0, 0.0
    for s, w in scores():
        counts += np.histogram(s, cuts)[0]
        n, plain, square = n + int(w.sum()), plain + float((w * (s - tau)).sum()), square + float((w * (s - tau) ** 2).sum())
    if n < 2:
        return (n, None, None) if n else None
    widest, before, first = 0.0, None, 0
    while first < 4096:
        last = max(first + 1, int(np.searchsorted(np.cumsum(counts[first:]), most, "right")) + first)
        found = np.zeros(0)
        for s, _ in scores():
            found = np.unique(np.concatenate((found, s[(s >= cuts[first]) & (s < cuts[last])])))
        if len(found):
            row = found if before is None else np.concatenate(([before], found))
            widest, before = max(widest, float(np.diff(row).max(initial=0.0))), found[-1]
        first = last
    return n, max(0.0, square - plain * plain / n) / (n - 1), widest


def waves(spark: SparkSession, run: Run) -> DataFrame:
    """One row a wave of a scheduled run: pairs, point_pairs, tau, seconds since the start, bound."""
    schema = "wave int, pairs long, point_pairs long, tau double, seconds double, best_bound double"
    return spark.createDataFrame([tuple(w[c] for c in ("wave", "pairs", "point_pairs", "tau", "seconds", "best_bound")) for w in run.waves], schema)


def survival(spark: SparkSession, run: Run) -> DataFrame:
    """Both readings of the pruning ratio: block pairs joined of all, point pairs scored of all."""
    return spark.createDataFrame([(run.block_pairs, run.point_pairs, run.block_survival, run.pair_survival)], "block_pairs long, point_pairs long, block_survival double, pair_survival double")


def problem_size(a: PointSet, b: PointSet) -> DataFrame:
    """n, m and n * m of the valid points."""
    return a.bound("a").agg(F.count("*").alias("n")).crossJoin(b.bound("b").agg(F.count("*").alias("m"))).select("n", "m", (F.col("n") * F.col("m")).alias("pairs"))


def segment_crossings(a: PointSet, params: ScoreParams, tau: float) -> DataFrame:
    """How often two bases overlap without one holding the other: the swaps that one ordered tree of
    all slopes would have to make."""
    d = a.bound("a").where(can_match(F.col("a_p"), params.lam, tau))
    lo, hi = segment_keys(F.col("a0"), F.col("a_p"), params.lam, tau)
    s = d.select("a_id", lo.alias("lo"), hi.alias("hi"))
    widest = s.agg(F.max(F.col("hi") - F.col("lo")).alias("w")).first().w or 1.0
    cell = lambda x: F.floor(x / F.lit(max(widest, 1e-9))).cast("long")
    # The later start of a crossing lies in the earlier base: it meets it in that base's cells.
    x = s.withColumn("k", F.explode(F.sequence(cell(F.col("lo")), cell(F.col("hi"))))).alias("x")
    y = s.withColumn("k", cell(F.col("lo"))).alias("y")
    later = (F.col("x.lo") < F.col("y.lo")) | ((F.col("x.lo") == F.col("y.lo")) & (F.col("x.a_id") < F.col("y.a_id")))
    return x.join(y, (F.col("x.k") == F.col("y.k")) & later & (F.col("y.lo") <= F.col("x.hi")) & (F.col("y.hi") > F.col("x.hi"))).agg(F.count("*").alias("crossings"))


def dnc_fan_out(dims: int) -> int:
    """Child pairs of a pair of boxes: both split in two on every axis and on confidence."""
    return (2 ** (dims + 1)) ** 2


def dnc_pairs(spark: SparkSession, log: list[dict]) -> DataFrame:
    """One row a level of a divide-and-conquer run: box pairs kept, leaves, tau."""
    return spark.createDataFrame([(r["level"], r["frontier"], r["leaves"], r["tau"]) for r in log], "level int, frontier long, leaves long, tau double")


def counters(a: PointSet, b: PointSet, params: ScoreParams, tau: float, kernels: list[str]) -> DataFrame:
    """The counters of several kernels side by side."""
    out = None
    for name in kernels:
        one = kernel_counters(a, b, params, tau, name).select(F.lit(name).alias("kernel"), "counter", "amount")
        out = one if out is None else out.unionByName(one)
    return out


def placement(a: PointSet, b: PointSet, params: ScoreParams, tau: float, levels: int = 3) -> DataFrame:
    """What the cell join moves and looks at, one row: rows above the floors and placed rows of either
    side, pairs that meet in a cell, and results."""
    da, db = floor_filter(a, b, params, tau)
    pa, pb = placed(a, b, params, tau, levels)
    met = meet(pa, pb, a.dims)
    ours = scored(met, a.dims, params).agg(F.count("*").alias("candidates"), F.count_if(F.col("score") >= tau).alias("results"))
    n = lambda df, name: df.agg(F.count("*").alias(name))
    return n(da, "a_rows").crossJoin(n(pa, "a_placed")).crossJoin(n(db, "b_rows")).crossJoin(n(pb, "b_placed")).crossJoin(ours)


def slopes(measured: DataFrame, by: str = "method") -> DataFrame:
    """The power of the problem size that the time of each method follows: the slope of log seconds over
    log pairs, and how well it fits."""
    y, x = F.ln("seconds"), F.ln(F.col("pairs").cast("double"))
    return measured.groupBy(by).agg(F.count("*").alias("sizes"), F.regr_slope(y, x).alias("power"), F.regr_r2(y, x).alias("fit"))
