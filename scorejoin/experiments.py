"""The reported experiments, re-expressed: each returns a table of measurements.

Methods are run once to warm up and once to be timed. Sizes grow by copying groups of points (a user's
events, a customer's orders) into a larger extent, so that density stays as it is.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import evd, metrics
from .blocks import best_shares, variance_split
from .dnc import dnc_join
from .model import PointSet, ScoreParams
from .shared import stored
from .threshold import band_join, nlj_join, sweep_join, sweep_join_nd
from .topk import FIRST_TAU, Run, nlj_topk, scheduled_topk, seeded_topk, sweep_topk, sweep_trace
from .workloads import WORKLOADS, enlarge_groups, pt_vectors

#: The points of a workload that are copied together.
GROUPS = {"W1": "user_id", "W2": "user_id", "W3": "o_custkey", "W4": "o_custkey"}


def _clock(run: Callable[[], DataFrame], warm: bool = True) -> tuple[float, int]:
    if warm:
        run().count()
    began = time.time()
    n = run().count()
    return time.time() - began, n


def sides(spark: SparkSession, sf_dir: str, workload: str, factor: int) -> tuple[PointSet, PointSet]:
    """Both operands of a workload, ``factor`` times as large."""
    w = WORKLOADS[workload]
    a, b = w.sides(spark, sf_dir)
    if factor == 1:
        return a, b
    big = [enlarge_groups(s.df.select("id", *w.coords, "p", GROUPS[workload]), factor, GROUPS[workload], w.coords, seed) for s, seed in ((a, 3), (b, 5))]
    return tuple(PointSet(stored(d, "enlarged"), coords=w.coords) for d in big)


def threshold_methods(spark: SparkSession, sf_dir: str, workload: str = "W2", factors: tuple[int, ...] = (1, 4, 16), nlj_pairs: int = 2_000_000_000, warm: bool = True, only: tuple[str, ...] = ("sweep", "cells", "dnc", "nlj")) -> DataFrame:
    """Seconds and results of each threshold method over growing sets, with a threshold of its own for each
    size that some 50 to 100 pairs reach. Nested loops are left out above ``nlj_pairs`` pairs."""
    w, out = WORKLOADS[workload], []
    for factor in factors:
        a, b = sides(spark, sf_dir, workload, factor)
        size = metrics.problem_size(a, b).first().pairs
        tau = w.tau(sf_dir) if factor == 1 else seeded_topk(a, b, w.params, 75).agg(F.min("score")).first()[0]
        methods = {"sweep": lambda: sweep_join(a, b, w.params, tau, "orthants"), "cells": lambda: band_join(a, b, w.params, tau), "dnc": lambda: dnc_join(a, b, w.params, tau)}
        if size <= nlj_pairs:
            methods["nlj"] = lambda: nlj_join(a, b, w.params, tau)
        for name, run in ((n, m) for n, m in methods.items() if n in only):
            out.append((name, factor, size, *_clock(run, warm)))
    return spark.createDataFrame(out, "method string, factor int, pairs long, seconds double, results long")


def topk_methods(spark: SparkSession, sf_dir: str, workload: str = "W2", k: int = 20, block_rows: int = 32768, factors: tuple[int, ...] = (1, 4), nlj_pairs: int = 0, warm: bool = True, seed: bool = False) -> DataFrame:
    """Seconds of each top-k method over growing sets; ``nlj_pairs``: pairs up to which the method that
    scores all of them takes part."""
    w, out = WORKLOADS[workload], []
    for factor in factors:
        a, b = sides(spark, sf_dir, workload, factor)
        size = metrics.problem_size(a, b).first().pairs
        methods = {f"scheduled_{i}": lambda i=i: scheduled_topk(a, b, w.params, k, block_rows, i, seed=seed) for i in ("nlj", "dnc", "sweep")}
        methods |= {"sweep": lambda: sweep_topk(a, b, w.params, k), "seeded": lambda: seeded_topk(a, b, w.params, k)}
        if size <= nlj_pairs:
            methods["nlj"] = lambda: nlj_topk(a, b, w.params, k)
        for name, run in methods.items():
            if warm:
                run().count()
            began = time.time()
            rows = run().collect()
            out.append((name, factor, size, time.time() - began, len(rows), rows[-1].score if rows else None))
    return spark.createDataFrame(out, "method string, factor int, pairs long, seconds double, results long, kth double")


def block_sizes(spark: SparkSession, sf_dir: str, workload: str = "W2", k: int = 20, sizes: tuple[int, ...] = (64, 512, 4096, 32768), factors: tuple[int, ...] = (1,), inner: str = "sweep", split_scale: str = "std", key: str = "upper", wave: str = "geometric") -> DataFrame:
    """Seconds (splitting and ordering apart) and survival of scheduling over block sizes, without a seed
    threshold."""
    w, out = WORKLOADS[workload], []
    for factor in factors:
        a, b = sides(spark, sf_dir, workload, factor)
        for r in sizes:
            run = Run()
            scheduled_topk(a, b, w.params, k, r, inner, split_scale=split_scale, key=key, wave=wave, run=run, seed=False).count()
            out.append((r, factor, run.point_pairs, run.waves[0]["seconds"], run.waves[-1]["seconds"], len(run.waves) - 1, run.block_pairs, run.block_survival, run.pair_survival, run.waves[-1]["tau"]))
    return spark.createDataFrame(out, "block_rows int, factor int, pairs long, order_seconds double, seconds double, waves int, block_pairs long, block_survival double, pair_survival double, tau double")


def threshold_rise(spark: SparkSession, sf_dir: str, workload: str = "W2", k: int = 20, block_rows: int = 512, factor: int = 1) -> DataFrame:
    """How the threshold rises with and without a schedule: (method, cell, step, seconds, examined, tau).
    The sweep has a threshold a cell, whose rows carry their cell; the schedule's first row is the time
    to split and order the blocks."""
    w = WORKLOADS[workload]
    a, b = sides(spark, sf_dir, workload, factor)
    run = Run()
    scheduled_topk(a, b, w.params, k, block_rows, first=4, run=run, seed=False).count()
    seen, rows = 0, []
    for wave in run.waves:
        seen += wave["point_pairs"]
        rows.append(("scheduled", None, wave["wave"], wave["seconds"], seen, wave["tau"]))
    planned = spark.createDataFrame(rows, "method string, cell string, step int, seconds double, examined long, tau double")
    from pyspark.sql.window import Window

    swept = sweep_trace(a, b, w.params, k, FIRST_TAU)
    step = F.row_number().over(Window.partitionBy("cell").orderBy("tau")) - 1
    return planned.unionByName(swept.select(F.lit("sweep").alias("method"), "cell", step.alias("step"), "seconds", "examined", "tau"))


def evd_sweep(spark: SparkSession, sf_dir: str, workload: str = "W2", block_rows: tuple[int, ...] = (32, 128, 512), split_scale: str = "std") -> DataFrame:
    """Shape, location, scale of the best scores of all block pairs (as shares of their bounds), by block
    size, with the mean share."""
    w = WORKLOADS[workload]
    a, b = w.sides(spark, sf_dir)
    dims, out = len(w.coords), []
    for r in block_rows:
        pa, pb = stored(variance_split(a.bound("a"), "a", dims, r, split_scale), "evd"), stored(variance_split(b.bound("b"), "b", dims, r, split_scale), "evd")
        best = stored(best_shares(pa, pb, dims, w.params), "evd")
        k, mu, sigma = evd.fit(best)
        out.append((r, best.count(), k, mu, sigma, evd.deviation(k, mu, sigma), best.agg(F.avg("m")).first()[0]))
    return spark.createDataFrame(out, "block_rows int, block_pairs long, kappa double, mu double, sigma double, deviation double, mean_share double")


def dimensions(spark: SparkSession, sf_dir: str, tau: float = 0.5, lam: float = 5.0) -> DataFrame:
    """Seconds of the sweep, the cell join and divide and conquer over 1 to 4 dimensions of the same points."""
    df, out = pt_vectors(spark, sf_dir), []
    for d in (1, 2, 3, 4):
        a, b = (PointSet(df.where(F.col("cls") == c), coords=("x", "y", "z", "w")[:d]) for c in "LR")
        for name, f in (("sweep", lambda *x: sweep_join_nd(*x)), ("cells", band_join), ("dnc", dnc_join)):
            out.append((d, name, *_clock(lambda: f(a, b, ScoreParams(lam), tau), False), metrics.dnc_fan_out(d)))
    return spark.createDataFrame(out, "dims int, method string, seconds double, results long, fan_out int")
