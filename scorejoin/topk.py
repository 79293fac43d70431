"""Top-k joins: the k best pairs, exact. Ties at rank k are broken by (score desc, a_id, b_id)."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import blocks, kernels
from .cells import Levels, place_a, place_b
from .model import PointSet, ScoreParams, check_k
from .score import reach, scored, widest_reach
from .shared import stored
from .threshold import MOST_ROWS, RESULT, band_join, bounded, floor_filter, floors, spread

FIRST_TAU = 1e-6


def best(pairs: DataFrame, k: int) -> DataFrame:
    """The k best rows: a heap in each task and one of k rows an input task at the end."""
    return pairs.orderBy(F.col("score").desc(), "a_id", "b_id").limit(k)


def nlj_topk(a: PointSet, b: PointSet, params: ScoreParams, k: int) -> DataFrame:
    """The baseline: every pair is scored. The k best pairs belong to the k points of the first set whose
    best pairs are best (ties by id), so each point's best score is kept while pairs are made, without a
    row a pair, and only the pairs of those k points are sorted."""
    check_k(k)
    da, db = a.bound("a"), b.bound("b")
    tops = scored(spread(da).crossJoin(db), a.dims, params).groupBy("a_id").agg(F.max("score").alias("top"))
    first = F.broadcast(tops.orderBy(F.col("top").desc(), "a_id").limit(k).select("a_id"))
    return best(scored(da.join(first, "a_id").crossJoin(db), a.dims, params).select(*RESULT), k)


def _kernel(dims: int, params: ScoreParams, tau: float, k: int, inner: str):
    """A cogrouped function of (key, both sides): candidate rows, and a row for each rise of the threshold.

    inner: sweep (a line with a rising threshold; chunk pairs in the order of their bounds where the
    metric is not L1), chunks, dnc or nlj."""
    a_cols, b_cols = ["a_id", *(f"a{i}" for i in range(dims)), "a_p"], ["b_id", *(f"b{i}" for i in range(dims)), "b_p"]
    line = inner == "sweep" and (params.metric == "l1" or dims == 1)

    def run(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        args = (left[a_cols[1:-1]].to_numpy(float), left["a_p"].to_numpy(float), right[b_cols[1:-1]].to_numpy(float), right["b_p"].to_numpy(float), params.lam, tau)
        steps: list[tuple] = []
        if line:
            ia, ib, count = kernels.topk_sweep(*args, k, trace=steps)
        elif inner in ("sweep", "chunks"):
            rises: list[tuple[int, float]] = []
            ia, ib, count = kernels.topk(*args, k, params.metric, params.lp, trace=rises)
            steps = [(n, t, np.nan, np.nan) for n, t in rises]
        elif inner == "dnc":
            ia, ib, count = kernels.quadrant_split(*args, params.metric, params.lp, k=k)
        else:
            ia, ib, count = kernels.nlj(*args, params.metric, params.lp)
        out = pd.concat([left[a_cols].iloc[ia].reset_index(drop=True), right[b_cols].iloc[ib].reset_index(drop=True)], axis=1)
        out["examined"], out["raised"], out["place"], out["seconds"], out["cell"] = np.nan, np.nan, np.nan, np.nan, None
        extra = pd.DataFrame(steps or [(count["probed"], tau, np.nan, np.nan)], columns=["examined", "raised", "place", "seconds"]).astype(float)
        extra["cell"] = ":".join(map(str, key))
        return pd.concat([out, extra], ignore_index=True) if len(out) else extra.reindex(columns=out.columns)

    schema = "a_id long, " + "".join(f"a{i} double, " for i in range(dims)) + "a_p double, b_id long, " + "".join(f"b{i} double, " for i in range(dims)) + "b_p double, examined double, raised double, place double, seconds double, cell string"
    return run, schema


def _swept(a: PointSet, b: PointSet, params: ScoreParams, k: int, tau: float, most: int = MOST_ROWS) -> DataFrame:
    da, db = floor_filter(a, b, params, tau)
    grid = Levels(widest_reach(params.lam, tau), 1)
    half = F.greatest(reach(F.col("a_p"), params.lam, tau), F.lit(0.0))
    ax = lambda s: [F.col(f"{s}{i}") for i in range(min(a.dims, 2))]
    pa, pb, keys = bounded(place_a(da, ax("a"), half, grid), place_b(db, ax("b"), grid), ["level", *(f"k{i}" for i in range(min(a.dims, 2)))], most)
    run, schema = _kernel(a.dims, params, tau, k, "sweep")
    return pa.groupBy(*keys).cogroup(pb.groupBy(*keys)).applyInPandas(run, schema)


def sweep_topk(a: PointSet, b: PointSet, params: ScoreParams, k: int, initial_tau: float = FIRST_TAU, fill: str = "exact") -> DataFrame:
    """The sweep with a rising threshold: it starts at ``initial_tau`` in every cell and rises there to
    the k-th best found. ``fill='paper'`` returns fewer than k rows if fewer reach the start,
    ``exact`` lowers it until k rows are found or nothing is left."""
    check_k(k)
    if fill not in ("exact", "paper"):
        raise ValueError("fill must be exact or paper")
    tau = min(initial_tau, params.lam) if fill == "exact" else initial_tau
    while True:
        if tau > params.lam:
            return band_join(a, b, params, tau)
        found = scored(_swept(a, b, params, k, tau).where("a_id IS NOT NULL"), a.dims, params).where(F.col("score") >= tau).select(*RESULT)
        if fill == "paper":
            return best(found, k)
        top = stored(best(found, k), "topk")
        if top.count() >= k:
            return best(top, k)
        tau *= 1e-6
        if tau < 1e-300:
            return nlj_topk(a, b, params, k)


def sweep_trace(a: PointSet, b: PointSet, params: ScoreParams, k: int, initial_tau: float = FIRST_TAU) -> DataFrame:
    """(cell, examined, tau, place, seconds): how the threshold of each cell rose with the pairs it looked
    at, where its line was then, and how long that took."""
    rose = _swept(a, b, params, k, initial_tau).where("raised IS NOT NULL")
    return rose.select("cell", F.col("examined").cast("long").alias("examined"), F.col("raised").alias("tau"), "place", "seconds")


def seed_tau(a: PointSet, b: PointSet, params: ScoreParams, k: int, seed_rows: int = 1000) -> float:
    """A threshold that k real pairs reach: the k-th best among the most confident rows of each side
    (at most ``seed_rows``, a heap in each task). 0 if there are fewer than k pairs."""
    top = lambda s, n: s.bound(n).orderBy(F.col(f"{n}_p").desc(), f"{n}_id").limit(seed_rows)
    found = best(scored(top(a, "a").crossJoin(F.broadcast(top(b, "b"))), a.dims, params).select(*RESULT), k)
    got = found.agg(F.count("*").alias("n"), F.min("score").alias("s")).first()
    return got.s if got.n >= k and got.s > 0 else 0.0


def seeded_topk(a: PointSet, b: PointSet, params: ScoreParams, k: int, seed_rows: int = 1000) -> DataFrame:
    """A threshold join at a seed threshold, then the k best of it. The default at large scale."""
    check_k(k)
    tau = seed_tau(a, b, params, k, seed_rows)
    if tau <= 0:
        return sweep_topk(a, b, params, k)
    return best(band_join(a, b, params, tau * (1 - 1e-12)), k)


@dataclass
class Run:
    """What a scheduled run did: a row a wave; wave -1 is the splitting and ordering before the first."""

    waves: list[dict] = field(default_factory=list)
    block_pairs: int = 0
    point_pairs: int = 0

    @property
    def block_survival(self) -> float:
        return sum(w["pairs"] for w in self.waves) / max(self.block_pairs, 1)

    @property
    def pair_survival(self) -> float:
        return sum(w["point_pairs"] for w in self.waves) / max(self.point_pairs, 1)


def _after(s: Column, row) -> Column:
    """Block pairs that come later in the order (key desc, a_block, b_block)."""
    return (s < row.order_key) | ((s == row.order_key) & ((F.col("a_block") > row.a_block) | ((F.col("a_block") == row.a_block) & (F.col("b_block") > row.b_block))))


def scheduled_topk(a: PointSet, b: PointSet, params: ScoreParams, k: int, block_rows: int = 32768, inner: str = "sweep", initial_tau: float = FIRST_TAU, wave: str = "geometric", first: int = 64, split_scale: str = "std", key: str = "upper", fill: str = "exact", run: Run | None = None, seed: bool = True, split: str = "variance") -> DataFrame:
    """Block scheduling: block pairs are joined in waves, the best bound first, until no bound reaches
    the k-th best score. ``wave``: geometric (each wave twice the one before), select_first (one wave
    of the best ``first`` pairs, then the others in waves of 20,000), full_sort (waves of equal size
    over one sorted schedule). Each wave brings at most 20,000 block pairs to the driver.

    The schedule has two tiers: pairs of coarse blocks first, then the pairs of blocks inside those whose
    bound reaches the threshold; others are never made or stored. ``seed`` starts from a threshold
    that k real pairs reach (as ``seeded_topk``), so that few are left from the start. Points are
    stored in one folder a coarse block, and a wave reads the folders of its blocks only.

    ``split``: variance, or range (of the first axis). Any ``key`` gives the same rows: pairs are only
    dropped by their bound."""
    check_k(k)
    if inner not in ("sweep", "chunks", "dnc", "nlj"):
        raise ValueError("inner must be sweep, chunks, dnc or nlj")
    if wave not in ("geometric", "select_first", "full_sort"):
        raise ValueError("wave must be geometric, select_first or full_sort")
    spark, began = a.df.sparkSession, time.time()
    tau = max(initial_tau, seed_tau(a, b, params, k) * (1 - 1e-12)) if seed else initial_tau
    pa, pb = (blocks.laid_out(s.bound(n), n, a.dims, block_rows, split_scale, split) for s, n in ((a, "a"), (b, "b")))
    plan, sizes = blocks.schedule_tiers(pa, pb, a.dims, params, key, tau)
    plan = stored(plan, "schedule")
    info = run if run is not None else Run()
    info.block_pairs, info.point_pairs = sizes
    info.waves.append({"wave": -1, "pairs": 0, "point_pairs": 0, "tau": tau, "seconds": time.time() - began, "best_bound": None})
    top, last, size, number = None, None, first, 0
    while True:
        left = plan.where(F.col("s_ub") >= tau)
        if last is not None:
            left = left.where(_after(F.col("order_key"), last))
        rows = left.orderBy(F.col("order_key").desc(), "a_block", "b_block").limit(min(size, 20_000)).collect()
        if not rows:
            break
        joined = []
        # Until k pairs are known, the best pair of blocks is joined alone, so that the others meet a threshold.
        for part in (rows,) if top is not None and got.n >= k else (rows[:1], rows[1:]):
            part = [r for r in part if r.s_ub >= tau]
            if not part:
                continue
            found = _join_wave(spark, pa, pb, part, a.dims, params, k, tau, inner)
            top = stored(best(found if top is None else top.unionByName(found), k), "topk")
            got = top.agg(F.count("*").alias("n"), F.min("score").alias("s")).first()
            if got.n >= k:
                tau = max(tau, got.s)
            joined += part
        info.waves.append({"wave": number, "pairs": len(joined), "point_pairs": sum(r.a_n * r.b_n for r in joined), "tau": tau, "seconds": time.time() - began, "best_bound": rows[0].order_key})
        last, number = rows[-1], number + 1
        size = size * 2 if wave == "geometric" else 20_000 if wave == "select_first" else size
    if fill == "exact" and (top is None or top.count() < k) and initial_tau > 1e-300:
        return scheduled_topk(a, b, params, k, block_rows, inner, initial_tau * 1e-100, wave, first, split_scale, key, fill, run, False, split)
    if top is None:
        return spark.createDataFrame([], "a_id long, b_id long, distance double, score double")
    return best(top, k)


def wave_side(points: DataFrame, side: str, pairs: DataFrame, rows: list) -> DataFrame:
    """The points of a wave's blocks, once for each pair they are in. The coarse blocks are a literal list,
    so only their folders are read."""
    coarse = sorted({r[f"{side}_coarse"] for r in rows})
    return points.where(F.col(f"{side}_coarse").isin(coarse)).join(pairs, f"{side}_block").drop("a_block", "b_block", f"{side}_coarse")


def _join_wave(spark, pa: DataFrame, pb: DataFrame, rows: list, dims: int, params: ScoreParams, k: int, tau: float, inner: str) -> DataFrame:
    pairs = F.broadcast(spark.createDataFrame([(n, r.a_block, r.b_block) for n, r in enumerate(rows)], "pair long, a_block long, b_block long"))
    left, right = wave_side(pa, "a", pairs, rows), wave_side(pb, "b", pairs, rows)
    if inner == "nlj":
        # Every pair of the points that can reach tau at all; few pairs of blocks are dealt to all cores.
        least = floors(params, tau)
        parts = max(1, 2 * spark.sparkContext.defaultParallelism // len(rows))
        left = left.where(F.col("a_p") >= least[0]).withColumn("part", F.pmod(F.xxhash64("a_id"), F.lit(parts)))
        right = right.where(F.col("b_p") >= least[1]).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))).withColumn("part", F.col("part").cast("long"))
        met = left.join(right, ["pair", "part"])
    else:
        run, schema = _kernel(dims, params, tau, k, inner)
        met = left.withColumnRenamed("pair", "a_pair").groupBy("a_pair").cogroup(right.withColumnRenamed("pair", "b_pair").groupBy("b_pair")).applyInPandas(run, schema).where("a_id IS NOT NULL")
    return best(scored(met, dims, params).where(F.col("score") >= tau).select(*RESULT), k)


def topk_per_key(pairs: DataFrame, key: str, k: int) -> DataFrame:
    """The k best rows of each ``key``, with their rank."""
    w = Window.partitionBy(key).orderBy(F.col("score").desc(), "a_id", "b_id")
    return pairs.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= check_k(k))


def best_partner(pairs: DataFrame) -> DataFrame:
    """The best partner of each a."""
    return pairs.groupBy("a_id").agg(F.max_by("b_id", F.struct("score", -F.col("b_id"))).alias("b_id"), F.max("score").alias("score"))
