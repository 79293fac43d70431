"""Divide and conquer on boxes, breadth first: each level is one pass over box pairs.

All points get the code of their cell at the deepest level, every axis (confidence included) halved
once a level inside one common root box. The boxes of all levels are summarised in one pass; a pair
of boxes whose bound misses tau is dropped with all its children, pairs that are small enough or at
the deepest level become leaves, and leaf pairs meet their points in an equi-join. Any metric.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import PointSet, ScoreParams, check_k, check_tau
from .score import block_lower_bound, block_upper_bound, box_max_distance, box_min_distance, scored
from .shared import stored
from .threshold import RESULT, floor_filter
from .topk import best, seed_tau, sweep_topk


def root_box(a: DataFrame, b: DataFrame, dims: int) -> list[tuple[float, float]]:
    """Least and greatest value of every axis over both sides; confidence is the last axis."""
    names = [*range(dims), "_p"]
    ends = []
    for s, df in (("a", a), ("b", b)):
        ends.append(df.agg(*(f(f"{s}{n}").alias(f"{i}{n}") for n in names for i, f in (("lo", F.min), ("hi", F.max)))).first())
    out = []
    for n in names:
        lo = [e[f"lo{n}"] for e in ends if e[f"lo{n}"] is not None]
        hi = [e[f"hi{n}"] for e in ends if e[f"hi{n}"] is not None]
        out.append((min(lo, default=0.0), max(hi, default=0.0)))
    return out


def path_codes(df: DataFrame, side: str, dims: int, box: list[tuple[float, float]], depth: int) -> DataFrame:
    """``df`` with one long code ``{side}_code``: the cell number of every axis at the deepest level."""
    code = F.lit(0).cast("long")
    for n, (lo, hi) in zip([*range(dims), "_p"], box):
        at = F.floor((F.col(f"{side}{n}") - F.lit(lo)) / F.lit(max(hi - lo, 1e-300)) * F.lit(float(1 << depth))).cast("long")
        code = F.shiftleft(code, depth).bitwiseOR(F.least(F.greatest(at, F.lit(0)), F.lit((1 << depth) - 1)))
    return df.withColumn(f"{side}_code", code)


def _parent(code: Column, axes: int, depth: int, up: int = 1) -> Column:
    """The code with the last ``up`` bits of every axis dropped (all levels keep the same layout)."""
    out = F.lit(0).cast("long")
    for i in range(axes):
        part = F.shiftrightunsigned(code, depth * (axes - 1 - i)).bitwiseAND(F.lit((1 << depth) - 1).cast("long"))
        out = F.shiftleft(out, depth).bitwiseOR(F.shiftright(part, up))
    return out


def level_cells(df: DataFrame, side: str, dims: int, depth: int) -> list[DataFrame]:
    """Boxes of each level from the root down: code, parent, rows, tight bounds. The points are
    summarised once and stored, coarser levels are made from that small table."""
    axes = dims + 1
    names = [*(f"{i}" for i in range(dims)), "p"]
    source = {**{f"{i}": f"{side}{i}" for i in range(dims)}, "p": f"{side}_p"}
    low = stored(df.groupBy(f"{side}_code").agg(F.count("*").alias("n"), *(f(source[x]).alias(f"{e}{x}") for x in names for e, f in (("lo", F.min), ("hi", F.max)))).withColumnRenamed(f"{side}_code", "code"), "cells")
    levels = [low]
    for k in range(1, depth + 1):
        up = low.withColumn("code", _parent(F.col("code"), axes, depth, k)).groupBy("code").agg(F.sum("n").alias("n"), *(f(f"{e}{x}").alias(f"{e}{x}") for x in names for e, f in (("lo", F.min), ("hi", F.max))))
        levels.append(up)
    return [x.withColumn("parent", _parent(F.col("code"), axes, depth)).select(*(F.col(c).alias(f"{side}_{c}") for c in ("code", "parent", "n", *(f"{e}{x}" for x in names for e in ("lo", "hi"))))) for x in reversed(levels)]


def _bounds(pairs: DataFrame, dims: int, params: ScoreParams) -> DataFrame:
    side = lambda s, e: [F.col(f"{s}_{e}{i}") for i in range(dims)]
    box = (side("a", "lo"), side("a", "hi"), side("b", "lo"), side("b", "hi"))
    out = pairs.withColumn("s_ub", block_upper_bound(F.col("a_hip"), F.col("b_hip"), box_min_distance(*box, params), params.lam))
    return out.withColumn("s_lb", block_lower_bound(F.col("a_lop"), F.col("b_lop"), box_max_distance(*box, params), params.lam))


def _raise(pairs: DataFrame, k: int, tau: float) -> float:
    """The greatest lower bound that at least k point pairs are sure to reach."""
    from pyspark.sql.window import Window

    best_first = pairs.groupBy("s_lb").agg(F.sum(F.col("a_n") * F.col("b_n")).alias("n")).orderBy(F.col("s_lb").desc()).limit(k)
    run = F.sum("n").over(Window.orderBy(F.col("s_lb").desc()))
    row = best_first.withColumn("c", run).where(F.col("c") >= k).agg(F.max("s_lb").alias("s")).first()
    return max(tau, row.s or 0.0)


def _walk(a: DataFrame, b: DataFrame, dims: int, params: ScoreParams, tau: float, leaf_rows: int, depth: int, k: int | None, log: list | None):
    box = root_box(a, b, dims)
    ca, cb = path_codes(a, "a", dims, box, depth), path_codes(b, "b", dims, box, depth)
    la, lb = level_cells(ca, "a", dims, depth), level_cells(cb, "b", dims, depth)
    pairs = la[0].crossJoin(lb[0])
    leaves = None
    for level in range(depth + 1):
        if level:
            up = pairs.select(F.col("a_code").alias("a_parent"), F.col("b_code").alias("b_parent"))
            pairs = up.join(la[level], "a_parent").join(lb[level], "b_parent")
        pairs = stored(_bounds(pairs, dims, params).where(F.col("s_ub") >= tau), "frontier")
        if k:
            raised = _raise(pairs, k, tau)
            if raised > tau:
                tau = raised
                pairs = pairs.where(F.col("s_ub") >= tau)
        done = (F.col("a_n") * F.col("b_n") <= leaf_rows * leaf_rows) if level < depth else F.lit(True)
        ripe = pairs.where(done).select(F.lit(level).alias("level"), "a_code", "b_code", "s_ub")
        leaves = ripe if leaves is None else leaves.unionByName(ripe)
        if log is not None:
            log.append({"level": level, "frontier": pairs.count(), "leaves": pairs.where(done).count(), "tau": tau})
        pairs = pairs.where(~done)
        if pairs.isEmpty():
            break
    return ca, cb, stored(leaves, "leaves").where(F.col("s_ub") >= tau), tau


def _leaf_join(ca: DataFrame, cb: DataFrame, leaves: DataFrame, dims: int, params: ScoreParams, tau: float, depth: int) -> DataFrame:
    levels = [r.level for r in leaves.select("level").distinct().collect()]
    parts = []
    for level in levels:
        own_a, own_b = (_parent(F.col(f"{s}_code"), dims + 1, depth, depth - level) for s in "ab")
        here = leaves.where(F.col("level") == level).select("a_code", "b_code")
        met = ca.withColumn("a_code", own_a).join(here, "a_code").join(cb.withColumn("b_code", own_b), "b_code")
        parts.append(scored(met, dims, params).where(F.col("score") >= F.lit(tau)).select(*RESULT))
    if not parts:
        return ca.sparkSession.createDataFrame([], "a_id long, b_id long, distance double, score double")
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def dnc_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float, leaf_rows: int = 64, depth: int = 5, log: list | None = None) -> DataFrame:
    """Threshold join. ``depth`` levels at most (axes times depth must stay below 63)."""
    check_tau(tau)
    if (a.dims + 1) * depth > 62:
        raise ValueError("too deep for this many dimensions")
    da, db = floor_filter(a, b, params, tau)
    ca, cb, leaves, _ = _walk(da, db, a.dims, params, tau, leaf_rows, depth, None, log)
    return _leaf_join(ca, cb, leaves, a.dims, params, tau, depth)


def dnc_topk(a: PointSet, b: PointSet, params: ScoreParams, k: int, leaf_rows: int = 64, depth: int = 5, log: list | None = None) -> DataFrame:
    """Top-k: tau starts at a seed (or the usual start) and rises to what k pairs are sure to reach."""
    check_k(k)
    tau = seed_tau(a, b, params, k, 64) or 1e-6
    da, db = floor_filter(a, b, params, tau)
    ca, cb, leaves, tau = _walk(da, db, a.dims, params, tau, leaf_rows, depth, k, log)
    top = stored(best(_leaf_join(ca, cb, leaves, a.dims, params, tau * (1 - 1e-12), depth), k), "topk")
    return best(top, k) if top.count() >= k else sweep_topk(a, b, params, k)
