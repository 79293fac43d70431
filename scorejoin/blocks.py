"""Blocks of points: splitting, summaries, and the schedule of block pairs by their bounds."""

from __future__ import annotations

import itertools
import math
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .model import ScoreParams
from .score import block_lower_bound, block_upper_bound, box_max_distance, box_min_distance, scored
from .shared import stored


@dataclass(frozen=True)
class SplitTree:
    """Cuts of a binary tree: axis (-1 at a leaf), cut, children, leaf number."""

    axis: np.ndarray
    cut: np.ndarray
    low: np.ndarray
    high: np.ndarray
    leaf: np.ndarray

    @property
    def leaves(self) -> int:
        return int((self.axis < 0).sum())

    def find(self, z: np.ndarray) -> np.ndarray:
        at = np.zeros(len(z), np.int64)
        while True:
            inner = np.flatnonzero(self.axis[at] >= 0)
            if not len(inner):
                return self.leaf[at]
            n = at[inner]
            at[inner] = np.where(z[inner, self.axis[n]] < self.cut[n], self.low[n], self.high[n])


def build_tree(z: np.ndarray, rows_per_leaf: float, scale: str = "raw") -> SplitTree:
    """Halves the sample at the median of the axis of the largest variance until leaves are small.
    ``std`` divides the axes by their overall deviation first, ``raw`` takes them as they are."""
    unit = np.ones(z.shape[1])
    if scale == "std" and len(z):
        unit = np.where(z.std(0) > 0, z.std(0), 1.0)
    nodes: list[list[float]] = []
    leaves = 0
    todo = [(np.arange(len(z)), -1, 0)]
    while todo:
        at, parent, side = todo.pop()
        me = len(nodes)
        if parent >= 0:
            nodes[parent][2 + side] = me
        spread = (z[at] / unit).var(0) if len(at) > 1 else np.zeros(z.shape[1])
        axis = int(spread.argmax())
        cut = float(np.median(z[at, axis])) if len(at) else 0.0
        below = z[at, axis] < cut if len(at) else np.zeros(0, bool)
        if len(at) <= max(1.0, rows_per_leaf) or spread[axis] <= 0 or not below.any():
            nodes.append([-1, 0.0, 0, 0, leaves])
            leaves += 1
            continue
        nodes.append([axis, cut, 0, 0, -1])
        todo += [(at[~below], me, 1), (at[below], me, 0)]
    t = np.array(nodes)
    return SplitTree(t[:, 0].astype(int), t[:, 1], t[:, 2].astype(int), t[:, 3].astype(int), t[:, 4].astype(int))


def _columns(side: str, dims: int) -> list[str]:
    return [*(f"{side}{i}" for i in range(dims)), f"{side}_p"]


def variance_split(points: DataFrame, side: str, dims: int, block_rows: int, split_scale: str = "std", sample_rows: int = 50_000, seed: int = 1) -> DataFrame:
    """``points`` with ``{side}_block``: a tree is built on the driver from at most ``sample_rows``
    rows (those of least hash, so blocks repeat between runs) and sent to the tasks. The sample
    shapes the blocks only; bounds are made from all rows."""
    if block_rows < 1:
        raise ValueError("block_rows must be at least 1")
    cols = _columns(side, dims)
    total = points.count()
    sample = points.orderBy(F.xxhash64(f"{side}_id", F.lit(seed))).limit(sample_rows).select(cols).toPandas().to_numpy(float)
    tree = build_tree(sample, block_rows * len(sample) / max(total, 1), split_scale)
    sent = points.sparkSession.sparkContext.broadcast(tree)

    def run(batches):
        for pdf in batches:
            yield pdf.assign(**{f"{side}_block": sent.value.find(pdf[cols].to_numpy(float))})

    schema = ", ".join(f"{n} {t}" for n, t in points.dtypes) + f", {side}_block long"
    return points.mapInPandas(run, schema)


def grid_split(points: DataFrame, side: str, dims: int, widths: Sequence[float]) -> DataFrame:
    """Equal cells; ``{side}_block`` numbers them by their cell coordinates."""
    code = F.lit(0).cast("long")
    for i, w in enumerate(widths[:dims]):
        code = code * 1_000_003 + F.floor(F.col(f"{side}{i}") / F.lit(float(w))).cast("long")
    return points.withColumn(f"{side}_block", code)


def range_split(points: DataFrame, side: str, blocks: int) -> DataFrame:
    """Ranges of the first axis of about equal counts."""
    cuts = np.array(sorted(set(points.approxQuantile(f"{side}0", [i / blocks for i in range(1, blocks)], 0.1 / blocks))) if blocks > 1 else [], dtype=float)

    def run(batches):
        for pdf in batches:
            yield pdf.assign(**{f"{side}_block": np.searchsorted(cuts, pdf[f"{side}0"].to_numpy(float), "right").astype(np.int64)})

    return points.mapInPandas(run, ", ".join(f"{n} {t}" for n, t in points.dtypes) + f", {side}_block long")


def laid_out(points: DataFrame, side: str, dims: int, block_rows: int, split_scale: str = "std", split: str = "variance") -> DataFrame:
    """``points`` stored with ``{side}_block`` and ``{side}_coarse``, one folder a coarse block. Blocks next
    to each other in the tree have neighbouring numbers, and about as many of them make a coarse
    block as there are coarse blocks, at most 256."""
    if split == "variance":
        cut = variance_split(points, side, dims, block_rows, split_scale)
    elif split == "range":
        cut = range_split(points, side, max(1, -(-points.count() // block_rows)))
    else:
        raise ValueError("split must be variance or range")
    cut = stored(cut, f"cut_{side}")
    most = (cut.agg(F.max(f"{side}_block")).first()[0] or 0) + 1
    fan = max(1, math.isqrt(most), -(-most // 256))
    coarse = cut.withColumn(f"{side}_coarse", F.floor(F.col(f"{side}_block") / fan).cast("int"))
    return stored(coarse.repartitionByRange(f"{side}_coarse", f"{side}_block", f"{side}_id").sortWithinPartitions(f"{side}_coarse", f"{side}_block"), f"blocks_{side}", by=f"{side}_coarse")


def summarize(points: DataFrame, side: str, dims: int, *also: str) -> DataFrame:
    """One row a block: rows, bounds of the axes and of the confidence; combined before the shuffle."""
    box = [f(f"{side}{i}").alias(f"{side}_{n}{i}") for i in range(dims) for n, f in (("lo", F.min), ("hi", F.max))]
    return points.groupBy(f"{side}_block", *also).agg(F.count("*").alias(f"{side}_n"), *box, F.min(f"{side}_p").alias(f"{side}_p_lo"), F.max(f"{side}_p").alias(f"{side}_p_hi"))


def _with_bounds(pairs: DataFrame, dims: int, params: ScoreParams) -> DataFrame:
    side = lambda s, n: [F.col(f"{s}_{n}{i}") for i in range(dims)]
    box = (side("a", "lo"), side("a", "hi"), side("b", "lo"), side("b", "hi"))
    out = pairs.withColumn("d_lb", box_min_distance(*box, params)).withColumn("d_ub", box_max_distance(*box, params))
    out = out.withColumn("s_ub", block_upper_bound(F.col("a_p_hi"), F.col("b_p_hi"), F.col("d_lb"), params.lam))
    return out.withColumn("s_lb", block_lower_bound(F.col("a_p_lo"), F.col("b_p_lo"), F.col("d_ub"), params.lam))


def bounded_pairs(sa: DataFrame, sb: DataFrame, dims: int, params: ScoreParams) -> DataFrame:
    """All pairs of blocks with d_lb, s_ub and s_lb. Blocks are few by choice of their size, points
    never meet here."""
    return _with_bounds(sa.crossJoin(sb), dims, params).select("a_block", "b_block", "a_n", "b_n", "d_lb", "s_ub", "s_lb")


def coarser(summary: DataFrame, side: str, dims: int) -> DataFrame:
    """Summaries of blocks put together to those of coarse blocks."""
    box = [f(f"{side}_{n}{i}").alias(f"{side}_{n}{i}") for i in range(dims) for n, f in (("lo", F.min), ("hi", F.max))]
    return summary.groupBy(f"{side}_coarse").agg(F.sum(f"{side}_n").alias(f"{side}_n"), *box, F.min(f"{side}_p_lo").alias(f"{side}_p_lo"), F.max(f"{side}_p_hi").alias(f"{side}_p_hi"))


def schedule_tiers(a: DataFrame, b: DataFrame, dims: int, params: ScoreParams, key: str, tau: float) -> tuple[DataFrame, tuple[int, int]]:
    """The schedule of laid out points whose bound reaches ``tau``, and how many pairs of blocks and of
    points there are in all. At most 256 by 256 pairs of coarse blocks are looked at; the blocks of
    those that reach tau meet by an equi-join, and only pairs that reach it themselves remain."""
    sa, sb = (stored(summarize(s, n, dims, f"{n}_coarse"), f"summary_{n}") for s, n in ((a, "a"), (b, "b")))
    count = [s.agg(F.count("*").alias("blocks"), F.coalesce(F.sum(f"{n}_n"), F.lit(0)).alias("points")).first() for s, n in ((sa, "a"), (sb, "b"))]
    wide = _with_bounds(coarser(sa, "a", dims).crossJoin(F.broadcast(coarser(sb, "b", dims))), dims, params).where(F.col("s_ub") >= tau).select("a_coarse", "b_coarse")
    met = sa.join(F.broadcast(wide), "a_coarse").join(sb, "b_coarse")
    pairs = _with_bounds(met, dims, params).where(F.col("s_ub") >= tau).select("a_block", "b_block", "a_coarse", "b_coarse", "a_n", "b_n", "d_lb", "s_ub", "s_lb")
    return ordered(a, b, pairs, dims, params, key), (count[0].blocks * count[1].blocks, count[0].points * count[1].points)


#: Points a side of one tile of ``best_shares``.
TILE_ROWS = 8_000


def undominated(points: DataFrame, side: str, dims: int, params: ScoreParams) -> DataFrame:
    """``points`` of blocks without those that never make the best pair of their block: such a point has
    another one of its block so near and so sure that every partner scores at least as well with it (by the
    triangle inequality, for any metric). Batches in which blocks have many rows are thinned where they are read,
    then all rows in the order of their blocks."""
    cols, key = _columns(side, dims), f"{side}_block"

    def thin(pdf):
        x, p = pdf[cols[:-1]].to_numpy(float), pdf[cols[-1]].to_numpy(float)
        kept = [at[kernels.undominated(x[at], p[at], params.lam, params.metric, params.lp)] for at in pdf.groupby(key).indices.values()]
        return pdf.iloc[np.sort(np.concatenate(kept))] if kept else pdf

    def batches(parts):
        for pdf in parts:
            yield thin(pdf) if len(pdf) > 32 * pdf[key].nunique() else pdf

    def in_order(parts):
        held = None
        for pdf in parts:
            if len(pdf):
                pdf = thin(pdf if held is None else pd.concat([held, pdf]))
                last = pdf[key] == pdf[key].iloc[-1]
                held = pdf[last]
                yield pdf[~last]
        if held is not None:
            yield held

    return points.mapInPandas(batches, points.schema).repartition(key).sortWithinPartitions(key).mapInPandas(in_order, points.schema)


def _faced(points: DataFrame, side: str, dims: int, lam: float) -> DataFrame:
    """The points of each block that can make its best pair with a block lying apart from it along all axes but at
    most one (``kernels.facing``), with ``code``: where b's block lies seen from a's, a digit of 0 (below), 1 or 2
    (above) an axis. A block is in memory as a whole."""
    cols, key = _columns(side, dims), f"{side}_block"
    codes = {sum((c + 1) * 3**i for i, c in enumerate(to)): to for to in itertools.product((-1, 0, 1), repeat=dims) if to.count(0) <= 1}

    def of_block(pdf):
        x, p = pdf[cols[:-1]].to_numpy(float), pdf[cols[-1]].to_numpy(float)
        for code, to in codes.items():
            yield pdf.iloc[kernels.facing(x, p, lam, to if side == "a" else tuple(-c for c in to))].assign(code=code)

    def run(parts):
        held = []
        for pdf in parts:
            blocks = np.split(np.arange(len(pdf)), np.flatnonzero(np.diff(pdf[key].to_numpy())) + 1) if len(pdf) else []
            out = []
            for at in blocks:
                part = pdf.iloc[at]
                if held and held[0][key].iloc[0] != part[key].iloc[0]:
                    out += of_block(pd.concat(held))
                    held = []
                held.append(part)
            if out:
                yield pd.concat(out)
        if held:
            yield pd.concat(of_block(pd.concat(held)))

    schema = ", ".join(f"{n} {t}" for n, t in points.dtypes) + ", code int"
    return points.repartition(key).sortWithinPartitions(key).mapInPandas(run, schema)


def _pairs_of_l1(a: DataFrame, b: DataFrame, pairs: DataFrame, dims: int, params: ScoreParams) -> DataFrame:
    """For each block pair some pairs of points, the best among them. Blocks apart along all axes but one meet with
    the few points of ``_faced``; those that overlap more give their best pair (``kernels.best_pair``)."""
    keys, cols = ["a_block", "b_block"], {s: [f"{s}_block", *_columns(s, dims)] for s in "ab"}
    a, b = (stored(d.select(cols[s]).distinct(), "points") for d, s in ((a, "a"), (b, "b")))
    where = lambda i: F.when(F.col(f"b_lo{i}") >= F.col(f"a_hi{i}"), 2).when(F.col(f"a_lo{i}") >= F.col(f"b_hi{i}"), 0).otherwise(1)
    boxes = pairs.select(keys).join(summarize(a, "a", dims), "a_block").join(summarize(b, "b", dims), "b_block")
    code = sum((where(i) * 3**i for i in range(1, dims)), where(0)).cast("int")
    over = sum((F.when(where(i) == 1, 1).otherwise(0) for i in range(1, dims)), F.when(where(0) == 1, 1).otherwise(0))
    coded = stored(boxes.select(*keys, code.alias("code"), over.alias("over")), "coded")
    faced = coded.where("over <= 1").join(_faced(a, "a", dims, params.lam), ["a_block", "code"]).join(_faced(b, "b", dims, params.lam), ["b_block", "code"])
    order = [*keys, *cols["a"][1:], *cols["b"][1:]]
    near = coded.where("over > 1").select(keys)

    def run(pa: pd.DataFrame, pb: pd.DataFrame) -> pd.DataFrame:
        if not len(pa) or not len(pb):
            return pd.DataFrame(columns=order)
        za, zb = (d[cols[s][1:]].to_numpy(float) for d, s in ((pa, "a"), (pb, "b")))
        i, j = kernels.best_pair(za[:, :-1], za[:, -1], zb[:, :-1], zb[:, -1], params)
        return pd.DataFrame([(pa["a_block"].iloc[0], pb["b_block"].iloc[0], *za[i], *zb[j])], columns=order)

    met = a.join(near, "a_block").groupBy(*keys).cogroup(b.join(near, "b_block").groupBy(*keys))
    types = dict(a.dtypes) | dict(b.dtypes)
    return faced.select(order).unionByName(met.applyInPandas(run, ", ".join(f"{c} {types[c]}" for c in order)))


def true_best(a: DataFrame, b: DataFrame, pairs: DataFrame, dims: int, params: ScoreParams) -> DataFrame:
    """The best score of each block pair of ``pairs`` (a_block, b_block). For L1, of the few pairs of points that can
    be the best; else by scoring all its points but those that another point of their block is never worse than."""
    if dims == 1 or params.metric == "l1":
        met = _pairs_of_l1(a, b, pairs, dims, params)
    else:
        a, b = undominated(a, "a", dims, params), undominated(b, "b", dims, params)
        met = a.join(pairs.select("a_block", "b_block"), "a_block").join(b, "b_block")
    return scored(met, dims, params).groupBy("a_block", "b_block").agg(F.max("score").alias("s_max"))


def best_shares(a: DataFrame, b: DataFrame, dims: int, params: ScoreParams) -> DataFrame:
    """(m): the best score of every pair of blocks as a share of its bound, for all pairs whose bound is above
    0. Blocks next to each other are put into tiles, at most 64 a side or few more, and each pair of tiles is
    scored as arrays: neither pairs of points nor pairs of blocks are shuffled."""
    sides = []
    for s, points in (("a", a), ("b", b)):
        box = stored(summarize(points, s, dims), f"box_{s}")
        size = box.agg(F.count("*").alias("blocks"), F.sum(f"{s}_n").alias("rows"), F.min(f"{s}_block").alias("lo"), F.max(f"{s}_block").alias("hi")).first()
        wide = 0 if not size.blocks else size.hi - size.lo + 1
        per = max(1, TILE_ROWS * wide // max(size.rows or 1, 1), -(-wide // 64))
        tile = F.floor((F.col(f"{s}_block") - F.lit(size.lo or 0)) / per).cast("int")
        sides.append((undominated(points, s, dims, params).join(box, f"{s}_block").withColumn(f"{s}_tile", tile), max(1, -(-wide // per))))
    (left, of_a), (right, of_b) = sides
    left = left.withColumn("b_tile", F.explode(F.sequence(F.lit(0), F.lit(of_b - 1))))
    right = right.withColumn("a_tile", F.explode(F.sequence(F.lit(0), F.lit(of_a - 1))))
    xs = [[f"{s}{i}" for i in range(dims)] for s in "ab"]

    def run(pa: pd.DataFrame, pb: pd.DataFrame) -> pd.DataFrame:
        if not len(pa) or not len(pb):
            return pd.DataFrame({"m": np.zeros(0)})
        pa, pb = pa.sort_values("a_block"), pb.sort_values("b_block")
        at, bt = (np.flatnonzero(np.diff(p[f"{s}_block"].to_numpy(), prepend=np.int64(-(1 << 62)))) for s, p in (("a", pa), ("b", pb)))
        lo, hi = (np.stack([pa[f"a_{e}{i}"].to_numpy(float)[at] for i in range(dims)], 1)[:, None] for e in ("lo", "hi"))
        blo, bhi = (np.stack([pb[f"b_{e}{i}"].to_numpy(float)[bt] for i in range(dims)], 1)[None] for e in ("lo", "hi"))
        gap = np.maximum(0, np.maximum(lo - bhi, blo - hi))
        bound = np.log(pa["a_p_hi"].to_numpy(float)[at])[:, None] + np.log(pb["b_p_hi"].to_numpy(float)[bt])[None] + math.log(params.lam) - params.lam * kernels.pair_distance(gap, np.zeros_like(gap), params.metric, params.lp)
        rows, ends, out = max(1, (1 << 20) // len(pb)), [*at, len(pa)], []
        first = 0
        while first < len(at):
            last = max(first + 1, int(np.searchsorted(ends, ends[first] + rows, "right")) - 1)
            part = pa.iloc[ends[first] : ends[last]]
            best = np.full((last - first, len(bt)), -np.inf)
            for i in range(0, len(part), rows):  # one block may have more rows than a step
                few = part.iloc[i : i + rows]
                s = np.maximum.reduceat(kernels.log_scores(few[xs[0]].to_numpy(float), few["a_p"].to_numpy(float), pb[xs[1]].to_numpy(float), pb["b_p"].to_numpy(float), params), bt, axis=1)
                begins = np.unique(np.maximum(at[first:last] - ends[first] - i, 0))
                begins = begins[begins < len(few)]
                to = np.searchsorted(at[first:last], ends[first] + i + begins, "right") - 1
                best[to] = np.maximum(best[to], np.maximum.reduceat(s, begins, axis=0))
            out.append((best - bound[first:last])[np.exp(bound[first:last]) > 0])
            first = last
        return pd.DataFrame({"m": np.exp(np.concatenate(out))})

    return left.groupBy("a_tile", "b_tile").cogroup(right.groupBy("a_tile", "b_tile")).applyInPandas(run, "m double")


def schedule(a: DataFrame, b: DataFrame, dims: int, params: ScoreParams, key: str = "upper", sample_rows: int = 8) -> DataFrame:
    """All pairs of blocks with their ``order_key`` (see ``ordered``)."""
    return ordered(a, b, bounded_pairs(summarize(a, "a", dims), summarize(b, "b", dims), dims, params), dims, params, key, sample_rows)


def ordered(a: DataFrame, b: DataFrame, pairs: DataFrame, dims: int, params: ScoreParams, key: str = "upper", sample_rows: int = 8) -> DataFrame:
    """Block pairs with ``order_key``: upper (the bound), sample (best of a few rows of each block),
    evd (expected best by an extreme-value fit to the samples), true (the exact best)."""
    if key == "upper":
        return pairs.withColumn("order_key", F.col("s_ub"))
    if key == "true":
        best = true_best(a, b, pairs, dims, params)
    elif key in ("sample", "evd"):
        from pyspark.sql.window import Window

        def few(df: DataFrame, s: str) -> DataFrame:
            w = Window.partitionBy(f"{s}_block").orderBy(F.xxhash64(f"{s}_id"))
            return df.withColumn("_n", F.row_number().over(w)).where(F.col("_n") <= sample_rows).drop("_n")

        best = true_best(few(a, "a"), few(b, "b"), pairs, dims, params)
    else:
        raise ValueError("key must be upper, sample, evd or true")
    out = pairs.join(best, ["a_block", "b_block"], "left").withColumn("order_key", F.coalesce("s_max", F.lit(0.0)))
    if key == "evd":
        from . import evd

        out = stored(out, "sampled")
        shares = out.where("s_max > 0").select((F.col("s_max") / F.col("s_ub")).alias("m"))
        growth = 0.0 if shares.isEmpty() else evd.mean(*evd.fit(shares))
        out = out.withColumn("order_key", F.least(F.col("s_ub"), F.greatest(F.col("order_key"), F.col("s_ub") * F.lit(growth))))
    return out.drop("s_max")

