"""Threshold joins: every pair of two point sets that scores at least tau.

All methods return a_id, b_id, distance, score; the last step of each is the same exact comparison.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from typing import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import kernels
from .cells import Levels, meet, place_a, place_b
from .model import PointSet, ScoreParams, check_tau
from .score import can_match, distance, face_g, face_h, quadrant_of, reach, scored, segment_keys, widest_reach
from .shared import stored

RESULT = ("a_id", "b_id", "distance", "score")


def side_maxima(a: PointSet, b: PointSet) -> tuple[float, float]:
    """The greatest confidence of each side (two scalars; 0 for an empty side)."""
    top = lambda s: s.bound("z").agg(F.max("z_p").alias("m")).first().m or 0.0
    return top(a), top(b)


def floors(params: ScoreParams, tau: float, maxima: tuple[float, float] = (1.0, 1.0)) -> tuple[float, float]:
    """The least confidences of either side that can still reach tau with the other side's best."""
    a_max, b_max = maxima
    slack = 1 - 1e-12
    return tau / (params.lam * b_max) * slack if b_max else 2.0, tau / (params.lam * a_max) * slack if a_max else 2.0


def floor_filter(a: PointSet, b: PointSet, params: ScoreParams, tau: float, maxima=(1.0, 1.0)) -> tuple[DataFrame, DataFrame]:
    """Both sides bound to a_.. and b_.. columns, without hopeless points. The floor is a literal, so
    it is pushed into the scan where p (or the column it rises with) is stored."""
    fa, fb = floors(params, tau, maxima)
    return a.bound("a", fa), b.bound("b", fb)


def skipped(a: PointSet, params: ScoreParams, tau: float, other_max: float = 1.0) -> DataFrame:
    """One row: how many points can match and how many are skipped."""
    ok = can_match(F.col("a_p"), params.lam, tau, other_max)
    return a.bound("a").agg(F.count_if(ok).alias("kept"), F.count_if(~ok).alias("skipped"))


def _empty(params: ScoreParams, tau: float, maxima) -> bool:
    return tau > params.lam * maxima[0] * maxima[1] * (1 + 1e-12)


def _reaching(pairs: DataFrame, dims: int, params: ScoreParams, tau: float) -> DataFrame:
    return scored(pairs, dims, params).where(F.col("score") >= F.lit(tau))


def _finish(pairs: DataFrame, dims: int, params: ScoreParams, tau: float, self_join: bool = False) -> DataFrame:
    out = _reaching(pairs, dims, params, tau)
    if self_join:
        out = out.where("a_id < b_id")
    return out.select(*RESULT)


def _axes(side: str, dims: int, params: ScoreParams) -> list[Column]:
    """Where a pair is looked for: (x + y, x - y) for L1 in two dimensions, else the axes."""
    c = [F.col(f"{side}{i}") for i in range(dims)]
    return [c[0] + c[1], c[0] - c[1]] if dims == 2 and params.metric == "l1" else c


def placed(a: PointSet, b: PointSet, params: ScoreParams, tau: float, levels: int = 3, maxima=(1.0, 1.0)) -> tuple[DataFrame, DataFrame]:
    """Both sides in multi-level cells."""
    da, db = floor_filter(a, b, params, tau, maxima)
    grid = Levels(widest_reach(params.lam, tau, *maxima), levels)
    half = F.greatest(reach(F.col("a_p"), params.lam, tau, maxima[1]), F.lit(0.0))
    return place_a(da, _axes("a", a.dims, params), half, grid), place_b(db, _axes("b", b.dims, params), grid)


def band_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float, levels: int = 3, maxima=(1.0, 1.0), self_join: bool = False) -> DataFrame:
    """Any dimension and metric, without Python: one equi-join on cells and an exact filter."""
    check_tau(tau)
    if _empty(params, tau, maxima):
        return _nothing(a)
    pa, pb = placed(a, b, params, tau, levels, maxima)
    return _finish(meet(pa, pb, a.dims), a.dims, params, tau, self_join)


def band_pairs(a: PointSet, b: PointSet, params: ScoreParams, tau: float, levels: int = 3) -> DataFrame:
    """The pairs of ``band_join`` with the coordinates, confidences and carried columns of both points, for
    aggregates that need them: nothing is joined to the pairs afterwards, so no pair is shuffled."""
    check_tau(tau)
    pa, pb = placed(a, b, params, tau, levels)
    return _reaching(meet(pa, pb, a.dims), a.dims, params, tau)


def band_join_1d(a: PointSet, b: PointSet, params: ScoreParams, tau: float, levels: int = 3, **kw) -> DataFrame:
    if a.dims != 1:
        raise ValueError("one coordinate is asked for")
    return band_join(a, b, params, tau, levels, **kw)


def _nothing(a: PointSet) -> DataFrame:
    """An empty result, without a job."""
    return a.df.sparkSession.createDataFrame([], "a_id long, b_id long, distance double, score double")


def spread(df: DataFrame) -> DataFrame:
    """Rows dealt to all cores: a small file is one task otherwise, with all pairs of its rows."""
    return df.repartition(df.sparkSession.sparkContext.defaultParallelism)


def nlj_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float, self_join: bool = False) -> DataFrame:
    """The baseline: every pair is scored."""
    check_tau(tau)
    return _finish(spread(a.bound("a")).crossJoin(b.bound("b")), a.dims, params, tau, self_join)


def merged_nlj_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float) -> DataFrame:
    """The baseline in which points of one place and confidence are scored once, for all of them. The rows of
    the result are those of ``nlj_join``."""
    check_tau(tau)
    met = spread(a.merged().bound("a")).crossJoin(b.merged().bound("b"))
    out = stored(_reaching(met, a.dims, params, tau).drop("a_id", "b_id"), "classes")
    for side, points in (("a", a), ("b", b)):
        keys = [f"{side}{i}" for i in range(a.dims)] + [f"{side}_p"]
        out = out.join(points.bound(side), keys)
    return out.select(*RESULT)


def dealt(pa: DataFrame, pb: DataFrame, axes: int) -> tuple[DataFrame, DataFrame]:
    """Both placed sides by cells in a given number of parts."""
    spark = pa.sparkSession
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)
    return tuple(s.repartition(parts, "level", *(f"k{i}" for i in range(axes))) for s in (pa, pb))


def cell_nlj_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float) -> DataFrame:
    """The baseline on large tables: nested loops over the points of a cell. Points above the floors are put into
    cells as wide as the widest base, and every pair of a cell is scored; pairs of no common cell are out of
    reach. Cells are dealt by number: few rows make many pairs, so they must not be put together by their bytes."""
    check_tau(tau)
    if _empty(params, tau, (1.0, 1.0)):
        return _nothing(a)
    return _finish(meet(*dealt(*placed(a, b, params, tau, 1), a.dims), a.dims), a.dims, params, tau)


def floored_nlj_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float, maxima=(1.0, 1.0)) -> DataFrame:
    """Every pair of the points above the floors; for a side that is small after the floor."""
    da, db = floor_filter(a, b, params, tau, maxima)
    return _finish(spread(da).crossJoin(db), a.dims, params, tau)


def sweep_events(a: PointSet, b: PointSet, params: ScoreParams, tau: float) -> DataFrame:
    """The ordered stream a sweep reads: x, kind (0 start, 1 middle, 2 point, 3 end), id. Range
    partitioned by x and sorted in each partition; hopeless points of the first set are left out."""
    da = a.bound("a").where(can_match(F.col("a_p"), params.lam, tau))
    lo, hi = segment_keys(F.col("a0"), F.col("a_p"), params.lam, tau)
    each = F.array(*(F.struct(x.alias("x"), F.lit(k).alias("kind")) for x, k in ((F.least(lo, F.col("a0")), 0), (F.col("a0"), 1), (F.greatest(hi, F.col("a0")), 3))))
    ours = da.select("a_id", F.explode(each).alias("e")).select("e.x", "e.kind", F.col("a_id").alias("id"))
    theirs = b.bound("b").select(F.col("b0").alias("x"), F.lit(2).alias("kind"), F.col("b_id").alias("id"))
    return ours.unionByName(theirs).repartitionByRange("x").sortWithinPartitions("x", "kind", "id")


def run_kernel(name: str, table: dict[str, Callable], dims: int, params: ScoreParams, tau: float, counters_only: bool = False):
    """A cogrouped function: both sides of a cell as frames, candidate rows and counters as a frame.
    ``counters_only``: no rows are made of the candidates, and kernels that need not hold them don't."""
    kernel = kernels.COUNTING.get(name, table[name]) if counters_only else table[name]
    a_cols, b_cols = ["a_id", *(f"a{i}" for i in range(dims)), "a_p"], ["b_id", *(f"b{i}" for i in range(dims)), "b_p"]

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        xa, xb = left[a_cols[1:-1]].to_numpy(float), right[b_cols[1:-1]].to_numpy(float)
        ia, ib, count = kernel(xa, left["a_p"].to_numpy(float), xb, right["b_p"].to_numpy(float), params.lam, tau, params.metric, params.lp)
        if counters_only:
            ia = ib = ia[:0]
        out = pd.concat([left[a_cols].iloc[ia].reset_index(drop=True), right[b_cols].iloc[ib].reset_index(drop=True)], axis=1)
        out["counter"], out["amount"] = None, np.nan
        extra = pd.DataFrame([{"counter": k, "amount": float(v)} for k, v in count.items()], columns=["counter", "amount"])
        return pd.concat([out, extra], ignore_index=True) if len(extra) else out

    schema = "a_id long, " + "".join(f"a{i} double, " for i in range(dims)) + "a_p double, b_id long, " + "".join(f"b{i} double, " for i in range(dims)) + "b_p double, counter string, amount double"
    return run, schema


#: Pairs that one call of a kernel may give at most, and rows of one frame of them.
MOST_PAIRS, FRAME_ROWS = 1 << 20, 1 << 17


def in_parts(xa: np.ndarray, pa: np.ndarray, xb: np.ndarray, params: ScoreParams, tau: float, most: Callable[[], int] = lambda: MOST_PAIRS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows of a, rows of b) so that each pair within reach along the first axis is in one of them, and one has at
    most ``most()`` such pairs (asked for each), or those of one b. In any metric no other pair reaches tau."""
    r = (np.log(pa) + math.log(params.lam) - math.log(tau)) / params.lam
    slack = kernels.SLACK * (1 + np.abs(xa[:, 0]))
    keep = np.flatnonzero(r >= -slack)
    lo, hi = (xa[:, 0] - r - slack)[keep], (xa[:, 0] + r + slack)[keep]
    line = np.argsort(xb[:, 0], kind="stable")
    x = xb[line, 0]
    ends = np.cumsum(np.searchsorted(np.sort(lo), x, "right") - np.searchsorted(np.sort(hi), x, "left"))
    first = 0
    while first < len(x):
        done = int(ends[first - 1]) if first else 0
        last = max(first + 1, int(np.searchsorted(ends, done + most(), "right")))
        if ends[last - 1] > done:
            yield keep[(lo <= x[last - 1]) & (hi >= x[first])], line[first:last]
        first = last


def run_parts(name: str, table: dict[str, Callable], dims: int, params: ScoreParams, tau: float):
    """A grouped function: the rows of both sides of a cell as frames (``side``, id, coordinates, confidence), candidate
    rows as frames. The kernel gets a part of the cell at a time, so what it holds does not grow with its results."""
    kernel, cols = table[name], [*(f"x{i}" for i in range(dims)), "p"]
    out = [*(f"{s}{c}" for s in "ab" for c in ("_id", *range(dims), "_p"))]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        both = pd.concat(list(frames), ignore_index=True)
        left, right = (both[both["side"] == s] for s in (0, 1))
        (ka, za), (kb, zb) = ((s["id"].to_numpy(np.int64), s[cols].to_numpy(float)) for s in (left, right))
        size = MOST_PAIRS
        for at, to in in_parts(za[:, :-1], za[:, -1], zb[:, :-1], params, tau, lambda: size):
            ia, ib, _ = kernel(za[at, :-1], za[at, -1], zb[to, :-1], zb[to, -1], params.lam, tau, params.metric, params.lp)
            # Where few pairs within reach are results, larger parts share more of the kernel's sorting.
            size = min(16 * MOST_PAIRS, max(MOST_PAIRS, MOST_PAIRS * size // max(len(ia), size // 16, 1)))
            ia, ib = at[ia], to[ib]
            for n in range(0, len(ia), FRAME_ROWS):
                i, j = ia[n : n + FRAME_ROWS], ib[n : n + FRAME_ROWS]
                yield pd.DataFrame(dict(zip(out, (ka[i], *za[i].T, kb[j], *zb[j].T))))

    return run, ", ".join(f"{c} {'long' if c.endswith('_id') else 'double'}" for c in out)


def bounded(pa: DataFrame, pb: DataFrame, keys: list[str], most: int) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both placed sides with ``part``, so that no group of keys and part has over ``most`` rows a side, or
    few more. A cell with more is split by a hash of the ids, each side into as many parts as it needs,
    and every part of one side meets every part of the other; no pair is lost or met twice."""
    many = [s.limit(most + 1).count() > most for s in (pa, pb)]
    if not any(many):
        return pa, pb, keys
    full = [s.groupBy(*keys).agg(F.count("*").alias("n")).where(F.col("n") > most).select(*keys, F.ceil(F.col("n") / most).cast("int").alias(f"{c}_parts")) for c, s in (("a", pa), ("b", pb))]
    hot = stored(full[0].join(full[1], keys, "full").fillna(1, ["a_parts", "b_parts"]), "hot_cells")
    if hot.isEmpty():
        return pa, pb, keys

    def split(side: DataFrame, own: str, other: str) -> DataFrame:
        known = side.join(hot, keys, "left").fillna(1, ["a_parts", "b_parts"])
        mine = known.withColumn("_own", F.pmod(F.xxhash64(f"{own}_id"), F.col(f"{own}_parts")).cast("int"))
        met = mine.withColumn("_other", F.explode(F.sequence(F.lit(0), F.col(f"{other}_parts") - 1)))
        at, to = ("_own", "_other") if own == "a" else ("_other", "_own")
        return met.withColumn("part", F.col(at) * F.col("b_parts") + F.col(to)).drop("a_parts", "b_parts", "_own", "_other")

    return split(pa, "a", "b"), split(pb, "b", "a"), [*keys, "part"]


def _table_of(a: PointSet, params: ScoreParams) -> dict[str, Callable]:
    if a.dims == 1:
        return kernels.KERNELS_1D
    if params.metric != "l1":
        return kernels.KERNELS_ND
    return kernels.KERNELS_2D if a.dims == 2 else kernels.KERNELS_L1


#: Rows of an average cell: at most these, and fewer where that makes too few cells for all cores.
CELL_ROWS, FEWEST_ROWS = 20_000, 500


def fitting_stripe(da: DataFrame, db: DataFrame, axes: int, widest: float) -> tuple[float, int]:
    """How many times as wide as the widest base stripes must be for cells of about ``CELL_ROWS`` rows, and the rows
    aimed at; from counts and extents, one pass over both sides."""
    both = da.select(*(F.col(f"a{i}").alias(f"c{i}") for i in range(axes))).unionAll(db.select(*(F.col(f"b{i}").alias(f"c{i}") for i in range(axes))))
    got = both.agg(F.count("*").alias("n"), *((F.max(f"c{i}") - F.min(f"c{i}")).alias(f"c{i}") for i in range(axes))).first()
    rows = max(FEWEST_ROWS, min(CELL_ROWS, got.n // (4 * da.sparkSession.sparkContext.defaultParallelism)))
    unit = 2 * max(widest, 1e-9)
    volume = math.prod(max(got[f"c{i}"] or 0.0, unit) for i in range(axes))
    if not math.isfinite(volume):
        return 1.0, rows
    return max(1.0, (volume * rows / max(got.n, rows)) ** (1 / axes) / unit), rows


def _kernel_pairs(a: PointSet, b: PointSet, params: ScoreParams, tau: float, kernel: str, stripe: float | None, maxima, most: int, counters_only: bool = False) -> DataFrame:
    table = _table_of(a, params)
    if kernel not in table:
        raise ValueError(f"kernel must be one of {sorted(table)}")
    da, db = floor_filter(a, b, params, tau, maxima)
    widest = max(widest_reach(params.lam, tau, *maxima), 1e-9)
    if not stripe:
        # A cell can't be narrower than a base: where that makes few cells of many rows, they are split for all cores.
        stripe, rows = fitting_stripe(da, db, min(a.dims, 2), widest)
        most = most if counters_only else min(most, 4 * rows)
    grid = Levels(widest * stripe, 1)
    axes = lambda s: [F.col(f"{s}{i}") for i in range(min(a.dims, 2))]
    half = F.greatest(reach(F.col("a_p"), params.lam, tau, maxima[1]), F.lit(0.0))
    pa, pb, keys = bounded(place_a(da, axes("a"), half, grid), place_b(db, axes("b"), grid), ["level", *(f"k{i}" for i in range(min(a.dims, 2)))], most)
    if counters_only:
        run, schema = run_kernel(kernel, table, a.dims, params, tau, True)
        return pa.groupBy(*keys).cogroup(pb.groupBy(*keys)).applyInPandas(run, schema)
    run, schema = run_parts(kernel, table, a.dims, params, tau)
    alike = lambda d, n, s: d.select(*keys, F.lit(n).alias("side"), F.col(f"{s}_id").alias("id"), *(F.col(f"{s}{i}").alias(f"x{i}") for i in range(a.dims)), F.col(f"{s}_p").alias("p"))
    both = alike(pa, 0, "a").unionByName(alike(pb, 1, "b"))
    if "part" in keys:
        # Few rows, many pairs: these partitions must not be put together by their bytes.
        spark = both.sparkSession
        both = both.repartition(max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism), *keys)
    return both.groupBy(*keys).applyInPandas(run, schema)


#: Rows a side of one kernel call; a cell with more is split.
MOST_ROWS = 50_000


def sweep_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float, kernel: str = "block", stripe: float | None = None, maxima=(1.0, 1.0), exact: bool = True, most: int = MOST_ROWS) -> DataFrame:
    """The sweep in stripes (cells in two and more dimensions) at least as wide as the widest base:
    each point of the second set is in one, each of the first in those its base touches. ``stripe``
    times that width is taken, by default as much as makes cells of some thousand rows; a cell that
    still has more than ``most`` rows a side is split. ``exact`` off leaves a kernel's candidates unchecked (for the faulty variant)."""
    check_tau(tau)
    if _empty(params, tau, maxima):
        return _nothing(a)
    pairs = _kernel_pairs(a, b, params, tau, kernel, stripe, maxima, most)
    if not exact:
        return scored(pairs, a.dims, params).select(*RESULT)
    return _finish(pairs, a.dims, params, tau)


def sweep_join_1d(a, b, params, tau, kernel: str = "mergetree", **kw) -> DataFrame:
    return sweep_join(a, b, params, tau, kernel, **kw)


def sweep_join_2d(a, b, params, tau, kernel: str = "orthants", **kw) -> DataFrame:
    return sweep_join(a, b, params, tau, kernel, **kw)


def sweep_join_nd(a, b, params, tau, dims: int | None = None, **kw) -> DataFrame:
    """Up to four dimensions: by orthants for L1, in cells for other metrics; for more dimensions, blocks
    or divide and conquer prune better."""
    if (dims or a.dims) > 4:
        raise ValueError("above four dimensions use scheduled blocks or divide and conquer")
    return sweep_join(a, b, params, tau, "orthants", **kw) if params.metric == "l1" or a.dims == 1 else band_join(a, b, params, tau, **kw)


def kernel_counters(a: PointSet, b: PointSet, params: ScoreParams, tau: float, kernel: str, maxima=(1.0, 1.0), stripe: float | None = None) -> DataFrame:
    """(counter, amount): what the kernels of all cells have counted; of ``resident`` (entries held at
    once) the greatest."""
    pairs = _kernel_pairs(a, b, params, tau, kernel, stripe, maxima, MOST_ROWS, True)
    amount = F.when(F.first("counter") == "resident", F.max("amount")).otherwise(F.sum("amount"))
    return pairs.where("counter IS NOT NULL").groupBy("counter").agg(amount.cast("long").alias("amount"))


def quadrant_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float, levels: int = 3) -> DataFrame:
    """Two dimensions, L1: one join whose pairs are tested against the face of their quadrant only: the
    four quadrant joins in one pass, as their tests exclude each other."""
    pa, pb = placed(a, b, params, tau, levels)
    met = meet(pa, pb, 2)
    dx, dy = F.col("b0") - F.col("a0"), F.col("b1") - F.col("a1")
    parts = []
    for i in (1, 2, 3, 4):
        g = face_g(i, F.col("a0"), F.col("a1"), F.col("a_p"), params.lam, tau)
        h = face_h(i, F.col("b0"), F.col("b1"), F.col("b_p"), params.lam)
        parts.append((quadrant_of(dx, dy) == i) & (g <= h + F.lit(1e-9) * (1 + F.abs(h))))
    return _finish(met.where(parts[0] | parts[1] | parts[2] | parts[3]), 2, params, tau)


def face_join_unchecked(a: PointSet, b: PointSet, params: ScoreParams, tau: float) -> DataFrame:
    """The variant that is shown to be wrong: a face alone is tested, without its quadrant. Rows have
    ``false_positive`` and the columns both sides carry; a pair is reported once for each face it passes.
    A face is present within its base along x, so points meet in cells of that axis. For ablation only."""
    da, db = a.bound("a").where(can_match(F.col("a_p"), params.lam, tau)), b.bound("b")
    dx = F.col("b0") - F.col("a0")
    r = F.greatest(reach(F.col("a_p"), params.lam, tau), F.lit(0.0))
    grid = Levels(widest_reach(params.lam, tau), 3)
    both = meet(place_a(da, [F.col("a0")], r, grid), place_b(db, [F.col("b0")], grid), 1)
    west, east = (dx < 0) & (dx >= -r), (dx >= 0) & (dx <= r)
    hits = []
    for i, present in ((1, east), (2, west), (3, west), (4, east)):
        g = face_g(i, F.col("a0"), F.col("a1"), F.col("a_p"), params.lam, tau)
        hits.append(F.when(present & (g <= face_h(i, F.col("b0"), F.col("b1"), F.col("b_p"), params.lam)), i))
    out = scored(both, 2, params).withColumn("face", F.explode(F.filter(F.array(*hits), lambda x: x.isNotNull())))
    own = quadrant_of(dx, F.col("b1") - F.col("a1")) == F.col("face")
    return out.select(*RESULT, "face", *(f"{s}_{c}" for s, side in (("a", a), ("b", b)) for c in side.carry), (~(own & (F.col("score") >= tau))).alias("false_positive"))


def face_counts(a: PointSet, b: PointSet, params: ScoreParams, tau: float) -> DataFrame:
    """face, reported, false_positives of ``face_join_unchecked``, counted without making its pairs: what a face
    alone reports is counted in cells of x by two searches a point, and what is good among it are pairs that reach
    tau, which meet in cells of both axes. Points that agree in place and confidence count as one of their number."""
    a, b = a.merged(), b.merged()
    x, y, faces = (F.col("a0"), F.col("a1"), F.col("a_p")), (F.col("b0"), F.col("b1"), F.col("b_p")), (1, 2, 3, 4)
    g, h = [face_g(i, *x, params.lam, tau) for i in faces], [face_h(i, *y, params.lam) for i in faces]
    r = F.greatest(reach(F.col("a_p"), params.lam, tau), F.lit(0.0))
    da = a.bound("a").where(can_match(F.col("a_p"), params.lam, tau)).withColumn("r", r)
    da = da.withColumns({f"g{i}": c for i, c in zip(faces, g)})
    db = b.bound("b").withColumns({f"h{i}": c for i, c in zip(faces, h)})
    grid = Levels(widest_reach(params.lam, tau), 3)
    pa, pb, keys = bounded(place_a(da, [F.col("a0")], F.col("r"), grid), place_b(db, [F.col("b0")], grid), ["level", "k0"], MOST_ROWS)

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        left, right = left.sort_values("a0"), right.sort_values("b0")
        xa, r, xb, na, nb = *(left[c].to_numpy(float) for c in ("a0", "r")), right["b0"].to_numpy(float), *(d[c].to_numpy(np.int64) for d, c in ((left, "a_n"), (right, "b_n")))
        west, at, east = kernels.windows(xa, r, xb)
        ends = {1: (at, east), 2: (west, at), 3: (west, at), 4: (at, east)}
        return pd.DataFrame([(i, int((na * kernels.counted(right[f"h{i}"].to_numpy(float), nb, *ends[i], left[f"g{i}"].to_numpy(float))).sum())) for i in faces], columns=["face", "n"])

    pa, pb = pa.drop("a_id", "a1", "a_p"), pb.drop("b_id", "b1", "b_p")
    reported = pa.groupBy(*keys).cogroup(pb.groupBy(*keys)).applyInPandas(run, "face int, n long").groupBy("face").agg(F.sum("n").alias("reported")).where("reported > 0")
    dx = F.col("b0") - F.col("a0")
    face = quadrant_of(dx, F.col("b1") - F.col("a1"))
    passed = F.lit(False)
    for i in faces:
        passed = passed | ((face == i) & (g[i - 1] <= h[i - 1]))
    met = _reaching(meet(*dealt(*placed(a, b, params, tau), 2), 2), 2, params, tau).where(passed & (F.abs(dx) <= r))
    good = met.groupBy(face.alias("face")).agg(F.sum(F.col("a_n") * F.col("b_n")).alias("good"))
    return reported.join(good, "face", "left").select("face", "reported", (F.col("reported") - F.coalesce("good", F.lit(0))).alias("false_positives"))


def distance_join(a: PointSet, b: PointSet, eps: float, metric: str = "l1", lp: float | None = None) -> DataFrame:
    """The plain spatial join: pairs within eps, confidences not looked at."""
    if not eps >= 0:
        raise ValueError("eps must not be negative")
    params = ScoreParams(1.0, metric, lp)
    grid = Levels(max(eps, 1e-9), 1)
    pa = place_a(a.bound("a"), _axes("a", a.dims, params), F.lit(float(eps)), grid)
    pb = place_b(b.bound("b"), _axes("b", b.dims, params), grid)
    met = meet(pa, pb, a.dims)
    d = distance([F.col(f"a{i}") for i in range(a.dims)], [F.col(f"b{i}") for i in range(a.dims)], metric, lp)
    return met.withColumn("distance", d).where(F.col("distance") <= eps).select("a_id", "b_id", "distance")


def lateral_best(a: DataFrame, b: DataFrame, params: ScoreParams, k: int, key: str) -> DataFrame:
    """For each row of ``a`` (id, key, x, p) its k best partners of the same ``key`` in ``b``: a lateral
    join, which Spark turns into an equi-join on the key."""
    a.createOrReplaceTempView("lateral_a")
    b.createOrReplaceTempView("lateral_b")
    score = f"a.p * b.p * {params.lam}D * exp(-{params.lam}D * abs(a.x - b.x))"
    met = f"SELECT a.id AS a_id, b.id AS b_id, {score} AS score FROM lateral_a a, LATERAL (SELECT id, x, p FROM lateral_b WHERE lateral_b.{key} = a.{key}) b"
    ranked = f"SELECT *, row_number() OVER (PARTITION BY a_id ORDER BY score DESC, b_id) AS r FROM ({met})"
    return a.sparkSession.sql(f"SELECT a_id, b_id, score FROM ({ranked}) WHERE r <= {int(k)}")


def nearest_before(a: DataFrame, b: DataFrame, time: str, key: str) -> DataFrame:
    """As-of join: for each row of ``a`` (id, time) the last row of ``b`` at or before it. One sort by
    time within ``key`` over the union of both; no pairs are made."""
    from pyspark.sql.window import Window

    both = b.select(F.col(key).alias("k"), F.col(time).alias("t"), F.lit(0).alias("side"), F.col("id").alias("id")).unionByName(a.select(F.col(key).alias("k"), F.col(time).alias("t"), F.lit(1).alias("side"), F.col("id").alias("id")))
    before = Window.partitionBy("k").orderBy("t", "side", "id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = both.withColumn("b_id", F.last(F.when(F.col("side") == 0, F.col("id")), ignorenulls=True).over(before)).withColumn("b_t", F.last(F.when(F.col("side") == 0, F.col("t")), ignorenulls=True).over(before))
    return found.where("side = 1").select(F.col("id").alias("a_id"), "b_id", (F.col("t") - F.col("b_t")).alias("gap"))
