"""The score and its bounds as column expressions; all stay inside whole-stage code generation.

score(a, b) = p_a * p_b * lam * exp(-lam * distance). It can be above 1 when lam is.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from .model import ScoreParams


def point_score(pa: Column, pb: Column, dist: Column, lam: float) -> Column:
    return pa * pb * F.lit(float(lam)) * F.exp(F.lit(-float(lam)) * dist)


def log_score(pa: Column, pb: Column, dist: Column, lam: float) -> Column:
    return F.ln(pa) + F.ln(pb) + F.lit(math.log(lam)) - F.lit(float(lam)) * dist


def _total(parts: Sequence[Column]) -> Column:
    out = parts[0]
    for x in parts[1:]:
        out = out + x
    return out


def distance(ca: Sequence[Column], cb: Sequence[Column], metric: str = "l1", lp: float | None = None) -> Column:
    gaps = [F.abs(a - b) for a, b in zip(ca, cb)]
    return norm(gaps, metric, lp)


def norm(gaps: Sequence[Column], metric: str, lp: float | None) -> Column:
    if len(gaps) == 1:
        return gaps[0]
    if metric == "l1":
        return _total(gaps)
    if metric == "l2":
        return F.sqrt(_total([g * g for g in gaps]))
    if metric == "linf":
        return F.greatest(*gaps)
    return F.pow(_total([F.pow(g, F.lit(float(lp))) for g in gaps]), F.lit(1 / float(lp)))


def array_distance(a: Column, b: Column, metric: str = "l1", lp: float | None = None) -> Column:
    """Distance of two arrays of numbers of one length."""
    gaps = F.zip_with(a, b, lambda x, y: F.abs(x.cast("double") - y.cast("double")))
    zero = F.lit(0.0)
    if metric == "l1":
        return F.aggregate(gaps, zero, lambda s, g: s + g)
    if metric == "l2":
        return F.sqrt(F.aggregate(gaps, zero, lambda s, g: s + g * g))
    if metric == "linf":
        return F.array_max(gaps)
    return F.pow(F.aggregate(gaps, zero, lambda s, g: s + F.pow(g, F.lit(float(lp)))), F.lit(1 / float(lp)))


def reach(p: Column, lam: float, tau: float, other_max: float = 1.0) -> Column:
    """How far a partner of confidence ``other_max`` may be: negative if no partner can do."""
    return (F.ln(p) + F.lit(math.log(lam) - math.log(tau) + math.log(other_max))) / F.lit(float(lam))


def widest_reach(lam: float, tau: float, a_max: float = 1.0, b_max: float = 1.0) -> float:
    return (math.log(lam) + math.log(a_max) + math.log(b_max) - math.log(tau)) / lam


def can_match(p: Column, lam: float, tau: float, other_max: float = 1.0) -> Column:
    """Equal is kept: such a point still matches a sure partner at its own place."""
    return p * F.lit(float(lam) * other_max) >= F.lit(float(tau))


def segment_keys(x: Column, p: Column, lam: float, tau: float) -> tuple[Column, Column]:
    """Where the two slopes over a point of the first set cut zero: (lo, hi)."""
    r = reach(p, lam, tau)
    return x - r, x + r


def probe_keys(x: Column, p: Column, lam: float) -> tuple[Column, Column]:
    """Where the two lines through a point of the second set cut zero: (left, right)."""
    r = F.ln(p) / F.lit(float(lam))
    return x + r, x - r


_SIGNS = {1: (-1, -1), 2: (1, -1), 3: (1, 1), 4: (-1, 1)}


def face_g(i: int, x: Column, y: Column, p: Column, lam: float, tau: float) -> Column:
    """Face number of a point of the first set: what a point behind face i must reach."""
    sx, sy = _SIGNS[i]
    return F.lit(math.log(tau) - math.log(lam)) - F.ln(p) + F.lit(sx * lam) * x + F.lit(sy * lam) * y


def face_h(i: int, x: Column, y: Column, p: Column, lam: float) -> Column:
    """Face number of a point of the second set; behind face i the pair qualifies if G <= H."""
    sx, sy = _SIGNS[i]
    return F.ln(p) + F.lit(sx * lam) * x + F.lit(sy * lam) * y


def quadrant_of(dx: Column, dy: Column) -> Column:
    """Quadrant of b seen from a; each pair has exactly one, ties belong to the east and the north."""
    return F.when((dx >= 0) & (dy >= 0), 1).when((dx < 0) & (dy >= 0), 2).when((dx < 0) & (dy < 0), 3).otherwise(4)


def box_min_distance(lo_a, hi_a, lo_b, hi_b, params: ScoreParams) -> Column:
    gaps = [F.greatest(F.lit(0.0), la - hb, lb - ha) for la, ha, lb, hb in zip(lo_a, hi_a, lo_b, hi_b)]
    return norm(gaps, params.metric, params.lp)


def box_max_distance(lo_a, hi_a, lo_b, hi_b, params: ScoreParams) -> Column:
    gaps = [F.greatest(ha - lb, hb - la) for la, ha, lb, hb in zip(lo_a, hi_a, lo_b, hi_b)]
    return norm(gaps, params.metric, params.lp)


def block_upper_bound(max_pa: Column, max_pb: Column, d_lb: Column, lam: float) -> Column:
    """No pair of the two blocks scores more. A hair above, so that rounding never prunes a pair."""
    return point_score(max_pa, max_pb, d_lb, lam) * F.lit(1 + 1e-12)


def block_lower_bound(min_pa: Column, min_pb: Column, d_ub: Column, lam: float) -> Column:
    """Every pair of the two blocks scores at least this."""
    return point_score(min_pa, min_pb, d_ub, lam) * F.lit(1 - 1e-12)


def scored(pairs, dims: int, params: ScoreParams):
    """a_id, b_id, distance, score of joined rows with columns a_id, a0.., a_p, b_id, b0.., b_p."""
    d = distance([F.col(f"a{i}") for i in range(dims)], [F.col(f"b{i}") for i in range(dims)], params.metric, params.lp)
    out = pairs.withColumn("distance", d)
    return out.withColumn("score", point_score(F.col("a_p"), F.col("b_p"), F.col("distance"), params.lam))
