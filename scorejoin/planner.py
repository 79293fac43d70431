"""Choice of a strategy from sizes, thresholds and metric, with a text that names it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .dnc import dnc_join
from .model import PointSet, ScoreParams, check_k, check_tau
from .score import widest_reach
from .threshold import band_join, floor_filter, floored_nlj_join, floors, side_maxima, _nothing
from .topk import nlj_topk, scheduled_topk, seed_tau, seeded_topk

#: Pairs up to which all are scored, and rows of a side up to which it may be broadcast.
FEW_PAIRS, SMALL_SIDE = 1_000_000, 10_000


@dataclass(frozen=True)
class Choice:
    strategy: str
    reason: str
    maxima: tuple[float, float]
    kept: tuple[int, int]

    def __str__(self) -> str:
        return f"strategy={self.strategy} kept={self.kept[0]}x{self.kept[1]} maxima={self.maxima[0]:.6g},{self.maxima[1]:.6g}: {self.reason}"


def choose(a: PointSet, b: PointSet, params: ScoreParams, tau: float) -> Choice:
    """empty, nlj, broadcast, band or dnc. Costs one pass over each side for its greatest confidence
    and one for the rows above the floor."""
    check_tau(tau)
    maxima = side_maxima(a, b)
    if tau > params.lam * maxima[0] * maxima[1] * (1 + 1e-12) or not all(maxima):
        return Choice("empty", "tau is above every possible score", maxima, (0, 0))
    da, db = floor_filter(a, b, params, tau, maxima)
    n, m = da.count(), db.count()
    if n * m <= FEW_PAIRS:
        return Choice("nlj", "few pairs above the floors", maxima, (n, m))
    if min(n, m) <= SMALL_SIDE and n * m <= 100 * FEW_PAIRS:
        return Choice("broadcast", "one side is small above its floor", maxima, (n, m))
    if a.dims <= 3:
        return Choice("band", f"cells as wide as the widest base {2 * widest_reach(params.lam, tau, *maxima):.6g}", maxima, (n, m))
    return Choice("dnc", "many dimensions", maxima, (n, m))


def threshold_join(a: PointSet, b: PointSet, params: ScoreParams, tau: float, choice: Choice | None = None) -> DataFrame:
    """The threshold join by the chosen strategy."""
    c = choice or choose(a, b, params, tau)
    if c.strategy == "empty":
        return _nothing(a)
    if c.strategy in ("nlj", "broadcast"):
        return floored_nlj_join(a, b, params, tau, c.maxima)
    if c.strategy == "band":
        return band_join(a, b, params, tau, maxima=c.maxima)
    return dnc_join(a, b, params, tau)


def topk_join(a: PointSet, b: PointSet, params: ScoreParams, k: int, block_rows: int = 32768) -> DataFrame:
    """Few pairs: all are scored. Else a seed threshold; if its floors leave most points in, blocks are
    scheduled, else one threshold join does."""
    check_k(k)
    n, m = a.bound("a").count(), b.bound("b").count()
    if n * m <= FEW_PAIRS:
        return nlj_topk(a, b, params, k)
    tau = seed_tau(a, b, params, k)
    if tau > 0:
        fa, fb = floors(params, tau)
        kept = a.bound("a").where(F.col("a_p") >= fa).count() * b.bound("b").where(F.col("b_p") >= fb).count()
        if kept <= n * m / 2:
            return seeded_topk(a, b, params, k)
    return scheduled_topk(a, b, params, k, block_rows)
