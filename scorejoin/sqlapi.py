"""SQL functions and table functions of the methods."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from .model import PointSet, ScoreParams
from .threshold import band_join

#: Inlined expressions: the optimizer sees through them.
SQL_FUNCTIONS = {
    "pair_score": ("pa DOUBLE, pb DOUBLE, dist DOUBLE, lam DOUBLE", "DOUBLE", "pa * pb * lam * exp(-lam * dist)"),
    "point_reach": ("p DOUBLE, lam DOUBLE, tau DOUBLE", "DOUBLE", "(ln(p) + ln(lam) - ln(tau)) / lam"),
    "box_distance": ("lo_a DOUBLE, hi_a DOUBLE, lo_b DOUBLE, hi_b DOUBLE", "DOUBLE", "greatest(0D, lo_a - hi_b, lo_b - hi_a)"),
    "score_bound": ("max_pa DOUBLE, max_pb DOUBLE, dist DOUBLE, lam DOUBLE", "DOUBLE", "max_pa * max_pb * lam * exp(-lam * dist)"),
}


@udtf(returnType="x: double, kind: int")
class SweepEvents:
    """start, middle and end of a point's base; nothing for a hopeless point."""

    def eval(self, x: float, p: float, lam: float, tau: float):
        if x is None or p is None or p * lam < tau:
            return
        r = max(0.0, (math.log(p) + math.log(lam) - math.log(tau)) / lam)
        yield x - r, 0
        yield x, 1
        yield x + r, 3


@udtf(returnType="cell: bigint")
class CoverCells:
    """The cells of a width that an interval touches."""

    def eval(self, lo: float, hi: float, width: float):
        if lo is None or hi is None or not width > 0:
            return
        for c in range(math.floor(lo / width), math.floor(hi / width) + 1):
            yield (c,)


@udtf(returnType="quadrant: int, face: double")
class Quadrants:
    """The four face numbers of a point of the first set."""

    def eval(self, x: float, y: float, p: float, lam: float, tau: float):
        if x is None or y is None or not p or p <= 0:
            return
        c = math.log(tau) - math.log(lam) - math.log(p)
        for q, (sx, sy) in enumerate(((-1, -1), (1, -1), (1, 1), (-1, 1)), 1):
            yield q, c + sx * lam * x + sy * lam * y


def register(spark: SparkSession) -> None:
    """Make all functions known to the session's SQL."""
    for name, (args, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("sweep_events", SweepEvents)
    spark.udtf.register("cover_cells", CoverCells)
    spark.udtf.register("quadrants", Quadrants)


def join_views(spark: SparkSession, a: str, b: str, params: ScoreParams, tau: float, coords: tuple[str, ...] = ("x",), view: str | None = None) -> DataFrame:
    """The fast threshold join of two views with columns id, p and the coordinates; ``view`` names the
    result for further SQL."""
    out = band_join(PointSet(spark.table(a), coords=coords), PointSet(spark.table(b), coords=coords), params, tau)
    if view:
        out.createOrReplaceTempView(view)
    return out
