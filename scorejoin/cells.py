"""Multi-level cells: the placement that turns a score join into an equi-join.

Cell widths grow by ``ratio`` from level to level; the coarsest is as wide as the widest base. A row
of the first set goes to the finest level whose cells are as wide as its base, so it overlaps at most
two cells an axis; a row of the second set is sent once to every level, into its one cell. Each pair
meets in exactly one cell, whatever lam, tau or the spread of confidences are.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Levels:
    """``widest``: half-width of the widest base; ``count`` levels."""

    widest: float
    count: int = 3
    ratio: float = 4.0

    def __post_init__(self) -> None:
        if self.count < 1 or self.ratio <= 1:
            raise ValueError("count must be at least 1 and ratio above 1")

    def width(self, level: int) -> float:
        top = 2 * max(self.widest, 1e-9) * (1 + 1e-6)
        return top / self.ratio ** (self.count - 1 - level)


#: Rounding slack of a base: relative to the coordinate, plus a constant.
SLACK = 1e-9


def _slack(x: Column) -> Column:
    return F.lit(SLACK) * (F.lit(1.0) + F.abs(x))


def _cell(x: Column, width: float) -> Column:
    return F.floor(x / F.lit(width)).cast("long")


def place_a(df: DataFrame, axes: Sequence[Column], half: Column, levels: Levels) -> DataFrame:
    """Rows of the first set with level and cells ``k0``..; copies: at most 2 an axis."""
    level = F.lit(levels.count - 1)
    for n in range(levels.count - 2, -1, -1):
        level = F.when(half * 2 <= F.lit(levels.width(n) * 0.999), n).otherwise(level)
    width = reduce(lambda w, n: F.when(F.col("level") == n, F.lit(levels.width(n))).otherwise(w), range(levels.count - 1), F.lit(levels.width(levels.count - 1)))
    out = df.withColumn("level", level).withColumn("_w", width).withColumn("_h", half)
    for i, x in enumerate(axes):
        lo, hi = F.floor((x - F.col("_h") - _slack(x)) / F.col("_w")).cast("long"), F.floor((x + F.col("_h") + _slack(x)) / F.col("_w")).cast("long")
        out = out.withColumn(f"k{i}", F.explode(F.sequence(lo, hi)))
    return out.drop("_w", "_h")


def place_b(df: DataFrame, axes: Sequence[Column], levels: Levels) -> DataFrame:
    """Rows of the second set, once for each level, with cells ``k0``.."""
    each = F.array(*(F.struct(F.lit(n).alias("level"), *(_cell(x, levels.width(n)).alias(f"k{i}") for i, x in enumerate(axes))) for n in range(levels.count)))
    out = df.withColumn("_c", F.explode(each))
    return out.select(*df.columns, "_c.level", *(f"_c.k{i}" for i in range(len(axes))))


def meet(a: DataFrame, b: DataFrame, axes: int) -> DataFrame:
    """The equi-join of placed rows. Adaptive execution splits hot cells."""
    keys = ["level", *(f"k{i}" for i in range(axes))]
    return a.join(b, keys).drop(*keys)
