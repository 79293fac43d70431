"""What is joined: point sets, object sets and the parameters of the score."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

METRICS = ("l1", "l2", "linf", "lp")


@dataclass(frozen=True)
class ScoreParams:
    """lam: decay per unit of distance; metric: l1, l2, linf or lp with its power ``lp``.

    In one dimension all metrics are the absolute difference."""

    lam: float
    metric: str = "l1"
    lp: float | None = None

    def __post_init__(self) -> None:
        if not (self.lam > 0 and math.isfinite(self.lam)):
            raise ValueError("lam must be positive")
        if self.metric not in METRICS:
            raise ValueError(f"metric must be one of {METRICS}")
        if self.metric == "lp" and not (self.lp or 0) >= 1:
            raise ValueError("metric lp needs a power lp >= 1")


def check_tau(tau: float) -> float:
    if not tau > 0:
        raise ValueError("tau must be positive")
    return float(tau)


def check_k(k: int) -> int:
    if k < 1:
        raise ValueError("k must be at least 1")
    return int(k)


@dataclass(frozen=True)
class PointSet:
    """Rows with an id, coordinates and a confidence in (0, 1].

    Any numeric column is taken as a double; rows with a null or NaN coordinate, or a confidence
    that is null, NaN or outside (0, 1], take no part (``validate`` counts them, ``strict`` fails).
    ``floor_column``: a stored column and a function from a floor on p to a floor on that column, so
    that the floor reaches the Parquet scan when p is derived from it by a rising function.
    ``carry``: further columns that ``bound`` hands on as ``{side}_{name}``."""

    df: DataFrame
    id: str = "id"
    coords: tuple[str, ...] = ("x",)
    p: str = "p"
    strict: bool = False
    floor_column: tuple[str, object] | None = None
    carry: tuple[str, ...] = ()

    @property
    def dims(self) -> int:
        return len(self.coords)

    def merged(self, *by: str) -> PointSet:
        """Valid points that agree in place, confidence and the columns ``by`` as one point of the least id,
        which carries ``by`` and ``n``, their number: a pair of such points stands for n * n pairs."""
        keys = [*(F.col(c).cast("double").alias(c) for c in self.coords), F.col(self.p).cast("double").alias(self.p), *by]
        df = self.df.where(self._valid()).groupBy(*keys).agg(F.min(self.id).alias(self.id), F.count("*").alias("n"))
        return PointSet(df, self.id, self.coords, self.p, carry=("n", *by))

    def _valid(self) -> Column:
        p = F.col(self.p) if dict(self.df.dtypes)[self.p] == "double" else F.col(self.p).cast("double")
        ok = (p > 0) & (p <= 1)
        for c in self.coords:
            ok = ok & F.col(c).isNotNull() & ~F.isnan(F.col(c).cast("double"))
        return ok & F.col(self.id).isNotNull()

    def bound(self, side: str, floor: float = 0.0) -> DataFrame:
        """Columns ``{side}_id``, ``{side}0`` .. and ``{side}_p`` of the valid rows with p >= floor."""
        if self.strict:
            bad = self.validate().first().invalid
            if bad:
                raise ValueError(f"{bad} invalid rows")
        df = self.df
        if floor > 0 and self.floor_column:
            name, lift = self.floor_column
            df = df.where(F.col(name) >= F.lit(lift(floor)))
        df = df.where(self._valid())
        if floor > 0:
            df = df.where(F.col(self.p) >= F.lit(floor))
        return df.select(F.col(self.id).cast("long").alias(f"{side}_id"), *(F.col(c).cast("double").alias(f"{side}{i}") for i, c in enumerate(self.coords)), F.col(self.p).cast("double").alias(f"{side}_p"), *(F.col(c).alias(f"{side}_{c}") for c in self.carry))

    def validate(self) -> DataFrame:
        """One row: n rows, valid, invalid, null, nan, not_positive, above_one."""
        p = F.col(self.p).cast("double")
        null = F.col(self.id).isNull() | p.isNull()
        nan = F.isnan(p)
        for c in self.coords:
            null, nan = null | F.col(c).isNull(), nan | F.coalesce(F.isnan(F.col(c).cast("double")), F.lit(False))
        n = lambda x, name: F.coalesce(F.sum(F.coalesce(x, F.lit(False)).cast("long")), F.lit(0)).alias(name)
        valid = F.coalesce(self._valid(), F.lit(False))
        return self.df.agg(F.count("*").alias("n"), n(valid, "valid"), n(~valid, "invalid"), n(null, "null_rows"), n(nan, "nan_rows"), n(p <= 0, "not_positive"), n((p > 1) & ~F.isnan(p), "above_one"))


@dataclass(frozen=True)
class ObjectSet:
    """Rows with an id, a confidence p and a mask: an array of (coordinates.., q)."""

    df: DataFrame
    id: str = "id"
    p: str = "p"
    mask: str = "mask"
    coords: tuple[str, ...] = ("x", "y")
    q: str = "q"

    def pixels(self) -> PointSet:
        """One point for each mask pixel, its weight p * q as confidence; its id names the object."""
        px = self.df.select(F.col(self.id).cast("long").alias("id"), F.col(self.p).cast("double").alias("op"), F.explode(self.mask).alias("m"))
        return PointSet(px.select("id", *(F.col(f"m.{c}").alias(c) for c in self.coords), (F.col("op") * F.col(f"m.{self.q}")).alias("p")), coords=self.coords)
