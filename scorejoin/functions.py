"""Arrow functions for what column expressions do not say well."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from .blocks import SplitTree


def lp_distance(metric: str = "l1", lp: float | None = None):
    """A vectorised distance of two array columns of one length, for long vectors."""
    from .kernels import pair_distance

    @F.pandas_udf("double")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        if not len(a):
            return pd.Series([], dtype=float)
        return pd.Series(pair_distance(np.stack(a.to_list()).astype(float), np.stack(b.to_list()).astype(float), metric, lp))

    return run


def block_of(tree: SplitTree):
    """The leaf of a split tree for an array of coordinates and confidence."""

    @F.pandas_udf("long")
    def run(z: pd.Series) -> pd.Series:
        return pd.Series(tree.find(np.stack(z.to_list()).astype(float)) if len(z) else [], dtype="int64")

    return run


def l_moments():
    """Grouped aggregate: first two L-moments and L-skewness of a group of maxima, as an array. For
    many small groups; one large set is done by ``evd.l_moments`` without gathering it."""

    @F.pandas_udf("array<double>")
    def run(m: pd.Series) -> list[float]:
        x = np.sort(m.to_numpy(float))
        n, j = len(x), np.arange(len(x))
        b0, b1, b2 = x.mean(), (x * j).mean() / max(n - 1, 1), (x * j * (j - 1)).mean() / max((n - 1) * (n - 2), 1)
        l2 = 2 * b1 - b0
        return [float(b0), float(l2), float((6 * b2 - 6 * b1 + b0) / l2) if l2 else 0.0]

    return run
