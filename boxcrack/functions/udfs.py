"""Vectorised functions for what columns cannot say: boxes as arrays of any number of axes, and sampled medians."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType


@F.pandas_udf(StringType())
def side_string(lo: pd.Series, hi: pd.Series, qlo: pd.Series, qhi: pd.Series) -> pd.Series:
    """Sides of array boxes of any dimension, a digit an axis: 0 meets the query, 1 below, 2 above."""
    if not len(lo):
        return pd.Series([], dtype=object)
    a, b, p, q = (np.stack(x.to_numpy()) for x in (lo, hi, qlo, qhi))
    sides = np.where(b < p, 1, np.where(a > q, 2, 0))
    return pd.Series(["".join(map(str, r)) for r in sides.tolist()])


@F.pandas_udf(DoubleType())
def sampled_median(v: pd.Series) -> float:
    """The middle of three values drawn from the sorted group with a fixed seed; for groups that fit a task."""
    v = np.sort(v.dropna().to_numpy())
    return float(np.median(np.random.default_rng(len(v)).choice(v, 3))) if len(v) else float("nan")


def intersects_arrays(lo: str, hi: str, qlo: str, qhi: str) -> Column:
    """Array boxes that meet, in built-in expressions."""
    below = F.zip_with(lo, qhi, lambda a, b: a <= b)
    above = F.zip_with(hi, qlo, lambda a, b: a >= b)
    return F.forall(below, lambda x: x) & F.forall(above, lambda x: x)


def volume_arrays(lo: str, hi: str) -> Column:
    return F.aggregate(F.zip_with(hi, lo, lambda a, b: a - b), F.lit(1.0), lambda x, y: x * y)
