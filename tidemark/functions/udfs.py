"""Vectorised functions for users who want them in their own plans; the engine itself needs none."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf


@pandas_udf(T.DoubleType())
def noise_bound_udf(p: pd.Series, scale: pd.Series) -> pd.Series:
    """ln(1 / p) * scale"""
    return np.log(1 / p) * scale


@pandas_udf(T.ArrayType(T.LongType()))
def dense_histogram(bins: pd.Series, m: pd.Series) -> list:
    """A group's bins as an array of m counts."""
    size = int(m.iloc[0]) if len(m) else 0
    return np.bincount(bins.to_numpy(dtype=np.int64), minlength=size).tolist()


@pandas_udf(T.LongType())
def l1_distance(a: pd.Series, b: pd.Series) -> int:
    return int(np.abs(a.to_numpy() - b.to_numpy()).sum())
