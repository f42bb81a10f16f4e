"""Aggregates that Spark lacks."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F


@F.pandas_udf("long")
def covered_length(lo: pd.Series, hi: pd.Series) -> int:
    """How many whole numbers lie in at least one of a group's intervals [lo, hi], whether they nest, overlap or not."""
    order = np.argsort(lo.to_numpy(), kind="stable")
    a, b = lo.to_numpy()[order], np.maximum.accumulate(hi.to_numpy()[order])
    before = np.r_[a[:1] - 1, b[:-1]]
    return int(np.maximum(b - np.maximum(a, before + 1) + 1, 0).sum())
