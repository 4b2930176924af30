"""Vectorised Python functions, for benches and predictions only (never on the row path of an answer)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from ..plans import lp


def ceiling_udf(query, views, lo, hi):
    """A pandas UDF: array of last read view scores -> the largest score of an unread row."""
    query, views, lo, hi = (np.asarray(x, float) for x in (query, views, lo, hi))

    @F.pandas_udf("double")
    def ceiling(scores: pd.Series) -> pd.Series:
        return pd.Series([lp.ceiling(query, views, np.asarray(s, float), lo, hi)[0] for s in scores])

    return ceiling


def cells_udtf():
    """A table function: histogram bounds -> (cell, lo, hi, mass) of equal masses."""

    @F.udtf(returnType="cell: long, lo: double, hi: double, mass: double")
    class Cells:
        def eval(self, bounds):
            for i in range(len(bounds) - 1):
                yield i, bounds[i], bounds[i + 1], 1.0 / (len(bounds) - 1)

    return Cells
