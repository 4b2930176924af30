"""Cost and accuracy measures."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import AccessReport


def middleware_cost(report: AccessReport, cs: float = 1.0, cr: float = 1.0) -> float:
    """Weighted sum of sorted and random accesses, with positive prices."""
    if cs <= 0 or cr <= 0:
        raise ValueError("prices must be positive")
    return cs * report.sorted + cr * report.random


def relative_error(exact: float, estimate: float) -> float:
    if exact == 0:
        return 0.0 if estimate == 0 else math.inf
    return abs(exact - estimate) / exact


def relative_error_col(exact: Column, estimate: Column) -> Column:
    return F.abs(exact - estimate) / F.nullif(exact, F.lit(0.0))


def chi_square(df: DataFrame, a: str, b: str, bins: int = 20) -> DataFrame:
    """(chi2, n, cells) of two attributes of the unit interval, cut into equal bins."""
    cell = lambda c: F.least(F.floor(F.col(c) * bins), F.lit(bins - 1)).alias(f"bin_{c}")
    seen = df.select(cell(a).alias("i"), cell(b).alias("j")).groupBy("i", "j").agg(F.count("*").alias("o"))
    rows, cols = seen.groupBy("i").agg(F.sum("o").alias("r")), seen.groupBy("j").agg(F.sum("o").alias("c"))
    total = seen.agg(F.sum("o").alias("n"))
    # bins * bins cells at most: absent ones count with their expectation
    grid = rows.crossJoin(cols).crossJoin(total).join(seen, ["i", "j"], "left").withColumn("e", F.col("r") * F.col("c") / F.col("n"))
    o = F.coalesce(F.col("o"), F.lit(0))
    return grid.agg(F.sum((o - F.col("e")) * (o - F.col("e")) / F.col("e")).alias("chi2"), F.max("n").alias("n"), F.count("*").alias("cells"))


def regret(accesses: dict[str, float], optimum: float) -> dict[str, float]:
    """Accesses of each selector's choice over the optimum's."""
    return {k: v / optimum for k, v in accesses.items()}


def repeat(run, runs: int = 50, seeds=None) -> dict[str, float]:
    """Means of the numbers that run(seed) returns, over listed seeds."""
    got = [run(s) for s in (seeds if seeds is not None else range(runs))]
    return {k: float(np.mean([g[k] for g in got])) for k in got[0]}
