"""Score and ceiling expressions; all stay inside whole-stage code generation."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import check_monotone


def score_expr(weights: dict[str, float], attrs) -> Column:
    """Weighted sum in the fixed order of attrs; attributes of weight 0 are not read."""
    check_monotone(weights)
    return reduce(lambda a, b: a + b, [F.col(a) * F.lit(float(weights[a])) for a in attrs if weights.get(a, 0) > 0])


def monotone_expr(kind: str, attrs, weights: dict[str, float] | None = None) -> Column:
    """A monotone score that need not be additive: min, max, product, power (weighted sum of squares)."""
    cols = [F.col(a) for a in attrs]
    if kind == "min":
        return F.least(*cols) if len(cols) > 1 else cols[0]
    if kind == "max":
        return F.greatest(*cols) if len(cols) > 1 else cols[0]
    if kind == "product":
        return reduce(lambda a, b: a * b, cols)
    if kind == "power":
        return reduce(lambda a, b: a + b, [F.lit(float((weights or {}).get(a, 1.0))) * F.pow(F.col(a), F.lit(2.0)) for a in attrs])
    raise ValueError(kind)


def score_values(weights: dict[str, float], values: dict) -> np.ndarray:
    """score_expr on arrays of the driver, in the same order of additions."""
    return reduce(lambda a, b: a + b, [values[a] * float(weights[a]) for a in values if weights.get(a, 0) > 0])


def monotone_values(kind: str, values: dict, weights: dict[str, float] | None = None) -> np.ndarray:
    """monotone_expr on arrays of the driver."""
    cols = list(values.values())
    if kind == "power":
        return reduce(lambda a, b: a + b, [float((weights or {}).get(a, 1.0)) * v * v for a, v in values.items()])
    return reduce({"min": np.minimum, "max": np.maximum, "product": np.multiply}[kind], cols)


def ceiling_base_col(weights: dict[str, float], last: dict[str, Column], high: dict[str, float]) -> Column:
    """Bound for per-attribute lists: each attribute at its last read value or its domain's top."""
    return reduce(lambda a, b: a + b, [F.lit(float(w)) * (F.least(last[a], F.lit(float(high[a]))) if a in last else F.lit(float(high[a]))) for a, w in weights.items() if w > 0])


def ceiling_one_col(query: dict[str, float], view: dict[str, float], score: Column, attrs) -> Column:
    """Bound for one view over the unit box: attributes filled by gain per unit of view score."""
    free = [a for a in attrs if view.get(a, 0) == 0]
    paid = sorted((a for a in attrs if view.get(a, 0) > 0), key=lambda a: -query.get(a, 0) / view[a])
    total, spent = F.lit(float(sum(query.get(a, 0) for a in free))), 0.0
    for a in paid:
        share = F.least(F.lit(1.0), F.greatest(F.lit(0.0), (score - F.lit(spent)) / F.lit(float(view[a]))))
        total = total + F.lit(float(query.get(a, 0))) * share
        spent += float(view[a])
    return total


def ceiling_dual_col(duals, scores: list[Column], query, views, lo, hi) -> Column:
    """Bound from fixed multipliers y: y.s plus the best of what they leave over the box; safe for every y >= 0."""
    rest = 0.0
    for j in range(len(query)):
        c = query[j] - sum(y * v[j] for y, v in zip(duals, views, strict=True))
        rest += max(c * lo[j], c * hi[j])
    return reduce(lambda a, b: a + b, [F.lit(float(y)) * s for y, s in zip(duals, scores, strict=True)], F.lit(float(rest)))


def angle_expr(view: Column, query: Column) -> Column:
    """Angle of two weight arrays in radians."""
    dot = F.aggregate(F.zip_with(view, query, lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x)
    norm = lambda v: F.sqrt(F.aggregate(F.transform(v, lambda x: x * x), F.lit(0.0), lambda a, x: a + x))
    return F.acos(F.least(F.lit(1.0), dot / (norm(view) * norm(query))))


P = 2147483647
#: Fixed values of the portable generator: multiplier and increment of each column.
COLUMNS = ((48271, 11), (69621, 23), (39373, 37), (16807, 53), (62089, 71), (40692, 97))


def uniform_expr(rn: Column, a: int, c: int) -> Column:
    """Uniform double in [0, 1) from a row number, in integer arithmetic that every engine repeats bit by bit."""
    p = F.lit(P).cast("long")
    x = (rn.cast("long") % p * F.lit(a).cast("long") + F.lit(c).cast("long")) % p
    y = (x * x + F.lit(c).cast("long")) % p
    y = (y * F.lit(48271).cast("long")) % p
    y = y.bitwiseXOR(F.shiftright(y, 15))
    return (y % p).cast("double") / F.lit(float(P))


def uniform_sql(rn: str, a: int, c: int) -> str:
    x = f"(({rn} % {P} * {a} + {c}) % {P})"
    y = f"((({x} * {x} + {c}) % {P}) * 48271 % {P})"
    return f"(CAST(xor({y}, {y} >> 15) % {P} AS DOUBLE) / CAST({P} AS DOUBLE))"


def zipf_expr(u: Column, z: float) -> Column:
    """Bounded Pareto of exponent z, floored to 1..1000 and divided by 1000."""
    v = F.pow(F.lit(1.0) - u * F.lit(1.0 - 1000.0 ** (1.0 - z)), F.lit(1.0 / (1.0 - z)))
    return F.least(F.floor(v).cast("double"), F.lit(1000.0)) / F.lit(1000.0)


def zipf_sql(u: str, z: float) -> str:
    return f"(least(floor(pow(CAST(1 AS DOUBLE) - {u} * CAST({1.0 - 1000.0 ** (1.0 - z)!r} AS DOUBLE), CAST({1.0 / (1.0 - z)!r} AS DOUBLE))), CAST(1000 AS DOUBLE)) / CAST(1000 AS DOUBLE))"
