"""Closed-form statistics as Column expressions, and the same formulas as SQL text for checking."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

# fixed values: rational approximation 7.1.26 of the error function in Abramowitz and Stegun (error under 1.5e-7)
ERF_P = 0.3275911
ERF_A = (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)

# defaults of the logistic distribution of slopes
SLOPE_LOCATION, SLOPE_SCALE = 0.463, 0.266


def normal_cdf(z: Column) -> Column:
    x = F.least(F.abs(z), F.lit(30.0)) / F.lit(math.sqrt(2))
    t = 1 / (1 + F.lit(ERF_P) * x)
    poly = F.lit(0.0)
    for a in reversed(ERF_A):
        poly = (poly + F.lit(a)) * t
    upper = 0.5 * poly * F.exp(-x * x)
    return F.when(z >= 0, 1 - upper).otherwise(upper)


def normal_cdf_sql(z: str) -> str:
    x = f"(least(abs({z}), 30.0) / {math.sqrt(2)!r})"
    t = f"(1 / (1 + {ERF_P} * {x}))"
    poly = "0.0"
    for a in reversed(ERF_A):
        poly = f"(({poly} + ({a})) * {t})"
    upper = f"(0.5 * {poly} * exp(-{x} * {x}))"
    return f"(CASE WHEN {z} >= 0 THEN 1 - {upper} ELSE {upper} END)"


def student_as_normal(t: Column, freedom: Column) -> Column:
    """The normal quantile of a Student quantile, by Wallace's approximation."""
    size = (8 * freedom + 1) / (8 * freedom + 3) * F.sqrt(freedom * F.log1p(t * t / freedom))
    return F.signum(t) * size


def logistic_tail(x: Column, location: float = SLOPE_LOCATION, scale: float = SLOPE_SCALE) -> Column:
    """P(s > x) under a logistic distribution."""
    return 1 / (1 + F.exp(F.least((x - location) / scale, F.lit(700.0))))


def logistic_tail_sql(x: str, location: float = SLOPE_LOCATION, scale: float = SLOPE_SCALE) -> str:
    return f"(1 / (1 + exp(least(({x} - {location}) / {scale}, 700.0))))"
