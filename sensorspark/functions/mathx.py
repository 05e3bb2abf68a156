"""Scalar mathematics as column expressions."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

# Coefficients of a published rational-exponential fit of erfc (relative error below 1.2e-7).
ERFC = (-1.26551223, 1.00002368, 0.37409196, 0.09678418, -0.18628806, 0.27886807, -1.13520398, 1.48851587, -0.82215223, 0.17087277)


def col(c: str | Column) -> Column:
    return F.col(c) if isinstance(c, str) else c


def erfc_col(z: str | Column) -> Column:
    """Complementary error function of a double column."""
    z = col(z)
    size = F.abs(z)
    t = F.lit(1.0) / (F.lit(1.0) + F.lit(0.5) * size)
    poly = reduce(lambda acc, c: acc * t + F.lit(c), reversed(ERFC[:-1]), F.lit(ERFC[-1]))
    tail = t * F.exp(-size * size + poly)
    return F.when(z >= 0, tail).otherwise(F.lit(2.0) - tail)


def erfc_sql(z: str) -> str:
    """The same value for z >= 0 as SQL text."""
    t = f"(1.0/(1.0+0.5*({z})))"
    poly = reduce(lambda acc, c: f"({acc}*{t}+({c}))", reversed(ERFC[:-1]), f"({ERFC[-1]})")
    return f"({t}*exp(-({z})*({z})+{poly}))"


def tail_score(distance: Column, sigma: Column) -> Column:
    """Two-sided normal tail beyond ``distance`` from the mean; 1 at distance 0 and, without spread, only there."""
    spread = F.when(sigma > 0, sigma)
    tail = erfc_col(distance / (spread * F.lit(math.sqrt(2.0))))
    return F.coalesce(F.when(tail > 1, 1.0).otherwise(tail), F.when(distance <= 0, 1.0).otherwise(0.0))


def angle_of(slope: str | Column) -> Column:
    """Angle of a trend in radians."""
    return F.atan(col(slope))


def dot(a: str | Column, b: str | Column) -> Column:
    return F.aggregate(F.zip_with(col(a), col(b), lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine_angle(a: str | Column, b: str | Column) -> Column:
    """Angle between two vectors; null if either is zero."""
    size = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    cosine = dot(a, b) / F.when(size > 0, size)
    return F.when(size > 0, F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), cosine))))  # least and greatest pass over null


def round6(c: str | Column) -> Column:
    """Six digits; halves, also those that sums miss by their last bits, go up."""
    return F.floor(col(c) * 1_000_000 + 0.5001) / 1_000_000


def round6_sql(c: str) -> str:
    return f"floor(({c}) * 1000000 + 0.5001) / 1000000"
