"""Student's t tail as a Catalyst expression, as Spark has no distribution functions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

PANELS = 1000


def log_gamma(x: Column) -> Column:
    """Stirling's series after a shift by 8: exact to about 1e-10 for x > 0."""
    shift = sum((F.ln(x + i) for i in range(8)), F.lit(0.0))
    y = x + 8
    y2 = y * y
    series = 1 / (12 * y) - 1 / (360 * y * y2) + 1 / (1260 * y * y2 * y2)
    return (y - 0.5) * F.ln(y) - y + 0.5 * math.log(2 * math.pi) + series - shift


def t_two_sided(t: Column, nu: Column) -> Column:
    """P(|T| >= |t|) with ``nu`` degrees of freedom, by Simpson's rule in the angle atan(t / sqrt(nu))."""
    a = F.atan(F.abs(t) / F.sqrt(nu))
    h = (math.pi / 2 - a) / PANELS
    # from the tail end, so that small probabilities do not cancel
    value = lambda i: F.pow(F.greatest(F.cos(a + h * i), F.lit(0.0)), nu - 1)
    inner = F.aggregate(F.sequence(F.lit(1), F.lit(PANELS - 1)), F.lit(0.0), lambda s, i: s + value(i) * F.when(i % 2 == 1, 4.0).otherwise(2.0))
    area = h / 3 * (value(F.lit(0)) + inner + value(F.lit(PANELS)))
    scale = 2 * F.exp(log_gamma((nu + 1) / 2) - log_gamma(nu / 2)) / math.sqrt(math.pi)
    return F.when(t == 0, F.lit(1.0)).otherwise(F.least(F.lit(1.0), scale * area))


def welch(m1: Column, v1: Column, n1: Column, m2: Column, v2: Column, n2: Column) -> tuple[Column, Column]:
    """(t, degrees of freedom) of two samples by their moments; null where both variances are 0 or a sample has one value."""
    a, b = v1 / n1, v2 / n2
    ok = (n1 >= 2) & (n2 >= 2) & (a + b > 0)
    t = F.when(ok, (m1 - m2) / F.sqrt(a + b))
    nu = F.when(ok, (a + b) * (a + b) / (a * a / (n1 - 1) + b * b / (n2 - 1)))
    return t, nu
