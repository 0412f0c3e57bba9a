"""Numeric helpers: rounding of results, grey levels, Student quantiles."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def r4(value: Column | str) -> Column:
    """Four digits, without a negative zero."""
    return F.round(value, 4) + F.lit(0.0)


def grey(rho: Column | str) -> Column:
    """0 (black) for perfect correlation to 255 (white) for none or undefined."""
    return F.coalesce(F.round(255 * (1 - F.abs(rho))).cast("int"), F.lit(255))


def _incomplete_beta(a: float, b: float, x: float) -> float:
    """Regularised incomplete beta by its continued fraction."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    if x > (a + 1) / (a + b + 2):
        return 1 - _incomplete_beta(b, a, 1 - x)
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) / a
    tiny, c, d = 1e-300, 1.0, 0.0
    total = 1.0
    for i in range(400):
        m = i // 2
        if i == 0:
            step = 1.0
        elif i % 2 == 0:
            step = m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m))
        else:
            step = -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))
        d = 1 / (1 + step * d or tiny)
        c = 1 + step / c or tiny
        total *= c * d
        if i and abs(c * d - 1) < 1e-15:
            break
    return front * (total - 1)


def student_cdf(t: float, freedom: float) -> float:
    tail = 0.5 * _incomplete_beta(freedom / 2, 0.5, freedom / (freedom + t * t))
    return 1 - tail if t > 0 else tail


def student_quantile(p: float, freedom: float) -> float:
    """t with P(T <= t) = p, by bisection on the upper tail."""
    if p < 0.5:
        return -student_quantile(1 - p, freedom)
    lo, hi = 0.0, 2.0
    while student_cdf(hi, freedom) < p and hi < 1e12:
        hi *= 2
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if student_cdf(mid, freedom) < p else (lo, mid)
        if hi - lo < 1e-13 * max(1.0, hi):
            break
    return (lo + hi) / 2
