"""Student-t and chi-square quantiles without scipy: continued fractions inverted by bisection."""

from __future__ import annotations

from functools import lru_cache
from math import exp, inf, lgamma, log, sqrt

from pyspark.sql import DataFrame, SparkSession


def _beta_fraction(a: float, b: float, x: float) -> float:
    tiny = 1e-300
    c, d = 1.0, 1.0 - (a + b) * x / (a + 1)
    d = 1 / (d or tiny)
    out = d
    for m in range(1, 500):
        for top in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d, c = 1 + top * d, 1 + top / c
            d, c = 1 / (d or tiny), c or tiny
            out *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return out


def beta_cdf(a: float, b: float, x: float) -> float:
    """Regularised incomplete beta function."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    front = exp(lgamma(a + b) - lgamma(a) - lgamma(b) + a * log(x) + b * log(1 - x))
    return front * _beta_fraction(a, b, x) / a if x < (a + 1) / (a + b + 2) else 1 - front * _beta_fraction(b, a, 1 - x) / b


def t_cdf(t: float, df: float) -> float:
    tail = beta_cdf(df / 2, 0.5, df / (df + t * t)) / 2
    return 1 - tail if t >= 0 else tail


def gamma_cdf(a: float, x: float) -> float:
    """Regularised lower incomplete gamma function."""
    if x <= 0:
        return 0.0
    front = exp(a * log(x) - x - lgamma(a))
    if x < a + 1:
        term = total = 1 / a
        k = a
        while abs(term) > abs(total) * 1e-16:
            k += 1
            term *= x / k
            total += term
        return front * total
    b, c = x + 1 - a, 1e300
    d = out = 1 / b
    for i in range(1, 2000):
        b += 2
        d = 1 / (b - i * (i - a) * d)
        c = b - i * (i - a) / c
        out *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return 1 - front * out


def _inverted(cdf, p: float, low: float, high: float) -> float:
    while cdf(high) < p:
        high *= 2
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if cdf(mid) < p else (low, mid)
        if high - low < 1e-13 * max(1.0, high):
            break
    return (low + high) / 2


@lru_cache(maxsize=20_000)
def t_quantile(df: int, confidence: float) -> float:
    """Two-sided quantile: P(|T| <= q) = confidence."""
    return inf if df < 1 else _inverted(lambda t: t_cdf(t, df), (1 + confidence) / 2, 0.0, 8.0)


@lru_cache(maxsize=20_000)
def chi2_quantile(df: int, p: float) -> float:
    return _inverted(lambda x: gamma_cdf(df / 2, x / 2), p, 0.0, df + 10 * sqrt(2 * df) + 10)


def t_values(most: int, confidence: float) -> list[tuple[int, float]]:
    """(degrees of freedom, quantile) for 1 to ``most``; beyond, the last serves."""
    return [(k, round(t_quantile(k, confidence), 10)) for k in range(1, most + 1)]


def t_table(spark: SparkSession, most: int, confidence: float) -> DataFrame:
    return spark.createDataFrame(t_values(most, confidence), "df long, t double")
