"""Chi-square tail and quantile, by the regularised incomplete gamma function."""

from __future__ import annotations

import math


def _lower_series(a: float, x: float) -> float:
    term = total = 1.0 / a
    k = a
    while abs(term) > 1e-16 * abs(total):
        k += 1
        term *= x / k
        total += term
    return total * math.exp(a * math.log(x) - x - math.lgamma(a))


def _upper_fraction(a: float, x: float) -> float:
    tiny = 1e-300
    b = x + 1 - a
    c, d = 1 / tiny, 1 / b
    h = d
    for i in range(1, 10_000):
        an = -i * (i - a)
        b += 2
        d = 1 / (an * d + b or tiny)
        c = b + an / c or tiny
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return h * math.exp(a * math.log(x) - x - math.lgamma(a))


def chi2_sf(value: float, df: float) -> float:
    """Chance that a chi-square variable exceeds ``value``; 1 where there is nothing to test."""
    if df <= 0 or value < 1e-9:
        return 1.0
    a, x = df / 2, value / 2
    return 1 - _lower_series(a, x) if x < a + 1 else _upper_fraction(a, x)


def chi2_ppf(level: float, df: float) -> float:
    """The value that a chi-square variable stays below with chance ``level``."""
    low, high = 0.0, max(1.0, df)
    while chi2_sf(high, df) > 1 - level:
        high *= 2
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_sf(mid, df) > 1 - level else (low, mid)
    return (low + high) / 2
