"""Special functions without scipy: log gamma, digamma, normal distribution, chi-square cut-offs."""

from __future__ import annotations

import math

import numpy as np

lgamma = np.vectorize(math.lgamma, otypes=[float])
erf = np.vectorize(math.erf, otypes=[float])


def digamma(x) -> np.ndarray:
    """Recurrence up to 6, then the asymptotic series."""
    x = np.array(x, float, ndmin=1)
    out = np.zeros_like(x)
    for _ in range(6):
        low = x < 6
        out[low] -= 1 / x[low]
        x = np.where(low, x + 1, x)
    f = 1 / (x * x)
    return out + np.log(x) - 0.5 / x - f * (1 / 12 - f * (1 / 120 - f * (1 / 252 - f / 240)))


def normal_cdf(x) -> np.ndarray:
    return 0.5 * (1 + erf(np.asarray(x, float) / math.sqrt(2)))


def normal_quantile(q: float) -> float:
    """By bisection on the distribution function."""
    lo, hi = -40.0, 40.0
    for _ in range(200):
        mid = (lo + hi) / 2
        if 0.5 * math.erfc(-mid / math.sqrt(2)) < q:
            lo = mid
        else:
            hi = mid
    return (lo + hi) / 2


def chi_square_cutoff(q: float, df: int) -> float:
    """Exact for 1 and 2 degrees of freedom, Wilson-Hilferty beyond."""
    if df == 2:
        return -2 * math.log(1 - q)
    if df == 1:
        return normal_quantile((1 + q) / 2) ** 2
    z = normal_quantile(q)
    return df * (1 - 2 / (9 * df) + z * math.sqrt(2 / (9 * df))) ** 3
