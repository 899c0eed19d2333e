"""Order-statistic cut-offs: regularised incomplete beta, its inverse, expected false positives."""

from __future__ import annotations

import math


def betainc(a: float, b: float, x: float) -> float:
    """I_x(a, b) by a continued fraction."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    if x > (a + 1) / (a + b + 2):
        return 1 - betainc(b, a, 1 - x)
    tiny = 1e-300
    c, d = 1.0, 1 / max(abs(1 - (a + b) * x / (a + 1)), tiny) * math.copysign(1, 1 - (a + b) * x / (a + 1))
    f = d
    for m in range(1, 5000):
        for step in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + step * d
            d = 1 / (d if abs(d) > tiny else tiny)
            c = 1 + step / c
            c = c if abs(c) > tiny else tiny
            f *= c * d
        if abs(c * d - 1) < 1e-14:
            break
    return math.exp(a * math.log(x) + b * math.log1p(-x) + math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b)) * f / a


def betaincinv(a: float, b: float, p: float) -> float:
    lo, hi = 0.0, 1.0
    for _ in range(200):
        mid = (lo + hi) / 2
        if betainc(a, b, mid) < p:
            lo = mid
        else:
            hi = mid
        if hi - lo < 1e-16:
            break
    return (lo + hi) / 2


def cutoff(n: int, k: int, eps: float) -> float:
    """The weight that k of n uniform weights stay under with probability 1 - eps; 1 for groups of at most k."""
    return 1.0 if n <= k else betaincinv(k, n - k + 1, 1 - eps)


def expected_false_positives(n: int, k: int, q: float) -> float:
    """Mean number of weights under q beyond the first k: E max(0, Binomial(n, q) - k)."""
    def log_pmf(j: int) -> float:
        return math.lgamma(n + 1) - math.lgamma(j + 1) - math.lgamma(n - j + 1) + j * math.log(q) + (n - j) * math.log1p(-q)

    if q <= 0:
        return 0.0
    if q >= 1:
        return float(n - k)
    short = sum((k - j) * math.exp(log_pmf(j)) for j in range(k))
    return n * q - k + short
