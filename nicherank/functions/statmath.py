"""Tails of the F and chi-square distributions by continued fractions."""

from __future__ import annotations

from math import exp, lgamma, log


def beta_regularized(a: float, b: float, x: float) -> float:
    """Regularised incomplete beta function (modified Lentz's method)."""
    if x <= 0 or x >= 1:
        return 0.0 if x <= 0 else 1.0
    if x > (a + 1) / (a + b + 2):
        return 1 - beta_regularized(b, a, 1 - x)
    front = exp(lgamma(a + b) - lgamma(a) - lgamma(b) + a * log(x) + b * log(1 - x)) / a
    tiny, c, d, value = 1e-300, 1.0, 0.0, 1.0
    for i in range(2000):
        m = i // 2
        if i == 0:
            term = 1.0
        elif i % 2 == 0:
            term = m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m))
        else:
            term = -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))
        d = 1 / (1 + term * d or tiny)
        c = 1 + term / c or tiny
        value *= c * d
        if abs(c * d - 1) < 1e-14:
            break
    return front * (value - 1)


def f_cdf(x: float, df1: float, df2: float) -> float:
    return beta_regularized(df1 / 2, df2 / 2, df1 * x / (df1 * x + df2)) if x > 0 else 0.0


def f_critical(df1: float, df2: float, alpha: float = 0.05) -> float:
    """The value that an F ratio exceeds with probability ``alpha``."""
    lo, hi = 0.0, 1.0
    while 1 - f_cdf(hi, df1, df2) > alpha:
        hi *= 2
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if 1 - f_cdf(mid, df1, df2) > alpha else (lo, mid)
    return (lo + hi) / 2


def chi2_tail(x: float, df: float) -> float:
    """Probability that a chi-square variable exceeds ``x``."""
    a, x = df / 2, x / 2
    if x <= 0:
        return 1.0
    if x < a + 1:
        term = total = 1 / a
        n = a
        while abs(term) > abs(total) * 1e-15:
            n += 1
            term *= x / n
            total += term
        return 1 - total * exp(-x + a * log(x) - lgamma(a))
    tiny = 1e-300
    b = x + 1 - a
    c, d = 1 / tiny, 1 / b
    h = d
    for i in range(1, 2000):
        an = -i * (i - a)
        b += 2
        d = 1 / (an * d + b or tiny)
        c = b + an / c or tiny
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return h * exp(-x + a * log(x) - lgamma(a))
