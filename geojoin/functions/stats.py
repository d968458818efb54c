"""Driver-side statistics of a few numbers: tail of chi-square, quantile of t, Kolmogorov-Smirnov level."""

from __future__ import annotations

import math


def gamma_q(a: float, x: float) -> float:
    """Regularised upper incomplete gamma function, by its series below a + 1 and by a continued fraction above."""
    if x <= 0 or a <= 0:
        return 1.0
    front = math.exp(-x + a * math.log(x) - math.lgamma(a))
    if x < a + 1:
        term = total = 1.0 / a
        n = a
        while abs(term) > abs(total) * 1e-15:
            n += 1
            term *= x / n
            total += term
        return max(0.0, 1.0 - total * front)
    tiny = 1e-300
    b = x + 1 - a
    c, d = 1 / tiny, 1 / b
    h = d
    for i in range(1, 100_000):
        an = -i * (i - a)
        b += 2
        d = 1 / (an * d + b or tiny)
        c = b + an / c or tiny
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return min(1.0, front * h)


def chi2_pvalue(statistic: float, freedom: int) -> float:
    return gamma_q(freedom / 2, statistic / 2) if freedom > 0 else 1.0


def _t_tail(t: float, df: int) -> float:
    """P(T > t) by Simpson's rule over the density."""
    norm = math.exp(math.lgamma((df + 1) / 2) - math.lgamma(df / 2)) / math.sqrt(df * math.pi)
    density = lambda x: norm * (1 + x * x / df) ** (-(df + 1) / 2)
    n = 2000
    h = t / n
    return 0.5 - h / 3 * sum(density(i * h) * (1 if i in (0, n) else 4 if i % 2 else 2) for i in range(n + 1))


def t_quantile(level: float, df: int) -> float:
    """Two-sided quantile of Student's t: P(|T| <= q) = level."""
    low, high = 0.0, 1000.0
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if 2 * _t_tail(mid, df) > 1 - level else (low, mid)
    return (low + high) / 2


def mean_interval(values: list[float], level: float = 0.95) -> tuple[float, float, float]:
    """Mean and t-interval of repeated runs."""
    n = len(values)
    mean = sum(values) / n
    if n < 2:
        return mean, mean, mean
    half = t_quantile(level, n - 1) * math.sqrt(sum((v - mean) ** 2 for v in values) / (n - 1) / n)
    return mean, mean - half, mean + half


def intervals_overlap(a: tuple[float, float], b: tuple[float, float]) -> bool:
    return a[0] <= b[1] and b[0] <= a[1]


def ks_delta(level: float, n1: int, n2: int) -> float:
    """Bound on the distance of two empirical distributions at a two-sample Kolmogorov-Smirnov level."""
    return math.sqrt(-0.5 * math.log(level / 2)) * math.sqrt((n1 + n2) / (n1 * n2))
