"""Statistics of the clustering model: bin rules, tests, quantiles (pure Python)."""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np


def bins_log(n: int) -> int:
    """Logarithmic bin rule."""
    return math.ceil(1 + math.log2(n)) if n > 0 else 1


def bins_cuberoot(n: int) -> int:
    """Smallest m with m**3 >= n, in exact integers."""
    m = max(1, round(n ** (1 / 3)) if n > 0 else 1)
    while m**3 < n:
        m += 1
    while m > 1 and (m - 1) ** 3 >= n:
        m -= 1
    return m


def _gamma_p(a: float, x: float) -> float:
    """Lower regularised incomplete gamma: series below a + 1, continued fraction above."""
    if x <= 0:
        return 0.0
    scale = a * math.log(x) - x - math.lgamma(a)
    if x < a + 1:
        term = total = 1 / a
        k = a
        while abs(term) > 1e-16 * abs(total):
            k += 1
            term *= x / k
            total += term
        return min(1.0, total * math.exp(scale))
    b, c = x + 1 - a, 1e300
    d = 1 / b
    h = d
    for i in range(1, 100_000):
        an = -i * (i - a)
        b += 2
        d = 1 / (an * d + b or 1e-300)
        c = b + an / c or 1e-300
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return 1 - h * math.exp(scale)


@lru_cache(maxsize=65536)
def chi2_quantile(p: float, df: int) -> float:
    """Value that a chi-square variable of ``df`` degrees stays below with probability p."""
    lo, hi = 0.0, df + 20 * math.sqrt(2 * df) + 80
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if _gamma_p(df / 2, mid / 2) < p else (lo, mid)
    return (lo + hi) / 2


@lru_cache(maxsize=4096)
def normal_upper(alpha: float) -> float:
    """z with upper tail ``alpha``, also where alpha is as small as 1e-300."""

    def log_tail(z: float) -> float:
        if z < 35:
            return math.log(math.erfc(z / math.sqrt(2)) / 2)
        return -z * z / 2 - math.log(z * math.sqrt(2 * math.pi)) + math.log1p(-1 / z**2)

    lo, hi, want = -40.0, 60.0, math.log(alpha)
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if log_tail(mid) > want else (lo, mid)
    return (lo + hi) / 2


def poisson_tail(k: float, lam: float) -> float:
    """P(X >= k) for mean ``lam``."""
    return 1.0 if k <= 0 else _gamma_p(k, lam) if lam > 0 else 0.0


def poisson_exceeds(k: float, lam: float, alpha: float, method: str = "gauss") -> bool:
    """Whether ``k`` is too many for a Poisson mean ``lam``: by the exact tail, or by the
    number of standard deviations that ``alpha`` allows."""
    if lam <= 0 or k <= lam:
        return False
    if method == "exact":
        return poisson_tail(k, lam) < alpha
    return k - lam > normal_upper(alpha) * math.sqrt(lam)


def effect(k: float, lam: float) -> float:
    """Relative deviation from the expectation."""
    return (k - lam) / lam if lam > 0 else 0.0


def is_significant(k: float, lam: float, alpha: float = 1e-2, theta: float = 0.35, method: str = "gauss") -> bool:
    """Poisson test and effect size together; ``theta=0`` leaves the Poisson test alone."""
    return lam > 0 and poisson_exceeds(k, lam, alpha, method) and (theta <= 0 or effect(k, lam) >= theta)


def expected_given(support: float, width: float) -> float:
    return support * width


def expected_uniform(n: float, widths) -> float:
    return n * math.prod(widths)


def chi2_uniform(counts, alpha: float = 1e-3) -> tuple[float, bool]:
    """Statistic against equal bins, and whether the bins are too uneven."""
    c = np.asarray(counts, float)
    total = c.sum()
    if len(c) < 2 or total == 0:
        return 0.0, False
    stat = float(len(c) * (c**2).sum() / total - total)
    return stat, stat > chi2_quantile(1 - alpha, len(c) - 1)


def poisson_drift(mu: float, ratio: float = 1.01) -> tuple[float, float]:
    """Both tails at ``ratio`` times the mean (normal form): how a fixed relative
    deviation turns significant as the mean grows."""
    z = (ratio - 1) * math.sqrt(mu)
    upper = math.erfc(z / math.sqrt(2)) / 2
    return upper, 1 - upper
