"""The chi-square law of squared sketch distances.

A sketch of m Gaussian projections keeps distances so that (sketch distance / distance)^2
follows the chi-square law with m degrees of freedom, for every point. All that the search
methods need of it is here: the distribution function, its inverse, a Column form, and the
bounds that the planner and the tests use. Everything but the Column runs on the driver.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Success probability that the cap guarantees: 1/2 - 1/e.
BASE_SUCCESS = 0.5 - 1 / math.e


def chi2_cdf(m: int, x: float) -> float:
    """P(chi-square with m degrees of freedom <= x): the regularised lower incomplete gamma function of (m/2, x/2)."""
    if m < 1:
        raise ValueError("degrees of freedom must be positive")
    if x <= 0:
        return 0.0
    if math.isinf(x):
        return 1.0
    a, z = m / 2, x / 2
    front = math.exp(a * math.log(z) - z - math.lgamma(a))
    if z < a + 1:
        term = total = 1 / a
        n = a
        while abs(term) > 1e-17 * abs(total):
            n += 1
            term *= z / n
            total += term
        return min(1.0, front * total)
    # Continued fraction of the upper tail, evaluated with the modified Lentz recurrence.
    tiny = 1e-300
    b = z + 1 - a
    c, d = 1 / tiny, 1 / b
    h = d
    for i in range(1, 10_000):
        an = -i * (i - a)
        b += 2
        d = 1 / ((an * d + b) or tiny)
        c = (b + an / c) or tiny
        h *= d * c
        if abs(d * c - 1) < 1e-16:
            break
    return max(0.0, 1 - front * h)


def chi2_inv(m: int, p: float) -> float:
    """The x at which ``chi2_cdf`` reaches p; 0 for p <= 0, infinity for p >= 1."""
    if p <= 0:
        return 0.0
    if p >= 1:
        return math.inf
    low, high = 0.0, float(m)
    while chi2_cdf(m, high) < p:
        low, high = high, 2 * high
    # Small p sit close to 0, where halving alone gains digits slowly.
    if low == 0.0:
        low = high
        while chi2_cdf(m, low) >= p and low > 1e-300:
            low, high = low / 4, low
    for _ in range(200):
        mid = (low + high) / 2
        if mid in (low, high):
            break
        if chi2_cdf(m, mid) < p:
            low = mid
        else:
            high = mid
    return (low + high) / 2


def chi2_cdf_col(m: int, x: Column) -> Column:
    """``chi2_cdf`` of a Column, in arithmetic that Spark compiles. Even m have a closed form; odd m go through ``chi2_cdf_udf``."""
    if m % 2:
        return chi2_cdf_udf(m)(x)
    z = x / F.lit(2.0)
    term = total = F.lit(1.0)
    for j in range(1, m // 2):
        term = term * z / F.lit(float(j))
        total = total + term
    return F.when(x <= 0, F.lit(0.0)).otherwise(F.lit(1.0) - F.exp(-z) * total)


def chi2_cdf_udf(m: int):
    """``chi2_cdf`` for any m as a vectorised function, for odd m only: there is no closed form to compile."""
    @F.pandas_udf("double")
    def cdf(x: pd.Series) -> pd.Series:
        return x.map(lambda v: None if v != v else chi2_cdf(m, v))

    return cdf


def near_prob(m: int, kappa: float) -> float:
    """P(a point's sketch distance is at most kappa times its distance)."""
    return chi2_cdf(m, kappa * kappa)


def far_prob(m: int, kappa: float, c: float) -> float:
    """Bound of P(a point over c times as far as another sketches within kappa times the other's distance)."""
    return chi2_cdf(m, (kappa / c) ** 2)


def tail_bound_dims(n: int, cap: int, c: float) -> int:
    """Dimensions that closed-form tail inequalities call for; the exact distribution needs fewer."""
    eps = min(cap / (2 * n), 1 / math.e)
    t = math.log(1 / eps)
    for m in range(1, 100_000):
        upper, lower = m + 2 * math.sqrt(t * m) + 2 * t, m - 2 * math.sqrt(t * m)
        if lower > 0 and upper / lower <= c * c:
            return m
    raise ValueError("no dimension satisfies the bound")


def repeats_for(delta: float, success: float = BASE_SUCCESS) -> int:
    """Independent searches of which the best fails with probability at most ``delta``."""
    return max(1, math.ceil(math.log(delta) / math.log(1 - success)))
