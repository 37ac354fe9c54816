"""From (n, c, cap) to sketch dimensions, tightened cap and confidence threshold."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.functions.chi2 import BASE_SUCCESS, chi2_cdf, chi2_inv

_NEAR = 1 - 1 / math.e
_SLACK = 1e-12


@dataclass(frozen=True)
class SearchPlan:
    """What a search needs to know; all of it fixed before any row is read."""

    n: int
    m: int
    c: float
    cap_fraction: float  # tightened: share of the points that a search may fetch
    confidence: float | None  # None: no threshold joins both stops at this ratio
    kappa2: float  # squared sketch distance, in units of the distance, that a near point keeps with probability 1 - 1/e

    @property
    def cap(self) -> int:
        """Points a search may fetch at most, for one neighbour."""
        return max(1, min(self.n, math.ceil(self.cap_fraction * self.n)))

    @property
    def x_star(self) -> float:
        """The stop test in squared distances: c^2 * sketch^2 > x_star * best^2."""
        if self.confidence is None:
            raise ValueError("this ratio has no confidence threshold; use capped or confident")
        return chi2_inv(self.m, self.confidence)

    def for_n(self, n: int) -> SearchPlan:
        """The same plan after the table has grown or shrunk: the cap follows n, the rest does not depend on it."""
        return SearchPlan(n, self.m, self.c, self.cap_fraction, self.confidence, self.kappa2)


def tightened_fraction(m: int, c: float) -> float:
    """Twice the chance that a far point passes where a near one does with probability 1 - 1/e: the cap, as a share of n."""
    return 2 * chi2_cdf(m, chi2_inv(m, _NEAR) / (c * c))


def smallest_dims(cap_fraction: float, c: float, most: int = 4096) -> int:
    """Least m whose tightened cap is within ``cap_fraction``."""
    for m in range(1, most + 1):
        if tightened_fraction(m, c) <= cap_fraction * (1 + _SLACK):
            return m
    raise ValueError(f"no sketch of up to {most} dimensions meets this cap; raise c or the cap")


def confidence_for(m: int, cap_fraction: float, c: float, success: float = BASE_SUCCESS) -> float | None:
    """Least threshold p with p - Psi(Psi^-1(p) / c^2) / cap_fraction >= success, or None.

    What is subtracted grows with p too, so the condition holds between two crossings if at
    all: a scan finds the first point where it holds, and bisection the crossing before it.
    """
    def margin(p: float) -> float:
        return p - chi2_cdf(m, chi2_inv(m, p) / (c * c)) / cap_fraction - success

    grid = [success + (1 - success) * i / 2000 for i in range(2000)]
    hit = next((i for i, p in enumerate(grid) if margin(p) >= 0), None)
    if hit is None:
        return None
    if hit == 0:
        return grid[0]
    low, high = grid[hit - 1], grid[hit]
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (low, mid) if margin(mid) >= 0 else (mid, high)
    return high


def plan(n: int, c: float, cap_fraction: float = 0.005, m: int | None = None, success: float = BASE_SUCCESS) -> SearchPlan:
    """Plan a search for ratio ``c`` among ``n`` points: given a wished cap as a share of n, or fixed dimensions ``m``.

    For c = 1 no cap below n is valid: cap_fraction becomes 1 and only ``confident`` applies.
    """
    if n < 1 or c < 1:
        raise ValueError("n must be positive and c at least 1")
    dims = m or (smallest_dims(cap_fraction, c) if c > 1 else 6)
    share = min(1.0, tightened_fraction(dims, c))
    return SearchPlan(n, dims, c, share, confidence_for(dims, share, c, success) if share < 1 else None, chi2_inv(dims, _NEAR))


def dims_growth_table(spark: SparkSession, fractions: list[float], c: float) -> DataFrame:
    """Sketch dimensions against the wished cap: they grow with the logarithm of 1 / share."""
    return spark.createDataFrame([(f, smallest_dims(f, c)) for f in fractions], "cap_fraction double, m int")


def with_dims(wished: DataFrame, c: float, most: int = 64) -> DataFrame:
    """``wished(.., cap_fraction)`` with ``m``: ``smallest_dims`` of each row, null where ``most`` dimensions are not enough."""
    fits = [F.when(F.lit(tightened_fraction(m, c)) <= F.col("cap_fraction") * (1 + _SLACK), F.lit(m)) for m in range(1, most + 1)]
    return wished.withColumn("m", F.coalesce(*fits))


def plan_points(points: DataFrame, settings: list[tuple[float, float]]) -> DataFrame:
    """``points(.., n)`` with a plan for each (c, wished cap share) of ``settings``. All of a plan but its cap is the same for any n, so the rows of ``points`` stay where they are."""
    rows = [(c, f, p.m, p.cap_fraction, p.confidence) for c, f in settings for p in [plan(1, c, f)]]
    made = points.sparkSession.createDataFrame(rows, "c double, asked double, m int, share double, confidence double")
    cap = F.greatest(F.lit(1), F.least("n", F.ceil(F.col("share") * F.col("n")))).cast("int")
    return points.join(F.broadcast(made)).select(*points.columns, "c", "asked", "m", F.round("share", 6).alias("cap_fraction"), cap.alias("cap"), F.round("confidence", 4).alias("confidence"))


def expected_fetch_fraction(m: int, p: float, c: float) -> float:
    """Worst-case expected share of points that ``confident`` fetches."""
    return chi2_cdf(m, chi2_inv(m, p) / (c * c))


def index_pages(n: int, m: int, page_words: int) -> float:
    """Pages of a tree over n sketches of m numbers: a point is m words and an inner entry 2m + 1."""
    return n * m / (page_words - 2 * m - 1)


def worst_case_io(n: int, m: int, page_words: int, cap: float, d: int) -> float:
    """Pages a capped search reads at worst: each point it may fetch, and the whole index."""
    return cap * math.ceil(d / page_words) + index_pages(n, m, page_words)


def scan_pages(n: int, d: int, page_words: int) -> int:
    """Pages of a linear scan."""
    return math.ceil(n * d / page_words)
