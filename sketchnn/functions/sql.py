"""Functions for SQL: distances, the chi-square law, the planner and a search as table functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from sketchnn.functions.chi2 import chi2_cdf, chi2_inv
from sketchnn.plans.planner import plan


@udtf(returnType="n bigint, c double, asked double, m int, cap_fraction double, cap int, confidence double, x_star double")
class PlanSearch:
    """plan_search(n, c, cap_fraction): the plan as one row."""

    def eval(self, n: int, c: float, cap_fraction: float) -> Iterator[tuple]:
        p = plan(int(n), float(c), float(cap_fraction))
        yield int(n), float(c), float(cap_fraction), p.m, p.cap_fraction, p.cap, p.confidence, chi2_inv(p.m, p.confidence) if p.confidence is not None else None


@udtf(returnType="gram string, n bigint")
class NgramCounts:
    """ngram_counts(text, size): character n-grams of a lower-cased text with their counts."""

    def eval(self, text: str, size: int) -> Iterator[tuple]:
        counts: dict[str, int] = {}
        text = (text or "").lower()
        for i in range(len(text) - size + 1):
            counts[text[i : i + size]] = counts.get(text[i : i + size], 0) + 1
        yield from counts.items()


def kbest(k: int, d2: Column, id: Column) -> Column:
    """The k least (distance, id) of a group, ascending, as a grouped function."""
    @F.pandas_udf("array<struct<d2:double,id:bigint>>")
    def least(d2: pd.Series, id: pd.Series) -> list:
        order = pd.DataFrame({"d2": d2, "id": id}).sort_values(["d2", "id"]).head(k)
        return [{"d2": float(d), "id": int(i)} for d, i in zip(order["d2"], order["id"])]

    return least(d2, id)


def register(spark: SparkSession) -> None:
    """Make plan_search, ngram_counts, chi2_cdf and vec_l2 known to ``spark.sql``."""
    spark.udtf.register("plan_search", PlanSearch)
    spark.udtf.register("ngram_counts", NgramCounts)

    @F.pandas_udf("double")
    def chi2(m: pd.Series, x: pd.Series) -> pd.Series:
        return pd.Series([None if a != a or b != b else chi2_cdf(int(a), float(b)) for a, b in zip(m, x)], dtype="float64")

    spark.udf.register("chi2_cdf", chi2)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vec_l2(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))")


def walk_sql(candidates: str, c: float, x_star: float) -> str:
    """SQL for one neighbour over a view ``candidates(qid, id, delta2, dist2)``: the replay as windows."""
    return f"""
    WITH seen AS (
      SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos,
        min(dist2) OVER (PARTITION BY qid ORDER BY delta2, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before,
        min(dist2) OVER (PARTITION BY qid ORDER BY delta2, id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS best
      FROM {candidates}
    ), marked AS (
      SELECT *, min(CASE WHEN {c * c!r}D * delta2 > {x_star!r}D * before THEN 2 * pos
        WHEN (before IS NULL OR dist2 < before) AND {c * c!r}D * delta2 > {x_star!r}D * best THEN 2 * pos + 1 END) OVER (PARTITION BY qid) AS event FROM seen
    )
    SELECT qid, min_by(id, struct(dist2, id)) AS id, sqrt(min(dist2)) AS dist, count(*) AS points_fetched
    FROM marked WHERE event IS NULL OR 2 * pos < event GROUP BY qid
    """


def search_sql(spark: SparkSession, candidates: DataFrame, c: float, x_star: float) -> DataFrame:
    """The replay through ``spark.sql`` on a temporary view."""
    candidates.createOrReplaceTempView("sketch_candidates")
    return spark.sql(walk_sql("sketch_candidates", c, x_star))
