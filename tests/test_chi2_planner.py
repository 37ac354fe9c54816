import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sketchnn.functions import chi2
from sketchnn.operators.baselines.bucket_tables import jl_dims
from sketchnn.operators.baselines.collision_count import collision_prob, plan_counts
from sketchnn.operators.baselines.zorder_forest import tree_count
from sketchnn.plans import planner


def test_closed_forms():
    for x in (0.01, 0.5, 2.0, 7.7, 40.0, 400.0):
        assert chi2.chi2_cdf(1, x) == pytest.approx(math.erf(math.sqrt(x / 2)), abs=1e-12)
        assert chi2.chi2_cdf(2, x) == pytest.approx(1 - math.exp(-x / 2), abs=1e-12)
        assert chi2.chi2_cdf(6, x) == pytest.approx(1 - math.exp(-x / 2) * (1 + x / 2 + x * x / 8), abs=1e-12)
    assert chi2.chi2_cdf(5, 0) == 0 and chi2.chi2_cdf(5, math.inf) == 1 and chi2.chi2_inv(5, 0) == 0 and math.isinf(chi2.chi2_inv(5, 1))
    with pytest.raises(ValueError):
        chi2.chi2_cdf(0, 1)


@settings(max_examples=80, deadline=None)
@given(st.integers(1, 60), st.floats(1e-9, 1 - 1e-9))
def test_inverse(m, p):
    assert chi2.chi2_cdf(m, chi2.chi2_inv(m, p)) == pytest.approx(p, rel=1e-7, abs=1e-11)


@settings(max_examples=60, deadline=None)
@given(st.floats(1, 6), st.floats(1e-6, 10), st.floats(1e-6, 10), st.floats(0.01, 0.99))
def test_stop_test_without_the_law(c, delta2, best2, p):
    """Comparing the law's value with p and comparing squares with x_star are the same test."""
    x_star, x = chi2.chi2_inv(6, p), c * c * delta2 / best2
    if abs(x - x_star) > 1e-9 * x_star:
        assert (chi2.chi2_cdf(6, x) > p) == (c * c * delta2 > x_star * best2)


@pytest.mark.parametrize("m", [1, 2, 3, 6, 8, 15])
def test_column_form(spark, m):
    xs = [0.0, 0.3, 1.0, 5.5, 30.0]
    got = spark.createDataFrame([(x,) for x in xs], "x double").select("x", chi2.chi2_cdf_col(m, F.col("x")).alias("p")).collect()
    for r in got:
        assert r.p == pytest.approx(chi2.chi2_cdf(m, r.x), abs=1e-9)


# Fixed values: (c, wished share, m, tightened share, threshold).
GOLDEN = [(4, .005, 6, .002418, .1810), (9, .005, 3, .004048, .2551), (3, .005, 8, .003104, .1670), (2, .005, 15, .004889, .1511), (1.5, .005, 38, .004630, .1411), (4, .05, 3, .04398, .2650), (2, .1, 6, .09908, .2073), (4, .0005, 8, .000367, .1629)]


@pytest.mark.parametrize("c,share,m,tight,p", GOLDEN)
def test_plans(c, share, m, tight, p):
    got = planner.plan(1_000_000, c, share)
    assert got.m == m and got.cap_fraction == pytest.approx(tight, rel=1e-3) and got.confidence == pytest.approx(p, abs=1.1e-4)
    assert got.cap == math.ceil(got.cap_fraction * 1_000_000)


@pytest.mark.parametrize("c,tight,p", [(4, .00242, .1810), (3, .01209, .1865), (2, .09908, .2073), (1.5, .35649, .2569), (1.25, .69279, .3654), (1.2, .78808, .4200)])
def test_plans_of_six_dimensions(c, tight, p):
    got = planner.plan(1000, c, m=6)
    assert got.cap_fraction == pytest.approx(tight, abs=1e-5) and got.confidence == pytest.approx(p, abs=1.1e-4)


def test_edges_of_plans():
    none = planner.plan(1000, 1.1, m=6)
    assert none.cap == 1000 and none.confidence is None
    with pytest.raises(ValueError):
        none.x_star
    assert planner.plan(1, 4.0).cap == 1 and planner.plan(1000, 1.0).cap == 1000
    with pytest.raises(ValueError):
        planner.plan(0, 4.0)
    assert planner.plan(1000, 4.0).for_n(5000).cap == math.ceil(planner.plan(1000, 4.0).cap_fraction * 5000)


def test_worked_numbers(spark):
    assert chi2.chi2_inv(6, .1809) == pytest.approx(2.917726, abs=1e-6) and chi2.chi2_inv(2, .1809) == pytest.approx(.399098, abs=1e-6)
    assert planner.index_pages(1, 6, 1024) == pytest.approx(.005935, abs=1e-6)
    assert planner.worst_case_io(1, 6, 1024, .00242, 256) == pytest.approx(.008355, abs=1e-6)
    assert plan_counts().hashes == 215 and plan_counts().threshold == 69
    assert collision_prob(1, 1) == pytest.approx(.36875, abs=1e-5) and collision_prob(2, 1) == pytest.approx(.19542, abs=1e-5)
    assert [tree_count(n, d, b) for n, d, b in ((54_287, 192, 1024), (80_006, 512, 2048), (95_863, 1369, 4096), (8_288_062, 384, 2048))] == [101, 142, 179, 1247]
    assert jl_dims(1_000_000, 0.6) == 154
    assert chi2.repeats_for(0.01) == math.ceil(math.log(0.01) / math.log(0.5 + 1 / math.e))
    assert [r.m for r in planner.dims_growth_table(spark, [.05, .005, .0005], 4).orderBy(F.desc("cap_fraction")).collect()] == [3, 6, 8]
    assert chi2.tail_bound_dims(1_000_000, 5000, 4.0) > planner.plan(1_000_000, 4.0, .005).m
    for bad in (2, 3, 5, 1):
        with pytest.raises(ValueError):
            plan_counts(c=bad)


def test_law_of_projections():
    """(sketch distance / distance)^2 of one pair over many draws: mean m, variance 2m, and near and far events as bounded."""
    rng = np.random.default_rng(1)
    v = rng.normal(size=32)
    x = ((rng.standard_normal((4000, 6, 32)) @ v) ** 2).sum(axis=1) / (v @ v)
    assert abs(x.mean() - 6) < 0.25 and abs(x.var() - 12) < 1.5
    for kappa in (1.5, 2.0, 2.5528):
        for c in (1.0, 2.0, 4.0):
            p = chi2.far_prob(6, kappa, c)
            assert abs((x <= (kappa / c) ** 2).mean() - p) < 3 * math.sqrt(p * (1 - p) / 4000) + 1e-3
    assert chi2.near_prob(6, math.sqrt(chi2.chi2_inv(6, 1 - 1 / math.e))) == pytest.approx(1 - 1 / math.e)
