"""The forest and the counting table are sorted and counted where the vectors are read: what is written does not grow with trees or hashes."""

import os

import numpy as np
import pytest

from sketchnn.operators.baselines import zorder_forest as forest
from sketchnn.operators.baselines.collision_count import collision_count, plan_counts
from sketchnn.operators.baselines.common import draw, projection_range
from sketchnn.plans.storage import shared_dir

D, N, TREES, HASHES = 16, 400, 6, 5


@pytest.fixture(scope="module")
def data(spark):
    rng = np.random.default_rng(5)
    x = np.round(rng.normal(size=(6, D))[rng.integers(6, size=N)] * 4 + rng.normal(size=(N, D)), 1) * rng.choice([1, 3], size=(N, 1))
    q = x[:7] + rng.normal(size=(7, D)) * 0.2
    base = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>").repartition(3)
    return x, q, base, spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(q)], "qid long, qvec array<double>")


def rows_written(spark, run):
    """The most rows of any table that ``run`` writes."""
    folder = shared_dir(spark)
    here = lambda: {p for p in os.listdir(folder.removeprefix("file://")) if "-" in p}
    before = here()
    run()
    return max(spark.read.parquet(f"{folder}/{p}").count() for p in here() - before if any(f.endswith(".parquet") for f in os.listdir(f"{folder}/{p}".removeprefix("file://"))))


def test_no_table_of_all_trees_or_hashes(data, spark):
    _, _, base, queries = data
    few = queries.limit(2)
    assert rows_written(spark, lambda: forest.zorder_forest(base, few, 1, D, trees=40, n=N, budget=20).collect()) < N * 40 / 10
    assert rows_written(spark, lambda: collision_count(base, few, 1, D, n=N).collect()) < N * plan_counts().hashes / 10


@pytest.mark.parametrize("sampled", [8, 50, 4096])
def test_near_rows_against_a_loop(data, spark, monkeypatch, sampled):
    """Prefixes, their order and leaf pages are those of whole sorted trees, whatever the sample makes of them."""
    x, q, base, queries = data
    monkeypatch.setattr(forest, "SAMPLED", sampled)
    drawn = [draw(HASHES, D, 1.0, 11 + t) for t in range(TREES)]
    directions, offsets = np.concatenate([a for a, _ in drawn]), np.concatenate([o for _, o in drawn])
    lo, hi = projection_range([(base, "vec"), (queries, "qvec")], directions)
    both = np.concatenate([x, q]) @ directions.T
    assert lo == pytest.approx(both.min()) and hi == pytest.approx(both.max())
    bits, reach, wanted, per_page = forest.key_bits(lo, hi, 1.0), 9, 25, 2
    keys = lambda df, *c: {(r[0], r["tree"]): r["key"] for r in forest._keys(df, *c, drawn, 1.0, lo, bits).collect()}
    rows, asked = keys(base, "id", "vec"), keys(queries, "qid", "qvec")
    want = {i: {} for i in range(len(q))}
    for tree in range(TREES):
        order = sorted((rows[i, tree], i) for i in range(N))
        for i in range(len(q)):
            key = asked[i, tree]
            at = sum(k <= key for k, _ in order)
            for spot in range(max(0, at - reach), min(N, at + reach)):
                v = len(os.path.commonprefix([order[spot][0], key]))
                found = (-v, tree * (N // per_page + 1) + spot // per_page)
                want[i][order[spot][1]] = min(found, want[i].get(order[spot][1], found))
    shared = spark.sparkContext.broadcast(directions)
    got = {i: [] for i in range(len(q))}
    for r in forest._nearest_prefixes(base, queries, TREES, directions, shared, offsets, 1.0, lo, bits, reach, wanted, N, per_page).collect():
        got[r.qid].append((-r.v, r.id, r.page))
    for i in want:
        assert sorted(got[i])[:wanted] == sorted((v, j, page) for j, (v, page) in want[i].items())[:wanted]
