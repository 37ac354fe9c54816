import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchnn.functions.chi2 import chi2_inv
from sketchnn.operators import search
from sketchnn.operators.exact import exact_knn, exact_knn_plain
from sketchnn.plans.index import append, build_index, compact, delete, open_index, write_index
from sketchnn.plans.planner import plan
from tests.loop import walk

D, N = 20, 300


@pytest.fixture(scope="module")
def data(spark):
    rng = np.random.default_rng(0)
    centres = rng.normal(size=(12, D)) * 3
    x = centres[rng.integers(12, size=N)] + rng.normal(size=(N, D)) * 0.6
    q = np.concatenate([x[:3], centres[rng.integers(12, size=9)] + rng.normal(size=(9, D)) * 0.6])
    base = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    queries = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(q)], "qid long, qvec array<double>")
    index = build_index(base.repartition(3), plan(N, 4, m=6), D, rows_per_block=16)
    return x, q, base, queries, index


def rows(df):
    out = {}
    for r in df.orderBy("qid", "rank").collect():
        out.setdefault(r.qid, ([], r.points_fetched, r.stop_reason))[0].append(r.id)
    return out


@pytest.mark.parametrize("k,cap,c,p", [(1, 40, 4.0, 0.1809), (1, 300, 1.0, 0.7), (1, 25, 1.5, 0.3), (1, 300, 1.0, 0.999999), (5, 44, 4.0, 0.1809), (5, 300, 1.2, 0.5), (1, 300, 4.0, 0.0), (3, 2000, 1.0, 0.95)])
def test_waves_equal_the_loop(data, k, cap, c, p):
    x, q, _, queries, index = data
    x_star = chi2_inv(6, p)
    want = {i: walk(x, np.arange(N), v, index.directions, k, min(cap, N), c, x_star) for i, v in enumerate(q)}
    held, _ = search._waves(index, queries, k, min(cap, N), x_star / (c * c))
    walked = search._fetched(index, held, queries).persist()
    run = lambda rows, how: search.progressive_window(rows, N, min(cap, N), c, x_star) if how == "window" else getattr(search, f"progressive_{how}")(rows, N, min(cap, N), k, c, x_star)
    assert rows(search.progressive(index, queries, k, min(cap, N), c, x_star)) == want
    for replay in ("window", "fold", "kernel", "bins") if k == 1 else ("fold", "kernel", "bins"):
        assert rows(run(walked, replay)) == want, replay


def test_all_stop_reasons_occur(data):
    x, q, _, queries, index = data
    seen = set()
    for cap, c, p in ((10, 1.0, 0.9), (300, 4.0, 0.18), (300, 1.0, 0.999999), (300, 1.0, 0.5)):
        seen |= {r.stop_reason for r in search.progressive(index, queries, 1, cap, c, chi2_inv(6, p)).collect()}
    seen |= {r.stop_reason for r in search.progressive(index, queries, 1, N, 1.0, 1e12).collect()}
    assert seen == {"cap", "exhausted", "confidence_pre", "confidence_post"}


def test_capped_and_guarantees(data):
    x, q, _, queries, index = data
    p = index.plan
    got = rows(search.capped(index, queries, k=2))
    for i, v in enumerate(q):
        assert got[i] == walk(x, np.arange(N), v, index.directions, 2, p.cap + 1, 4, np.inf)
    near = {r.qid: r.dist for r in search.dual_stop(index, queries).collect()}
    for r in search.capped(index, queries).collect():
        assert r.dist <= near[r.qid] + 1e-12 and r.points_fetched == p.cap
    tuned = search.tuned_dual_stop(index, queries, 1.5).collect()
    assert {r.guaranteed_ratio for r in tuned} <= {1.5, 4.0}
    assert all(r.guaranteed_ratio is None for r in search.tuned_dual_stop(index, queries, 1.5, max_points=0 + 1).collect() if r.stop_reason == "cap" and p.cap > 1)
    with pytest.raises(ValueError):
        search.tuned_dual_stop(index, queries, 4.0)
    with pytest.raises(ValueError):
        search.confident(index, queries, 1.0, 1.0)


def test_exact(data):
    x, q, base, queries, _ = data
    d = np.sqrt(((q[:, None] - x[None]) ** 2).sum(axis=2))
    want = {(i, r + 1): int(np.lexsort((np.arange(N), d[i]))[r]) for i in range(len(q)) for r in range(7)}
    for f in (exact_knn, exact_knn_plain):
        assert {(r.qid, r.rank): r.id for r in f(base, queries, 7).collect()} == want
    tied = base.filter("id < 40").unionByName(base.filter("id < 40").withColumn("id", F.col("id") + 1000))
    assert {(r.qid, r.rank): r.id for r in exact_knn(tied, queries, 3).collect()} == {(r.qid, r.rank): r.id for r in exact_knn_plain(tied, queries, 3).collect()}


def test_updates_equal_a_fresh_build(spark, data, tmp_path):
    x, q, base, queries, index = data
    x_star = chi2_inv(6, 0.6)
    part = build_index(base.filter("id < 200"), plan(200, 4, m=6), D, rows_per_block=16)
    grown = append(part, base.filter("id >= 200"), rows_per_block=16)
    want = rows(search.progressive(index, queries, 1, N, 1.1, x_star))
    assert rows(search.progressive(grown, queries, 1, N, 1.1, x_star)) == want
    write_index(grown, str(tmp_path / "index"))
    assert rows(search.progressive(open_index(spark, str(tmp_path / "index")), queries, 1, N, 1.1, x_star)) == want
    fewer = delete(grown, base.filter("id % 3 = 0").select("id"))
    keep = np.array([i for i in range(N) if i % 3])
    want = {i: walk(x[keep], keep, v, index.directions, 1, len(keep), 1.1, x_star) for i, v in enumerate(q)}
    assert fewer.plan.n == len(keep)
    assert rows(search.progressive(fewer, queries, 1, len(keep), 1.1, x_star)) == want
    assert rows(search.progressive(compact(fewer, 16), queries, 1, len(keep), 1.1, x_star)) == want


def test_grouped_vectors(spark, data, tmp_path):
    """Vectors laid out by groups of blocks: the same answers, through updates and a reopening, and the join reads on the folder's name."""
    x, q, base, queries, index = data
    x_star = chi2_inv(6, 0.6)
    grouped = append(build_index(base.filter("id < 250"), plan(250, 4, m=6), D, rows_per_block=16, group=True), base.filter("id >= 250"), 16)
    want = rows(search.progressive(index, queries, 2, N, 1.1, x_star))
    assert rows(search.progressive(grouped, queries, 2, N, 1.1, x_star)) == want
    write_index(grouped, str(tmp_path / "index"))
    again = open_index(spark, str(tmp_path / "index"))
    assert again.grouped and rows(search.progressive(again, queries, 2, N, 1.1, x_star)) == want
    assert rows(search.progressive(compact(again, 16), queries, 2, N, 1.1, x_star)) == want
    few = search.nearest_sketches(again, search.sketch_queries(again, queries.limit(1)), 3)
    plan_text = search.fetch(again, few, queries)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [grp" in plan_text or "grp IN" in plan_text or "(grp#" in plan_text.split("PartitionFilters")[1][:200]


def test_blocks_are_pruned_and_join(spark, data):
    _, _, base, queries, index = data
    blocks = index.blocks.count()
    touched = [r.blocks_touched for r in search.dual_stop(index, queries).collect()]
    assert max(touched) <= blocks and np.mean(touched) < blocks


def test_join_of_blocks(spark, data):
    """The block join of all 300 rows, over several blocks on either side, against the loop; deletions are seen."""
    x, _, base, _, index = data
    left = base.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    p = index.plan
    plans = {search.capped: (4.0, np.inf), search.dual_stop: (4.0, p.x_star), search.tuned_dual_stop: (1.5, p.x_star)}
    for method, (c, x_star) in plans.items():
        got = rows(search.ann_join(index, left, 2, method, c_fine=1.5 if method is search.tuned_dual_stop else None, rows_per_block=40))
        want = {i: walk(x, np.arange(N), v, index.directions, 2, p.cap + 1, c, x_star) for i, v in enumerate(x)}
        assert got == want
    fewer = delete(index, base.filter("id % 3 = 0").select("id"))
    keep = np.array([i for i in range(N) if i % 3])
    got = rows(search.ann_join(fewer, left, 1, search.capped))
    assert got == {i: walk(x[keep], keep, v, index.directions, 1, fewer.plan.cap, 4, np.inf) for i, v in enumerate(x)}
    with pytest.raises(ValueError):
        search.ann_join(index, left, 1, search.confident)


@pytest.mark.parametrize("held", [0, 1000])
def test_join_without_pairs(spark, data, monkeypatch, held):
    """No pair of a query and a row is written where a task can hold the index's rows; either way gives the loop's answers."""
    x, _, base, _, index = data
    monkeypatch.setattr(search, "MOST_HELD", held)
    written, write = [], search.materialize
    monkeypatch.setattr(search, "materialize", lambda df, name, *more: written.append(name) or write(df, name, *more))
    left = base.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    for method, (c, x_star) in {search.capped: (4.0, np.inf), search.dual_stop: (4.0, index.plan.x_star)}.items():
        got = rows(search.ann_join(index, left, 3, method, rows_per_block=5))
        assert got == {i: walk(x, np.arange(N), v, index.directions, 3, index.plan.cap + 2, c, x_star) for i, v in enumerate(x)}
    assert ("candidates" in written) == (held == 0)


def test_many_settings_at_once(data):
    x, q, _, queries, index = data
    walks = [search.Walk(k, cap, c, chi2_inv(6, p)) for k, cap, c, p in ((1, 20, 4.0, 0.18), (3, 50, 1.5, 0.3), (10, 300, 1.0, 0.6), (1, 300, 1.0, 0.99))]
    out = search.progressive_many(index, queries, walks).orderBy("qid", "rank").collect()
    for s, w in enumerate(walks):
        got = {}
        for r in out:
            if r.setting == s:
                got.setdefault(r.qid, ([], r.points_fetched, r.stop_reason))[0].append(r.id)
                assert r.points_read >= r.points_fetched and r.blocks_read >= r.blocks_touched >= 1
        assert got == {i: walk(x, np.arange(N), v, index.directions, w.k, w.cap, w.c, w.x_star) for i, v in enumerate(q)}


def test_radius_counted_first(data, monkeypatch):
    """Above the size that tops are kept for, a histogram's radius gives the same rows, ties included."""
    x, q, _, queries, index = data
    qs = search.sketch_queries(index, queries)
    want = sorted((r.qid, r.id) for r in search.nearest_sketches(index, qs, 90).collect())
    monkeypatch.setattr(search, "RADIUS_CUT", 50)
    assert sorted((r.qid, r.id) for r in search.nearest_sketches(index, qs, 90).collect()) == want
    dead = delete(index, queries.select(F.col("qid").alias("id")))
    got = search.nearest_sketches(dead, qs, 90).collect()
    assert len(got) == 90 * len(q) and not {r.id for r in got} & set(range(len(q)))


def test_exact_in_rounds(data, monkeypatch):
    import sketchnn.operators.exact as exact

    _, _, base, queries, _ = data
    want = sorted(tuple(r) for r in exact_knn(base, queries, 3).collect())
    monkeypatch.setattr(exact, "QUERIES_AT_ONCE", 5)
    assert sorted(tuple(r) for r in exact_knn(base, queries, 3).collect()) == want


def test_boosted(spark, data):
    _, _, base, queries, index = data
    others = [build_index(base, index.plan, D, seed=s) for s in (1, 2)]
    parts = [search.dual_stop(i, queries) for i in (index, *others)]
    best = {r.qid: r.dist for r in search.boosted(parts).collect()}
    for p in parts:
        assert all(best[r.qid] <= r.dist + 1e-12 for r in p.collect())
