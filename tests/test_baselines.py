import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchnn.operators.baselines import bucket_tables as tables
from sketchnn.operators.baselines.collision_count import collision_count, collision_counts, hash_table, plan_counts
from sketchnn.operators.baselines.common import draw
from sketchnn.operators.baselines.zorder_forest import prefix_lengths, zorder_forest
from sketchnn.operators.exact import exact_knn

D, N = 16, 250


@pytest.fixture(scope="module")
def data(spark):
    rng = np.random.default_rng(2)
    centres = rng.normal(size=(10, D)) * 4
    x = centres[rng.integers(10, size=N)] + rng.normal(size=(N, D)) * 0.3
    q = x[:8] + rng.normal(size=(8, D)) * 0.2
    base = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    return x, q, base, spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(q)], "qid long, qvec array<double>")


def check(result, data, k):
    """Answers are base points with their own distances, in order, no nearer than the truth."""
    x, q, base, queries = data
    dist = np.sqrt(((q[:, None] - x[None]) ** 2).sum(axis=2))
    by = {}
    for r in result.collect():
        assert r.dist == pytest.approx(dist[r.qid, r.id])
        by.setdefault(r.qid, {})[r["rank"]] = r
    for i, ranks in by.items():
        assert sorted(ranks) == list(range(1, len(ranks) + 1)) and len(ranks) <= k
        truth = np.sort(dist[i])
        assert all(ranks[j].dist >= truth[j - 1] - 1e-9 for j in ranks)
        assert all(ranks[j].dist <= ranks[j + 1].dist for j in range(1, len(ranks)))
    return by, dist


def test_all_baselines_give_true_distances(data):
    _, _, base, queries = data
    runs = [
        zorder_forest(base, queries, 3, D, trees=4, n=N), collision_count(base, queries, 3, D, n=N), collision_count(base, queries, 3, D, c=9.0, threshold_scale=0.7, n=N),
        tables.bucket_tables(base, queries, 3, D, tables=10, hashes=3, width=4.0), tables.jl_range(base, queries, 3, D, n=N), tables.median_rank(base, queries, 3, D), tables.multi_scale(base, queries, 3, D, n=N),
    ]
    for r in runs:
        by, _ = check(r, data, 3)
        assert by


def test_ratio_of_guaranteed_methods(data):
    _, _, base, queries = data
    for r in (zorder_forest(base, queries, 1, D, trees=6, n=N), collision_count(base, queries, 1, D, n=N)):
        by, dist = check(r, data, 1)
        assert np.mean([by[i][1].dist <= 4 * dist[i].min() for i in by]) >= 0.1321


def test_distance_keys_are_exact(data):
    _, _, base, queries = data
    want = {(r.qid, r["rank"]): r.id for r in exact_knn(base, queries, 4).collect()}
    assert {(r.qid, r["rank"]): r.id for r in tables.distance_key_knn(base, queries, 4, D, pivots=5).collect()} == want


def test_collision_counts_against_loop(data):
    x, q, base, queries = data
    plan = plan_counts(hashes=12)
    a, b = draw(12, D, 1.0, 7)
    hx, hq = np.floor((x @ a.T + b) / 1.0), np.floor((q @ a.T + b) / 1.0)
    want = {(i, j, e): int((np.floor(hx[j] / 2**e) == np.floor(hq[i] / 2**e)).sum()) for i in range(len(q)) for j in range(N) for e in range(3)}
    got = {(r.qid, r.id, r.level): r.n for r in collision_counts(hash_table(base, plan, D), queries, plan, D, 3).collect()}
    assert got == {k: n for k, n in want.items() if n}


def test_counting_against_a_loop(data):
    """Every query ends: levels go on until all buckets have merged."""
    x, q, base, queries = data
    for k, c in ((3, 4.0), (400, 9.0)):
        plan = plan_counts(c)
        a, share = draw(plan.hashes, D, 1.0, 7)
        px, pq = x @ a.T, q @ a.T
        lo, hi = min(px.min(), pq.min()), max(px.max(), pq.max())
        top = int(np.ceil(np.log(hi - lo) / np.log(plan.step) - 1e-12))
        off, limit = share * float(plan.step) ** top - lo, k + int(np.ceil(plan.beta * N))
        got = {}
        for r in collision_count(base, queries, k, D, c=c, n=N).collect():
            got.setdefault((r.qid, r.points_fetched, r.level), []).append(r.id)
        for i in range(len(q)):
            dist, seen = np.sqrt(((x - q[i]) ** 2).sum(axis=1)), []
            for level in range(top + 2):
                size = float(plan.step) ** level
                counts = (np.floor(np.floor(px + off) / size) == np.floor(np.floor(pq[i] + off) / size)).sum(axis=1)
                seen += [j for j in range(N) if counts[j] >= plan.threshold and j not in seen]
                if sum(dist[j] <= plan.step ** (level + 1) for j in seen) >= k or len(seen) >= limit:
                    break
            seen = seen[:limit]
            assert sorted(got[i, len(seen), level], key=lambda j: (dist[j], j)) == sorted(seen, key=lambda j: (dist[j], j))[:k]


def test_relaxing_never_needs_more_levels(data):
    _, _, base, queries = data
    full = {r.qid: r.level for r in collision_count(base, queries, 1, D, n=N).collect()}
    less = {r.qid: r.level for r in collision_count(base, queries, 1, D, threshold_scale=0.6, n=N).collect()}
    assert all(less[i] <= full[i] for i in full)


def test_forest_neighbours_and_ratio_check(data, spark):
    _, _, base, queries = data
    # Few hashes make long prefixes cheap, so some walks go on past the first rows; a budget of k ends others.
    loose = zorder_forest(base, queries, 1, D, trees=6, n=N, hashes=2, width=0.25).collect()
    assert {r.points_fetched for r in loose} != {1} and "radius" in {r.stop_reason for r in loose}
    assert {r.stop_reason for r in zorder_forest(base, queries, 2, D, trees=2, n=N, hashes=2, width=0.25, budget=2).collect()} & {"budget"}
    spread = {r.v: r.pairs for r in prefix_lengths(base, queries, D).collect()}
    assert sum(spread.values()) == 4 * N * 8 and len(spread) > 12 and sum(p for v, p in spread.items() if v >= 19) > N
    for bad in (2.0, 3.0, 8.0):
        with pytest.raises(ValueError):
            zorder_forest(base, queries, 1, D, c=bad, n=N)
    from sketchnn.operators.baselines.zorder_forest import _neighbours

    rows = spark.createDataFrame([(i, t, format((i * 37 + t) % 64, "06b")) for i in range(60) for t in (0, 1)], "id long, tree int, key string")
    asked = spark.createDataFrame([(0, 0, "011010"), (0, 1, "000000"), (1, 0, "111111"), (1, 1, "100000")], "qid long, tree int, key string")
    got = {}
    for r in _neighbours(rows, asked, 5).collect():
        got.setdefault((r.qid, r.qkey), set()).add((r.key, r.id))
    for qid, tree, qkey in [tuple(r) for r in asked.collect()]:
        tree_rows = sorted((r.key, r.id) for r in rows.filter(F.col("tree") == tree).collect())
        below = [x for x in tree_rows if x[0] <= qkey][-5:]
        above = [x for x in tree_rows if x[0] > qkey][:5]
        assert got[qid, qkey] == set(below + above)
