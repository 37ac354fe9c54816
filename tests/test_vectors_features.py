import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchnn.functions import sql as sql_functions
from sketchnn.functions import vectors
from sketchnn.operators import features, measures, search, workloads
from sketchnn.operators.exact import exact_knn
from sketchnn.plans.index import build_index, cluster_key
from sketchnn.plans.planner import plan
from sketchnn.plans.projection import gaussian_directions, project
from sketchnn.sources import readers, synthetic


def test_vector_functions(spark):
    r = spark.createDataFrame([([3.0, 4.0], [0.0, 1.0], [0.0, 0.0])], "a array<double>, b array<double>, z array<double>").select(
        vectors.dot(F.col("a"), F.col("b")).alias("dot"), vectors.l2(F.col("a"), F.col("b")).alias("l2"), vectors.l1(F.col("a"), F.col("b")).alias("l1"), vectors.norm(F.col("a")).alias("norm"),
        vectors.cosine(F.col("a"), F.col("z")).alias("none"), vectors.normalise(F.col("a")).alias("unit"), vectors.normalise(F.col("z")).alias("zero"), vectors.add(F.col("a"), F.col("b")).alias("sum"),
        vectors.subtract(F.col("a"), F.col("b")).alias("diff"), vectors.sparse_to_dense(vectors.dense_to_sparse(F.col("b")), 3).alias("dense")).first()
    assert (r.dot, r.l1, r.norm, r.none) == (4, 6, 5, None) and r.l2 == pytest.approx(math.sqrt(18))
    assert r.unit == pytest.approx([0.6, 0.8]) and r.zero == [0, 0] and r["sum"] == [3, 5] and r["diff"] == [3, 3] and r.dense == [0, 1, 0]


def test_validation_dedup_holdout(spark):
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [1.0, float("nan")]), (5, [None, 1.0]), (6, [1.0, 2.0]), (7, [0.0, 0.0])], "id long, vec array<double>")
    good = vectors.validate_vectors(df, 2, "drop")
    assert sorted(r.id for r in good.collect()) == [1, 6, 7]
    with pytest.raises(Exception, match="bad vector of id"):
        vectors.validate_vectors(df, 2).collect()
    assert sorted(r.id for r in vectors.dedup_vectors(good).collect()) == [1, 7]
    whole = spark.range(50).select("id", F.array(F.col("id").cast("double")).alias("vec"))
    base, queries = vectors.holdout(whole, 100)
    assert queries.count() == 10 and base.count() == 40 and base.join(queries, base.id == queries.qid).count() == 0
    ints = spark.createDataFrame([(1, [1, 2])], "k int, v array<int>")
    assert vectors.vector_table(ints, "k", "v").dtypes == [("id", "bigint"), ("vec", "array<double>")]
    assert vectors.scale_to_int(spark.createDataFrame([(1, [0.26, -0.26])], "id long, vec array<double>"), 10).first().vec == [3.0, -3.0]


def test_worked_example(spark):
    base, queries, turn = features.toy_points(spark)
    got = {r.id: r for r in project(base, turn).collect()}
    assert got[2].s0 == pytest.approx(0.1) and got[2].s1 == pytest.approx(-0.2)
    # The example as printed, and as its projections come out.
    from sketchnn.functions.chi2 import chi2_inv

    x_star = chi2_inv(2, 0.1809)
    for deltas in ({2: .05, 3: .41, 1: .50, 4: 12.5}, {2: .05, 3: 1.25, 1: .50, 4: 12.5}):
        rows = spark.createDataFrame([(0, i, d, {1: 2.0, 2: 3.0, 3: 29.0, 4: 94.0}[i], 0) for i, d in deltas.items()], "qid long, id long, delta2 double, dist2 double, blocks long")
        for out in (search.progressive_window(rows, 4, 3, 2.0, x_star), search.progressive_fold(rows, 4, 3, 1, 2.0, x_star), search.progressive_bins(rows, 4, 3, 2.0, x_star, 3)):
            r = out.first()
            assert (r.id, r.points_fetched, r.stop_reason) == (2, 1, "confidence_pre")


def test_bigrams(spark):
    texts = [(1, "ab"), (2, ""), (3, None), (4, "a"), (5, "Zz9 é"), (6, "aaaa")]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    got = {r.id: np.array(r.vec) for r in features.bigram_vectors(df).collect()}
    assert got[1].sum() == 1 and got[1][1] == 1 and got[2].sum() == got[3].sum() == got[4].sum() == 0
    assert got[5].sum() == 4 and got[5][25 * 37 + 25] == 1 and got[5][25 * 37 + 35] == 1 and got[5][36 * 37 + 36] == 1 and got[6][0] == 3
    cells = {(r.id, r.i): r.x for r in features.bigram_cells(df).collect()}
    assert cells == {(i, int(k)): v[k] for i, v in got.items() for k in np.flatnonzero(v)}
    unit = {r.id: np.array(r.vec) for r in features.bigram_vectors(df, unit=True).collect()}
    assert np.linalg.norm(unit[5]) == pytest.approx(1) and unit[2].sum() == 0


def test_amplified_and_hard_set(spark):
    v = spark.createDataFrame([(i, [float(i)] * 4) for i in range(200)], "id long, vec array<double>")
    a, b = features.amplified(v, 3, 0.5), features.amplified(v.repartition(7), 3, 0.5)
    assert sorted(map(str, a.collect())) == sorted(map(str, b.collect())) and a.count() == 600
    noise = np.array([np.array(r.vec) - r.id // 3 for r in a.collect()])
    assert abs(noise.mean()) < 0.05 and abs(noise.std() - 0.5) < 0.05
    for geometry in ("isotropic", "subspace", "axes", "positive_axes", "cluster"):
        base, _ = features.hard_set(spark, 50, 16, 4.0, geometry=geometry)
        far = {r.id: np.linalg.norm(r.vec) for r in base.collect()}
        assert far[0] == pytest.approx(1) and all(far[i] == pytest.approx(4.01) for i in range(1, 50))


def test_success_on_hard_set_exceeds_bound(spark):
    got = {r.method: r.success for r in workloads.success_on_hard_set(spark, 60, 2000).collect()}
    assert got["dual_stop"] > 0.1321 and got["capped"] >= got["dual_stop"]


def test_measures(spark):
    truth = spark.createDataFrame([(0, 1, 5, 1.0), (0, 2, 6, 2.0), (1, 1, 7, 0.0), (1, 2, 8, 4.0)], "qid long, rank int, id long, dist double")
    result = spark.createDataFrame([(0, 1, 6, 2.0, "cap", 3, 3, 2), (0, 2, 9, 4.0, "cap", 3, 3, 2), (1, 1, 7, 0.0, "confidence_pre", 1, 1, 4), (1, 2, 8, 4.0, "confidence_pre", 1, 1, 4)], "qid long, rank int, id long, dist double, stop_reason string, stop_pos long, points_fetched long, blocks_touched long")
    assert measures.overall_ratio(result, truth).first().overall_ratio == pytest.approx((2 + 1) / 2)
    assert measures.recall_at_k(result, truth, 2).first().recall == pytest.approx((0.5 + 1) / 2)
    assert measures.nn_hit_rate(result, truth).first().hit_rate == 0.5
    assert {r["rank"]: r.share for r in measures.rank_compliance(result, truth, 2.0).collect()} == {1: 1.0, 2: 1.0}
    cost = measures.io_cost(result, 2000, 1024, 2).first()
    assert (cost.points, cost.index_pages, cost.io) == (2.0, 6.0, 10.0)
    assert {r.stop_reason: r.queries for r in measures.stop_profile(result).collect()} == {"cap": 1, "confidence_pre": 1}
    line = spark.createDataFrame([(1.0, 5.0), (2.0, 7.0), (3.0, 9.0)], "x double, io double")
    assert measures.extrapolate_io(line, 10).first().io_at == pytest.approx(23)
    sizes = {r.method: r.pages for r in measures.index_sizes(spark, 54_287, 192, 6, 1024, 215).collect()}
    assert sizes["sketch"] < sizes["collision_counting"] < sizes["zorder_forest"]
    assert measures.io_ratio(100, 1000, 256, 1024) == 0.4


def test_cluster_key_and_seeds(spark):
    v = spark.range(300).select("id", F.transform(F.sequence(F.lit(0), F.lit(7)), lambda i: features.hash_normal(F.col("id"), i)).alias("vec"))
    turn = gaussian_directions(8, 6, 1)
    assert (turn == gaussian_directions(8, 6, 1)).all()
    keyed = cluster_key(project(v, turn), 6)
    assert keyed.filter("key < 0").count() == 0 and keyed.select("key").distinct().count() > 100
    results = []
    for parts in (1, 7, 40):
        index = build_index(v.repartition(parts), plan(300, 2.0, m=6), 8, rows_per_block=16)
        queries = v.filter("id < 5").select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
        results.append(sorted(tuple(r)[:7] for r in search.dual_stop(index, queries, 2).collect()))
    assert results[0] == results[1] == results[2]


def test_metamorphic(spark):
    """Moving, scaling and permuting everything together changes no answer."""
    rng = np.random.default_rng(5)
    x, q = rng.normal(size=(120, 10)), rng.normal(size=(4, 10))

    def run(x, q, order):
        base = spark.createDataFrame([(int(i), x[i].tolist()) for i in order], "id long, vec array<double>")
        asked = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(q)], "qid long, qvec array<double>")
        index = build_index(base, plan(120, 1.5, m=6), 10, rows_per_block=8)
        return sorted((r.qid, r["rank"], r.id, r.points_fetched, r.stop_reason) for r in search.dual_stop(index, asked, 2).collect())

    want = run(x, q, np.arange(120))
    assert run(x + 3, q + 3, np.arange(120)) == run(x * 8, q * 8, np.arange(120)) == run(x, q, rng.permutation(120)) == want


def test_few_points(spark):
    base = spark.createDataFrame([(1, [0.0, 0.0])], "id long, vec array<double>")
    queries = spark.createDataFrame([(9, [1.0, 0.0])], "qid long, qvec array<double>")
    index = build_index(base, plan(1, 4.0, m=5), 2)
    for k in (1, 3):
        r = search.dual_stop(index, queries, k).collect()
        assert [(x.id, x.dist, x.stop_reason) for x in r] == [(1, 1.0, r[0].stop_reason)] and r[0].points_fetched == 1
    assert exact_knn(base, queries.limit(0), 2).count() == 0


def test_sources(spark, tmp_path):
    rows = [(0, [1.0, 2.0]), (1, [3.0, -4.5])]
    df = readers.memory_vectors(spark, rows)
    df.write.parquet(str(tmp_path / "p"))
    df.write.orc(str(tmp_path / "o"))
    df.write.json(str(tmp_path / "j"))
    (tmp_path / "c.csv").write_text("0,1,2\n1,3,-4.5\n")
    (tmp_path / "t.txt").write_text("0 1 2\n\n1\t3  -4.5\n")
    f = np.array([[1.0, 2.0], [3.0, -4.5]], "<f4")
    (tmp_path / "x.fvecs").write_bytes(b"".join(np.array([2], "<i4").tobytes() + r.tobytes() for r in f))
    (tmp_path / "y.bvecs").write_bytes(b"".join(np.array([3], "<i4").tobytes() + bytes(r) for r in ([1, 2, 255], [0, 0, 9])))
    same = lambda d: sorted((r.id, list(r.vec)) for r in d.collect())
    for got in (
        readers.read_parquet_vectors(spark, str(tmp_path / "p"), "id", "vec"), readers.read_orc_vectors(spark, str(tmp_path / "o"), "id", "vec"), readers.read_json_vectors(spark, str(tmp_path / "j")),
        readers.read_csv_vectors(spark, str(tmp_path / "c.csv"), 2), readers.read_text_vectors(spark, str(tmp_path / "t.txt")), readers.read_vecs(spark, str(tmp_path / "x.fvecs")),
    ):
        assert same(got) == rows
    assert same(readers.read_vecs(spark, str(tmp_path / "y.bvecs"), "b")) == [(0, [1.0, 2.0, 255.0]), (1, [0.0, 0.0, 9.0])]
    synthetic.register(spark)
    hard = lambda parts: same(spark.read.format("hard_vectors").options(n=40, d=8, partitions=parts).load())
    assert hard(1) == hard(6) and len(hard(1)) == 40


def test_sql_functions(spark):
    sql_functions.register(spark)
    r = spark.sql("SELECT vec_l2(array(0D, 3D), array(4D, 0D)) AS d, chi2_cdf(5, 4.0D) AS p").first()
    from sketchnn.functions.chi2 import chi2_cdf

    assert r.d == 5 and r.p == pytest.approx(chi2_cdf(5, 4.0))
    assert spark.sql("SELECT m, cap FROM plan_search(1000000, 4D, 0.005D)").first().m == 6
    assert {(r.gram, r.n) for r in spark.sql("SELECT * FROM ngram_counts('ABab', 2)").collect()} == {("ab", 2), ("ba", 1)}
