"""The experiments, on the given tables. Each returns a small DataFrame of measures."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sketchnn.functions.chi2 import chi2_inv, repeats_for, tail_bound_dims
from sketchnn.functions.vectors import dedup_vectors, holdout, matrix
from sketchnn.operators import features, measures, search
from sketchnn.operators.baselines.bucket_tables import jl_dims
from sketchnn.operators.baselines.collision_count import CountPlan, counting_walks, plan_counts
from sketchnn.operators.baselines.common import draw
from sketchnn.operators.baselines.zorder_forest import forest_walks, key_bits, tree_count, zorder_forest
from sketchnn.operators.exact import exact_knn
from sketchnn.plans.index import SketchIndex, append, build_index, compact, delete
from sketchnn.plans.planner import SearchPlan, expected_fetch_fraction, plan, scan_pages, with_dims, worst_case_io
from sketchnn.plans.projection import gaussian_directions
from sketchnn.plans.storage import materialize, union_all

#: Page size in words of each vector set.
PAGE_WORDS = {"embeddings": 1024, "documents": 4096, "profiles": 2048, "parts": 2048}
ROWS_PER_BLOCK = 64
#: Neighbours asked for in the experiments on cost and ratio.
KS = (1, 10, 20, 30, 40, 50, 60, 70, 80, 90, 100)
METHODS = ("dual_stop", "capped", "zorder_forest", "collision_counting", "relaxed_counting", "linear_scan")
#: How far below its bound the relaxed counting's threshold is set; the literature leaves it open.
RELAXED = 0.8
#: Chances of the exact-neighbour sweep, and the finer ratios of the tuned one.
CHANCES = (0.3, 0.5, 0.7, 0.709, 0.9, 0.99, 0.997)
FINE = (1.2, 1.4, 1.6, 2.0, 3.0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vector_set(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, int]:
    """(vectors, d) of a named set."""
    if name == "embeddings":
        return features.embedding_vectors(table(spark, sf_dir, "embeddings")), 64
    if name == "documents":
        return features.bigram_vectors(table(spark, sf_dir, "documents")), features.BIGRAMS
    if name == "profiles":
        events = table(spark, sf_dir, "events")
        types = features.event_types(events)
        return features.user_profiles(events, types), len(types) * features.HOURS
    if name == "parts":
        return features.order_profiles(table(spark, sf_dir, "lineitem")), features.MONTHS * len(features.FLAGS)
    raise ValueError(f"no vector set {name}")


#: Tables that several experiments of a session share, by its id and their inputs.
_SHARED: dict[tuple, tuple] = {}


def _once(spark: SparkSession, key: tuple, make: Callable[[], tuple]) -> tuple:
    """What ``make`` returns, made once a session: experiments on one set share its written tables."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _SHARED:
        _SHARED[key] = make()
    return _SHARED[key]


def prepared(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame, int, int]:
    """(base, queries, n, d): distinct vectors, up to 100 held out as queries; both written once a session."""
    return _once(spark, ("prepared", sf_dir, name), lambda: _prepared(spark, sf_dir, name))


def _prepared(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame, int, int]:
    vectors, d = vector_set(spark, sf_dir, name)
    vectors = materialize(dedup_vectors(vectors), f"vectors-{name}")
    base, queries = holdout(vectors)
    base, queries = materialize(base, "base"), materialize(queries, "held-out")
    return base, queries, base.count(), d


def planned(n: int, c: float, m: int = 6, cap_fraction: float | None = None) -> SearchPlan:
    """A plan of fixed dimensions, with the cap widened where the tables are small (a share of 0.0024 of them is a point or two)."""
    p = plan(n, c, m=m)
    return p if cap_fraction is None else replace(p, cap_fraction=cap_fraction)


def ready(spark: SparkSession, sf_dir: str, name: str, c: float, cap_fraction: float | None = None, seed: int = 42) -> tuple[SketchIndex, DataFrame, int]:
    base, queries, n, d = prepared(spark, sf_dir, name)
    return build_index(base, planned(n, c, cap_fraction=cap_fraction), d, seed, ROWS_PER_BLOCK), queries, n


def near_unit(base: DataFrame, queries: DataFrame, truth: DataFrame) -> tuple[DataFrame, DataFrame, float]:
    """Vectors scaled so that the median nearest distance is 1, the base radius of the counting baselines."""
    r = truth.filter("rank = 1").agg(F.percentile("dist", 0.5)).first()[0] or 1.0
    return base.select("id", F.transform("vec", lambda x: x / r).alias("vec")), queries.select("qid", F.transform("qvec", lambda x: x / r).alias("qvec")), r


def _named(df: DataFrame, **values) -> DataFrame:
    return df.select(*[F.lit(v).alias(k) for k, v in values.items()], "*")


def _measured(result: DataFrame, truth: DataFrame, d: int, page_words: int, k: int) -> DataFrame:
    result = materialize(result, "result")
    return measures.io_cost(result, d, page_words).join(F.broadcast(measures.overall_ratio(result, truth, k).drop("queries"))).join(F.broadcast(measures.recall_at_k(result, truth, k).drop("queries")))


_ANSWER = ["method", "k", "qid", "rank", "id", "dist", "points_fetched", "blocks_touched"]


def _walks(plan_: SearchPlan, n: int, ks: tuple[int, ...]) -> tuple[list[tuple[str, int]], list[search.Walk]]:
    caps = {k: min(n, plan_.cap + k - 1) for k in ks}
    named = [(m, k) for m in ("dual_stop", "capped") for k in ks]
    return named, [search.Walk(k, caps[k], plan_.c, plan_.x_star if m == "dual_stop" else math.inf) for m, k in named]


def _label(out: DataFrame, named: list[tuple], names: tuple[str, ...]) -> DataFrame:
    """The sweep's values in place of ``setting``."""
    known = [F.element_at(F.array(*[F.lit(v[i]) for v in named]), F.col("setting") + 1).alias(c) for i, c in enumerate(names)]
    return out.select(*known, *[c for c in out.columns if c != "setting"])


def answers_by_method(base: DataFrame, queries: DataFrame, n: int, d: int, page_words: int, ks: tuple[int, ...], which: tuple[str, ...] = METHODS, c: float = 4.0, cap_fraction: float | None = None, trees: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(answers, truth): (method, k, qid, rank, id, dist, points_fetched, blocks_touched) of every method for every k, each over one index. The counting and forest baselines see vectors scaled to their base radius."""
    truth = materialize(exact_knn(base, queries, max(ks)), "truth")
    near, asked, r = near_unit(base, queries, truth)
    near, asked = materialize(near, "near-unit"), materialize(asked, "near-unit")
    parts = []
    if {"dual_stop", "capped"} & set(which):
        # A block of the index fills a page: a sketch is m words and an id.
        index = build_index(base, planned(n, c, cap_fraction=cap_fraction), d, 42, page_words // 7)
        named, walks = _walks(index.plan, n, ks)
        parts.append(_label(search.progressive_many(index, queries, walks), named, ("method", "k")))
    if "zorder_forest" in which:
        parts.append(_named(forest_walks(near, asked, ks, d, page_words=page_words, n=n, trees=trees), method="zorder_forest").withColumn("dist", F.col("dist") * r))
    for name, ratio, scale in (("collision_counting", 4.0, 1.0), ("relaxed_counting", 9.0, RELAXED)):
        if name in which:
            parts.append(_named(counting_walks(near, asked, ks, d, c=ratio, threshold_scale=scale, n=n, page_words=page_words), method=name).withColumn("dist", F.col("dist") * r))
    if "linear_scan" in which:
        every = truth.crossJoin(F.broadcast(base.sparkSession.createDataFrame([(k,) for k in ks], "k int"))).filter(F.col("rank") <= F.col("k"))
        parts.append(every.select(F.lit("linear_scan").alias("method"), "k", *truth.columns, F.lit(n).cast("long").alias("points_fetched"), F.lit(0).cast("long").alias("blocks_touched")))
    kept = union_all([p.select(*_ANSWER) for p in parts], "answers")
    return kept.filter(F.col("method").isin(*which)), truth


def grid_measures(answers: DataFrame, truth: DataFrame, by: tuple[str, ...], d: int, page_words: int) -> DataFrame:
    """(by.., queries, index_pages, points, io, overall_ratio, recall) of answers to many settings at once; ``by`` holds k.

    A fetched point is ceil(d / page_words) pages; the forest's points lie in the leaves it has read.
    """
    true = F.broadcast(truth.select("qid", "rank", F.col("dist").alias("_true")))
    ranks = F.broadcast(truth.select("qid", "id", F.col("rank").alias("_true_rank")))
    rows = answers.join(true, ["qid", "rank"], "left").join(ranks, ["qid", "id"], "left")
    ratio = F.when(F.col("_true") > 0, F.col("dist") / F.col("_true")).when(F.col("dist") == 0, F.lit(1.0))
    one = rows.groupBy(*by, "qid").agg(
        F.max("points_fetched").alias("points"), F.max("blocks_touched").alias("pages"), F.avg(ratio).alias("ratio"),
        (F.sum(F.when(F.col("_true_rank") <= F.col("k"), 1).otherwise(0)) / F.first("k")).alias("recall"))
    fetched = F.when(F.col("method") == "zorder_forest", 0).otherwise(F.col("points") * math.ceil(d / page_words)) if "method" in by else F.col("points") * math.ceil(d / page_words)
    return one.groupBy(*by).agg(
        F.count(F.lit(1)).alias("queries"), F.avg("pages").alias("index_pages"), F.avg("points").alias("points"), F.avg(F.col("pages") + fetched).alias("io"),
        F.avg("ratio").alias("overall_ratio"), F.avg("recall").alias("recall"))


def io_and_ratio_by_k(spark: SparkSession, sf_dir: str, name: str = "documents", ks: tuple[int, ...] = KS, which: tuple[str, ...] = METHODS) -> DataFrame:
    """Pages, points, overall ratio and recall of each method against k."""
    base, queries, n, d = prepared(spark, sf_dir, name)
    answers, truth = _once(spark, ("answers", sf_dir, name, ks, which), lambda: answers_by_method(base, queries, n, d, PAGE_WORDS[name], ks, which))
    return grid_measures(answers, truth, ("method", "k"), d, PAGE_WORDS[name])


def medium_io_by_k(spark: SparkSession, sf_dir: str, rows: int = 10_000, ks: tuple[int, ...] = (1, 100), trees: tuple[int, ...] = (10, 34)) -> DataFrame:
    """The medium set: all methods, with the forest, whose full number of trees would not fit, read off a line through runs with fewer."""
    vectors, d = vector_set(spark, sf_dir, "embeddings")
    whole = materialize(features.amplified(vectors, max(1, rows // max(1, vectors.count()))), "amplified")
    base, queries = holdout(whole)
    base, queries = materialize(base, "base"), materialize(queries, "held-out")
    n, page_words = base.count(), 1024
    answers, truth = answers_by_method(base, queries, n, d, page_words, ks, ("dual_stop", "capped", "collision_counting", "relaxed_counting"))
    parts = [grid_measures(answers, truth, ("method", "k"), d, page_words)]
    full, runs = tree_count(n, d, page_words), []
    for t in trees:
        some, _ = answers_by_method(base, queries, n, d, page_words, ks, ("zorder_forest",), trees=t)
        runs.append(_named(grid_measures(some, truth, ("method", "k"), d, page_words), trees=float(t)))
    few = materialize(union_all(runs), "forest-runs")
    line = few.groupBy("method", "k").agg(*[(F.regr_slope(c, "trees") * full + F.regr_intercept(c, "trees")).alias(c) for c in ("index_pages", "points", "io")])
    most = few.filter(F.col("trees") == max(trees)).select("k", "queries", "overall_ratio", "recall")
    return parts[0].unionByName(line.join(most, "k").withColumn("method", F.lit("zorder_forest_extrapolated")).select(*parts[0].columns)).withColumn("n", F.lit(n))


def nn_hit_rate_by_p(spark: SparkSession, sf_dir: str, name: str = "embeddings", ps: tuple[float, ...] = CHANCES) -> DataFrame:
    """Exact nearest neighbours: hit rate, share of points fetched, and pages against a linear scan's, by the wished probability."""
    base, queries, n, d = prepared(spark, sf_dir, name)
    page_words = PAGE_WORDS[name]

    def sweep() -> tuple[DataFrame, DataFrame]:
        index = build_index(base, planned(n, 4.0), d, 42, page_words // 7)
        walks = [search.Walk(1, n, 1.0, chi2_inv(index.m, p)) for p in ps]
        out = _label(search.progressive_many(index, queries, walks), [(p, 1) for p in ps], ("p", "k"))
        return materialize(out, "answers"), materialize(exact_knn(base, queries, 1), "truth")

    out, truth = _once(spark, ("chances", sf_dir, name, ps), sweep)
    hit = F.col("dist") <= F.col("_true") * (1 + 1e-12)
    rows = out.join(F.broadcast(truth.select("qid", F.col("dist").alias("_true"))), "qid")
    io = F.avg(F.col("blocks_touched") + F.col("points_fetched") * math.ceil(d / page_words))
    return rows.groupBy("p").agg(F.avg(hit.cast("double")).alias("hit_rate"), (F.avg("points_fetched") / n).alias("fetched_share"), (io / scan_pages(n, d, page_words)).alias("io_ratio"))


def ratio_by_fine_c(spark: SparkSession, sf_dir: str, name: str = "documents", c: float = 4.0, cs: tuple[float, ...] = FINE, ks: tuple[int, ...] = KS, cap_fraction: float = 0.05) -> DataFrame:
    """The tuned method: pages and overall ratio against the finer ratio; c itself is the basic method."""
    base, queries, n, d = prepared(spark, sf_dir, name)
    index = build_index(base, planned(n, c, cap_fraction=cap_fraction), d, 42, PAGE_WORDS[name] // 7)
    truth = materialize(exact_knn(base, queries, max(ks)), "truth")
    named = [(fine, k) for fine in (*cs, c) for k in ks]
    walks = [search.Walk(k, min(n, index.plan.cap + k - 1), fine, index.plan.x_star) for fine, k in named]
    out = _label(search.progressive_many(index, queries, walks), named, ("c_fine", "k"))
    return grid_measures(out, truth, ("c_fine", "k"), d, PAGE_WORDS[name])


def growth_by_n(spark: SparkSession, sf_dir: str, rows: int = 100_000, parts: int = 4, c: float = 4.0) -> DataFrame:
    """Pages and ratio of three methods on the same vectors amplified to a half, three quarters and all of ``rows`` (500M, 750M, 1000M in shape)."""
    vectors, d = vector_set(spark, sf_dir, "embeddings")
    times = max(parts, rows // max(1, vectors.count()) // parts * parts)
    base_all, queries = holdout(materialize(features.amplified(vectors, times), "amplified"))
    queries = materialize(queries, "held-out")
    out = []
    for t in range(parts // 2, parts + 1):
        base = materialize(base_all.filter(F.col("id") % parts < t), "base")
        n = base.count()
        index = build_index(base, planned(n, c), d, 42, 2048 // 7)
        truth = materialize(exact_knn(base, queries, 1), "truth")
        p = index.plan
        named, walks = [("dual_stop", 1), ("tuned_1.5", 1), ("capped", 1)], [search.Walk(1, p.cap, c, p.x_star), search.Walk(1, p.cap, 1.5, p.x_star), search.Walk(1, p.cap, c, math.inf)]
        answers = _label(search.progressive_many(index, queries, walks), named, ("method", "k"))
        out.append(_named(grid_measures(answers, truth, ("method", "k"), d, 2048).drop("k"), n=n))
    return union_all(out)


def over_seeds(base: DataFrame, query: list[float], seeds: list[int], m: int) -> DataFrame:
    """(qid, id, delta2, dist2, blocks) of one query under many draws of directions at once: ``qid`` is the seed.

    All draws are one product with the base, so re-drawing costs a column, not a job.
    """
    d = len(query)
    turns = np.concatenate([gaussian_directions(d, m, s) for s in seeds])
    q, order = np.array(query), np.array(seeds, np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                gap = matrix(part.column(1), d) - q
                delta2 = ((gap @ turns.T) ** 2).reshape(len(gap), len(order), m).sum(axis=2)
                ids = np.repeat(part.column(0).to_numpy(), len(order))
                dist2 = np.repeat((gap * gap).sum(axis=1), len(order))
                yield pa.RecordBatch.from_arrays([pa.array(np.tile(order, len(gap))), pa.array(ids), pa.array(delta2.ravel()), pa.array(dist2), pa.array(np.zeros(len(ids), np.int64))], names=["qid", "id", "delta2", "dist2", "blocks"])

    return base.select("id", "vec").mapInArrow(run, "qid bigint, id bigint, delta2 double, dist2 double, blocks bigint")


def baselines_over_seeds(base: DataFrame, query: list[float], seeds: list[int], plans: dict[str, tuple[CountPlan, int]], budget: int, trees: int, hashes: int = 19) -> DataFrame:
    """(method, seed, id, dist, points_fetched) of one query's nearest answer by the forest and by collision counting under re-drawn hashes, a seed a row.

    For a set that a task may hold (the adversarial one): the rules of the two baselines, with
    the forest's rows taken by prefix from the whole of each tree.
    """
    collected = base.select("id", "vec").toArrow()
    ids, x = collected["id"].to_numpy(), matrix(collected["vec"].combine_chunks(), len(query))
    shared = base.sparkSession.sparkContext.broadcast((ids, x - np.array(query)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, x = shared.value
        dist, d = np.sqrt((x * x).sum(axis=1)), x.shape[1]
        for b in batches:
            rows = []
            for seed in b.column(0).to_pylist():
                rng = np.random.default_rng(seed)
                for name, (p, limit) in plans.items():
                    proj = x @ rng.standard_normal((d, p.hashes))
                    levels = math.ceil(math.log(max(1.0, np.ptp(np.append(proj, 0)) / p.width)) / math.log(p.step))
                    offset = rng.uniform(0, p.width * float(p.step) ** levels, p.hashes) - min(proj.min(), 0)
                    for level in range(levels + 2):
                        size = p.width * float(p.step) ** level
                        seen = np.flatnonzero((np.floor((proj + offset) / size) == np.floor(offset / size)).sum(axis=1) >= p.threshold)
                        if (dist[seen] <= float(p.step) ** (level + 1)).any() or len(seen) >= limit:
                            break
                    seen = seen[np.lexsort((ids[seen],))][:limit]
                    best = seen[dist[seen].argmin()]
                    rows.append((name, seed, int(ids[best]), float(dist[best]), len(seen)))
                prefix = np.zeros(len(ids), np.int64)
                for _ in range(trees):
                    proj = x @ rng.standard_normal((d, hashes))
                    lo, hi = min(proj.min(), 0), max(proj.max(), 0)
                    bits = key_bits(lo, hi, 1.0)
                    offset = rng.uniform(0, 2.0 ** (bits - 1), hashes) - lo
                    apart = np.floor(proj + offset).astype(np.int64) ^ np.floor(offset).astype(np.int64)
                    top = np.frexp(apart.astype(float))[1]  # bits of the first plane that differs
                    most = top.max(axis=1)
                    shared_bits = np.where(most == 0, bits * hashes, (bits - most) * hashes + (top == most[:, None]).argmax(axis=1))
                    prefix = np.maximum(prefix, shared_bits)
                order = np.lexsort((ids, -prefix))[: budget + 1]
                for stop in range(1, min(budget, len(order)) + 1):
                    if stop < len(order) and dist[order[:stop]].min() <= 2.0 ** (bits - prefix[order[stop]] // hashes + 1):
                        break
                best = order[:stop][dist[order[:stop]].argmin()]
                rows.append(("zorder_forest", seed, int(ids[best]), float(dist[best]), stop))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.string(), pa.int64(), pa.int64(), pa.float64(), pa.int64()))], names=["method", "seed", "id", "dist", "points_fetched"])

    draws = base.sparkSession.createDataFrame([(s,) for s in seeds], "seed long").repartition(min(len(seeds), 32))
    return draws.mapInArrow(run, "method string, seed bigint, id bigint, dist double, points_fetched bigint")


def success_on_hard_set(spark: SparkSession, seeds: int = 100, n: int = 10_000, d: int = 128, c: float = 4.0, geometry: str = "isotropic") -> DataFrame:
    """Success probability, and points fetched, of all methods over re-drawn directions on the adversarial set."""
    base, queries = features.hard_set(spark, n, d, c, geometry=geometry)
    base = materialize(base, "hard")
    truth = materialize(exact_knn(base, queries, 1), "truth")
    p, query = plan(n, c, m=6), queries.first()["qvec"]
    drawn = [1000 + s for s in range(seeds)]
    walks = {
        "dual_stop": search.Walk(1, p.cap, c, p.x_star), "capped": search.Walk(1, p.cap, c, math.inf), "tuned_dual_stop_1.5": search.Walk(1, p.cap, 1.5, p.x_star),
        "confident": search.Walk(1, n, c, chi2_inv(p.m, 0.5 - 1 / math.e)),
    }
    # Each draw is a query of its own to the replay: so many rows of 32 bytes in a task.
    rows = over_seeds(base, query, drawn, p.m)
    ours = _label(search.replay(rows, list(walks.values())), [(w, 1) for w in walks], ("method", "k")).select("method", F.col("qid").alias("seed"), "id", "dist", F.col("fetched").alias("points_fetched"))
    plans = {name: (cp, 1 + math.ceil(cp.beta * n)) for name, cp in (("collision_counting", plan_counts(c)), ("relaxed_counting", plan_counts(9.0, threshold_scale=RELAXED)))}
    trees = tree_count(n, d, 1024)
    theirs = baselines_over_seeds(base, query, drawn, plans, math.ceil(4 * 1024 * trees / d), trees)
    every = union_all([ours, theirs], "answers").withColumn("qid", F.lit(0).cast("long")).withColumn("rank", F.lit(1))
    want = truth.filter("rank = 1").select("qid", F.col("dist").alias("true"))
    ok = (F.col("dist") <= F.lit(c) * F.col("true") * (1 + 1e-12)).cast("double")
    return every.join(F.broadcast(want), "qid").groupBy("method").agg(F.count(F.lit(1)).alias("runs"), F.avg(ok).alias("success"), F.avg("points_fetched").alias("points")).withColumn("geometry", F.lit(geometry))


def index_size_by_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Modelled pages of each method's index for each vector set."""
    parts = []
    hashes = plan_counts().hashes
    for name in ("embeddings", "documents", "profiles", "parts"):
        vectors, d = vector_set(spark, sf_dir, name)
        n = vectors.count() if name == "parts" else table(spark, sf_dir, {"embeddings": "embeddings", "documents": "documents"}.get(name, "events")).select({"embeddings": "vec_id", "documents": "doc_id"}.get(name, "user_id")).distinct().count()
        parts.append(_named(measures.index_sizes(spark, n, d, 6, PAGE_WORDS[name], hashes), vectors=name, n=n, d=d))
    return union_all(parts)


def build_times(spark: SparkSession, sf_dir: str, name: str = "embeddings") -> DataFrame:
    """Seconds to build the sketch, one forest tree and the counting table, as measured here."""
    from sketchnn.operators.baselines.collision_count import hash_table

    base, queries, n, d = prepared(spark, sf_dir, name)
    sketch = measures.timed_build(lambda: build_index(base, plan(n, 4.0, m=6), d, 42, ROWS_PER_BLOCK))[1]
    counting = measures.timed_build(lambda: hash_table(base, plan_counts(), d))[1]
    forest = measures.timed_build(lambda: zorder_forest(base, queries.limit(1), 1, d, trees=1, n=n))[1]
    return spark.createDataFrame([("sketch", sketch), ("collision_counting", counting), ("zorder_forest_one_tree", forest)], "method string, seconds double")


def counted_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(n, d): distinct vectors of the embeddings and their length, one row."""
    return table(spark, sf_dir, "embeddings").agg(F.count_distinct("embedding").alias("n"), F.max(F.size("embedding")).alias("d"))


def parameter_examples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The parameters for the embeddings: plan, index and worst-case cost as shares of n, and what the competitors would need."""
    n, d = counted_points(spark, sf_dir).first()
    p = plan(n, 4.0, 0.005)
    rows = [
        ("m", float(p.m)), ("cap_share", p.cap_fraction), ("confidence", p.confidence), ("index_pages_share", worst_case_io(1, 6, 1024, 0, d)),
        ("worst_query_share", worst_case_io(1, 6, 1024, p.cap_fraction, d)), ("scan_share", d / 1024), ("counting_hashes", float(plan_counts().hashes)),
        ("expected_share_p709_c1", expected_fetch_fraction(6, 0.709, 1.0)), ("repeats_for_99", float(repeats_for(0.01))),
        ("forest_trees", float(tree_count(n, d, 1024))), ("tail_bound_dims", float(tail_bound_dims(n, math.ceil(0.005 * n), 4.0))), ("jl_dims", float(jl_dims(n, 0.6))),
    ]
    return spark.createDataFrame([(k, round(float(v), 6)) for k, v in rows], "parameter string, value double")


def points_by_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(label, n): distinct vectors of each label of the embeddings, where there are any."""
    counted = table(spark, sf_dir, "embeddings").groupBy("label").agg(F.count_distinct("embedding").alias("n"))
    return counted.filter("n > 0")


def dims_growth(spark: SparkSession, sf_dir: str, c: float = 4.0, parts: tuple[float, ...] = (1.0, 0.1, 0.01, 0.001, 0.0001)) -> DataFrame:
    """(label, part, cap_fraction, m): sketch dimensions where a search may fetch as many points as a label has, or a part of them."""
    points = points_by_label(spark, sf_dir)
    whole = points.agg(F.sum("n").alias("_all"))
    wished = points.join(F.broadcast(whole)).withColumn("part", F.explode(F.array(*[F.lit(p) for p in parts])))
    return with_dims(wished.select("label", "part", (F.col("n") / F.col("_all") * F.col("part")).alias("cap_fraction")), c).withColumn("cap_fraction", F.round("cap_fraction", 12))


def published_index_sizes(spark: SparkSession) -> DataFrame:
    """``index_sizes_mb`` of the published sets."""
    # Points, dimensions and page words of the five published sets.
    sets = [("audio", 54_287, 192, 1024), ("scenes", 80_006, 512, 2048), ("mail_bigrams", 95_863, 1369, 4096), ("tiny_images", 8_288_062, 384, 2048), ("billion_sift", 999_494_170, 128, 2048)]
    return index_sizes_mb(spark.createDataFrame(sets, "vectors string, n long, d int, page_words int"))


def given_index_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``index_sizes_mb`` of the vector sets of the given tables: distinct embeddings, distinct texts, users of events, and ordered parts."""
    counts = {
        "embeddings": ("embeddings", F.count_distinct("embedding"), F.max(F.size("embedding"))), "documents": ("documents", F.count_distinct("text"), F.lit(features.BIGRAMS)),
        "profiles": ("events", F.count_distinct("user_id"), (F.count_distinct("event_type") * features.HOURS).cast("int")), "parts": ("lineitem", F.count_distinct("l_partkey"), F.lit(features.MONTHS * len(features.FLAGS))),
    }
    parts = [table(spark, sf_dir, t).agg(F.lit(v).alias("vectors"), n.alias("n"), dims.alias("d"), F.lit(PAGE_WORDS[v]).alias("page_words")) for v, (t, n, dims) in counts.items()]
    return index_sizes_mb(union_all(parts, "counted"))


def index_sizes_mb(sets: DataFrame) -> DataFrame:
    """(vectors, n, d, page_words, data_mb, sketch_mb, counting_mb, forest_low_mb, forest_high_mb): modelled sizes for ``sets(vectors, n, d, page_words)``, in MB of 2^20 bytes and words of 4.

    A sketch is m words and an id in pages that are ln 2 full, as a tree's are; counting is
    one word an entry and hash in full pages. A tree of the forest is clustered, so the data
    in it is taken off: low has each tree's keys only, high each tree's copy of the data as well, taken off once.
    """
    mb = lambda words: F.round(words * 4 / F.lit(float(1 << 20)), 2)
    n, d = F.col("n").cast("double"), F.col("d").cast("double")
    trees = F.ceil(F.sqrt(n * d / F.col("page_words")))
    return sets.select("*", mb(n * d).alias("data_mb"), mb(n * 7 / math.log(2)).alias("sketch_mb"), mb(n * 215).alias("counting_mb"), mb(n * 20 * trees).alias("forest_low_mb"), mb(n * (20 + d) * trees - n * d).alias("forest_high_mb"))


def near_duplicate_documents(spark: SparkSession, sf_dir: str, cap_fraction: float = 0.05) -> DataFrame:
    """Near documents by their bigram vectors: what each method finds, fetches and misses."""
    index, queries, n = ready(spark, sf_dir, "documents", 4.0, cap_fraction)
    truth = materialize(exact_knn(index.base, queries, 1), "truth")
    runs = {"dual_stop": search.dual_stop(index, queries), "confident_709": search.probable_nn(index, queries, 0.709)}
    parts = []
    for name, r in runs.items():
        r = materialize(r, "result")
        parts.append(_named(
            measures.overall_ratio(r, truth, 1).join(F.broadcast(measures.nn_hit_rate(r, truth))).join(F.broadcast(measures.rank_compliance(r, truth, 4.0).select(F.col("share").alias("within_c"))))
            .join(F.broadcast(r.agg((F.avg("points_fetched") / n).alias("fetched_share")))), method=name))
    return union_all(parts)


def contamination_by_vectors(spark: SparkSession, sf_dir: str, k: int = 3) -> DataFrame:
    """Benchmark items joined to their nearest documents by unit bigram vectors: agreement of the sketch join with brute force."""
    docs = materialize(dedup_vectors(features.bigram_vectors(table(spark, sf_dir, "documents"), unit=True)), "vectors")
    items = features.bigram_vectors(table(spark, sf_dir, "benchmark"), "item_id", unit=True).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    items = materialize(items, "items")
    n = docs.count()
    index = build_index(docs, planned(n, 4.0, cap_fraction=0.1), features.BIGRAMS, 42, ROWS_PER_BLOCK)
    truth = materialize(exact_knn(docs, items, k), "truth")
    found = materialize(search.ann_join(index, items, k, search.capped), "result")
    return measures.recall_at_k(found, truth, k).join(F.broadcast(measures.overall_ratio(found, truth, k).drop("queries")))


def update_then_search(spark: SparkSession, sf_dir: str, p: float = 0.9) -> DataFrame:
    """(qid, rank, id, dist) after appends, deletions and compaction: what a fresh build over the same points answers."""
    base, queries, n, d = prepared(spark, sf_dir, "embeddings")
    first = build_index(base.filter("id % 2 = 0"), plan(base.filter("id % 2 = 0").count(), 4.0, m=6), d, 42, ROWS_PER_BLOCK)
    grown = append(first, base.filter("id % 2 = 1"), ROWS_PER_BLOCK)
    fewer = compact(delete(grown, base.filter("id % 10 = 3").select("id")), ROWS_PER_BLOCK)
    return search.probable_nn(fewer, queries, p).select("qid", "rank", "id", "dist", "points_fetched")


def planned_dims(spark: SparkSession, sf_dir: str, c: float = 4.0, cap_fraction: float = 0.05) -> DataFrame:
    """(rule, m, queries, points, overall_ratio, recall): capped searches with dimensions by the exact law, by the closed-form tail bounds, and by what a distance-preserving projection asks for. Wider sketches order points better, and cost as much more to keep."""
    base, queries, n, d = prepared(spark, sf_dir, "embeddings")
    truth = materialize(exact_knn(base, queries, 10), "truth")
    cap = max(1, math.ceil(cap_fraction * n))
    dims = {"exact_law": plan(n, c, cap_fraction).m, "tail_bounds": tail_bound_dims(n, cap, c), "distance_preserving": jl_dims(n, 0.9 * (c - 1) / (c + 1))}
    turns = {r: gaussian_directions(d, m, 42) for r, m in dims.items()}
    parts = []
    for rule, turn in turns.items():
        p = SearchPlan(n, dims[rule], c, cap_fraction, None, 1.0)
        index = build_index(base, p, d, 42, ROWS_PER_BLOCK)
        parts.append(_named(_label(search.progressive_many(index, queries, [search.Walk(10, min(n, cap + 9), c, math.inf)]), [(10,)], ("k",)), rule=rule, m=dims[rule]))
    return grid_measures(union_all(parts, "answers"), truth, ("rule", "m", "k"), d, 1024).drop("index_pages", "io", "k")


def ablations(spark: SparkSession, sf_dir: str, name: str = "embeddings", p: float = 0.5) -> DataFrame:
    """Fetches and hit rate with both tests, with either, with none (cap only), and without verification."""
    index, queries, n = ready(spark, sf_dir, name, 4.0, 0.3)
    truth = materialize(exact_knn(index.base, queries, 1), "truth")
    near = search.nearest_sketches(index, search.sketch_queries(index, queries), index.plan.cap)
    rows = materialize(search.fetch(index, near, queries), "rows")
    runs = {f"tests_{t}": search.progressive_window(rows, n, index.plan.cap, 1.0, chi2_inv(index.m, p), t) for t in ("both", "before", "after", "none")}
    runs["no_verification"] = search.sketch_only(index, queries, 1)
    parts = []
    for what, r in runs.items():
        r = materialize(r, "result")
        parts.append(_named(r.agg(F.avg("points_fetched").alias("points")).join(F.broadcast(measures.nn_hit_rate(r, truth))), variant=what))
    return union_all(parts)


def extrapolated_forest(spark: SparkSession, sf_dir: str, trees: tuple[int, ...] = (2, 4, 6), at: int | None = None) -> DataFrame:
    """The forest's pages at its full number of trees, from runs with fewer."""
    base, queries, n, d = prepared(spark, sf_dir, "embeddings")
    truth = materialize(exact_knn(base, queries, 1), "truth")
    near, asked, _ = near_unit(base, queries, truth)
    rows = [(float(t), measures.io_cost(zorder_forest(near, asked, 1, d, trees=t, n=n), d, 1024).first()["io"]) for t in trees]
    return measures.extrapolate_io(spark.createDataFrame(rows, "x double, io double"), at or tree_count(n, d, 1024))


def scan_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages of a linear scan of each vector set."""
    rows = []
    for name in ("embeddings", "documents"):
        vectors, d = vector_set(spark, sf_dir, name)
        n = vectors.count()
        rows.append((name, n, d, scan_pages(n, d, PAGE_WORDS[name])))
    return spark.createDataFrame(rows, "vectors string, n long, d int, pages long")
