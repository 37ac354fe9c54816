"""Classic hash tables of concatenated bucketed projections, and searches built on them or on single projections."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.operators.baselines.collision_count import collision_count
from sketchnn.operators.baselines.common import best, bucketed, draw, verify
from sketchnn.operators.baselines.zorder_forest import zorder_forest
from sketchnn.plans.storage import union_all
from sketchnn.plans.projection import gaussian_directions, project, project_queries, sketch_columns
from sketchnn.plans.index import delta2


def bucket_tables(base: DataFrame, queries: DataFrame, k: int, d: int, tables: int = 20, hashes: int = 6, width: float = 1.0, seed: int = 3) -> DataFrame:
    """(qid, rank, id, dist, points_fetched): rows that share a whole compound key with the query in any table.

    A compound key is one 64-bit hash of its buckets; a rare false match only adds a
    candidate, as all are verified.
    """
    a, b = draw(tables * hashes, d, width, seed)

    def keyed(df: DataFrame, id_col: str, vec: str) -> DataFrame:
        h = bucketed(df, id_col, vec, a, b, width)
        keys = F.array(*[F.xxhash64(F.lit(t), F.slice("h", t * hashes + 1, hashes)) for t in range(tables)])
        return h.select(id_col, F.explode(keys).alias("key"))

    found = keyed(base, "id", "vec").join(F.broadcast(keyed(queries, "qid", "qvec")), "key").select("qid", "id").distinct()
    return best(verify(found, base, queries, d), k)


def jl_dims(n: int, eps: float, constant: float = 4.0) -> int:
    """Dimensions a distance-preserving projection needs."""
    return math.ceil(constant * math.log(n) / (eps * eps))


def jl_range(base: DataFrame, queries: DataFrame, k: int, d: int, c: float = 4.0, eps: float | None = None, constant: float = 4.0, radius: float | None = None, seed: int = 5, n: int | None = None) -> DataFrame:
    """(qid, rank, id, dist, points_fetched): points whose projected distance is within (1 + eps) of a radius, verified.

    Without ``radius`` it is each query's least projected distance, which a scan of the
    projections finds. The many dimensions rule out an index, so all projections are read.
    """
    eps = eps or 0.9 * (c - 1) / (c + 1)
    if not 0 < eps < (c - 1) / (c + 1):
        raise ValueError("eps must be below (c - 1) / (c + 1)")
    m = jl_dims(n or base.count(), eps, constant)
    turn = gaussian_directions(d, m, seed) / math.sqrt(m)
    pairs = project(base.select("id", "vec"), turn).join(F.broadcast(project_queries(queries, turn))).select("qid", "id", delta2(m).alias("delta2"))
    near = F.lit(radius * radius) if radius else F.min("delta2").over(Window.partitionBy("qid"))
    kept = pairs.withColumn("_near", near).filter(F.col("delta2") <= F.col("_near") * (1 + eps) ** 2).select("qid", "id")
    return best(verify(kept, base, queries, d), k)


def multi_scale(base: DataFrame, queries: DataFrame, k: int, d: int, eps: float = 0.5, method: str = "counting", **options) -> DataFrame:
    """Several copies at radii (1 + eps)^i apart, the route of both competitors to a ratio of 2 + eps: best answers of all.

    Each copy sees the vectors scaled by its radius. A ratio of 2 or less stays out of reach.
    """
    copies = max(1, math.ceil(1 / eps))
    parts = []
    for i in range(copies):
        s = (1 + eps) ** i
        scaled = base.select("id", F.transform("vec", lambda x: x / s).alias("vec"))
        asked = queries.select("qid", F.transform("qvec", lambda x: x / s).alias("qvec"))
        run = collision_count if method == "counting" else zorder_forest
        parts.append(run(scaled, asked, k, d, **options).select("qid", "id", (F.col("dist") * s).alias("dist"), "points_fetched"))
    every = union_all(parts, "copies")
    cost = every.groupBy("qid").agg((F.sum("points_fetched") / k).cast("long").alias("points_fetched"))
    merged = every.groupBy("qid", "id").agg(F.min("dist").alias("dist"))
    ranked = merged.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))).filter(F.col("rank") <= k)
    return ranked.join(cost, "qid").select("qid", "rank", "id", "dist", "points_fetched")


def distance_key_knn(base: DataFrame, queries: DataFrame, k: int, d: int, pivots: int = 8, seed: int = 9) -> DataFrame:
    """(qid, rank, id, dist, points_fetched): an exact search by one-dimensional keys.

    A row is kept under its nearest pivot with its distance to it as key. By the triangle
    inequality only keys within the k-th best distance of the query's own can matter; a
    first look at the nearest keys gives that distance.
    """
    chosen = base.orderBy(F.md5(F.concat_ws(":", F.lit(str(seed)), "id").cast("binary")), "id").limit(pivots).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    far = verify(base.select("id").join(F.broadcast(chosen.select("qid"))), base, chosen, d)
    keys = far.groupBy("id").agg(F.min_by("qid", F.struct("dist2", "qid")).alias("pivot"), F.sqrt(F.min("dist2")).alias("key"))
    to_pivots = verify(chosen.select(F.col("qid").alias("id")).join(F.broadcast(queries.select("qid"))), base, queries, d).select("qid", F.col("id").alias("pivot"), F.sqrt("dist2").alias("own"))
    pairs = keys.join(F.broadcast(to_pivots), "pivot").select("qid", "id", F.abs(F.col("key") - F.col("own")).alias("gap"))
    first = pairs.withColumn("_p", F.row_number().over(Window.partitionBy("qid").orderBy("gap", "id"))).filter(F.col("_p") <= 4 * k)
    bar = best(verify(first.select("qid", "id"), base, queries, d), k).groupBy("qid").agg(F.max("dist").alias("bar"))
    kept = pairs.join(F.broadcast(bar), "qid").filter(F.col("gap") <= F.col("bar") * (1 + 1e-12)).select("qid", "id")
    return best(verify(kept, base, queries, d), k)


def median_rank(base: DataFrame, queries: DataFrame, k: int, d: int, projections: int = 9, seed: int = 13) -> DataFrame:
    """(qid, rank, id, dist, points_fetched): the k points of least median rank over single projections."""
    turn = gaussian_directions(d, projections, seed)
    pairs = project(base.select("id", "vec"), turn).join(F.broadcast(project_queries(queries, turn)))
    ranks = [F.row_number().over(Window.partitionBy("qid").orderBy(F.abs(F.col(s) - F.col(f"q{j}")), "id")) for j, s in enumerate(sketch_columns(projections))]
    middle = F.element_at(F.array_sort(F.array(*ranks)), projections // 2 + 1)
    top = pairs.select("qid", "id", middle.alias("middle")).withColumn("_p", F.row_number().over(Window.partitionBy("qid").orderBy("middle", "id"))).filter(F.col("_p") <= k)
    return best(verify(top.select("qid", "id"), base, queries, d), k)

