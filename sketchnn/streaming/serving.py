"""Streams of points and of queries against the sketch index."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.functions.vectors import l2_squared
from sketchnn.operators.search import dual_stop
from sketchnn.plans.index import SketchIndex, cluster_blocks
from sketchnn.plans.projection import project
from sketchnn.plans.storage import fresh_path
from sketchnn.streaming.profiles import drain


def ingest(points: DataFrame, directions, path: str, marks: str, rows_per_block: int = 64):
    """Start a stream that projects arriving ``points(id, vec)`` and writes each batch as a block-clustered delta under ``path``.

    A batch's folder bears its number and is overwritten, so a batch that is run twice is
    there once.
    """
    m = directions.shape[0]

    def keep(batch: DataFrame, number: int) -> None:
        fresh = batch.dropDuplicates(["id"])
        cluster_blocks(project(fresh.select("id", "vec"), directions), m, rows_per_block).write.mode("overwrite").parquet(f"{path}/sketch/batch={number}")
        fresh.select("id", "vec").write.mode("overwrite").parquet(f"{path}/base/batch={number}")

    return points.writeStream.foreachBatch(keep).option("checkpointLocation", marks).trigger(availableNow=True).start()


def standing_queries(points: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(qid, rank, id, dist): the k nearest so far of each standing query, given anew whenever they change (update mode).

    Each query's state is its k best and so its radius; of a batch only the points of each
    query inside it are merged. Queries are a small table that is broadcast.
    """
    pairs = points.join(F.broadcast(queries)).select("qid", "id", l2_squared(F.col("vec"), F.col("qvec")).alias("d2"))

    def merge(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        ids, dists = state.get if state.exists else ([], [])
        best = sorted(zip(dists, ids))
        for part in parts:
            if len(best) == k:
                part = part[part["d2"] <= best[-1][0]]
            best = sorted({*best, *zip(part["d2"].tolist(), part["id"].tolist())})[:k]
        if [i for _, i in best] != list(ids):
            state.update(([i for _, i in best], [d for d, _ in best]))
            yield pd.DataFrame({"qid": key[0], "rank": range(1, len(best) + 1), "id": [i for _, i in best], "d2": [d for d, _ in best]})

    out = pairs.groupBy("qid").applyInPandasWithState(merge, "qid long, rank int, id long, d2 double", "ids array<long>, dists array<double>", "update", "NoTimeout")
    return out.select("qid", "rank", "id", F.sqrt("d2").alias("dist"))


def run_standing_queries(spark: SparkSession, points: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Drain the stream and keep each query's last answer."""
    path, marks = fresh_path(spark, "standing"), fresh_path(spark, "standing-marks")

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/n={number}")

    stream = standing_queries(points, queries, k)
    stream.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    every = spark.read.option("recursiveFileLookup", "true").parquet(path)
    last = every.groupBy("qid").agg(F.max("batch").alias("batch"))
    return every.join(last, ["qid", "batch"]).select("qid", "rank", "id", "dist")


def serve(index: SketchIndex, queries: DataFrame, k: int = 1, method=dual_stop, **options) -> DataFrame:
    """Answer a stream of ``queries(qid, qvec)``: each micro-batch is one set-at-a-time search."""
    spark = queries.sparkSession
    path, marks = fresh_path(spark, "served"), fresh_path(spark, "served-marks")

    def answer(batch: DataFrame, number: int) -> None:
        method(index, batch, k=k, **options).write.mode("overwrite").parquet(f"{path}/n={number}")

    queries.writeStream.foreachBatch(answer).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("recursiveFileLookup", "true").parquet(path)


__all__ = ["drain", "ingest", "run_standing_queries", "serve", "standing_queries"]
