"""Brute force: the ground truth and the linear-scan baseline."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.functions.vectors import l2_squared, matrix
from sketchnn.plans.storage import materialize, union_all

#: Queries that one matrix of a task may hold; more are worked on in rounds.
QUERIES_AT_ONCE = 4096
#: Components of differences that a task holds at once.
GAPS = 1 << 20


def exact_knn_plain(base: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(qid, rank, id, dist) by one expression: every query against every row, and a window whose limit Spark pushes below the shuffle."""
    pairs = base.join(F.broadcast(queries)).select("qid", "id", l2_squared(F.col("vec"), F.col("qvec")).alias("d2"))
    ranked = pairs.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("d2", "id"))).filter(F.col("rank") <= k)
    return ranked.select("qid", "rank", "id", F.sqrt("d2").alias("dist"))


def exact_knn(base: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """The same, by matrix products: each task gives its own k best of every query, and those are merged.

    A product finds the candidates; their distances are then computed by differences, which
    keep all digits for near points. More than QUERIES_AT_ONCE queries are dealt by a hash
    into rounds of fewer, each a scan of the base.
    """
    rows = queries.select("qid", "qvec").limit(QUERIES_AT_ONCE + 1).collect()
    if not rows:
        return exact_knn_plain(base, queries, k)
    if len(rows) > QUERIES_AT_ONCE:
        dealt = materialize(queries.select("qid", "qvec"), "queries")
        rounds = 2 * -(-dealt.count() // QUERIES_AT_ONCE)
        mark = F.pmod(F.xxhash64("qid", F.lit(rounds)), F.lit(rounds))
        return union_all([exact_knn(base, dealt.filter(mark == i), k) for i in range(rounds)], "rounds")
    d = len(rows[0]["qvec"])
    shared = base.sparkSession.sparkContext.broadcast((np.array([r["qid"] for r in rows], np.int64), np.array([r["qvec"] for r in rows], float)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, q = shared.value
        qq = (q * q).sum(axis=1)
        best_d, best_id = np.full((len(q), 0), np.inf), np.zeros((len(q), 0), np.int64)
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                part = b.slice(at, 2048)
                own, x = part.column(0).to_numpy(), matrix(part.column(1), d)
                rough = qq[:, None] + (x * x).sum(axis=1)[None, :] - 2 * (q @ x.T)
                # All that rounding could put among the k nearest, so close ranks and ties are told apart exactly below.
                kth = np.partition(rough, min(k, len(own)) - 1, axis=1)[:, min(k, len(own)) - 1]
                keep = int((rough <= (kth + 1e-9 * (1 + qq + np.abs(kth)))[:, None]).sum(axis=1).max())
                near = np.argpartition(rough, keep - 1, axis=1)[:, :keep]
                exact, some = np.empty(near.shape), max(1, GAPS // (keep * d))
                for i in range(0, len(q), some):
                    gap = x[near[i : i + some]] - q[i : i + some, None, :]
                    exact[i : i + some] = np.einsum("qkd,qkd->qk", gap, gap)
                best_d = np.concatenate([best_d, exact], axis=1)
                best_id = np.concatenate([best_id, own[near]], axis=1)
                if best_d.shape[1] > k:
                    order = np.lexsort((best_id, best_d), axis=1)[:, :k]
                    best_d, best_id = np.take_along_axis(best_d, order, 1), np.take_along_axis(best_id, order, 1)
            if b.num_rows:
                del part, own, x
            del b  # so that a batch is let go before the next is read
        kept = best_d.shape[1]
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, kept)), pa.array(best_id.ravel()), pa.array(best_d.ravel())], names=["qid", "id", "d2"])

    local = base.select("id", "vec").mapInArrow(run, "qid bigint, id bigint, d2 double")
    ranked = local.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("d2", "id"))).filter(F.col("rank") <= k)
    return ranked.select("qid", "rank", "id", F.sqrt("d2").alias("dist"))
