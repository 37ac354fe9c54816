"""Exact top-k inner products over vectors in descending order of length.

Vectors are laid out longest first and rotated by the right singular vectors of the whole
set, so that the first coordinates carry most of every product. A query's k-th best score
so far is its bar: by Cauchy-Schwarz a vector whose length times the query's is below it
ends the scan of a partition for that query (all later ones are shorter), and one whose
partial sum plus the product of the rests' lengths is below it is not scored. What is left
is scored exactly, in integers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.plans.storage import fresh_path, materialize

#: Queries are taken to the executors in blocks of about so many numbers, which every task that works on the block holds.
QUERY_NUMBERS = 1 << 20
#: Longest vector whose products with others surely fit a long: by Cauchy-Schwarz they are at most its square.
MOST_LENGTH = float(1 << 31)
#: The longest vectors, so many at most, set each query's first bar.
SEED_ROWS = 2048
_SLACK = 1e-6


def integer_vectors(df: DataFrame, vec_id: str, vector: str, scale: int = 64) -> DataFrame:
    """(id, length, vec): floor(scale * x) of each component, as packed 64-bit integers, and its Euclidean length.

    Left out: null vectors, null or non-finite components, null ids (nothing could name
    them), and vectors longer than MOST_LENGTH, whose scores would not fit a long. Empty
    vectors have length 0 and score 0 with all. Other columns of ``df`` are not read.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, lists = b.column(0), b.column(1)
            flat = lists.flatten()
            values = flat.to_numpy(zero_copy_only=False).astype(np.float64)  # null becomes NaN
            sizes = np.diff(lists.offsets.to_numpy()) if len(lists) else np.zeros(0, np.int64)
            present = lists.is_valid().to_numpy(zero_copy_only=False)
            sizes = np.where(present, sizes, 0)
            owner = np.repeat(np.arange(len(sizes)), sizes)
            with np.errstate(over="ignore"):
                whole = np.floor(np.where(np.isfinite(values), values, 0) * scale)
                lengths = np.sqrt(np.bincount(owner, whole * whole, len(sizes)))
            bad = (np.bincount(owner[~np.isfinite(values)], minlength=len(sizes)) > 0) | ~(lengths <= MOST_LENGTH)
            ok = np.flatnonzero(present & ~bad & ids.is_valid().to_numpy(zero_copy_only=False))
            numbers, ends = np.where(np.abs(whole) <= MOST_LENGTH, whole, 0).astype(np.int64), np.cumsum(sizes)
            packed = [numbers[ends[i] - sizes[i] : ends[i]].tobytes() for i in ok]
            yield pa.RecordBatch.from_arrays([ids.take(pa.array(ok)), pa.array(lengths[ok]), pa.array(packed, pa.binary())], names=["id", "length", "vec"])

    chosen = df.select(F.col(vec_id).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"))
    return chosen.mapInArrow(run, "id bigint, length double, vec binary")


def _matrix(vectors: list[bytes], dims: int) -> np.ndarray:
    """Rows of integers; shorter vectors end in zeros."""
    joined = b"".join(vectors)
    if len(joined) == 8 * dims * len(vectors) and all(len(v) == 8 * dims for v in vectors):
        return np.frombuffer(joined, np.int64).reshape(len(vectors), dims)
    out = np.zeros((len(vectors), dims), np.int64)
    for i, v in enumerate(vectors):
        out[i, : len(v) // 8] = np.frombuffer(v, np.int64)
    return out


def rotation(vectors: DataFrame, dims: int) -> np.ndarray:
    """Right singular vectors of all rows, largest singular value first, from the d x d sum of their outer products."""
    def gram(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((dims, dims))
        for b in batches:
            for at in range(0, b.num_rows, 4096):
                x = _matrix(b.column(0).slice(at, 4096).to_pylist(), dims).astype(float)
                total += x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(dims * dims)), pa.array(total.ravel())], names=["k", "v"])

    cells = vectors.select("vec").mapInArrow(gram, "k bigint, v double").groupBy("k").agg(F.sum("v").alias("v")).toArrow()
    total = np.zeros(dims * dims)
    total[cells["k"].to_numpy()] = cells["v"].to_numpy()
    return np.linalg.svd(total.reshape(dims, dims))[2].T


class _Best:
    """The k best (score, id) of each query, and its bar."""

    def __init__(self, queries: int, k: int, bars: np.ndarray):
        self.k, self.bars = k, bars.copy()
        self.query, self.score, self.id = (np.zeros(0, np.int64) for _ in range(3))
        self.count = np.zeros(queries, np.int64)

    def add(self, query: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        q, s, i = (np.concatenate(x) for x in ((self.query, query), (self.score, score), (self.id, ids)))
        order = np.lexsort((i, -s, q))
        q, s, i = q[order], s[order], i[order]
        first = np.searchsorted(q, q)
        rank = np.arange(len(q)) - first
        keep = rank < self.k
        self.query, self.score, self.id = q[keep], s[keep], i[keep]
        full = rank == self.k - 1
        self.bars[q[full]] = np.maximum(self.bars[q[full]], s[full])


def _scan(block, dims: int, k: int, head: int):
    """Each partition's k best candidates of every query of the block, at or above its bar."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, vectors, turn, bars = block.value
        whole = vectors.astype(float)
        turned = whole @ turn
        rest = np.sqrt(np.maximum((turned[:, head:] ** 2).sum(axis=1), 0))
        lengths = np.sqrt((whole**2).sum(axis=1))
        exact = np.abs(vectors).max(initial=0) < 1 << 22  # products of such integers add up exactly in doubles
        best, rows = _Best(len(ids), k, bars), 64
        for b in batches:
            at = 0
            while at < b.num_rows:
                part = b.slice(at, rows)
                at += rows
                rows = min(1024, rows * 2)
                longest = part.column(1)[0].as_py()
                live = np.flatnonzero(lengths * longest * (1 + _SLACK) + _SLACK >= best.bars)
                if not len(live):
                    break  # of this batch; those after it are no longer
                own = part.column(0).to_numpy()
                x = _matrix(part.column(2).to_pylist(), dims)
                xf = x.astype(float)
                xt = xf @ turn
                limit = turned[live][:, :head] @ xt[:, :head].T
                limit += rest[live][:, None] * np.sqrt(np.maximum((xt[:, head:] ** 2).sum(axis=1), 0))
                hope = limit * (1 + _SLACK * np.sign(limit)) + _SLACK >= best.bars[live][:, None]
                hope &= ids[live][:, None] != own
                if exact and np.abs(x).max(initial=0) < 1 << 22 and hope.mean() > 0.02:
                    scores = whole[live] @ xf.T
                    hope &= scores >= best.bars[live][:, None]
                    q, c = np.nonzero(hope)
                    got = scores[q, c].astype(np.int64)
                else:
                    q, c = np.nonzero(hope)
                    got = np.concatenate([(vectors[live[q[i : i + 65536]]] * x[c[i : i + 65536]]).sum(axis=1) for i in range(0, len(q), 65536)] or [np.zeros(0, np.int64)])
                    ok = got >= best.bars[live[q]]
                    q, c, got = q[ok], c[ok], got[ok]
                best.add(live[q], got, own[c])
        for at in range(0, len(best.query), 65536):
            s = slice(at, at + 65536)
            yield pa.RecordBatch.from_arrays([pa.array(best.query[s]), pa.array(ids[best.query[s]]), pa.array(best.id[s]), pa.array(best.score[s])], names=["query", "query_id", "vec_id", "score"])

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``k`` highest inner products of each query with all ``vectors``, ties to the smaller id.

    Both are tables of ``integer_vectors``. Rows with the query's own id are not among its
    candidates; repeated query rows are answered each. Queries are worked on in blocks of bounded size, each against the whole
    table; a partition returns at most k rows a query, and only those at or above the k-th
    best of the longest vectors. No queries or no vectors: an empty result.
    """
    spark, sc = vectors.sparkSession, vectors.sparkSession.sparkContext
    dims = (vectors.agg(F.max(F.octet_length("vec"))).first()[0] or 0) // 8
    dims = max(dims, (queries.agg(F.max(F.octet_length("vec"))).first()[0] or 0) // 8)
    path, empty = fresh_path(spark, "top-k"), spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    empty.write.parquet(path)
    if dims:
        turn, head = rotation(vectors, dims), max(1, dims // 4)
        down = [F.col("length").desc(), F.col("id")]
        placed = materialize(vectors.repartitionByRange(*down).sortWithinPartitions(*down), "by-length")
        seeds = placed.orderBy(*down).limit(SEED_ROWS).toArrow()
        seed_ids, seed_rows = seeds["id"].to_numpy(), _matrix(seeds["vec"].to_pylist(), dims)

        def answer(block: list) -> None:
            ids, rows = np.array([r["id"] for r in block]), _matrix([bytes(r["vec"]) for r in block], dims)
            bars = np.full(len(ids), -np.inf)
            for at in range(0, len(ids), 1024):
                scores = (rows[at : at + 1024].astype(float) @ seed_rows.T.astype(float))
                scores[ids[at : at + 1024][:, None] == seed_ids] = -np.inf
                if len(seed_ids) > k:
                    kth = np.partition(scores, -k, axis=1)[:, -k]
                    bars[at : at + 1024] = kth - 0.5 - _SLACK * np.abs(kth)
            shipped = sc.broadcast((ids, rows, turn, bars))
            found = placed.mapInArrow(_scan(shipped, dims, k, head), "query bigint, query_id bigint, vec_id bigint, score bigint")
            order = Window.partitionBy("query").orderBy(F.col("score").desc(), "vec_id")
            ranked = found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
            ranked.select("query_id", "rank", "vec_id", "score").write.mode("append").parquet(path)

        block: list = []
        for row in queries.select("id", "vec").toLocalIterator():
            block.append(row)
            if len(block) * dims >= QUERY_NUMBERS:
                answer(block)
                block = []
        if block:
            answer(block)
    return spark.read.schema(empty.schema).parquet(path)


def top_k_report(embeddings: DataFrame, k: int = 20, every: int = 20) -> DataFrame:
    """Digest: queries are the rows whose vec_id is divisible by ``every``."""
    vectors = materialize(integer_vectors(embeddings, "vec_id", "embedding"), "integer-vectors")
    return top_k(vectors, vectors.filter(F.col("id") % every == 0), k)
