"""What the hashing baselines share."""

from __future__ import annotations

import functools
import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.functions.vectors import matrix, pair_distances
from sketchnn.plans.storage import materialize

#: Candidates up to so many are broadcast to the vectors; more are joined by a shuffle.
BROADCAST_CANDIDATES = 4_000_000
#: Candidates that a task may hold as a table.
HELD_CANDIDATES = 1_000_000


def bucketed(df: DataFrame, id_col: str, vec: str, directions: np.ndarray, offsets: np.ndarray, width: float) -> DataFrame:
    """(id, h array<bigint>): floor((a . v + b) / width) for each direction. Map only."""
    hashes = directions.shape[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = matrix(b.column(1), directions.shape[1])
            h = np.floor((x @ directions.T + offsets) / width).astype(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, h.size + 1, hashes), pa.int32()), pa.array(h.ravel()))
            yield pa.RecordBatch.from_arrays([b.column(0), lists], names=[id_col, "h"])

    return df.select(id_col, vec).mapInArrow(run, f"{id_col} bigint, h array<bigint>")


@functools.lru_cache(maxsize=512)
def _drawn(hashes: int, d: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    def uniform(key: str) -> tuple[int, int]:
        mark = hashlib.md5(key.encode()).hexdigest()
        return int(mark[:12], 16), int(mark[12:24], 16)

    pairs = np.array([uniform(f"{seed}:{j}:{i}") for j in range(hashes) for i in range(d)], float).reshape(hashes, d, 2)
    unit = (pairs + 0.5) / float(1 << 48)
    offsets = np.array([(uniform(f"{seed}:{j}")[0] + 0.5) / float(1 << 48) for j in range(hashes)])
    return np.sqrt(-2 * np.log(unit[..., 0])) * np.cos(2 * np.pi * unit[..., 1]), offsets


def draw(hashes: int, d: int, width: float, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Directions (standard normal) and offsets (uniform below ``width``) of ``hashes`` bucketed projections, by a hash of their places that SQL can compute too."""
    directions, offsets = _drawn(hashes, d, seed)
    return directions, offsets * width


def projection_range(frames: list[tuple[DataFrame, str]], directions: np.ndarray, shared: Broadcast | None = None) -> tuple[float, float]:
    """Least and largest projection of any vector of the (table, column) pairs on any direction: what an offset must be drawn over, so that no bucket boundary is shared by all hashes. ``shared``: the directions, if tasks have them."""
    longest = math.sqrt(float((directions * directions).sum(axis=1).max())) * (1 + 1e-9)
    held = shared or frames[0][0].sparkSession.sparkContext.broadcast(directions)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        directions, lo, hi = held.value, math.inf, -math.inf
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                x = matrix(b.column(0).slice(at, 2048), directions.shape[1])
                # No projection is larger than the product of the lengths, so long vectors go first and short ones need none.
                most = np.sqrt(np.einsum("ij,ij->i", x, x)) * longest
                order = np.argsort(-most)
                for i in range(0, len(order), 256):
                    if most[order[i]] <= hi and -most[order[i]] >= lo:
                        break
                    turned = x[order[i : i + 256]] @ directions.T
                    lo, hi = min(lo, float(turned.min())), max(hi, float(turned.max()))
            x = b = None  # so that a batch is let go before the next is read
        if lo <= hi:
            yield pa.RecordBatch.from_arrays([pa.array([lo]), pa.array([hi])], names=["lo", "hi"])

    ends = [df.select(vec).mapInArrow(run, "lo double, hi double").agg(F.min("lo"), F.max("hi")).first() for df, vec in frames]
    if not shared:
        held.destroy()
    known = [e for e in ends if e[0] is not None]
    return (min(e[0] for e in known), max(e[1] for e in known)) if known else (0.0, 0.0)


def verify(candidates: DataFrame, base: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """``candidates(qid, id, ...)`` with their squared distance ``dist2``."""
    return pair_distances(candidates.join(base.select("id", "vec"), "id"), queries, d)


def verify_written(candidates: DataFrame, base: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """``verify`` for candidates that are written and counted first: few of them go to the vectors, so that no vector is shuffled, nor sent once for each query that wants it."""
    held = materialize(candidates, "candidates")
    count = held.count()
    if count > HELD_CANDIDATES:
        return verify(F.broadcast(held) if count <= BROADCAST_CANDIDATES else held, base, queries, d)
    asked = sorted((r["qid"], r["qvec"]) for r in queries.select("qid", "qvec").collect())
    shared = base.sparkSession.sparkContext.broadcast((held.toArrow().sort_by("id").combine_chunks(), np.array([r[0] for r in asked], np.int64), np.array([r[1] for r in asked], float).reshape(len(asked), d)))
    names, types = held.columns, dict(held.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, known, vectors = shared.value
        ids, wanted = table["id"].to_numpy(), np.searchsorted(known, table["qid"].to_numpy())
        for b in batches:
            own, x = b.column(0).to_numpy(), matrix(b.column(1), d)
            first = np.searchsorted(ids, own, "left")
            many = np.searchsorted(ids, own, "right") - first
            at = np.repeat(np.arange(len(own)), many)
            rows = np.arange(len(at)) + np.repeat(first - (np.cumsum(many) - many), many)
            out = np.empty(len(at))
            for i in range(0, len(at), 256):
                gap = x[at[i : i + 256]] - vectors[wanted[rows[i : i + 256]]]
                out[i : i + 256] = np.einsum("ij,ij->i", gap, gap)
            own = x = b = None  # so that a batch is let go before the next is read
            if len(rows):
                part = table.take(pa.array(rows))
                yield pa.RecordBatch.from_arrays([*[part[c].combine_chunks() for c in names], pa.array(out)], names=[*names, "dist2"])

    return base.select("id", "vec").mapInArrow(run, "".join(f"`{c}` {types[c]}, " for c in names) + "dist2 double")


def best(verified: DataFrame, k: int) -> DataFrame:
    """(qid, rank, id, dist, points_fetched): the k nearest of the verified points, and how many there were."""
    by = Window.partitionBy("qid")
    ranked = verified.select("qid", "id", "dist2", F.row_number().over(by.orderBy("dist2", "id")).alias("rank"), F.count(F.lit(1)).over(by).alias("points_fetched"))
    return ranked.filter(F.col("rank") <= k).select("qid", "rank", "id", F.sqrt("dist2").alias("dist"), "points_fetched")
