"""Collision counting: points that share enough buckets with the query become candidates."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.functions.vectors import matrix
from sketchnn.operators.baselines.common import bucketed, draw, projection_range, verify_written
from sketchnn.plans.storage import materialize, union_all

#: Queries whose hashes (a row for each) may be broadcast at once.
MOST_QUERIES = 2000


def collision_prob(r: float, w: float) -> float:
    """P(two points at distance r share a bucket of width w)."""
    cdf = lambda x: (1 + math.erf(x / math.sqrt(2))) / 2
    return 1 - 2 * cdf(-w / r) - 2 * r / (w * math.sqrt(2 * math.pi)) * (1 - math.exp(-(w * w) / (2 * r * r)))


@dataclass(frozen=True)
class CountPlan:
    """Hashes, the collision threshold, and the ratio between search radii."""

    hashes: int
    threshold: int
    step: int
    width: float
    beta: float


def plan_counts(c: float = 4.0, beta: float = 0.00242, w: float = 1.0, delta: float = 1 / math.e, hashes: int | None = None, threshold_scale: float = 1.0) -> CountPlan:
    """The method's parameters for ratio c, the square of an integer: error ``delta``, share ``beta`` of false positives.

    ``threshold_scale`` below 1 relaxes the threshold: fewer points are needed to collide,
    and the bound on false positives is given up.
    """
    step = math.isqrt(int(c))
    if c != int(c) or step * step != c or step < 2:
        raise ValueError("collision counting needs c to be the square of an integer of at least 2")
    p1, p2 = collision_prob(1, w), collision_prob(step, w)
    z = math.sqrt(math.log(2 / beta) / math.log(1 / delta))
    m = hashes or math.ceil((1 + z) ** 2 * math.log(1 / delta) / (2 * (p1 - p2) ** 2))
    share = (z * p1 + p2) / (1 + z)
    return CountPlan(m, max(1, math.ceil(share * m * threshold_scale)), step, w, beta)


def _spread(frames: list[tuple[DataFrame, str]], plan: CountPlan, d: int, seed: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(directions, offsets, levels): offsets over the projections' whole range, so that no bucket boundary of the high levels is shared, and the level at which all buckets have merged."""
    a, share = draw(plan.hashes, d, 1.0, seed)
    lo, hi = projection_range(frames, a)
    levels = math.ceil(math.log(max(1.0, (hi - lo) / plan.width)) / math.log(plan.step) - 1e-12)
    return a, share * plan.width * float(plan.step) ** levels - lo, levels + 1


def hash_table(base: DataFrame, plan: CountPlan, d: int, seed: int = 7, offsets: np.ndarray | None = None) -> DataFrame:
    """(j, bucket, id): one row a point and hash."""
    a, b = draw(plan.hashes, d, plan.width, seed)
    return bucketed(base, "id", "vec", a, b if offsets is None else offsets, plan.width).select("id", F.posexplode("h").alias("j", "bucket"))


def _asked(queries: DataFrame, plan: CountPlan, d: int, seed: int, offsets: np.ndarray | None = None) -> DataFrame:
    """(qid, j, bucket) of the queries under the table's hashes."""
    a, b = draw(plan.hashes, d, plan.width, seed)
    return bucketed(queries, "qid", "qvec", a, b if offsets is None else offsets, plan.width).select("qid", F.posexplode("h").alias("j", "bucket"))


def _runs(plan: CountPlan, level: int):
    """The bucket's number once buckets are merged step^level at a time, by floor division."""
    return F.floor(F.col("bucket") / float(plan.step) ** level).cast("long").alias("run")


def _counts_at(table: DataFrame, asked: DataFrame, plan: CountPlan, level: int) -> DataFrame:
    """(qid, id, n): how many hashes put a point into its query's bucket."""
    rows, own = table.select("id", "j", _runs(plan, level)), asked.select("qid", "j", _runs(plan, level))
    return rows.join(F.broadcast(own), ["j", "run"]).groupBy("qid", "id").agg(F.count(F.lit(1)).alias("n"))


def collision_counts(table: DataFrame, queries: DataFrame, plan: CountPlan, d: int, levels: int, seed: int = 7) -> DataFrame:
    """(qid, id, level, n) for all levels. No table is built again for a level: each is one equi-join on (hash, merged bucket), counted before it moves."""
    asked = _asked(queries, plan, d, seed)
    return union_all([_counts_at(table, asked, plan, e).withColumn("level", F.lit(e)) for e in range(levels)], "counts")


def _collided(base: DataFrame, asked: list, directions: np.ndarray, offsets: np.ndarray, last: int, plan: CountPlan, most: int) -> DataFrame:
    """(qid, id, level, entries): of each task each query's ``most`` first rows by the level at which enough hashes collide, and id; and, with null ids, the entries of the query's buckets at each level.

    Once ``most`` rows of a task are in by some level, the query ends there at the latest, and what lies above is not looked at.
    """
    qids, m = [r["qid"] for r in asked], plan.hashes
    own = np.array([r["h"] for r in asked], np.int64).reshape(len(qids), m)
    sizes = [plan.step**e for e in range(last + 1)]
    # Buckets are numbered from 0 to twice the range at most.
    whole = np.int32 if plan.step ** (last + 1) < 1 << 31 else np.int64

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A row of runs for each hash, so that a count adds whole rows of bytes.
        asked_runs = [(own // size).astype(whole)[:, :, None] for size in sizes]
        entries, top = np.zeros((len(qids), last + 1), np.int64), [last] * len(qids)
        kept = [(np.empty(0, np.int64), np.empty(0, np.int64)) for _ in qids]
        for b in batches:
            for at in range(0, b.num_rows, 1024):
                part = b.slice(at, 1024)
                ids, x = part.column(0).to_numpy(), matrix(part.column(1), directions.shape[1])
                h = np.ascontiguousarray(np.floor((x @ directions.T + offsets) / plan.width).astype(whole).T)
                runs = [h // size for size in sizes[: max(top, default=0) + 1]]
                for i in range(len(qids)):
                    level = np.full(len(ids), last + 1)
                    for e in range(top[i] + 1):
                        n = (runs[e] == asked_runs[e][i]).view(np.uint8).sum(axis=0, dtype=np.int32)
                        entries[i, e] += int(n.sum())
                        level[(n >= plan.threshold) & (level > e)] = e
                    hit = level <= top[i]
                    if hit.any():
                        levels, found = np.concatenate([kept[i][0], level[hit]]), np.concatenate([kept[i][1], ids[hit]])
                        if len(found) >= most:
                            order = np.lexsort((found, levels))[:most]
                            levels, found = levels[order], found[order]
                            top[i] = int(levels[-1])
                        kept[i] = (levels, found)
            ids = x = part = b = None  # so that a batch is let go before the next is read
        for i, (levels, found) in enumerate(kept):
            met = np.flatnonzero(entries[i, : top[i] + 1])
            yield pa.RecordBatch.from_arrays([
                pa.array(np.full(len(found) + len(met), qids[i], np.int64)), pa.array([*found.tolist(), *[None] * len(met)], pa.int64()),
                pa.array(np.concatenate([levels, met]).astype(np.int32)), pa.array([*[None] * len(found), *entries[i, met].tolist()], pa.int64())], names=["qid", "id", "level", "entries"])

    return base.select("id", "vec").mapInArrow(run, "qid bigint, id bigint, level int, entries bigint")


def counting_walks(base: DataFrame, queries: DataFrame, ks: tuple[int, ...], d: int, c: float = 4.0, beta: float = 0.00242, w: float = 1.0, hashes: int | None = None, threshold_scale: float = 1.0, seed: int = 7, n: int | None = None, page_words: int = 1024) -> DataFrame:
    """(k, qid, rank, id, dist, points_fetched, level, blocks_touched) for several numbers of neighbours over one table.

    Radii are 1, step, step^2, ... until k verified points lie within step * radius, or
    k + beta n points were verified; at the last level all buckets have merged, so every
    query ends. Base radius 1 is in the data's own units: scale the vectors so that it is
    about the nearest distance. Within the level that goes over the limit, candidates come in
    order of their id and are cut at it. ``blocks_touched``: a page for each hash and level,
    and the full pages of the entries (an id, one word) of the last level's buckets.

    All hashes of a row are taken, and its collisions counted, where the row is read, so
    neither the table of n times the hashes nor a pair below the threshold is written.
    """
    if queries.limit(MOST_QUERIES + 1).count() > MOST_QUERIES:
        raise ValueError(f"more than {MOST_QUERIES} queries at once: ask in rounds")
    plan = plan_counts(c, beta, w, hashes=hashes, threshold_scale=threshold_scale)
    n = n or base.count()
    limits = {k: k + math.ceil(beta * n) for k in ks}
    most = limits[max(ks)]
    directions, offsets, last = _spread([(base, "vec"), (queries, "qvec")], plan, d, seed)
    asked = bucketed(queries, "qid", "qvec", directions, offsets, plan.width).collect()
    counted = materialize(_collided(base, asked, directions, offsets, last, plan, most), "counted")
    first = F.row_number().over(Window.partitionBy("qid").orderBy("level", "id"))
    near = counted.filter(F.col("id").isNotNull()).select("qid", "id", "level", first.alias("_p")).filter(F.col("_p") <= most).drop("_p")
    verified = verify_written(near, base, queries, d).select("qid", "id", "dist2", "level")
    levels = counted.filter(F.col("id").isNull()).groupBy("qid", "level").agg(F.sum("entries").alias("entries"))
    step, full = plan.step, max(1, page_words)

    def replay(table: pa.Table, entries: pa.Table) -> pa.Table:
        table = table.sort_by([("level", "ascending"), ("id", "ascending")])
        ids, dist2, level = (table[x].to_numpy() for x in ("id", "dist2", "level"))
        held = dict(zip(entries["level"].to_pylist(), entries["entries"].to_pylist()))
        out: list[tuple] = []
        for k in ks:
            for stop in range(last + 1):
                upto = int(np.searchsorted(level, stop, "right"))
                if upto >= limits[k] or int((np.sqrt(dist2[:upto]) <= float(step) ** (stop + 1)).sum()) >= k:
                    break
            fetched = min(upto, limits[k])
            pages = (stop + 1) * plan.hashes + held.get(stop, 0) // full
            order = np.lexsort((ids[:fetched], dist2[:fetched]))[:k]
            out += [(k, table["qid"][0].as_py(), r, int(ids[i]), math.sqrt(dist2[i]), fetched, stop, pages) for r, i in enumerate(order, 1)]
        columns = list(zip(*out)) or [()] * 8
        return pa.table([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.int32(), pa.int64()))], names=["k", "qid", "rank", "id", "dist", "points_fetched", "level", "blocks_touched"])

    # A query's verified points are no more than its limit.
    both = verified.groupBy("qid").cogroup(levels.groupBy("qid"))
    return both.applyInArrow(replay, "k int, qid bigint, rank int, id bigint, dist double, points_fetched bigint, level int, blocks_touched bigint")


def collision_count(base: DataFrame, queries: DataFrame, k: int, d: int, **options) -> DataFrame:
    """(qid, rank, id, dist, points_fetched, level, blocks_touched): ``counting_walks`` for one k."""
    return counting_walks(base, queries, (k,), d, **options).drop("k")
