"""Searches that walk candidates in sketch order and stop early, for whole sets of queries.

A walk fetches points in ascending sketch distance. Before each fetch, and after one that
improved the k-th best, it stops if c^2 * (squared sketch distance) exceeds x_star times
the k-th best squared distance; else it ends at a cap. As sets: any point a walk can reach
before it stops has a squared sketch distance of at most x_star * best^2 / c^2, where best
may be that of any first few points of the walk. So a seed wave gives each query a radius,
a range wave brings all points inside it (blocks by their boxes, then rows), and the walk
itself is replayed over those rows: by running minima (one neighbour), by a kernel over
each query's rows (several, or several settings at once), or, where a query has more rows
than a task should hold, by ordered bins of which only one is replayed.
"""

from __future__ import annotations

import math
from bisect import insort
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, WindowSpec
from pyspark.sql import functions as F

from sketchnn.functions.chi2 import chi2_cdf_col, chi2_inv
from sketchnn.functions.vectors import matrix, pair_distances
from sketchnn.plans.index import SketchIndex, block_directory, block_group, cluster_blocks, coarse_boxes, delta2, maxdist2, mindist2, parent_of
from sketchnn.plans.planner import SearchPlan
from sketchnn.plans.projection import project_queries
from sketchnn.plans.storage import materialize, union_all

#: ``points_fetched`` and ``blocks_touched`` are those of the walk that is replayed (its fetches, the blocks within
#: its last radius); ``points_read`` and ``blocks_read`` are what the waves in fact read, a seed read again counting again.
RESULT = ["qid", "rank", "id", "dist", "stop_reason", "stop_pos", "points_fetched", "blocks_touched", "points_read", "blocks_read"]
#: Points of a query's first wave.
SEEDS = 32
#: Queries a search takes at once; they are broadcast. ``ann_join`` works on any number.
MOST_QUERIES = 20_000
#: Candidates up to so many are broadcast to the vectors; more are joined by a shuffle.
BROADCAST_CANDIDATES = 4_000_000
#: Folders of a grouped index that a scan may be told by name.
MOST_GROUPS = 10_000
#: Spark keeps tops of up to so many rows below the shuffle; beyond, a radius is counted first.
RADIUS_CUT = 1000
#: Steps of the histogram that counts it.
RADIUS_STEPS = 4096
#: Rows of an index that a task of the join may hold with their vectors; with more, pairs of queries and rows are shuffled.
MOST_HELD = 1_000_000
#: Groups that the join's blocks of queries are dealt into at least, and blocks of a group at most.
JOIN_GROUPS, GROUP_BLOCKS = 16, 16
#: Rows of one query that a task may hold; longer walks are replayed by bins.
MOST_WALK = 4_000_000


def _walk_order() -> WindowSpec:
    return Window.partitionBy("qid").orderBy("delta2", "id")


# ---- waves --------------------------------------------------------------------------------


def sketch_queries(index: SketchIndex, queries: DataFrame) -> DataFrame:
    """The queries' sketches, written once and of a checked number."""
    qs = materialize(project_queries(queries, index.directions), "queries")
    if (n := qs.count()) > MOST_QUERIES:
        raise ValueError(f"{n} queries at once; use ann_join for more than {MOST_QUERIES}")
    return qs


def _boxes_within(index: SketchIndex, qs: DataFrame, reach: DataFrame) -> DataFrame:
    """(qid, block_id, cnt, near, far, reach): boxes nearer to a query than ``reach(qid, reach)``, found through groups of boxes, so that few of all are compared."""
    m = index.m
    asked = qs.join(reach, "qid")
    groups = coarse_boxes(index.blocks, m).join(F.broadcast(asked)).filter(mindist2(m) <= F.col("reach")).select("qid", "parent")
    boxes = index.blocks.withColumn("parent", parent_of(F.col("block_id"))).join(groups, "parent").join(F.broadcast(asked), "qid")
    return boxes.select("qid", "block_id", "cnt", mindist2(m).alias("near"), maxdist2(m).alias("far"), "reach").filter(F.col("near") <= F.col("reach"))


def _sure_reach(boxes: DataFrame, most: int, counts: bool) -> Column:
    """Within what distance ``most`` points of a query surely lie, by its ``boxes(far, cnt)``; infinity if ``counts`` cannot be trusted."""
    far = Window.partitionBy("qid").orderBy("far").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    held = boxes.withColumn("_sum", F.sum("cnt").over(far) if counts else F.lit(0))
    return held.groupBy("qid").agg(F.coalesce(F.min(F.when(F.col("_sum") >= most, F.col("far"))), F.lit(math.inf)).alias("reach"))


def _near_boxes(index: SketchIndex, qs: DataFrame, most: int) -> DataFrame:
    """(qid, block_id, reach): the boxes that can hold any of a query's ``most`` nearest sketches.

    Boxes in order of their farthest corner tell within which distance ``most`` points
    surely lie: first groups of boxes, then the boxes of the groups that remain, so no
    task orders the whole directory.
    """
    m = index.m
    # Deleted points still count in the boxes, so while there are any the bound is not used.
    counts = index.dead is None
    groups = coarse_boxes(index.blocks, m).join(F.broadcast(qs)).select("qid", "cnt", maxdist2(m).alias("far"))
    rough = materialize(_sure_reach(groups, most, counts), "rough-reach")
    boxes = materialize(_boxes_within(index, qs, F.broadcast(rough)), "near-boxes")
    reach = _sure_reach(boxes, most, counts)
    return boxes.drop("reach").join(F.broadcast(reach), "qid").filter(F.col("near") <= F.col("reach")).select("qid", "block_id", "reach")


def nearest_sketches(index: SketchIndex, qs: DataFrame, most: int) -> DataFrame:
    """(qid, id, grp, delta2, blocks): exactly the ``most`` points nearest in sketch distance to each query.

    Up to RADIUS_CUT of them Spark keeps a task's own top of each query before the shuffle;
    beyond, ``within_cap_radius`` counts a radius first.
    """
    if most > RADIUS_CUT:
        return within_cap_radius(index, qs, most)
    rows = _read_blocks(index, qs, _near_boxes(index, qs, most)).filter(F.col("delta2") <= F.col("reach"))
    return rows.withColumn("_place", F.row_number().over(_walk_order())).filter(F.col("_place") <= most).drop("_place", "reach")


def candidate_stream(index: SketchIndex, qs: DataFrame, blocks_per_wave: int = 8) -> DataFrame:
    """(qid, block_id, near, wave): every block for each query in order of its box's least sketch distance, in waves."""
    boxes = index.blocks.join(F.broadcast(qs)).select("qid", "block_id", mindist2(index.m).alias("near"))
    place = F.row_number().over(Window.partitionBy("qid").orderBy("near", "block_id"))
    return boxes.withColumn("wave", F.floor((place - 1) / blocks_per_wave).cast("int"))


def within_cap_radius(index: SketchIndex, qs: DataFrame, cap: int, steps: int = RADIUS_STEPS) -> DataFrame:
    """(qid, id, grp, delta2, blocks): the ``cap`` nearest sketches where the cap is too large for tasks to keep tops of it.

    A histogram of each query's distances within what the boxes leave, counted below the
    shuffle, gives a radius that holds the cap and at most one step more; only rows inside are ranked.
    """
    boxes = materialize(_near_boxes(index, qs, cap), "near-boxes")
    rows = _read_blocks(index, qs, boxes).filter(F.col("delta2") <= F.col("reach"))
    # Where the boxes give no bound, steps are those of the farthest row.
    ends = materialize(rows.groupBy("qid").agg(F.max("delta2").alias("_hi")), "radii")
    step = F.when(F.col("_hi") > 0, F.least(F.lit(steps - 1), F.floor(F.col("delta2") / F.col("_hi") * steps))).otherwise(0).cast("int")
    counted = rows.join(F.broadcast(ends), "qid").groupBy("qid", "_hi", step.alias("_step")).agg(F.count(F.lit(1)).alias("_n"))
    upto = F.sum("_n").over(Window.partitionBy("qid").orderBy("_step"))
    enough = counted.withColumn("_upto", upto).groupBy("qid", "_hi").agg(F.coalesce(F.min(F.when(F.col("_upto") >= cap, F.col("_step"))), F.lit(steps)).alias("_step"))
    # A step's upper edge, and a little more for the rounding of the division.
    radius = F.col("_hi") * (F.col("_step") + 1) / F.lit(float(steps)) * (1 + 1e-9)
    inside = within_radius(index, qs, enough.select("qid", radius.alias("reach")))
    return inside.withColumn("_p", F.row_number().over(_walk_order())).filter(F.col("_p") <= cap).drop("_p")


def within_radius(index: SketchIndex, qs: DataFrame, radii: DataFrame) -> DataFrame:
    """(qid, id, grp, delta2, blocks): all points within each query's squared sketch distance ``radii(qid, reach)``."""
    boxes = _boxes_within(index, qs, F.broadcast(radii)).select("qid", "block_id", "reach")
    return _read_blocks(index, qs, boxes).filter(F.col("delta2") <= F.col("reach")).drop("reach")


def _read_blocks(index: SketchIndex, qs: DataFrame, chosen: DataFrame) -> DataFrame:
    """Sketches of the chosen (qid, block_id, reach) blocks, with their distance and the number of blocks their query reads."""
    counted = chosen.select("qid", "block_id", "reach", F.count(F.lit(1)).over(Window.partitionBy("qid")).alias("blocks"))
    rows = index.live(index.sketch).join(counted, "block_id").join(F.broadcast(qs), "qid")
    return rows.select("qid", "id", block_group(F.col("block_id")).alias("grp"), "reach", "blocks", delta2(index.m).alias("delta2"))


def fetch(index: SketchIndex, candidates: DataFrame, queries: DataFrame) -> DataFrame:
    """``candidates(qid, id, grp, ...)`` with ``dist2``: only their vectors move.

    The candidates are written and counted, so that a few are broadcast and the vectors are
    scanned where they are (of a grouped index, only in the folders that hold any); only
    very many are worth a shuffle of the vectors.
    """
    return _fetched(index, materialize(candidates, "candidates"), queries)


def _fetched(index: SketchIndex, held: DataFrame, queries: DataFrame) -> DataFrame:
    few = F.broadcast(held) if held.count() <= BROADCAST_CANDIDATES else held
    vectors, on = index.base.select("id", "vec"), ["id"]
    if index.grouped:
        # There are no more groups than range partitions of the layout.
        groups = [r["grp"] for r in held.select("grp").distinct().limit(MOST_GROUPS + 1).collect()]
        vectors, on = index.base.select("grp", "id", "vec"), ["grp", "id"]
        vectors = vectors.filter(F.col("grp").isin(groups)) if len(groups) <= MOST_GROUPS else vectors
    joined = vectors.join(few, on).drop("grp")
    return pair_distances(joined, queries, index.d)


# ---- replay -------------------------------------------------------------------------------


def _reason(stop: Column, fetched: Column, n: int, cap: int) -> Column:
    """Why a walk ended. One that runs out of rows inside its radius is stopped by the next, unseen point."""
    return stop_name(stop, F.when(fetched >= min(n, cap), F.when(fetched >= n, F.lit("exhausted")).otherwise(F.lit("cap"))).otherwise(F.lit("confidence_pre")))


def stop_name(stop: Column, otherwise: Column) -> Column:
    return F.when(stop == 1, "confidence_pre").when(stop == 2, "confidence_post").otherwise(otherwise)


def trace(rows: DataFrame, c: float, x_star: float, tests: str = "both") -> DataFrame:
    """Each row of (qid, id, delta2, dist2) with its position, the best before and with it, and which test it fails.

    ``tests``: both, or for ablations before, after or none alone.
    """
    before, upto = _walk_order().rowsBetween(Window.unboundedPreceding, -1), _walk_order().rowsBetween(Window.unboundedPreceding, 0)
    out = rows.select(
        "*", F.row_number().over(_walk_order()).alias("pos"), F.min("dist2").over(before).alias("best_before"), F.min("dist2").over(upto).alias("best"),
    )
    reach = F.lit(c * c) * F.col("delta2")
    improved = F.col("best_before").isNull() | (F.col("dist2") < F.col("best_before"))
    return out.select(
        "*", (F.coalesce(reach > F.lit(x_star) * F.col("best_before"), F.lit(False)) & F.lit(tests in ("both", "before"))).alias("stops_before"),
        (improved & (reach > F.lit(x_star) * F.col("best")) & F.lit(tests in ("both", "after"))).alias("stops_after"),
    )


def progressive_window(rows: DataFrame, n: int, cap: int, c: float, x_star: float, tests: str = "both") -> DataFrame:
    """Replay for one neighbour, by running minima: (qid, rank, id, dist, stop_reason, stop_pos, points_fetched, blocks)."""
    # A test before fetch p comes ahead of one after fetch p: events are 2p and 2p + 1.
    event = F.when(F.col("stops_before"), F.col("pos") * 2).when(F.col("stops_after"), F.col("pos") * 2 + 1)
    seen = trace(rows, c, x_star, tests).withColumn("_event", F.min(event).over(Window.partitionBy("qid")))
    got = seen.filter(F.col("_event").isNull() | (F.col("pos") * 2 < F.col("_event")))
    ended = got.groupBy("qid").agg(
        F.min_by("id", F.struct("dist2", "id")).alias("id"), F.min("dist2").alias("d2"), F.count(F.lit(1)).alias("points_fetched"),
        F.first("_event").alias("_event"), F.first("blocks").alias("blocks"),
    )
    stop = F.when(F.col("_event").isNull(), 0).when(F.col("_event") % 2 == 0, 1).otherwise(2)
    return ended.select(
        "qid", F.lit(1).alias("rank"), "id", F.sqrt("d2").alias("dist"), _reason(stop, F.col("points_fetched"), n, cap).alias("stop_reason"),
        F.col("points_fetched").alias("stop_pos"), "points_fetched", "blocks",
    )


def progressive_fold(rows: DataFrame, n: int, cap: int, k: int, c: float, x_star: float) -> DataFrame:
    """Replay for ``k`` neighbours: a fold over each query's rows in order, holding the k best. Rows are at most the cap or what lies in the radius."""
    item = "struct<d2:double,id:bigint>"
    ordered = rows.groupBy("qid").agg(F.array_sort(F.collect_list(F.struct("delta2", "id", "dist2"))).alias("walk"), F.first("blocks").alias("blocks"))
    start = F.struct(F.array().cast(f"array<{item}>").alias("top"), F.lit(0).cast("long").alias("fetched"), F.lit(0).alias("stop"))

    def step(s: Column, x: Column) -> Column:
        reach = F.lit(c * c) * x["delta2"]
        full = F.size(s["top"]) >= k
        kth = F.when(full, F.element_at(s["top"], k)["d2"])
        before = F.coalesce(reach > F.lit(x_star) * kth, F.lit(False))
        improved = ~full | (x["dist2"] < kth)
        grown = F.when(improved, F.slice(F.array_sort(F.concat(s["top"], F.array(F.struct(x["dist2"].alias("d2"), x["id"].alias("id"))))), 1, k)).otherwise(s["top"])
        taken = F.struct(grown.alias("top"), (s["fetched"] + 1).alias("fetched"), F.lit(0).alias("stop"))
        # The test after a fetch sees the new k-th best; the new list goes through an array so that it is built once.
        after = F.transform(F.array(taken), lambda t: F.struct(t["top"].alias("top"), t["fetched"].alias("fetched"), F.when(
            improved & (F.size(t["top"]) >= k) & (reach > F.lit(x_star) * F.element_at(t["top"], F.least(F.lit(k), F.size(t["top"])))["d2"]), 2).otherwise(0).alias("stop")))[0]
        stopped = F.struct(s["top"].alias("top"), s["fetched"].alias("fetched"), F.lit(1).alias("stop"))
        return F.when(s["stop"] > 0, s).when(before, stopped).otherwise(after)

    done = ordered.select("qid", "blocks", F.aggregate("walk", start, step).alias("s"))
    best = done.select("qid", "blocks", F.col("s.fetched").alias("points_fetched"), F.col("s.stop").alias("stop"), F.posexplode("s.top").alias("place", "hit"))
    return best.select(
        "qid", (F.col("place") + 1).alias("rank"), F.col("hit.id").alias("id"), F.sqrt("hit.d2").alias("dist"),
        _reason(F.col("stop"), F.col("points_fetched"), n, cap).alias("stop_reason"), F.col("points_fetched").alias("stop_pos"), "points_fetched", "blocks",
    )


@dataclass(frozen=True)
class Walk:
    """One setting of the walk: k neighbours, a cap of fetches, the ratio and the stop test."""

    k: int
    cap: int
    c: float
    x_star: float


def walk(ids: np.ndarray, delta2: np.ndarray, dist2: np.ndarray, w: Walk, best: list[tuple[float, int]] | None = None, room: int | None = None) -> tuple[list[tuple[float, int]], int, int, float]:
    """(the k best, fetched, stop, last): the walk over one query's rows in order. ``stop`` is 0 (rows or cap ran out), 1 (before a fetch) or 2 (after one); ``last`` is the sketch distance it got to.

    Between two improvements the bar stands still, so both the next improvement and the
    first row past the bar are found in bulk: a step of the loop is an improvement, not a row.
    """
    best, end = list(best or []), min(len(ids), w.cap if room is None else room)
    reach, at = w.c * w.c * delta2[:end], 0
    while at < end:
        if len(best) < w.k:
            better = at
        else:
            kth = best[-1][0]
            stop = max(at, int(np.searchsorted(reach, w.x_star * kth, "right")))
            better = at
            while better < min(stop, end):  # the next row below the bar, a part at a time
                hit = np.flatnonzero(dist2[better : min(better + 4096, stop, end)] < kth)
                if len(hit):
                    better += int(hit[0])
                    break
                better = min(better + 4096, stop, end)
            if better >= stop:
                return (best, stop, 1, float(delta2[stop])) if stop < end else (best, end, 0, float(delta2[end - 1]))
        insort(best, (float(dist2[better]), int(ids[better])))
        del best[w.k :]
        at = better + 1
        if len(best) == w.k and reach[better] > w.x_star * best[-1][0]:
            return best, at, 2, float(delta2[better])
    return best, end, 0, float(delta2[end - 1]) if end else 0.0


_REPLAYED = "setting int, qid bigint, rank int, id bigint, dist double, stop int, fetched bigint, reach double, blocks bigint"


def replay(rows: DataFrame, walks: list[Walk]) -> DataFrame:
    """Each of ``walks`` over each query's rows: (setting, qid, rank, id, dist, stop, fetched, reach, blocks). A task holds one query's rows at a time."""
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by([("delta2", "ascending"), ("id", "ascending")])
        ids, delta2, dist2 = (table[x].to_numpy() for x in ("id", "delta2", "dist2"))
        qid, blocks = table["qid"][0].as_py(), table["blocks"][0].as_py()
        out: list[tuple] = []
        for s, w in enumerate(walks):
            best, fetched, stop, last = walk(ids, delta2, dist2, w)
            out += [(s, qid, r, i, math.sqrt(x), stop, fetched, last, blocks) for r, (x, i) in enumerate(best, 1)]
        types = (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int32(), pa.int64(), pa.float64(), pa.int64())
        columns = list(zip(*out)) or [()] * len(types)
        return pa.table([pa.array(c, t) for c, t in zip(columns, types)], names=["setting", "qid", "rank", "id", "dist", "stop", "fetched", "reach", "blocks"])

    return rows.select("qid", "id", "delta2", "dist2", F.col("blocks").cast("long").alias("blocks")).groupBy("qid").applyInArrow(run, _REPLAYED)


def _replayed(out: DataFrame, n: int, cap: int) -> DataFrame:
    """The columns that every replay gives, from those of ``replay``."""
    return out.select("qid", "rank", "id", "dist", _reason(F.col("stop"), F.col("fetched"), n, cap).alias("stop_reason"), F.col("fetched").alias("stop_pos"), F.col("fetched").alias("points_fetched"), "blocks")


def progressive_kernel(rows: DataFrame, n: int, cap: int, k: int, c: float, x_star: float) -> DataFrame:
    """Replay for ``k`` neighbours by ``walk``, for queries whose rows a task may hold."""
    return _replayed(replay(rows, [Walk(k, cap, c, x_star)]), n, cap)


def progressive_bins(rows: DataFrame, n: int, cap: int, c: float, x_star: float, bins: int = 64, k: int = 1) -> DataFrame:
    """Replay for ``k`` neighbours where a query may have more rows than a task should hold.

    Rows go to ordered bins by sketch distance. A bin's k least distances and largest sketch
    distance are enough to carry the k best past it and to tell whether any test in it could
    fail; only each query's first such bin, and none after it, is replayed row by row. A
    walk that passes that bin's rows ends before the row that follows.
    """
    span = rows.groupBy("qid").agg(F.min("delta2").alias("_lo"), F.max("delta2").alias("_hi"))
    place = F.when(F.col("_hi") > F.col("_lo"), F.least(F.lit(bins - 1), F.floor((F.col("delta2") - F.col("_lo")) / (F.col("_hi") - F.col("_lo")) * bins))).otherwise(0).cast("int")
    dealt = rows.join(F.broadcast(span), "qid").withColumn("bin", place).select("qid", "bin", "id", "delta2", "dist2", "blocks")
    boxes = dealt.groupBy("qid", "bin").agg(F.max("delta2").alias("far"), F.count(F.lit(1)).alias("rows"), F.first("blocks").alias("blocks"))
    least = dealt.withColumn("_r", F.row_number().over(Window.partitionBy("qid", "bin").orderBy("dist2", "id"))).filter(F.col("_r") <= k).select("qid", "bin", "id", "dist2")
    per_bin = least.groupBy("qid", "bin").agg(F.array_sort(F.collect_list(F.struct("dist2", "id"))).alias("least")).join(boxes, ["qid", "bin"])

    def carry(table: pa.Table) -> pa.Table:
        """The first bin that may stop the walk, the k best before it, and the rows before it; at most ``bins`` rows come in."""
        best, before, at = [], 0, None
        for r in table.sort_by("bin").to_pylist():
            upto = sorted([*best, *((x["dist2"], x["id"]) for x in r["least"])])[:k]
            if len(upto) == k and c * c * r["far"] > x_star * upto[-1][0]:
                at = r["bin"]
                break
            best, before = upto, before + r["rows"]
        return pa.table({"qid": [r["qid"]], "at": pa.array([at], pa.int32()), "before": pa.array([before], pa.int64()), "held": pa.array([[{"dist2": x, "id": i} for x, i in best]], pa.list_(pa.struct([("dist2", pa.float64()), ("id", pa.int64())]))), "all_blocks": pa.array([r["blocks"]], pa.int64())})

    carried = per_bin.withColumn("blocks", F.col("blocks").cast("long")).groupBy("qid").applyInArrow(carry, "qid bigint, at int, before bigint, held array<struct<dist2:double,id:bigint>>, all_blocks bigint")
    carried = materialize(carried, "carried")
    # A row for each query, so that one without such a bin is there too.
    marker = carried.select("qid", "before", "held", "all_blocks", F.lit(None).cast("long").alias("id"), F.lit(None).cast("double").alias("delta2"), F.lit(None).cast("double").alias("dist2"))
    inside = dealt.join(F.broadcast(carried.filter("at IS NOT NULL").select("qid", F.col("at").alias("bin"))), ["qid", "bin"])
    inside = inside.select("qid", F.lit(None).cast("long").alias("before"), F.lit(None).cast("array<struct<dist2:double,id:bigint>>").alias("held"), F.lit(None).cast("long").alias("all_blocks"), "id", "delta2", "dist2")

    def finish(table: pa.Table) -> pa.Table:
        head = [r for r in table.filter(pa.compute.is_valid(table["before"])).to_pylist()][0]
        own = table.filter(pa.compute.is_valid(table["id"])).sort_by([("delta2", "ascending"), ("id", "ascending")])
        ids, delta2, dist2 = (own[x].to_numpy() for x in ("id", "delta2", "dist2"))
        best, fetched, stop, last = walk(ids, delta2, dist2, Walk(k, cap, c, x_star), [(x["dist2"], x["id"]) for x in head["held"]], cap - head["before"])
        out = [(0, head["qid"], r, i, math.sqrt(x), stop, head["before"] + fetched, last, head["all_blocks"]) for r, (x, i) in enumerate(best, 1)]
        types = (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int32(), pa.int64(), pa.float64(), pa.int64())
        return pa.table([pa.array(x, t) for x, t in zip(list(zip(*out)) or [()] * len(types), types)], names=["setting", "qid", "rank", "id", "dist", "stop", "fetched", "reach", "blocks"])

    return _replayed(marker.unionByName(inside).groupBy("qid").applyInArrow(finish, _REPLAYED), n, cap)


# ---- the shared search --------------------------------------------------------------------


def _waves(index: SketchIndex, queries: DataFrame, k: int, cap: int, slack: float) -> tuple[DataFrame, DataFrame]:
    """(rows, read): all rows that walks for up to ``k`` neighbours and ``cap`` fetches can reach with their distances, and (qid, points, blocks) of the seed wave.

    ``slack`` is the largest x_star / c^2 of the walks: a row past slack * (k-th best) stops them.
    """
    qs = sketch_queries(index, queries)
    seeds = nearest_sketches(index, qs, min(max(k, SEEDS), cap))
    seeded = materialize(fetch(index, seeds, queries), "seeds")
    by_distance = Window.partitionBy("qid").orderBy("dist2", "id")
    kth = seeded.withColumn("_r", F.row_number().over(by_distance)).groupBy("qid").agg(
        F.max(F.when(F.col("_r") == k, F.col("dist2"))).alias("kth"), F.max("delta2").alias("seed_reach"))
    # With fewer than k seeds there is no bar yet, and everything may be reached.
    reach = F.when(F.col("kth").isNull(), F.lit(math.inf)).otherwise(F.greatest(F.lit(slack) * F.col("kth"), F.col("seed_reach")))
    rows = within_radius(index, qs, kth.select("qid", reach.alias("reach")))
    rows = rows.withColumn("_p", F.row_number().over(_walk_order())).filter(F.col("_p") <= cap).drop("_p") if cap < index.plan.n else rows
    return materialize(rows, "candidates"), seeded.groupBy("qid").agg(F.count(F.lit(1)).alias("seed_points"), F.first("blocks").alias("seed_blocks"))


def _with_reads(out: DataFrame, held: DataFrame, seeds: DataFrame) -> DataFrame:
    own = held.groupBy("qid").agg(F.count(F.lit(1)).alias("_points"), F.first("blocks").alias("_blocks"))
    both = F.broadcast(own.join(seeds, "qid").select("qid", (F.col("_points") + F.col("seed_points")).alias("points_read"), (F.col("_blocks") + F.col("seed_blocks")).alias("blocks_read")))
    return out.join(both, "qid")


def progressive(index: SketchIndex, queries: DataFrame, k: int, cap: int, c: float, x_star: float, replay: str = "auto") -> DataFrame:
    """The walk for every query of ``queries(qid, qvec)``: ``RESULT`` columns.

    ``cap`` counts all fetches. ``replay``: window (k = 1), fold, kernel, bins (for very
    long walks), or auto, which counts the rows of the longest walk. A query is a row of a
    small table that every task may hold.
    """
    n = index.plan.n
    held, seeds = _waves(index, queries, k, cap, x_star / (c * c))
    walked, how = _fetched(index, held, queries), replay
    if how == "auto":
        longest = held.groupBy("qid").count().agg(F.max("count")).first()[0] or 0
        how = "bins" if longest > MOST_WALK else "kernel"
    if how == "window" and k != 1:
        raise ValueError("this replay is for one neighbour")
    if how == "window":
        out = progressive_window(walked, n, cap, c, x_star)
    elif how == "bins":
        out = progressive_bins(walked, n, cap, c, x_star, k=k)
    else:
        out = {"fold": progressive_fold, "kernel": progressive_kernel}[how](walked, n, cap, k, c, x_star)
    return _with_reads(out, held, seeds).withColumnRenamed("blocks", "blocks_touched").select(*RESULT)


def progressive_many(index: SketchIndex, queries: DataFrame, walks: list[Walk]) -> DataFrame:
    """Several settings of the walk over the rows of the widest: (setting, RESULT columns). ``blocks_touched`` are the blocks that each walk's own radius meets.

    For sweeps: waves and fetches are done once, so ``points_read`` and ``blocks_read`` are
    those of the widest. Where a walk has no stop test (x_star infinite), the rows are the cap's nearest, without a seed wave.
    """
    slack, cap = max(w.x_star / (w.c * w.c) for w in walks), max(w.cap for w in walks)
    if math.isinf(slack):
        held = materialize(nearest_sketches(index, sketch_queries(index, queries), cap), "candidates")
        seeds = held.select("qid", F.lit(0).alias("seed_points"), F.lit(0).alias("seed_blocks")).distinct()
    else:
        held, seeds = _waves(index, queries, max(w.k for w in walks), cap, slack)
    out = materialize(replay(_fetched(index, held, queries), walks), "replayed")
    ends = out.filter("rank = 1").select("setting", "qid", "reach")
    widest = ends.groupBy("qid").agg(F.max("reach").alias("reach"))
    boxes = _boxes_within(index, sketch_queries(index, queries), F.broadcast(widest)).select("qid", "near")
    met = boxes.join(F.broadcast(ends), "qid").filter(F.col("near") <= F.col("reach")).groupBy("setting", "qid").agg(F.count(F.lit(1)).alias("blocks_touched"))
    caps = F.element_at(F.array(*[F.lit(w.cap).cast("long") for w in walks]), F.col("setting") + 1)
    n = index.plan.n
    ended = F.when(F.col("fetched") >= n, "exhausted").when(F.col("fetched") >= F.least(F.lit(n), caps), "cap").otherwise("confidence_pre")
    named = out.select("setting", "qid", "rank", "id", "dist", stop_name(F.col("stop"), ended).alias("stop_reason"), F.col("fetched").alias("stop_pos"), F.col("fetched").alias("points_fetched"))
    return _with_reads(named.join(F.broadcast(met), ["setting", "qid"]), held, seeds).select("setting", *RESULT)


# ---- methods ------------------------------------------------------------------------------


def _total_cap(cap: int, n: int, k: int) -> int:
    return min(n, cap + k - 1)


def dual_stop(index: SketchIndex, queries: DataFrame, k: int = 1, plan: SearchPlan | None = None) -> DataFrame:
    """Cap and confidence stop: a c-near neighbour with probability at least 1/2 - 1/e."""
    p = plan or index.plan
    return annotate(progressive(index, queries, k, _total_cap(p.cap, p.n, k), p.c, p.x_star), p.c, p.c, p.confidence)


def capped(index: SketchIndex, queries: DataFrame, k: int = 1, plan: SearchPlan | None = None) -> DataFrame:
    """Never stops early: the best of the cap's nearest sketches. No walk to replay, only a top of each query."""
    p = plan or index.plan
    cap = _total_cap(p.cap, p.n, k)
    qs = sketch_queries(index, queries)
    rows = fetch(index, nearest_sketches(index, qs, cap), queries)
    ranked = rows.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist2", "id"))).filter(F.col("rank") <= k)
    out = ranked.select(
        "qid", "rank", "id", F.sqrt("dist2").alias("dist"), F.lit("exhausted" if cap >= p.n else "cap").alias("stop_reason"),
        F.lit(cap).cast("long").alias("stop_pos"), F.lit(cap).cast("long").alias("points_fetched"), F.col("blocks").alias("blocks_touched"),
        F.lit(cap).cast("long").alias("points_read"), F.col("blocks").alias("blocks_read"),
    )
    return annotate(out, p.c, p.c, None)


def confident(index: SketchIndex, queries: DataFrame, c: float = 1.0, p: float = 0.709, k: int = 1, replay: str = "auto") -> DataFrame:
    """No cap: a c-near neighbour with probability at least p, for any c >= 1; at c = 1 the nearest itself."""
    if not 0 <= p < 1:
        raise ValueError("p must be in [0, 1); certainty needs a linear scan")
    return annotate(progressive(index, queries, k, index.plan.n, c, chi2_inv(index.m, p), replay), c, c, p)


def probable_nn(index: SketchIndex, queries: DataFrame, p: float, k: int = 1) -> DataFrame:
    """The nearest neighbour itself, with probability at least p."""
    return confident(index, queries, 1.0, p, k)


def tuned_dual_stop(index: SketchIndex, queries: DataFrame, c_fine: float, k: int = 1, plan: SearchPlan | None = None, max_points: int | None = None) -> DataFrame:
    """Planned for c but walking for the finer ratio: c_fine holds if confidence stops it, c in any case.

    ``max_points`` is a hard limit of fetches; below the planned cap nothing is guaranteed at it.
    """
    p = plan or index.plan
    if not 1 <= c_fine < p.c:
        raise ValueError("the finer ratio is at least 1 and below c")
    cap = _total_cap(p.cap, p.n, k)
    limit = cap if max_points is None else min(cap, max_points)
    out = progressive(index, queries, k, limit, c_fine, p.x_star)
    return annotate(out, p.c if limit == cap else None, c_fine, p.confidence)


def annotate(result: DataFrame, c_cap: float | None, c_stop: float, confidence: float | None) -> DataFrame:
    """Adds ``guaranteed_ratio`` (null: none) and ``guarantee``: whether all k ranks are covered, which only a confidence stop gives."""
    early = F.col("stop_reason").startswith("confidence")
    ratio = F.when(early, F.lit(float(c_stop))).when(F.col("stop_reason") == "exhausted", F.lit(1.0)).otherwise(F.lit(c_cap).cast("double"))
    return result.withColumn("guaranteed_ratio", ratio).withColumn("guarantee", early | (F.col("stop_reason") == "exhausted"))


def boosted(results: list[DataFrame], k: int = 1) -> DataFrame:
    """The k best of the answers of searches over independent sketches: (qid, rank, id, dist, points_fetched)."""
    every = union_all([r.select("qid", "id", "dist", "points_fetched") for r in results], "answers")
    cost = every.groupBy("qid").agg((F.sum("points_fetched") / k).cast("long").alias("points_fetched"))
    best = every.groupBy("qid", "id").agg(F.min("dist").alias("dist"))
    ranked = best.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))).filter(F.col("rank") <= k)
    return ranked.join(cost, "qid").select("qid", "rank", "id", "dist", "points_fetched")


def sketch_only(index: SketchIndex, queries: DataFrame, k: int = 1) -> DataFrame:
    """Ablation: rank by sketch distance and fetch nothing but the answers (for their distance)."""
    qs = sketch_queries(index, queries)
    near = nearest_sketches(index, qs, k).withColumn("rank", F.row_number().over(_walk_order()))
    return fetch(index, near, queries).select("qid", "rank", "id", F.sqrt("dist2").alias("dist"), F.lit(0).cast("long").alias("points_fetched"), F.col("blocks").alias("blocks_touched"))


def ann_join(index: SketchIndex, left: DataFrame, k: int = 3, method: Callable = dual_stop, c_fine: float | None = None, rows_per_block: int = 64) -> DataFrame:
    """(qid, rank, id, dist, stop_reason, points_fetched): the k neighbours of every row of ``left(qid, qvec)``, by any capped method: capped, dual_stop or tuned_dual_stop.

    A join of blocks with blocks, however many rows ``left`` has: its sketches are clustered
    as the index's are, and only pairs of blocks that can hold one of a row's cap nearest
    sketches meet. Nothing but the directories' groups is broadcast, and no row reaches the driver.
    Up to MOST_HELD rows of the index are walked where groups of queries are; beyond, the pairs are shuffled.
    """
    p, m = index.plan, index.m
    if method not in (capped, dual_stop, tuned_dual_stop) or (method is tuned_dual_stop and c_fine is None):
        raise ValueError("the join is for capped, dual_stop and (with c_fine) tuned_dual_stop")
    cap = _total_cap(p.cap, p.n, k)
    asked = project_queries(left, index.directions).select(F.col("qid").alias("id"), *[F.col(f"q{j}").alias(f"s{j}") for j in range(m)])
    asked = cluster_blocks(asked, m, rows_per_block)
    own = materialize(block_directory(asked, m), "left-blocks").select(F.col("block_id").alias("q_block"), *[F.col(f"{e}{j}").alias(f"q{e}{j}") for e in ("lo", "hi") for j in range(m)])
    between = [F.greatest(F.col(f"lo{j}") - F.col(f"qhi{j}"), F.col(f"qlo{j}") - F.col(f"hi{j}"), F.lit(0.0)) for j in range(m)]
    across = [F.greatest(F.col(f"hi{j}") - F.col(f"qlo{j}"), F.col(f"qhi{j}") - F.col(f"lo{j}")) for j in range(m)]
    near, far = (sum((g * g for g in gaps[1:]), gaps[0] * gaps[0]) for gaps in (between, across))
    # A directory of the index's groups of boxes is n / (rows a block * boxes a group) rows.
    groups = F.broadcast(coarse_boxes(index.blocks, m)) if index.blocks.count() <= MOST_GROUPS * 256 else coarse_boxes(index.blocks, m)
    counts = index.dead is None
    rough = own.join(groups).select(F.col("q_block").alias("qid"), "parent", "cnt", near.alias("near"), far.alias("far"))
    rough = materialize(rough, "group-pairs")
    kept = rough.join(_sure_reach(rough, cap, counts), "qid").filter(F.col("near") <= F.col("reach")).select(F.col("qid").alias("q_block"), "parent")
    boxes = index.blocks.withColumn("parent", parent_of(F.col("block_id"))).join(kept, "parent").join(own, "q_block")
    boxes = materialize(boxes.select(F.col("q_block").alias("qid"), "block_id", "cnt", near.alias("near"), far.alias("far")), "block-pairs")
    pairs = boxes.join(_sure_reach(boxes, cap, counts), "qid").filter(F.col("near") <= F.col("reach")).select(F.col("qid").alias("q_block"), "block_id", "reach")
    queries = asked.select(F.col("id").alias("qid"), F.col("block_id").alias("q_block"), *[F.col(f"s{j}").alias(f"q{j}") for j in range(m)])
    settings = Walk(k, cap, c_fine or p.c, math.inf if method is capped else p.x_star)
    if p.n <= MOST_HELD:
        out = _walk_in_groups(index, left, queries, pairs, own.count(), settings)
    else:
        met = index.live(index.sketch).join(pairs, "block_id").join(queries, "q_block").select("qid", "id", "reach", delta2(m).alias("delta2")).filter(F.col("delta2") <= F.col("reach"))
        top = met.withColumn("_p", F.row_number().over(_walk_order())).filter(F.col("_p") <= cap).select("qid", "id", "delta2")
        walked = _pair_columns(materialize(top, "candidates").join(index.base.select("id", "vec"), "id").join(left.select("qid", "qvec"), "qid"), index.d)
        out = replay(walked.withColumn("blocks", F.lit(0)), [settings])
    return _replayed(out, p.n, cap).select("qid", "rank", "id", "dist", "stop_reason", "points_fetched")


def _walk_in_groups(index: SketchIndex, left: DataFrame, queries: DataFrame, pairs: DataFrame, blocks: int, w: Walk) -> DataFrame:
    """The walks of ``queries(qid, q_block, q0..)``, whose blocks meet those of ``pairs(q_block, block_id)``: columns of ``replay``.

    Neighbouring blocks of queries are a group, and each row of the index goes to a group
    once, however many of its queries can reach it; no pair of a query and a row leaves its task.
    """
    m, d = index.m, index.d
    bits = int(math.log2(min(GROUP_BLOCKS, max(1, blocks // JOIN_GROUPS))))
    group = F.shiftright(F.col("q_block"), bits).alias("q_group")
    asked = queries.join(left.select("qid", "qvec"), "qid").select(group, "qid", *[f"q{j}" for j in range(m)], "qvec")
    near = materialize(pairs.select(group, "block_id").distinct(), "group-blocks")
    rows = index.live(index.sketch).join(index.base.select("id", "vec"), "id").join(near, "block_id").select("q_group", "id", *[f"s{j}" for j in range(m)], "vec")

    def run(asked: pa.Table, held: pa.Table) -> pa.Table:
        held = held.combine_chunks().sort_by("id")  # so that stable sorts settle ties by id
        ids, sketch, vectors = held["id"].to_numpy(), [held[f"s{j}"].to_numpy() for j in range(m)], matrix(held["vec"].combine_chunks(), d)
        asked = asked.combine_chunks()
        qids, turned, wanted = asked["qid"].to_numpy(), [asked[f"q{j}"].to_numpy() for j in range(m)], matrix(asked["qvec"].combine_chunks(), d)
        out: list[tuple] = []
        for i, qid in enumerate(qids.tolist() if len(ids) else []):
            gap2 = sum((g * g for g in (sketch[j] - turned[j][i] for j in range(1, m))), (sketch[0] - turned[0][i]) ** 2)
            order = _reachable(gap2, vectors, wanted[i], w)
            best, fetched, stop, last = walk(ids[order], gap2[order], _distances2(vectors, order, wanted[i]), w)
            out += [(0, qid, r, x, math.sqrt(y), stop, fetched, last, 0) for r, (y, x) in enumerate(best, 1)]
        types = (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int32(), pa.int64(), pa.float64(), pa.int64())
        return pa.table([pa.array(x, t) for x, t in zip(list(zip(*out)) or [()] * len(types), types)], names=["setting", "qid", "rank", "id", "dist", "stop", "fetched", "reach", "blocks"])

    return asked.groupBy("q_group").cogroup(rows.groupBy("q_group")).applyInArrow(run, _REPLAYED)


def _distances2(vectors: np.ndarray, at: np.ndarray, q: np.ndarray) -> np.ndarray:
    out = np.empty(len(at))
    for i in range(0, len(at), 2048):
        gap = vectors[at[i : i + 2048]] - q
        out[i : i + 2048] = np.einsum("ij,ij->i", gap, gap)
    return out


def _reachable(gap2: np.ndarray, vectors: np.ndarray, q: np.ndarray, w: Walk) -> np.ndarray:
    """Places of all rows that the walk of ``q`` can reach, in its order; ``gap2`` are their squared sketch distances. As the waves do: the first rows give a bar, and what lies within it is ordered."""
    reach, first = math.inf, max(w.k, SEEDS)
    if not math.isinf(w.x_star) and first < len(gap2):
        seeds = np.argpartition(gap2, first - 1)[:first]
        kth = np.partition(_distances2(vectors, seeds, q), w.k - 1)[w.k - 1]
        reach = max(w.x_star / (w.c * w.c) * kth * (1 + 1e-9), gap2[seeds].max())
    inside = np.flatnonzero(gap2 <= reach)
    if len(inside) > w.cap:
        inside = inside[gap2[inside] <= np.partition(gap2[inside], w.cap - 1)[w.cap - 1]]
    return inside[np.argsort(gap2[inside], kind="stable")][: w.cap]


def _pair_columns(pairs: DataFrame, d: int) -> DataFrame:
    """(qid, id, delta2, dist2) of rows that carry both ``vec`` and ``qvec``."""
    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                part = b.slice(at, 2048)
                gap = matrix(part.column(3), d) - matrix(part.column(4), d)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), part.column(2), pa.array(np.einsum("ij,ij->i", gap, gap))], names=["qid", "id", "delta2", "dist2"])

    return pairs.select("qid", "id", "delta2", "vec", "qvec").mapInArrow(run, "qid bigint, id bigint, delta2 double, dist2 double")


def explain_search(index: SketchIndex, queries: DataFrame, cap: int, c: float, x_star: float) -> DataFrame:
    """One row a candidate up to the cap: position, distances, the distribution's value at its test, and the verdict."""
    qs = sketch_queries(index, queries)
    rows = trace(fetch(index, nearest_sketches(index, qs, cap), queries), c, x_star)
    value = chi2_cdf_col(index.m, F.lit(c * c) * F.col("delta2") / F.coalesce("best_before", "best"))
    verdict = F.when(F.col("stops_before"), "stops before its fetch").when(F.col("stops_after"), "stops after its fetch").otherwise("goes on")
    return rows.select("qid", "pos", "id", "delta2", "dist2", value.alias("confidence"), verdict.alias("verdict"))
