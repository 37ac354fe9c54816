"""A forest of trees of interleaved hash keys: long common prefixes with the query's key first."""

from __future__ import annotations

import math
from bisect import insort
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.functions.vectors import matrix
from sketchnn.operators.baselines.common import draw, projection_range, verify_written
from sketchnn.plans.storage import materialize

#: Queries whose keys (one for each tree) may be broadcast at once.
MOST_QUERIES = 2000
#: Rows from which the prefix worth looking at is first guessed, and bytes of keys that a task sorts at once.
SAMPLED, SLAB = 4096, 1 << 25


def tree_count(n: int, d: int, page_words: int) -> int:
    """Trees that the guarantee calls for: the square root of the data's pages."""
    return math.ceil(math.sqrt(n * d / page_words))


def _check_ratio(c: float) -> int:
    root = math.isqrt(int(c))
    if c != int(c) or root * root != c or root < 2:
        raise ValueError("the forest needs c to be the square of an integer of at least 2")
    return root


def key_bits(lo: float, hi: float, width: float) -> int:
    """Bits of a hash: enough buckets for the projections' range, and one bit more for an offset drawn over that range."""
    return max(1, math.ceil(math.log2(max(1.0, (hi - lo) / width)))) + 1


def _keys(df: DataFrame, id_col: str, vec: str, drawn: list[tuple[np.ndarray, np.ndarray]], width: float, lo: float, bits: int) -> DataFrame:
    """(id, tree, key): each tree's hashes as ``bits``-bit numbers, interleaved from the highest bit, as a string of 0 and 1.

    Offsets are shares of the range, so where the highest bit changes is each hash's own affair.
    """
    reach = width * (1 << (bits - 1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = matrix(b.column(1), drawn[0][0].shape[1])
            for tree, (a, o) in enumerate(drawn):
                h = np.clip(np.floor((x @ a.T - lo + o * reach) / width).astype(np.int64), 0, (1 << bits) - 1)
                planes = np.stack([(h >> (bits - 1 - p)) & 1 for p in range(bits)], axis=1).astype(np.uint8) + 48
                flat = planes.reshape(len(h), -1)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.full(len(h), tree, np.int32)), pa.array([r.tobytes().decode() for r in flat])], names=[id_col, "tree", "key"])

    return df.select(id_col, vec).mapInArrow(run, f"{id_col} bigint, tree int, key string")


def common_prefix(a, b):
    """Length of the common prefix of two key strings of one length (below 4096), by bisection."""
    def step(known, more):
        ahead = F.least(known + more, F.length(a))
        return F.when(F.substr(a, F.lit(1), ahead) == F.substr(b, F.lit(1), ahead), ahead).otherwise(known)

    return F.aggregate(F.array(*[F.lit(1 << i) for i in reversed(range(12))]), F.lit(0), step)


def _neighbours(rows: DataFrame, asked: DataFrame, reach: int, rows_per_page: int = 1) -> DataFrame:
    """(qid, id, key, qkey, page): of each tree the ``reach`` rows on either side of the query's key, and the leaf page that each lies in.

    The sorted trees are written in blocks of at least ``reach`` rows. A directory of the
    blocks' first keys places each query in one block of each tree, and that block and the
    two beside it hold all rows asked for; so no task ever orders a whole tree.
    """
    size = max(1024, reach)
    row = F.monotonically_increasing_id()
    block = F.shiftleft(F.shiftright(row, 33), 32) + F.floor(row.bitwiseAND(F.lit((1 << 33) - 1)) / size).cast("long")
    placed = rows.repartitionByRange("tree", "key", "id").sortWithinPartitions("tree", "key", "id")
    laid = materialize(placed.withColumn("block", block).withColumn("page", F.floor(row / rows_per_page).cast("long")), "forest")
    heads = laid.groupBy("tree", "block").agg(F.min("key").alias("lo"))
    heads = materialize(heads.withColumn("turn", F.row_number().over(Window.partitionBy("tree").orderBy("lo", "block"))), "heads")
    asked = asked.withColumnRenamed("key", "qkey")
    at = heads.join(F.broadcast(asked), "tree").groupBy("tree", "qid", "qkey").agg(F.coalesce(F.max(F.when(F.col("lo") <= F.col("qkey"), F.col("turn"))), F.lit(1)).alias("turn"))
    beside = at.select("tree", "qid", "qkey", F.explode(F.array(F.col("turn") - 1, F.col("turn"), F.col("turn") + 1)).alias("turn"))
    read = laid.join(F.broadcast(heads.join(F.broadcast(beside), ["tree", "turn"]).select("tree", "block", "qid", "qkey")), ["tree", "block"])
    below = F.col("key") <= F.col("qkey")
    side = read.select("qid", "id", "key", "qkey", "tree", "page", below.alias("below"))
    down = Window.partitionBy("qid", "tree", "below").orderBy(F.col("key").desc(), F.col("id").desc())
    up = Window.partitionBy("qid", "tree", "below").orderBy("key", "id")
    ranked = side.withColumn("_r", F.when(F.col("below"), F.row_number().over(down)).otherwise(F.row_number().over(up)))
    return ranked.filter(F.col("_r") <= reach).select("qid", "id", "key", "qkey", "page")


def _packed(x: np.ndarray, directions: np.ndarray, offsets: np.ndarray, trees: int, width: float, lo: float, bits: int) -> np.ndarray:
    """(row, tree, byte): the keys of ``_keys`` with eight bits a byte, which are in the same order."""
    h = np.floor((x @ directions.T - lo + offsets * (width * (1 << (bits - 1)))) / width)
    h = np.clip(h, 0, (1 << bits) - 1).astype(np.uint16 if bits <= 16 else np.uint64).reshape(len(x), trees, -1)
    planes = np.empty((*h.shape[:2], bits, h.shape[2]), np.uint8)
    for p in range(bits):
        planes[:, :, p] = (h >> (bits - 1 - p)) & 1
    return np.packbits(planes.reshape(len(x), trees, -1), axis=2)


#: Leading zero bits of each byte but 0.
_ZEROS = np.array([8 - i.bit_length() for i in range(256)], np.int32)


def _shared_bits(a: np.ndarray, b: np.ndarray, most: int) -> np.ndarray:
    """Length in bits of the common prefix of each two rows of bytes, ``most`` if they are equal."""
    differ = a ^ b
    at = (differ != 0).argmax(axis=1)
    found = differ[np.arange(len(differ)), at]
    return np.where(found > 0, at * 8 + _ZEROS[found], most).astype(np.int32)


def _near_in_task(base: DataFrame, qids: np.ndarray, turned: np.ndarray, shared: Broadcast, offsets: np.ndarray, width: float, lo: float, bits: int, reach: int, least: np.ndarray) -> DataFrame:
    """(qid, tree, id, below, place, mark, v, n): of the rows a task sorts at once those that may be among the ``reach`` on either side of a query's key and share ``least`` bits of it.

    By (place, mark) the rows of a side are in order of their distance from the query's key. Null ids: ``n`` rows of a tree are not above the query's key.
    """
    trees, size = turned.shape[1:]
    total = bits * (len(offsets) // trees)
    rows_at_once, asked = max(256, SLAB // (trees * size)), np.ascontiguousarray(turned.transpose(1, 0, 2))
    names = ["qid", "tree", "id", "below", "place", "mark", "v", "n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        directions = shared.value
        mask = np.packbits(np.arange(size * 8)[None, :] < least[:, None], axis=1)
        counts = np.zeros((len(qids), trees), np.int64)

        def text(keys: np.ndarray) -> np.ndarray:
            return np.ascontiguousarray(keys).view(f"S{size}").ravel()

        def sorted_out(ids: np.ndarray, keys: np.ndarray) -> Iterator[pa.RecordBatch]:
            by_id = np.argsort(ids, kind="stable")
            ids = ids[by_id]
            for tree in range(trees):
                own = np.ascontiguousarray(keys[by_id, tree])
                order = np.argsort(text(own), kind="stable")
                ordered, wanted = text(own[order]), asked[tree]
                at = np.searchsorted(ordered, text(wanted), "right")
                counts[:, tree] += at
                first = np.maximum(np.searchsorted(ordered, text(wanted & mask), "left"), at - reach)
                last = np.minimum(np.searchsorted(ordered, text(wanted | ~mask), "right"), at + reach)
                many = np.maximum(last - first, 0)
                if not many.any():
                    continue
                q = np.repeat(np.arange(len(qids)), many)
                row = np.arange(len(q)) - np.repeat(np.cumsum(many) - many - first, many)
                below, found, key = row < at[q], ids[order[row]], own[order[row]]
                place = np.where(below[:, None], ~key, key)
                packed = pa.Array.from_buffers(pa.binary(), len(q), [None, pa.py_buffer(np.arange(0, place.size + 1, size, dtype=np.int32)), pa.py_buffer(np.ascontiguousarray(place))])
                yield pa.RecordBatch.from_arrays([
                    pa.array(qids[q]), pa.array(np.full(len(q), tree, np.int32)), pa.array(found), pa.array(below), packed,
                    pa.array(np.where(below, -found, found)), pa.array(_shared_bits(key, wanted[q], total)), pa.nulls(len(q), pa.int64())], names=names)

        held, rows = [], 0
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                held.append((part.column(0).to_numpy().copy(), _packed(matrix(part.column(1), directions.shape[1]), directions, offsets, trees, width, lo, bits)))
                rows += part.num_rows
                if rows >= rows_at_once:
                    yield from sorted_out(*(np.concatenate(c) for c in zip(*held)))
                    held, rows = [], 0
            part = b = None  # so that a batch is let go before the next is read
        if held:
            yield from sorted_out(*(np.concatenate(c) for c in zip(*held)))
        n = counts.size
        yield pa.RecordBatch.from_arrays([
            pa.array(np.repeat(qids, trees)), pa.array(np.tile(np.arange(trees, dtype=np.int32), len(qids))), pa.nulls(n, pa.int64()), pa.nulls(n, pa.bool_()),
            pa.nulls(n, pa.binary()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.int32()), pa.array(counts.ravel())], names=names)

    return base.select("id", "vec").mapInArrow(run, "qid bigint, tree int, id bigint, below boolean, place binary, mark bigint, v int, n bigint")


def _near_at(found: DataFrame, reach: int, n: int, rows_per_page: int) -> DataFrame:
    """(qid, id, v, page): the longest prefix of each row that is within ``reach`` of the query's key in some tree, and the first leaf page where it is met."""
    found = materialize(found, "forest-near")
    step = F.row_number().over(Window.partitionBy("qid", "tree", "below").orderBy("place", "mark"))
    near = found.filter(F.col("id").isNotNull()).select("qid", "tree", "id", "below", "v", step.alias("_r")).filter(F.col("_r") <= reach)
    before = found.filter(F.col("id").isNull()).groupBy("qid", "tree").agg(F.sum("n").alias("n"))
    spot = F.when(F.col("below"), F.col("n") - F.col("_r")).otherwise(F.col("n") + F.col("_r") - 1)
    page = F.col("tree").cast("long") * (n // rows_per_page + 1) + F.floor(spot / rows_per_page)
    at = F.max(F.struct("v", (-page).alias("p"))).alias("at")
    return near.join(before, ["qid", "tree"]).groupBy("qid", "id").agg(at).select("qid", "id", F.col("at.v").alias("v"), (-F.col("at.p")).alias("page"))


def _nearest_prefixes(base: DataFrame, queries: DataFrame, trees: int, directions: np.ndarray, shared: Broadcast, offsets: np.ndarray, width: float, lo: float, bits: int, reach: int, wanted: int, n: int, rows_per_page: int) -> DataFrame:
    """(qid, id, v, page): rows within ``reach`` of the query's key in some tree, with their longest prefix, among them every one of the ``wanted`` first by (prefix, id).

    No tree is written. Tasks sort all trees of the rows they read, a part at a time, and give on
    only what may be near and shares so many bits with the query. How many is guessed
    from a sample, and counted: queries with fewer than ``wanted`` rows are asked again with
    shorter prefixes, at last with none, so the guess decides the cost and not the result.
    """
    rows = queries.select("qid", "qvec").collect()
    qids = np.array([r["qid"] for r in rows], np.int64)
    turned = _packed(np.array([r["qvec"] for r in rows], float).reshape(len(rows), directions.shape[1]), directions, offsets, trees, width, lo, bits)

    def ask(table: DataFrame, which: np.ndarray, reach: int, least: np.ndarray) -> DataFrame:
        return materialize(_near_at(_near_in_task(table, qids[which], turned[which], shared, offsets, width, lo, bits, reach, least), reach, n, rows_per_page), "forest-found")

    everyone, parts = np.arange(len(qids)), -(-n // SAMPLED)
    if parts <= 1:
        return ask(base, everyone, reach, np.zeros(len(qids), np.int64))
    sample = base.filter(F.pmod(F.xxhash64("id"), F.lit(parts)) == 0).repartition(1)
    seen: dict[int, list[tuple[int, int]]] = {}
    for r in ask(sample, everyone, -(-reach // parts), np.zeros(len(qids), np.int64)).groupBy("qid", "v").count().orderBy("qid", F.col("v").desc()).collect():
        seen.setdefault(r["qid"], []).append((r["v"], r["count"]))

    def guess(qid: int, room: int) -> int:
        """The longest prefix that some ``room`` times ``wanted`` rows share; 0 if there are too few."""
        known = 0
        for v, count in seen.get(qid, []):
            known += count
            if known * parts >= room * wanted:
                return v
        return 0

    done, open_ = [], everyone
    for room in (2, 16, None):
        least = np.array([guess(int(q), room) if room else 0 for q in qids[open_]], np.int64)
        found = ask(base, open_, reach, least)
        enough = {r["qid"] for r in found.groupBy("qid").count().filter(F.col("count") >= wanted).collect()}
        ends = np.array([int(q) in enough for q in qids[open_]]) | (least == 0)
        done.append(found.filter(F.col("qid").isin(qids[open_[ends]].tolist())))
        open_ = open_[~ends]
        if not len(open_):
            break
    return reduce(DataFrame.union, done)


def forest_walks(base: DataFrame, queries: DataFrame, ks: tuple[int, ...], d: int, c: float = 4.0, page_words: int = 1024, trees: int | None = None, hashes: int = 19, width: float = 1.0, budget: int | None = None, seed: int = 11, n: int | None = None) -> DataFrame:
    """(k, qid, rank, id, dist, points_fetched, stop_reason, blocks_touched) for several numbers of neighbours over one forest.

    Rows of all trees come by descending common prefix. A prefix of v bits says that row and
    query share a cell of side width * 2^(bits - v // hashes). The walk ends at the budget,
    when no row is left, or once the k-th best lies within twice the cell that the rows
    still to come share with the query. Of each tree only rows within the budget's share of
    places around the query's key are looked at. The forest's rows are n times the number of
    trees, which is what makes this index large, so it is sorted where the vectors are read
    and never written; ``blocks_touched`` counts a descent of each tree and the leaf pages
    (of each tree's order, from its first row) that hold the rows visited.
    """
    _check_ratio(c)
    if queries.limit(MOST_QUERIES + 1).count() > MOST_QUERIES:
        raise ValueError(f"more than {MOST_QUERIES} queries at once: ask in rounds")
    n = n or base.count()
    trees = trees or tree_count(n, d, page_words)
    budgets = {k: budget or max(k, math.ceil(4 * page_words * trees / d)) for k in ks}
    drawn = [draw(hashes, d, 1.0, seed + t) for t in range(trees)]
    directions, offsets = np.concatenate([a for a, _ in drawn]), np.concatenate([o for _, o in drawn])
    # All passes share one copy of the directions, which is large: a row for each hash.
    shared = base.sparkSession.sparkContext.broadcast(directions)
    lo, hi = projection_range([(base, "vec"), (queries, "qvec")], directions, shared)
    bits = key_bits(lo, hi, width)
    reach, most = max(max(1, math.ceil(budgets[k] / (2 * trees)) + k) for k in ks), max(budgets.values()) + 1
    prefixed = _nearest_prefixes(base, queries, trees, directions, shared, offsets, width, lo, bits, reach, most, n, max(1, page_words // d))
    shared.destroy()
    visit = Window.partitionBy("qid").orderBy(F.col("v").desc(), "id")
    listed = prefixed.withColumn("pos", F.row_number().over(visit))
    walked = verify_written(listed.filter(F.col("pos") <= most), base, queries, d)
    # Down each tree to the query's key; the rows then visited lie in the leaves.
    descents = trees * max(1, math.ceil(math.log(max(2, n), page_words)))

    def replay(table: pa.Table) -> pa.Table:
        table = table.sort_by("pos")
        ids, dist2, prefix, page = (table[x].to_numpy() for x in ("id", "dist2", "v", "page"))
        out: list[tuple] = []
        for k in ks:
            best, stop, fetched = [], "budget", 0
            for i in range(min(len(ids), budgets[k])):
                fetched += 1
                insort(best, (dist2[i], ids[i]))
                del best[k:]
                if len(best) == k and i + 1 < len(ids) and best[-1][0] <= (width * 2.0 ** (bits - prefix[i + 1] // hashes + 1)) ** 2:
                    stop = "radius"
                    break
            pages = descents + len(np.unique(page[:fetched]))
            out += [(k, table["qid"][0].as_py(), r, int(j), math.sqrt(x), fetched, stop, pages) for r, (x, j) in enumerate(best, 1)]
        return pa.table([pa.array(c, t) for c, t in zip(zip(*out), (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.string(), pa.int64()))], names=["k", "qid", "rank", "id", "dist", "points_fetched", "stop_reason", "blocks_touched"])

    return walked.select("qid", "id", "v", "page", "pos", "dist2").groupBy("qid").applyInArrow(replay, "k int, qid bigint, rank int, id bigint, dist double, points_fetched bigint, stop_reason string, blocks_touched bigint")


def zorder_forest(base: DataFrame, queries: DataFrame, k: int, d: int, **options) -> DataFrame:
    """(qid, rank, id, dist, points_fetched, stop_reason, blocks_touched): ``forest_walks`` for one k."""
    return forest_walks(base, queries, (k,), d, **options).drop("k")


def prefix_lengths(base: DataFrame, queries: DataFrame, d: int, trees: int = 4, hashes: int = 19, width: float = 1.0, seed: int = 11) -> DataFrame:
    """(v, pairs): how many bits the keys of all pairs of a row and a query share, by tree; a diagnosis for small tables."""
    drawn = [draw(hashes, d, 1.0, seed + t) for t in range(trees)]
    lo, hi = projection_range([(base, "vec"), (queries, "qvec")], np.concatenate([a for a, _ in drawn]))
    bits = key_bits(lo, hi, width)
    asked = materialize(_keys(queries, "qid", "qvec", drawn, width, lo, bits), "forest-asked").withColumnRenamed("key", "qkey")
    pairs = _keys(base, "id", "vec", drawn, width, lo, bits).join(F.broadcast(asked), "tree")
    return pairs.select(common_prefix(F.col("key"), F.col("qkey")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("pairs"))
