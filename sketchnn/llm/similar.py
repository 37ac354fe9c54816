"""Near duplicates by the Jaccard similarity of word shingles: candidates from covering SimHash tables and from minhash bands, decided by exact sets.

Texts with the same set of shingles are one node. The covering tables of ``simhash`` give
all pairs of nodes whose fingerprints differ in RADIUS bits or fewer. But sets of
similarity 0.8 differ in about ten bits of 64, and tables that cover so many would be
thousands; so each node also has BANDS keys, each of ROWS minima: two nodes of similarity
s share a key with probability 1 - (1 - s^ROWS)^BANDS, which at 0.8 leaves out 5 pairs in
100 million. Texts that share only a passage meet in a bucket now and then, and of those
there are as many pairs as texts squared; so each node also carries two bits of each of
TRAITS further minima, and a pair that differs in more of them than similar sets do
(MOST_APART) goes no further. Nor does one whose sets' heads, rarest shingle first, have nothing in common:
so many shingles as similar sets may have apart, and one more, must meet, which loses no pair. A large family of
texts just below 0.8 differs in its rare ones. What is left is decided by the whole sets. No bucket is capped: one with more than
BUCKET_NODES is dealt out again by the other bands.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchnn.llm.columns import row_key
from sketchnn.llm.components import component_roots
from sketchnn.llm.simhash import covering_links, majority, one_of_each, shingle_hashes
from sketchnn.plans.storage import materialize

WORDS = 5
#: The least similarity, as a fraction of whole numbers, so that a pair on the line counts.
AT_LEAST = (4, 5)
BANDS, ROWS = 32, 4
#: Minima of which a node carries two bits each.
TRAITS = 512
#: Sets of similarity 0.8 differ in 77 of them (0.15 each), in more than so many with a probability below 1e-7; most of similarity 0.69 do.
MOST_APART = 121
#: Nodes of a bucket that are held against each other as they are.
BUCKET_NODES = 4096
#: Nodes of a bucket up to which its pairs are rows of a join, a few for each node; those of larger ones are counted in one task, which gives the similar ones only.
PAIRED_NODES = 16
#: How often an overfull bucket is dealt out again; the nodes of those still overfull are held against each other all the same.
LEVELS = 3
#: Counters of how many sets hold a shingle, by its hash: they only order a set's shingles, so any number of shingles may share one.
COUNTERS = 1 << 20
#: Differing bits that the covering tables reach.
RADIUS = 4

_RNG = np.random.default_rng(42)
_FLIPS, _FACTORS = (_RNG.integers(0, 1 << 64, BANDS * ROWS, np.uint64) for _ in range(2))
_FACTORS |= np.uint64(1)
_FLIPS_32, _FACTORS_32 = (_RNG.integers(0, 1 << 32, TRAITS, np.uint32) for _ in range(2))
_FACTORS_32 |= np.uint32(1)


def minima(hashes: np.ndarray, flips: np.ndarray = _FLIPS, factors: np.ndarray = _FACTORS) -> np.ndarray:
    """The least of a set under each permutation; all ones for the empty set."""
    least = np.full(len(flips), np.iinfo(flips.dtype).max, flips.dtype)
    room = np.empty((len(flips), 256), flips.dtype)  # small enough for a core's cache
    for at in range(0, len(hashes), 256):
        part = hashes[at : at + 256]
        held = room[:, : len(part)]
        np.bitwise_xor(part, flips[:, None], out=held)
        np.multiply(held, factors[:, None], out=held)
        np.minimum(least, held.min(axis=1), out=least)
    return least


def band_keys(least: np.ndarray) -> list[int]:
    """Signed keys of the bands of a set's minima."""
    import xxhash

    return np.array([xxhash.xxh64_intdigest(r.tobytes(), i) for i, r in enumerate(least.reshape(BANDS, ROWS))], np.uint64).view(np.int64).tolist()


def traits(hashes: np.ndarray) -> list[int]:
    """The lowest bit of each of TRAITS minima of a set, 64 to a signed long, then the next bit of each."""
    least = minima((hashes >> np.uint64(32)).astype(np.uint32), _FLIPS_32, _FACTORS_32)
    planes = np.stack([least & np.uint32(1), least >> np.uint32(1) & np.uint32(1)]).astype(np.uint8)
    return np.packbits(planes, axis=1, bitorder="little").view(np.int64).ravel().tolist()


def _traits_allow(one: str, other: str):
    """Whether two nodes' traits differ in MOST_APART minima at most. Kept short: the JVM compiles no long methods."""
    words, apart = TRAITS // 64, F.lit(0)
    for i in range(words):
        low, high = (F.get(one, F.lit(j)).bitwiseXOR(F.get(other, F.lit(j))) for j in (i, words + i))
        apart = apart + F.bit_count(low.bitwiseOR(high))
    return apart <= MOST_APART


def _with_sets(df: DataFrame, words: int, bands: bool) -> DataFrame:
    """``df`` with, for ``text``, ``node`` (hash of the set), ``size`` and either ``keys``, ``traits`` and ``fp`` or the set itself as ``shingles``. Map only."""
    kept = [c for c in df.columns if c != "text"]
    last = ["keys", "traits", "fp"] if bands else ["shingles"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                b = whole.slice(at, 256)
                hashes = [shingle_hashes(t.as_py(), words) for t in b.column(b.schema.get_field_index("text"))]
                sets = [np.unique(h) for h in hashes]
                nodes = np.array([xxhash.xxh64_intdigest(s.tobytes(), 7) for s in sets], np.uint64).view(np.int64)
                if not bands:
                    more = [pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))]
                else:
                    more = [pa.array([band_keys(minima(s)) if len(s) else [] for s in sets], pa.list_(pa.int64()))]
                    more.append(pa.array([traits(s) for s in sets], pa.list_(pa.int64())))
                    more.append(pa.array(np.fromiter(map(majority, hashes), np.uint64, len(hashes)).view(np.int64)))
                yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in kept], pa.array(nodes), pa.array([len(s) for s in sets], pa.int32()), *more], names=[*kept, "node", "size", *last])

    fields = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in df.schema if f.name != "text")
    return df.mapInArrow(run, f"{fields}node bigint, size int, {last[0]} array<bigint>" + (", traits array<bigint>, fp bigint" if bands else ""))


def _sizes_allow(one: str, other: str):
    p, q = AT_LEAST
    return F.least(one, other) * F.lit(q) >= F.greatest(one, other) * F.lit(p)


def _sets(of: DataFrame, docs: DataFrame, nodes: DataFrame, words: int) -> DataFrame:
    """(node, size, shingles) of each of ``of(node)``. Of each one text is read, that of its ``row``."""
    keys = ["_k_id", "_k_hash", "_k_len"]
    named = nodes.join(of.distinct(), "node", "left_semi").select(*[F.col("row")[c].alias(c) for c in keys])
    texts = docs.select(*row_key(F.col("doc_id"), F.col("text")), "text").join(named, keys, "left_semi").select("text")
    return materialize(_with_sets(texts, words, False).dropDuplicates(["node"]), "sets")


def _ends(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node")))


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Those of ``pairs(a, b)`` whose sets are similar enough."""
    left, right = (sets.select(F.col("node").alias(c), F.col("shingles").alias(f"s{c}")) for c in "ab")
    p, q = AT_LEAST
    both = F.size(F.array_intersect("sa", "sb"))
    return pairs.join(left, "a").join(right, "b").filter(both * (p + q) >= (F.size("sa") + F.size("sb")) * p).select("a", "b")


def _heads(sets: DataFrame) -> DataFrame:
    """(node, rare): the rarest shingles of each of ``sets(node, shingles)``, rarest first: as many as a similar set need not have, and one more."""
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(COUNTERS, np.int64)
        for b in batches:
            at = b.column(0).flatten().to_numpy().view(np.uint64) % np.uint64(COUNTERS)
            held += np.bincount(at.astype(np.int64), minlength=COUNTERS)
        at = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(held[at])], names=["at", "n"])

    # At most COUNTERS rows of two numbers, however many sets there are.
    counted = sets.select("shingles").mapInArrow(count, "at bigint, n bigint").groupBy("at").agg(F.sum("n").alias("n")).toArrow()
    held = np.zeros(COUNTERS, np.int64)
    held[counted["at"].to_numpy()] = counted["n"].to_numpy()
    shared = sets.sparkSession.sparkContext.broadcast(held)
    p, q = AT_LEAST

    def head(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rare = []
            for s in b.column(1):
                own = s.values.to_numpy()
                order = np.lexsort((own, shared.value[(own.view(np.uint64) % np.uint64(COUNTERS)).astype(np.int64)]))
                rare.append(own[order[: len(own) - -(-len(own) * p // q) + 1]])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rare, pa.list_(pa.int64()))], names=["node", "rare"])

    return sets.select("node", "shingles").mapInArrow(head, "node bigint, rare array<bigint>")


def _heads_meet(one: str, other: str, size: str, o_size: str):
    """Whether two sets' heads have a shingle in common, as they must where the sets have as many in common as AT_LEAST asks for."""
    p, q = AT_LEAST
    common = F.floor(((F.col(size) + F.col(o_size)) * p + (p + q - 1)) / (p + q)).cast("int")
    head = lambda rare, n: F.slice(rare, F.lit(1), F.greatest(F.col(n) - common + 1, F.lit(0)))
    return F.arrays_overlap(head(one, size), head(other, o_size))


def _within_radius(nodes: DataFrame) -> DataFrame:
    """(node, head): pairs that join all of ``nodes(node, fp)`` whose fingerprints the covering tables link. A fingerprint's nodes are joined by its least one."""
    heads = materialize(nodes.groupBy("fp").agg(F.min("node").alias("head")), "marks")
    alike = nodes.join(heads, "fp").filter("node <> head").select("node", "head")
    links = covering_links(heads.select("fp"), RADIUS)
    ends = [heads.select(F.col("fp").alias(c), F.col("head").alias(h)) for c, h in (("a", "node"), ("b", "head"))]
    return alike.union(links.join(ends[0], "a").join(ends[1], "b").select("node", "head"))


def _open(placed: DataFrame) -> DataFrame:
    """Rows of ``placed(bucket, root, ..)`` in buckets of more than one root, and ``full``: whether there are over BUCKET_NODES."""
    several = placed.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count(F.lit(1)).alias("n"))
    return placed.join(several.filter("lo < hi").select("bucket", (F.col("n") > BUCKET_NODES).alias("full")), "bucket")


def _similar_within(rows: DataFrame) -> DataFrame:
    """(node, o_node): pairs of other roots in a bucket of ``rows(bucket, node, root, shingles)`` that are similar, by products of the bucket's sets as 0 and 1: each pair is compared whole, and only similar ones are rows."""
    p, q = AT_LEAST

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        node, root, sets = table["node"].to_numpy(), table["root"].to_numpy(), table["shingles"].combine_chunks()
        size = np.diff(sets.offsets.to_numpy()).astype(np.int64)
        _, column, times = np.unique(sets.flatten().to_numpy(), return_inverse=True, return_counts=True)
        owner, shared = np.repeat(np.arange(len(node)), size), times[column] > 1
        owner, column = owner[shared], (np.cumsum(times > 1) - 1)[column[shared]]
        by_column = np.argsort(column, kind="stable")
        owner, column, width = owner[by_column], column[by_column], int((times > 1).sum())
        one, other = [], []
        for at in range(0, len(node), 1024):
            mine = slice(at, at + 1024)
            both = np.zeros((len(node[mine]), len(node)), np.float32)
            for first in range(0, width, 2048):
                part = slice(*np.searchsorted(column, (first, first + 2048)))
                held = np.zeros((len(node), 2048), np.float32)
                held[owner[part], column[part] - first] = 1
                both += held[mine] @ held.T
            alike = (both.astype(np.int64) * (p + q) >= (size[mine, None] + size[None, :]) * p) & (root[mine, None] < root[None, :])
            i, j = np.nonzero(alike)
            one.append(node[i + at])
            other.append(node[j])
        return pa.table({"node": np.concatenate(one), "o_node": np.concatenate(other)})

    return rows.groupBy("bucket").applyInArrow(run, "node bigint, o_node bigint")


def _crossed(placed: DataFrame, keys: DataFrame, heads: DataFrame, sets: DataFrame) -> DataFrame:
    """(node, o_node): pairs of other roots in a bucket that may be similar by their sizes, traits and heads, or in one of over PAIRED_NODES are.

    Nodes of an overfull bucket are dealt out by their other bands, as similar ones share
    more than one: all but one pair in a million at 0.8, and one in 80,000 of those that
    must share a third. Others need not be compared, and shared passages leave few others.
    """
    held, todo = None, placed
    for level in range(LEVELS + 1):
        rows = materialize(_open(todo), "open")
        ready = rows if level == LEVELS else rows.filter("not full")
        held = ready if held is None else held.unionByName(ready)
        full = rows.filter("full")
        if level == LEVELS or full.isEmpty():
            break
        # A bucket's key is a hash of the bands that led to it: the same set of bands gives one key, whatever their order.
        again = full.withColumn("bands", F.col("bands") if "bands" in full.columns else F.array("bucket")).join(keys, "node")
        again = again.withColumn("band", F.explode(F.array_except("keys", "bands"))).withColumn("bands", F.array_sort(F.array_append("bands", F.col("band"))))
        todo = again.withColumn("bucket", F.xxhash64("bands")).select("bucket", "node", "size", "traits", "root", "bands")
        todo = todo.dropDuplicates(["bucket", "node"])
        held = held if "bands" in held.columns else held.withColumn("bands", F.array("bucket"))
    counted = held.groupBy("bucket").agg((F.count(F.lit(1)) > PAIRED_NODES).alias("large"))
    held = held.join(counted, "bucket")
    within = _similar_within(held.filter("large").select("bucket", "node", "root").join(sets.select("node", "shingles"), "node"))
    rest = held.filter("not large").select("bucket", "node", "size", "traits", "root").join(heads, "node")
    other = rest.select("bucket", *[F.col(c).alias(f"o_{c}") for c in ("node", "size", "traits", "root", "rare")])
    alike = (F.col("root") < F.col("o_root")) & _sizes_allow("size", "o_size") & _traits_allow("traits", "o_traits") & _heads_meet("rare", "o_rare", "size", "o_size")
    return rest.join(other, (rest["bucket"] == other["bucket"]) & alike).select("node", "o_node").unionByName(materialize(within, "within"))


def similar_documents(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, key columns, ``node``, and ``root``: the group of each row of ``docs(doc_id, text)``, all that pairs of similarity AT_LEAST reach.

    First the covering tables' pairs are decided, and each bucket's nodes held against one
    of them, which joins large groups by as many pairs as they have members; then against
    all nodes of the bucket that are still in other groups. Null and empty texts have the
    empty set and are one group; repeated rows are kept; an empty table gives an empty result.
    """
    narrow = docs.select("doc_id", *row_key(F.col("doc_id"), F.col("text")), "text")
    marked = materialize(_with_sets(narrow, words, True), "shingled")
    about = [F.first(c).alias(c) for c in ("size", "keys", "traits")]
    row = F.min(F.struct("_k_id", "_k_hash", "_k_len")).alias("row")
    nodes = materialize(marked.groupBy("node").agg(*about, F.min("fp").alias("fp"), row), "nodes")
    # A node has as many rows here as bands, most of them in buckets of its own: so they carry its name only.
    dealt = nodes.select("node", F.explode("keys").alias("bucket"))
    lead = F.min(F.struct(F.xxhash64("bucket", "node"), "node"))["node"].alias("head")
    heads = dealt.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"), lead).filter("n > 1").drop("n")
    looks = nodes.select("node", "size", "traits")
    hits = materialize(dealt.join(heads, "bucket").join(looks, "node"), "buckets")
    pair = lambda a, b: (F.least(a, b).alias("a"), F.greatest(a, b).alias("b"))
    led = hits.filter("node <> head").drop("bucket").distinct().join(looks.toDF("head", "h_size", "h_traits"), "head")
    banded = led.filter(_sizes_allow("size", "h_size") & _traits_allow("traits", "h_traits")).select(*pair("node", "head"))
    stars = materialize(banded.union(_within_radius(nodes.select("node", "fp")).select(*pair("node", "head"))).distinct(), "pairs")
    links = materialize(_verified(stars, _sets(_ends(stars), docs, nodes, words)), "similar")
    roots = materialize(component_roots(links), "roots")
    placed = hits.join(roots, "node", "left").select("bucket", "node", "size", "traits", F.coalesce("root", "node").alias("root"))
    placed = materialize(_open(placed).drop("full"), "placed")
    sets = _sets(placed.select("node"), docs, nodes, words)
    crossed = _crossed(placed, nodes.select("node", "keys"), materialize(_heads(sets), "heads"), sets)
    crossed = materialize(crossed.select(*pair("node", "o_node")).distinct().join(stars, ["a", "b"], "left_anti"), "pairs")
    more = materialize(_verified(crossed, sets), "similar")
    roots = component_roots(links.union(more)) if not more.isEmpty() else roots
    return marked.drop("keys", "size", "traits", "fp").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))


def keep_one(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """``docs`` with one row of each group: that of the smallest (doc_id, text hash, length)."""
    return one_of_each(docs, similar_documents(docs, words))
