"""SimHash near-duplicates through covering locality-sensitive hashing.

A text's 64-bit fingerprint is the bitwise majority of its shingles' XXH64 hashes. Masks
come from a small linear code: bit i carries a non-zero vector of r + 1 bits, and table v
(a non-zero vector too) keeps the bits whose vector is odd against v. Up to r differing
bits span at most r dimensions, so some v is even against all of them: in table v the two
fingerprints agree. Every pair within the radius thus meets in one of 2^(r+1) - 1 tables,
with no chance involved, and each table still compares about half of the bits.
"""

from __future__ import annotations

import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sketchnn.llm.columns import row_key
from sketchnn.llm.components import component_roots
from sketchnn.plans.storage import materialize

BITS = 64
#: A bucket of more distinct fingerprints is split by further tables instead of compared as a whole.
BUCKET_ROWS = 4096
#: Each level of tables fixes about half of the bits left, so deeper ones are never needed.
LEVELS = 10

_LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def shingle_hashes(text: str | None, words: int, seed: int = 42) -> np.ndarray:
    """XXH64 of each shingle in turn. No words (or null): none; fewer than a shingle: that of their whole sequence."""
    import xxhash

    tokens = text.encode("utf-8", "surrogatepass").translate(_LOWER).split() if text else []
    if not tokens:
        return np.zeros(0, np.uint64)
    joined, digest = b" ".join(tokens), xxhash.xxh64_intdigest
    if len(tokens) <= words:
        return np.array([digest(joined, seed)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1)
    starts = np.concatenate(([0], ends[:-words])).tolist()
    return np.fromiter((digest(joined[s:e], seed) for s, e in zip(starts, (ends[words - 1 :] - 1).tolist())), np.uint64, len(starts))


def fingerprint(text: str | None, words: int = 4, seed: int = 42) -> int:
    """The fingerprint as an unsigned integer. No words (or null): zero; fewer than a shingle: their whole sequence counts."""
    return majority(shingle_hashes(text, words, seed))


def majority(hashes: np.ndarray) -> int:
    """The bits set in over half of the hashes; zero if there are none."""
    if not len(hashes):
        return 0
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 65536):
        ones += np.unpackbits(hashes[at : at + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view(np.uint64)[0])


def with_fingerprint(df: DataFrame, text: str, words: int = 4, seed: int = 42) -> DataFrame:
    """All columns of ``df`` but ``text``, and ``fingerprint`` (64 bits, as a signed long; replaces a column of that name). Map only."""
    df = df.drop("fingerprint")
    kept = [c for c in df.columns if c != text]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(b.schema.get_field_index(text))
            marks = np.fromiter((fingerprint(t.as_py(), words, seed) for t in texts), np.uint64, len(texts)).view(np.int64)
            yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in kept], pa.array(marks)], names=[*kept, "fingerprint"])

    fields = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in df.schema if f.name != text)
    return df.mapInArrow(run, f"{fields}fingerprint bigint")


def covering_masks(radius: int, level: int = 0) -> list[int]:
    """Signed 64-bit masks of the 2^(radius+1) - 1 tables. Levels give the bits' vectors out anew."""
    vectors = (1 << (radius + 1)) - 1
    places = list(range(BITS))
    if level:
        random.Random(level).shuffle(places)
    carried = [places[i] % vectors + 1 for i in range(BITS)]
    masks = []
    for v in range(1, vectors + 1):
        m = sum(1 << i for i in range(BITS) if (carried[i] & v).bit_count() & 1)
        masks.append(m - (1 << 64) if m >> 63 else m)
    return masks


def _keyed(marks: DataFrame, radius: int, level: int) -> DataFrame:
    """(bucket, fp) of each fingerprint in each table; ``marks`` has (bucket, fp)."""
    keys = [F.xxhash64(F.col("bucket"), F.lit(t), F.col("fp").bitwiseAND(F.lit(m))) for t, m in enumerate(covering_masks(radius, level))]
    return marks.select(F.explode(F.array(*keys)).alias("bucket"), "fp")


def _bucket_links(group: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges that join each linked part of a bucket to its first fingerprint."""
    left, a, b = group, [], []
    while len(left) > 1:
        root, left, front = left[0], left[1:], [left[0]]
        while front and len(left):
            near = np.bitwise_count(left ^ front.pop()) <= radius
            if near.any():
                found = left[near]
                left = left[~near]
                front.extend(found)
                a.append(np.full(len(found), root))
                b.append(found)
    empty = np.zeros(0, np.uint64)
    return (np.concatenate(a), np.concatenate(b)) if a else (empty, empty)


def _links_in_buckets(radius: int, most: int | None):
    """For rows sorted by bucket: links within each bucket, or the rows themselves of a bucket over ``most``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []  # fingerprints of the bucket that is still open
        open_key, count, spilling = None, 0, False

        def out(kind: int, a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int32)), pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["kind", "a", "b"])

        def closed() -> Iterator[pa.RecordBatch]:
            if not spilling and count > 1:
                a, b = _bucket_links(np.concatenate(held), radius)
                if len(a):
                    yield out(0, a, b)

        for batch in batches:
            keys, marks = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            if not len(keys):
                continue
            marks = marks.view(np.uint64)
            starts = np.concatenate(([0], np.flatnonzero(keys[1:] != keys[:-1]) + 1, [len(keys)]))
            sizes = np.diff(starts)
            # Buckets of two that lie inside the batch, at once.
            inner = np.arange(len(sizes))
            pairs = starts[:-1][(sizes == 2) & (inner > 0) & (inner < len(sizes) - 1)]
            near = np.bitwise_count(marks[pairs] ^ marks[pairs + 1]) <= radius
            if near.any():
                yield out(0, marks[pairs][near], marks[pairs + 1][near])
            larger = set(np.flatnonzero(sizes > 2).tolist()) | {0, len(sizes) - 1}
            for g in sorted(larger):
                key, part = keys[starts[g]], marks[starts[g] : starts[g + 1]]
                if key != open_key or open_key is None:
                    yield from closed()
                    open_key, held, count, spilling = key, [], 0, False
                count += len(part)
                if most is not None and not spilling and count > most:
                    for h in held:
                        yield out(1, np.full(len(h), open_key).view(np.uint64), h)
                    held, spilling = [], True
                if spilling:
                    yield out(1, np.full(len(part), open_key).view(np.uint64), part)
                else:
                    held.append(part)
        yield from closed()

    return run


def covering_links(marks: DataFrame, radius: int = 4) -> DataFrame:
    """(a, b): edges that connect all fingerprints of ``marks(fp)`` within ``radius`` bits of each other, directly or through others.

    ``marks`` must be distinct. Buckets are read in sorted order, one at a time. One with
    more than BUCKET_ROWS fingerprints is not compared as a whole but dealt out again by
    another level of tables, which cover all pairs in it as well; so no bucket is capped,
    no pair is lost, and no task holds more than BUCKET_ROWS of them.
    """
    todo, found = marks.select(F.lit(0).cast("long").alias("bucket"), "fp"), None
    for level in range(LEVELS + 1):
        dealt = _keyed(todo, radius, level)
        ordered = dealt.repartition("bucket").sortWithinPartitions("bucket", "fp")
        most = BUCKET_ROWS if level < LEVELS else None
        out = materialize(ordered.mapInArrow(_links_in_buckets(radius, most), "kind int, a bigint, b bigint"), "links")
        links = out.filter("kind = 0").select("a", "b")
        found = links if found is None else found.union(links)
        todo = out.filter("kind = 1").select(F.col("a").alias("bucket"), F.col("b").alias("fp"))
        if todo.isEmpty():
            break
    return found.distinct()


def near_duplicates(docs: DataFrame, radius: int = 4, words: int = 4) -> DataFrame:
    """``doc_id``, ``fingerprint`` (long), ``root`` (the component's least fingerprint), ``component_id`` and key columns, for each row of ``docs(doc_id, text)``.

    Fingerprints within ``radius`` bits link; a component is all that links reach, and its
    id is its smallest doc_id (null ids count only where there is no other). Copies share
    a fingerprint and meet as one node. Texts without words have fingerprint zero and link
    like any other. Repeated rows are kept; an empty table gives an empty result. Whole
    texts are read, whatever their length; other columns of ``docs`` are not.
    """
    narrow = docs.select("doc_id", *row_key(F.col("doc_id"), F.col("text")), "text")
    marked = materialize(with_fingerprint(narrow, "text", words), "fingerprints")
    first = materialize(marked.groupBy(F.col("fingerprint").alias("fp")).agg(F.min("doc_id").alias("least")), "marks")
    roots = component_roots(covering_links(first.select("fp"), radius)).withColumnRenamed("node", "fp")
    placed = first.join(roots, "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    named = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    by_mark = placed.join(named, "root").select("fp", "root", "component_id")
    return marked.join(by_mark, marked["fingerprint"] == by_mark["fp"]).drop("fp")


def hex16(fp: Column) -> Column:
    return F.lpad(F.lower(F.hex(fp)), 16, "0")


def near_duplicate_report(docs: DataFrame) -> DataFrame:
    """Digest: doc_id, fingerprint as 16 hex digits, component_id."""
    return near_duplicates(docs).select("doc_id", hex16(F.col("fingerprint")).alias("fingerprint"), "component_id")


def one_of_each(docs: DataFrame, found: DataFrame) -> DataFrame:
    """``docs`` with one row of each ``root`` of ``found``: that of the smallest (doc_id, text hash, length).

    Only rows repeated in full (same id, same text) are compared again among themselves.
    """
    keys = ["_k_id", "_k_hash", "_k_len"]
    kept = found.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", *keys)).alias("k")).select(*[F.col("k")[c].alias(c) for c in keys])
    rows = docs.select(*[docs[c] for c in docs.columns], *row_key(docs["doc_id"], docs["text"])).join(kept, keys, "left_semi")
    return rows.dropDuplicates(keys).select(*docs.columns)


def keep_one(docs: DataFrame, radius: int = 4, words: int = 4) -> DataFrame:
    """``docs`` with one row of each component of fingerprints."""
    return one_of_each(docs, near_duplicates(docs, radius, words))
