"""Benchmark decontamination with a distributed positional inverted index.

The corpus's index is partitioned by document: a row holds a run of whole documents, its
terms, and for each term the ascending positions at which it occurs. Benchmark phrases are
looked up in every such row on its own: the phrase's rarest term there gives candidate
starts (its positions less its offset), and the other terms' lists, rarest first, are
intersected with them at their own offsets. So a phrase costs about as much as its rarest
term is frequent, no posting is ever shuffled, and a benchmark added later needs no new
pass over the texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchnn.llm.columns import row_key
from sketchnn.plans.storage import materialize

#: A row of the index is closed once it holds so many words (a longer document has a row of its own).
INDEX_WORDS = 1 << 20
#: Benchmark items are taken to the executors in blocks of about so many words.
QUERY_WORDS = 500_000

# A-Z to lower case; digits, a-z and all bytes beyond ASCII as they are; all else separates words.
_FOLD = bytes(b + 32 if 65 <= b <= 90 else b if b > 127 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    """The words of a text, folded; null has none."""
    return text.encode("utf-8", "surrogatepass").translate(_FOLD).split() if text else []


# ---- the index ------------------------------------------------------------------------


def _list_type(df: DataFrame, kept: list[str]) -> str:
    types = {f.name: f.dataType.simpleString() for f in df.schema}
    return "".join(f"`{c}` array<{types[c]}>, " for c in kept)


def build_index(docs: DataFrame, text: str = "text") -> DataFrame:
    """Index rows for ``docs``: its other columns as arrays (one element a document), and

    ``block`` (unique), ``starts`` (first position of each document, then the end; one
    position between documents stays empty, so no phrase spans two), ``terms`` (separated
    by line feeds), ``ends`` (where each term's postings end) and ``gaps`` (postings, each
    as its distance from the one before). Map only; whole texts; a lost task is redone
    from its input. Documents without words are listed with no position. Columns called as
    those here or in ``find_phrases`` are left out.
    """
    docs = docs.drop("block", "starts", "terms", "ends", "gaps", "place", "n_words", "spans", "items", "near_items")
    kept = [c for c in docs.columns if c != text]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 33
        columns: list[list[pa.Array]] = [[] for _ in kept]
        known: dict[bytes, int] = {}
        ids: list[np.ndarray] = []
        sizes: list[int] = []

        def close() -> pa.RecordBatch:
            nonlocal number
            sized = np.array(sizes, np.int64)
            starts = np.concatenate(([0], np.cumsum(sized + 1)))
            flat = np.concatenate(ids) if ids else np.zeros(0, np.int32)
            places = np.arange(len(flat)) + np.repeat(np.arange(len(sized)), sized)
            order = np.argsort(flat, kind="stable")
            counts = np.bincount(flat, minlength=len(known))
            ends = np.cumsum(counts)
            postings = places[order]
            gaps = np.diff(postings, prepend=0)
            heads = ends - counts
            gaps[heads] = postings[heads]
            lists = [pa.ListArray.from_arrays(pa.array([0, len(sized)], pa.int32()), pa.concat_arrays(c)) for c in columns]
            packed = [starts.astype(np.int64).tobytes(), b"\n".join(known), ends.astype(np.int64).tobytes(), gaps.astype(np.int32).tobytes()]
            row = pa.RecordBatch.from_arrays([*lists, pa.array([number]), *[pa.array([p], pa.binary()) for p in packed]], names=[*kept, "block", "starts", "terms", "ends", "gaps"])
            number += 1
            known.clear(), ids.clear(), sizes.clear()
            for c in columns:
                c.clear()
            return row

        held = 0
        for b in batches:
            texts, begin = b.column(b.schema.get_field_index(text)), 0
            for i in range(b.num_rows):
                found = words_of(texts[i].as_py())
                ids.append(np.fromiter((known.setdefault(w, len(known)) for w in found), np.int32, len(found)))
                sizes.append(len(found))
                held += len(found) + 1
                if held >= INDEX_WORDS or i == b.num_rows - 1:
                    for c, name in zip(columns, kept):
                        c.append(b.column(b.schema.get_field_index(name)).slice(begin, i + 1 - begin))
                    begin = i + 1
                if held >= INDEX_WORDS:
                    yield close()
                    held = 0
        if sizes:
            yield close()

    return docs.mapInArrow(run, f"{_list_type(docs, kept)}block bigint, starts binary, terms binary, ends binary, gaps binary")


@dataclass
class _Postings:
    """One row of the index, with the postings of some terms at hand."""

    starts: np.ndarray
    counts: np.ndarray  # of each asked term, 0 if the row lacks it
    heads: np.ndarray  # where its postings begin in ``places``
    places: np.ndarray
    keys: np.ndarray  # term * span + place, ascending: all asked postings as one sorted list
    span: int

    @classmethod
    def read(cls, starts: bytes, terms: bytes, ends: bytes, gaps: bytes, asked: dict[bytes, int]) -> _Postings:
        begin = np.frombuffer(starts, np.int64)
        end, gap = np.frombuffer(ends, np.int64), np.frombuffer(gaps, np.int32)
        at = np.full(len(asked), -1)
        if terms:
            for k, term in enumerate(terms.split(b"\n")):
                q = asked.get(term)
                if q is not None:
                    at[q] = k
        counts, lists = np.zeros(len(asked), np.int64), []
        for q in np.flatnonzero(at >= 0):
            k = at[q]
            lists.append(np.cumsum(gap[end[k - 1] if k else 0 : end[k]], dtype=np.int64))
            counts[q] = len(lists[-1])
        places = np.concatenate(lists) if lists else np.zeros(0, np.int64)
        span = int(begin[-1]) + 1
        heads = np.cumsum(counts) - counts
        keys = np.repeat(np.arange(len(asked)), counts) * span + places
        return cls(begin, counts, heads, places, keys, span)

    def has(self, terms: np.ndarray, places: np.ndarray) -> np.ndarray:
        """Whether each term's list holds the place paired with it."""
        if not len(self.keys):
            return np.zeros(len(terms), bool)
        want = terms * self.span + places
        at = np.minimum(np.searchsorted(self.keys, want), len(self.keys) - 1)
        return (self.keys[at] == want) & (places >= 0) & (places < self.span)

    def of(self, term: int) -> np.ndarray:
        return self.places[self.heads[term] : self.heads[term] + self.counts[term]]


# ---- phrases --------------------------------------------------------------------------


@dataclass
class Phrases:
    """A block of benchmark items as windows of words. Windows of a length share a matrix."""

    asked: dict[bytes, int]
    items: list[str]
    windows: dict[int, np.ndarray]  # by length: terms of each window
    owners: dict[int, np.ndarray]  # by length: item of each window

    @classmethod
    def of(cls, items: list[tuple[str, list[bytes]]], length: int) -> Phrases:
        asked: dict[bytes, int] = {}
        names: dict[str, int] = {}
        windows: dict[int, list] = {}
        for name, words in items:
            if not words:
                continue
            owner = names.setdefault(name, len(names))
            terms = [asked.setdefault(w, len(asked)) for w in words]
            size = min(length, len(terms))
            for i in range(len(terms) - size + 1):
                windows.setdefault(size, []).append((*terms[i : i + size], owner))
        tables = {n: np.unique(np.array(rows, np.int64), axis=0) for n, rows in windows.items()}
        return cls(asked, list(names), {n: t[:, :n] for n, t in tables.items()}, {n: t[:, n] for n, t in tables.items()})


def _exact(index: _Postings, phrases: Phrases) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, length, item) of each occurrence of a window."""
    found = [np.zeros((3, 0), np.int64)]
    for n, windows in phrases.windows.items():
        counts = index.counts[windows]
        alive = np.flatnonzero(counts.min(axis=1) > 0)
        if not len(alive):
            continue
        windows, counts = windows[alive], counts[alive]
        rarest = np.argsort(counts, axis=1, kind="stable")
        rows = np.arange(len(windows))
        anchor = windows[rows, rarest[:, 0]]
        for at in range(0, len(rows), 4096):
            part = rows[at : at + 4096]
            size = index.counts[anchor[part]]
            who = np.repeat(part, size)
            within = np.arange(len(who)) - np.repeat(np.cumsum(size) - size, size)
            start = index.places[index.heads[anchor[who]] + within] - rarest[who, 0]
            for r in range(1, n):
                offset = rarest[who, r]
                ok = index.has(windows[who, offset], start + offset)
                who, start = who[ok], start[ok]
            found.append(np.stack([start, np.full(len(start), n), phrases.owners[n][alive[who]]]))
    return tuple(np.concatenate(found, axis=1))


def _near(index: _Postings, phrases: Phrases, within: int) -> tuple[np.ndarray, np.ndarray]:
    """(document, item): all words of a window of the item lie, in any order, inside ``within`` words of the document."""
    docs, items = [], []
    for n, windows in phrases.windows.items():
        for w in np.flatnonzero(index.counts[windows].min(axis=1) > 0):
            terms = np.unique(windows[w])
            lists = sorted((index.of(t) for t in terms), key=len)
            anchor = lists[0]
            # Every span has a first word; only places shortly before or at the rarest word matter.
            firsts = np.unique(np.concatenate([x[(np.searchsorted(anchor, x + within) > np.searchsorted(anchor, x))] for x in lists]))
            document = np.searchsorted(index.starts, firsts, "right") - 1
            last = np.minimum(firsts + within, index.starts[document + 1] - 1)
            ok = np.ones(len(firsts), bool)
            for x in lists:
                ok &= np.searchsorted(x, firsts) < np.searchsorted(x, last)
            docs.append(document[ok]), items.append(np.full(int(ok.sum()), phrases.owners[n][w]))
    return (np.concatenate(docs), np.concatenate(items)) if docs else (np.zeros(0, np.int64),) * 2


def _search(phrases, kept: list[str], within: int | None):
    """Index rows to one row a document: spans of words hit, items found."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = Phrases(*phrases.value)
        for b in batches:
            for i in range(b.num_rows):
                one = {n: b.column(b.schema.get_field_index(n))[i] for n in (*kept, "block", "starts", "terms", "ends", "gaps")}
                index = _Postings.read(*[one[n].as_py() for n in ("starts", "terms", "ends", "gaps")], p.asked)
                docs = len(index.starts) - 1
                start, size, item = _exact(index, p)
                change = np.zeros(index.span + 1, np.int64)
                np.add.at(change, start, 1)
                np.add.at(change, start + size, -1)
                hit = np.concatenate(([False], np.cumsum(change) > 0, [False]))
                begin, end = np.flatnonzero(~hit[:-1] & hit[1:]), np.flatnonzero(hit[:-1] & ~hit[1:])
                cut = np.searchsorted(begin, index.starts)  # spans of each document
                base = np.repeat(index.starts[:-1], np.diff(cut))
                spans = pa.StructArray.from_arrays([pa.array(begin - base), pa.array(end - base)], names=["start", "end"])

                def listed(document: np.ndarray, item: np.ndarray) -> pa.Array:
                    pairs = np.unique(np.stack([document, item], axis=1), axis=0)
                    ends = np.searchsorted(pairs[:, 0], np.arange(docs + 1))
                    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array([p.items[k] for k in pairs[:, 1]], pa.string()))

                columns = [one[n].values for n in kept] + [
                    pa.array(np.full(docs, one["block"].as_py())), pa.array(np.arange(docs)), pa.array(np.diff(index.starts) - 1),
                    pa.ListArray.from_arrays(pa.array(cut, pa.int32()), spans), listed(np.searchsorted(index.starts, start, "right") - 1, item),
                    listed(*_near(index, p, within)) if within else pa.array([[]] * docs, pa.list_(pa.string())),
                ]
                out = pa.RecordBatch.from_arrays(columns, names=[*kept, "block", "place", "n_words", "spans", "items", "near_items"])
                for at in range(0, docs, 5000):
                    yield out.slice(at, 5000)

    return run


def _query_blocks(items: DataFrame, item: str, text: str, length: int) -> Iterator[Phrases]:
    """Blocks of items, each of bounded size, one partition of the table at a time."""
    held, words = [], 0
    for row in items.select(F.col(item).cast("string").alias("item"), F.col(text).alias("text")).toLocalIterator():
        found = words_of(row["text"])
        held.append((row["item"] or "", found))
        words += len(found) + 1
        if words >= QUERY_WORDS:
            yield Phrases.of(held, length)
            held, words = [], 0
    yield Phrases.of(held, length)


def _joined(spans: list) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for start, end in sorted((s["start"], s["end"]) for s in spans):
        if out and start <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], end))
        else:
            out.append((start, end))
    return out


def find_phrases(index: DataFrame, items: DataFrame, item: str = "item_id", text: str = "text", length: int = 10, within: int | None = None) -> DataFrame:
    """One row for each indexed document: its kept columns, ``n_words``, ``spans``, ``items``, ``near_items``.

    A window is ``length`` consecutive words of an item (a shorter item's words are one);
    ``spans`` are the document's runs of words inside occurrences of windows, from ``start``
    to before ``end``, and ``items`` the ids, as text, with such a window. With ``within``,
    ``near_items`` are ids with a window whose words all lie, in any order, inside so many
    consecutive words. Items of one id count as one item; a null id is the empty text.
    Documents and items without words match nothing.
    """
    spark, kept = index.sparkSession, [c for c in index.columns if c not in ("block", "starts", "terms", "ends", "gaps")]
    elements = {f.name: f.dataType.elementType.simpleString() for f in index.schema if f.name in kept}
    fields = "".join(f"`{c}` {elements[c]}, " for c in kept)
    found = "block bigint, place bigint, n_words bigint, spans array<struct<start:bigint,end:bigint>>, items array<string>, near_items array<string>"
    parts = [index.mapInArrow(_search(spark.sparkContext.broadcast((p.asked, p.items, p.windows, p.owners)), kept, within), fields + found) for p in _query_blocks(items, item, text, length)]
    if len(parts) == 1:
        return parts[0].drop("block", "place")
    # More than one block of items: a document has one row for each, and their spans may overlap.
    joined = F.udf(_joined, "array<struct<start:bigint,end:bigint>>")
    every = parts[0]
    for p in parts[1:]:
        every = every.union(p)
    flat = lambda c: F.array_distinct(F.flatten(F.collect_list(c)))
    merged = every.groupBy("block", "place").agg(
        *[F.first(c).alias(c) for c in kept], F.first("n_words").alias("n_words"),
        F.flatten(F.collect_list("spans")).alias("spans"), flat("items").alias("items"), flat("near_items").alias("near_items"),
    )
    return merged.withColumn("spans", joined("spans")).drop("block", "place")


def contamination_report(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Digest: for each document the words hit and the items they came from."""
    index = materialize(build_index(docs.select("doc_id", "text")), "positional-index")
    found = find_phrases(index, benchmark)
    hit = F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["end"] - s["start"])
    return found.select(
        "doc_id", "n_words", hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("items"), ",").cast("binary"), 256).alias("items_sha256"), (hit > 0).alias("contaminated"),
    )


def without_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` less the documents that hold a window of the benchmark."""
    keys = ["_k_id", "_k_hash", "_k_len"]
    index = materialize(build_index(docs.select(*row_key(F.col("doc_id"), F.col("text")), "text")), "positional-index")
    found = materialize(find_phrases(index, benchmark).filter(F.size("spans") > 0).select(*keys).distinct(), "contaminated")
    return docs.select(*[docs[c] for c in docs.columns], *row_key(docs["doc_id"], docs["text"])).join(found, keys, "left_anti").select(*docs.columns)
