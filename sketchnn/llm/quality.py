"""Quality classifier on supervised subword embeddings.

Words, their character n-grams and word pairs are hashed to learned vectors. A document
is the average of its features' vectors, and a softmax over a linear map of it gives the
class probabilities; vectors and map are trained together by stochastic gradient descent
in numpy. Averaging is linear, so for scoring each feature's vector shrinks to one number
(its part of the log-odds), and each distinct token is worked out once.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchnn.llm.columns import crc32_remainder
from sketchnn.plans.storage import materialize

BUCKETS = 1 << 17
LENGTHS = (3, 4, 5)
DIMENSIONS = 8
EPOCHS = 12
RATE = 0.4
#: Training uses about so many labelled documents at most, drawn by hash, each whole.
TRAINING_ROWS = 3000
#: And about so many distinct features of them in all: what the driver holds while it trains, at 16 bytes each.
TRAINING_FEATURES = 1 << 24
_CACHED_TOKENS = 300_000
_FRESH_TOKENS = 50_000

# Features every document has, and one for a word that follows itself.
_ALWAYS, _REPEATED = 0, 1
_P = np.uint64(0x9E3779B97F4A7C15)
_Q = np.uint64(0xC2B2AE3D27D4EB4F)


def _bucket(h: np.ndarray) -> np.ndarray:
    return ((h * _P) >> np.uint64(64 - 17)).astype(np.int64)


def _token_features(tokens: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(buckets, owner, word hash): each token's own feature and its n-grams, with the token they belong to."""
    words = np.fromiter((zlib.crc32(t.encode("utf-8", "surrogatepass")) for t in tokens), np.uint64, len(tokens)) * _Q
    sizes = np.fromiter(map(len, tokens), np.int64, len(tokens)) + 2
    joined = "<" + "><".join(tokens) + ">"
    c = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    owner = np.repeat(np.arange(len(tokens)), sizes)
    buckets, owners = [_bucket(words + np.uint64(7))], [np.arange(len(tokens))]
    h = c.copy()
    for n in range(2, max(LENGTHS) + 1):
        if len(c) < n:
            break
        h = h[: len(c) - n + 1] * _Q + c[n - 1 :]
        if n in LENGTHS:
            inside = np.flatnonzero(owner[: len(h)] == owner[n - 1 :])
            buckets.append(_bucket(h[inside] + np.uint64(n)))
            owners.append(owner[inside])
    return np.concatenate(buckets), np.concatenate(owners), words


def _pair_features(words: np.ndarray) -> np.ndarray:
    """Buckets of the pairs of neighbouring words, from the hashes of a text's words."""
    if len(words) < 2:
        return np.zeros(0, np.int64)
    pairs = _bucket(words[:-1] * _P ^ (words[1:] >> np.uint64(7)))
    pairs[words[:-1] == words[1:]] = _REPEATED
    return pairs


def features(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct feature buckets of a text and how often each occurs."""
    tokens = (text or "").split()
    parts = [np.array([_ALWAYS])]
    for at in range(0, len(tokens), _FRESH_TOKENS):
        buckets, _, words = _token_features(tokens[at : at + _FRESH_TOKENS])
        parts += [buckets, _pair_features(words)]
    return np.unique(np.concatenate(parts), return_counts=True)


@dataclass(frozen=True)
class Model:
    """``log_odds[bucket]``: a feature's part of the log-odds of class 1, before averaging."""

    log_odds: np.ndarray


def fit(rows: list[tuple[int, np.ndarray, np.ndarray]], seed: int = 13) -> Model:
    """Train on (label, buckets, counts) rows by stochastic gradient descent."""
    rng = np.random.default_rng(seed)
    vectors = rng.uniform(-1 / DIMENSIONS, 1 / DIMENSIONS, (BUCKETS, DIMENSIONS)).astype(np.float32)
    classes = np.zeros((2, DIMENSIONS), np.float32)
    prepared = [(y, at, (n / n.sum()).astype(np.float32)) for y, at, n in rows]
    steps, done = max(1, EPOCHS * len(prepared)), 0
    for _ in range(EPOCHS):
        for i in rng.permutation(len(prepared)):
            y, at, share = prepared[i]
            rate = np.float32(RATE * (1 - done / steps))
            done += 1
            hidden = share @ vectors[at]
            z = classes @ hidden
            p = np.exp(z - z.max())
            p /= p.sum()
            error = -p
            error[y] += 1
            back = classes.T @ error
            classes += rate * np.outer(error, hidden)
            # The published method moves every feature of a text by the whole gradient, not by its share of the average.
            vectors[at] += (rate * np.minimum(share * len(share), 10.0))[:, None] * back
    return Model((vectors @ (classes[1] - classes[0])).astype(np.float64))


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAINING_ROWS, most_features: int = TRAINING_FEATURES) -> Model:
    """Learn ``labels(doc_id, label)`` on ``docs(doc_id, text)`` from a hash-drawn sample of about ``rows`` labelled documents.

    Labels are counted and thinned before they meet the documents, so the sample (bounded
    by ``rows``, not by the input) is what is broadcast; each sampled document is read whole
    and turned into feature counts where it is. Only as many documents, in the order of a
    hash, reach the driver as have ``most_features`` distinct features in all and are
    ``2 * rows`` at most, so very long texts and repeated ids cannot fill it. Null labels
    are left out; a doc_id labelled twice counts once, with its larger label. Without any label every score is one half.
    """
    known = labels.filter("label is not null").groupBy("doc_id").agg(F.max("label").alias("label"))
    total, parts = known.count(), 1 << 20
    if not total:
        return Model(np.zeros(BUCKETS))
    keep = min(parts, -(-parts * rows // total))
    sample = known.filter(F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(parts)) < keep)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [features(t.as_py()) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([f[0].astype(np.int32) for f in found], pa.list_(pa.int32())), pa.array([f[1].astype(np.int32) for f in found], pa.list_(pa.int32()))],
                names=["label", "at", "n"],
            )

    joined = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").select("label", "text")
    counted = materialize(joined.mapInArrow(count, "label int, at array<int>, n array<int>").withColumn("mark", F.xxhash64("at", "n", "label")), "features")
    marks = counted.groupBy("mark").agg(F.sum(F.size("at")).alias("size"), F.count(F.lit(1)).alias("rows"))
    held, last = np.zeros(2), None
    for r in marks.orderBy("mark").limit(2 * rows).collect():
        held += (r["size"], r["rows"])
        if last is not None and (held[0] > most_features or held[1] > 2 * rows):
            break
        last = r["mark"]
    table = counted.filter(F.col("mark") <= F.lit(last)).select("label", "at", "n").limit(2 * rows).toArrow()
    unpack = lambda c: [x.values.to_numpy(zero_copy_only=False) for x in table[c]]
    rows_in = list(zip(table["label"].to_pylist(), unpack("at"), unpack("n")))
    # The order in which rows arrive differs between runs; training must not.
    rows_in.sort(key=lambda r: (zlib.crc32(r[1].tobytes()), len(r[1]), r[0]))
    return fit(rows_in)


class _Tokens(dict):
    """Numbers tokens as they come and keeps their log-odds, number of features and word hash."""

    def __init__(self, model: Model):
        super().__init__()
        self.model, self.fresh = model, []
        self.odds, self.size, self.words = np.zeros(0), np.zeros(0), np.zeros(0, np.uint64)

    def __missing__(self, token: str) -> int:
        self[token] = at = len(self)
        self.fresh.append(token)
        return at

    def update(self) -> None:
        odds, size, words = [self.odds], [self.size], [self.words]
        for at in range(0, len(self.fresh), _FRESH_TOKENS):
            part = self.fresh[at : at + _FRESH_TOKENS]
            buckets, owner, w = _token_features(part)
            odds.append(np.bincount(owner, self.model.log_odds[buckets], len(part)))
            size.append(np.bincount(owner, minlength=len(part)).astype(float))
            words.append(w)
        self.odds, self.size, self.words = map(np.concatenate, (odds, size, words))
        self.fresh.clear()


def score(df: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """All columns of ``df`` but ``text``, and ``score``: the probability of class 1 for the whole text. Map only.

    Null and empty texts have the score of a text without words; long texts are scored
    whole, about a megabyte at a time; repeated rows are treated alike; an empty table gives
    an empty result. A column called score is replaced.
    """
    df = df.drop("score")
    kept = [c for c in df.columns if c != text]
    shipped = df.sparkSession.sparkContext.broadcast(model.log_odds)  # one number a bucket

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        log_odds = shipped.value
        known = _Tokens(Model(log_odds))
        for b in batches:
            texts, out = b.column(b.schema.get_field_index(text)), np.zeros(b.num_rows)
            at = 0
            while at < len(texts):  # about a megabyte of text at a time
                if len(known) > _CACHED_TOKENS:
                    known = _Tokens(Model(log_odds))
                number, ids, begin, size = known.__getitem__, [], at, 0
                while at < len(texts) and size < 1 << 20:
                    tokens = (texts[at].as_py() or "").split()
                    ids.append(np.fromiter(map(number, tokens), np.int64, len(tokens)))
                    size += 8 * len(tokens)
                    at += 1
                known.update()
                for i, own in enumerate(ids, begin):
                    pairs = _pair_features(known.words[own])
                    sums = log_odds[_ALWAYS] + known.odds[own].sum() + log_odds[pairs].sum()
                    out[i] = sums / (1 + known.size[own].sum() + len(pairs))
            yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in kept], pa.array(1 / (1 + np.exp(-out)))], names=[*kept, "score"])

    fields = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in df.schema if f.name != text)
    return df.mapInArrow(run, f"{fields}score double")


def quality_report(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """Digest: a score for every document of a model learnt from labels of those not held out."""
    held_out = crc32_remainder(F.col("doc_id"), 5) == 0
    seen = labels.filter(~held_out).select("doc_id", F.col("quality").cast("int").alias("label"))
    model = train(docs, seen)
    scored = score(docs.select("doc_id", held_out.alias("held_out"), "text"), model)
    return scored.withColumn("predicted", F.when(F.col("score") >= threshold, 1).otherwise(0))
