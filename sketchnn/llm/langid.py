"""Language identification by multilingual mixture inference.

Character n-gram counts by language, smoothed, give each word a likelihood under each
language. A document is a mixture: expectation-maximisation estimates how much of it each
language of a set accounts for, and the set grows from the best single language, by the
language that raises the likelihood most, only while it rises by more than a penalty. The
language with the largest share is the prediction, and that share its score.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchnn.llm.columns import crc32_remainder

UNDETERMINED = "und"
#: n-grams are hashed into so many counters for each language.
BUCKETS = 1 << 16
#: Training reads about so many labelled documents of each language at most, drawn by hash.
DOCS_PER_LANGUAGE = 4000
#: The model is held by every task; more languages than this are refused.
MAX_LANGUAGES = 400
ADD = 0.05
#: n-grams of a word overlap, so its log-likelihood is divided by their number over this.
GRAMS_COUNTED = 3.0
ROUNDS = 12
#: Each language after the first must raise the log-likelihood by this times log(words).
PENALTY = 3.0
_CACHED_WORDS = 300_000
_FRESH_WORDS = 50_000


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


_LETTER = np.frombuffer(bytes(chr(c).isalpha() for c in range(0xD800)), bool)


def _letters(points: np.ndarray) -> np.ndarray:
    """Which code points are letters."""
    out = np.zeros(len(points), bool)
    low = points < len(_LETTER)
    out[low] = _LETTER[points[low]]
    if not low.all():
        out[~low] = [chr(c).isalpha() for c in points[~low]]
    return out


def _grams(tokens: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of the n-grams (n to 3) of the tokens' letter runs, each run with a mark on both sides, and each n-gram's token."""
    sizes = np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1
    joined = " " + " ".join(tokens) + " "
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    owner = np.concatenate(([0], np.repeat(np.arange(len(tokens)), sizes)))
    letter = _letters(points)
    c = np.where(letter, points, 0).astype(np.uint64)
    mix = lambda x: ((x * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.int64)  # noqa: E731  the top 16 bits
    one = np.flatnonzero(letter)
    two = np.flatnonzero(letter[:-1] | letter[1:])
    three = one[(one > 0) & (one < len(c) - 1)] - 1  # the middle is a letter
    buckets = np.concatenate([
        mix(c[one] + np.uint64(1 << 44)),
        mix(((c[two] << np.uint64(21)) | c[two + 1]) + np.uint64(1 << 45)),
        mix((c[three] << np.uint64(42)) ^ (c[three + 1] << np.uint64(21)) ^ c[three + 2]),
    ])
    return buckets, np.concatenate([owner[one], owner[np.where(letter[two], two, two + 1)], owner[three + 1]])


class _Known(dict):
    """Numbers tokens as they come; ``fresh`` lists those not yet worked on."""

    def __init__(self):
        super().__init__()
        self.fresh: list[str] = []

    def __missing__(self, token: str) -> int:
        self[token] = at = len(self)
        self.fresh.append(token)
        return at


@dataclass(frozen=True)
class Model:
    """``log_p[bucket, language]``: smoothed log-probabilities of n-grams."""

    languages: list[str]
    log_p: np.ndarray


def train(docs: DataFrame, docs_per_language: int = DOCS_PER_LANGUAGE) -> Model:
    """Learn from ``docs(doc_id, text, lang)``; rows with null lang are left out, and null texts add nothing.

    One pass over (doc_id, lang) counts the languages; a hash then draws up to about
    ``docs_per_language`` documents of each, whole, and their n-grams are counted where
    they are. Only the counters, a fixed number for each language, reach the driver.
    """
    labelled = docs.select("doc_id", "lang", "text").filter("lang is not null")
    totals = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).limit(MAX_LANGUAGES + 1).collect()}
    if len(totals) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    names = sorted(totals)
    if not names:
        return Model([], np.zeros((BUCKETS, 0)))
    parts = 1 << 20
    share = F.element_at(F.create_map(*[F.lit(x) for n in names for x in (n, min(parts, -(-parts * docs_per_language // totals[n])))]), F.col("lang"))
    drawn = labelled.filter(F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(parts)) < share).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            for lang in set(langs := b.column(0).to_pylist()):
                seen: Counter[str] = Counter()

                def add() -> None:
                    if seen:
                        buckets, owner = _grams(list(seen))
                        into = sums.setdefault(lang, np.zeros(BUCKETS))
                        into += np.bincount(buckets, np.fromiter(seen.values(), np.float64, len(seen))[owner], BUCKETS)
                        seen.clear()

                for one, text in zip(langs, b.column(1)):
                    if one == lang:
                        seen.update((text.as_py() or "").lower().split())
                        if len(seen) > _FRESH_WORDS:
                            add()
                add()
        for lang, into in sums.items():
            at = np.flatnonzero(into)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at.astype(np.int32)), pa.array(into[at].astype(np.int64))], names=["lang", "bucket", "n"])

    counted = drawn.mapInArrow(count, "lang string, bucket int, n bigint").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    table = counted.toArrow()
    counts = np.zeros((BUCKETS, len(names)))
    where = {n: i for i, n in enumerate(names)}
    column = np.fromiter((where[x] for x in table["lang"].to_pylist()), np.int64, table.num_rows)
    counts[table["bucket"].to_numpy(), column] = table["n"].to_numpy()
    smooth = counts + ADD
    return Model(names, np.log(smooth / smooth.sum(axis=0)))


class _Words:
    """Log-likelihoods by language of lower-cased tokens, worked out once for each token while the table lasts."""

    def __init__(self, model: Model):
        self.model, self.known = model, _Known()
        self.rows = np.zeros((0, len(model.languages)))
        self.lettered, self.chance = np.zeros(0, bool), np.zeros(0)

    def update(self) -> None:
        """Fill in the rows of tokens that came since."""
        parts = [self.rows]
        fresh = self.known.fresh
        for at in range(0, len(fresh), _FRESH_WORDS):
            part = fresh[at : at + _FRESH_WORDS]
            buckets, owner = _grams(part)
            grams = np.bincount(owner, minlength=len(part)).astype(float)
            sums = np.stack([np.bincount(owner, self.model.log_p[buckets, k], len(part)) for k in range(len(self.model.languages))], axis=1)
            parts.append(sums * np.minimum(1.0, GRAMS_COUNTED / np.maximum(grams, 1))[:, None])
            # The same were every n-gram as likely as any other: what no language is needed for.
            self.chance = np.concatenate([self.chance, np.minimum(grams, GRAMS_COUNTED) * -np.log(BUCKETS)])
            self.lettered = np.concatenate([self.lettered, grams > 0])
        self.rows = np.concatenate(parts)
        fresh.clear()


def _mixtures(logs: np.ndarray, counts: np.ndarray, starts: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Share of each language in each document, and the log-likelihood reached.

    logs: word rows of all documents, one after the other, by language; counts: how often
    each occurs; starts: each document's first row; words: its sum of counts.
    """
    docs, languages = len(starts), logs.shape[1]
    single = np.add.reduceat(logs * counts[:, None], starts, axis=0)
    best = single.argmax(axis=1)
    held = np.zeros((docs, languages), bool)
    held[np.arange(docs), best] = True
    shares = held.astype(float)
    reached = single[np.arange(docs), best]
    sizes = np.diff(np.append(starts, len(logs)))
    todo = np.arange(docs)
    while len(todo) and languages > 1:
        rows = np.concatenate([np.arange(starts[d], starts[d] + sizes[d]) for d in todo])
        first = np.concatenate(([0], np.cumsum(sizes[todo])[:-1]))
        owner = np.repeat(np.arange(len(todo)), sizes[todo])
        # What each language could raise the likelihood to, were every word free to choose it.
        now = np.where(held[todo][owner], logs[rows], -np.inf).max(axis=1)
        bound = np.add.reduceat(np.maximum(logs[rows], now[:, None]) * counts[rows][:, None], first, axis=0)
        bound[held[todo]] = -np.inf
        wanted = reached[todo] + PENALTY * np.log(words[todo] + 1.0)
        gained, chosen = wanted.copy(), np.full(len(todo), -1)
        best_shares = np.zeros((len(todo), languages))
        for new in range(languages):
            own = np.flatnonzero(bound[:, new] > gained)  # for others no shares could reach what they have
            if not len(own):
                continue
            trial = held[todo[own]].copy()
            trial[:, new] = True
            reach, theta = _expectation(logs, counts, starts, sizes, words, todo[own], trial)
            better = reach > gained[own]
            won = own[better]
            gained[won], chosen[won], best_shares[won] = reach[better], new, theta[better]
        grown = np.flatnonzero(chosen >= 0)
        won = todo[grown]
        held[won, chosen[grown]] = True
        shares[won], reached[won] = best_shares[grown], gained[grown]
        todo = won[held[won].sum(axis=1) < languages]
    return shares, reached


def _expectation(logs: np.ndarray, counts: np.ndarray, starts: np.ndarray, sizes: np.ndarray, words: np.ndarray, docs: np.ndarray, trial: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(log-likelihood, shares) of ``docs`` under mixtures of their ``trial`` languages."""
    rows = np.concatenate([np.arange(starts[d], starts[d] + sizes[d]) for d in docs])
    first = np.concatenate(([0], np.cumsum(sizes[docs])[:-1]))
    owner = np.repeat(np.arange(len(docs)), sizes[docs])
    lg, ct = logs[rows], counts[rows]
    top = np.where(trial[owner], lg, -np.inf).max(axis=1)
    p = np.where(trial[owner], np.exp(np.minimum(lg - top[:, None], 0)), 0)
    theta = trial / trial.sum(axis=1, keepdims=True)
    for _ in range(ROUNDS):
        joint = p * theta[owner]
        joint *= (ct / np.maximum(joint.sum(axis=1), 1e-300))[:, None]
        theta = np.add.reduceat(joint, first, axis=0) / words[docs][:, None]
    mixed = np.maximum((p * theta[owner]).sum(axis=1), 1e-300)
    return np.add.reduceat((np.log(mixed) + top) * ct, first), theta


def predict(df: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """All columns of ``df`` with ``lang_pred``, ``score``, ``mixture`` (shares by language) and ``fit``. Map only.

    ``fit`` is how much likelier a word of the text is under its mixture than were all
    n-grams alike, as a mean logarithm: above 0 for writing in a known language, below for
    letters in no order or in a script never learnt. A text that is null or has no letter
    is ``und`` with score 0 and no fit; so is all if the model knows no language. Whole
    texts are read, whatever their length; repeated rows are treated alike; an empty table
    gives an empty result. Columns of the new names are replaced.
    """
    df = df.drop("lang_pred", "score", "mixture", "fit")
    # BUCKETS numbers for each of at most MAX_LANGUAGES, as plain arrays: workers need not know this package.
    shipped = df.sparkSession.sparkContext.broadcast((model.languages, model.log_p))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Model(*shipped.value)
        names, known = model.languages, _Words(model)

        def shares(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
            nonlocal known
            if len(known.known) > _CACHED_WORDS:
                known = _Words(model)
            seen = [Counter(t.lower().split()) for t in texts]
            number = known.known.__getitem__
            at = [np.fromiter(map(number, s), np.int64, len(s)) for s in seen]
            known.update()
            ok = [known.lettered[a] for a in at]
            starts = np.concatenate(([0], np.cumsum([int(o.sum()) for o in ok])[:-1])).astype(np.int64)
            n = np.concatenate([np.fromiter(s.values(), np.float64, len(s))[o] for s, o in zip(seen, ok)])
            rows, words = np.concatenate([a[o] for a, o in zip(at, ok)]), np.add.reduceat(n, starts)
            found, reached = _mixtures(known.rows[rows], n, starts, words)
            return found, (reached - np.add.reduceat(known.chance[rows] * n, starts)) / words

        for b in batches:
            texts = b.column(b.schema.get_field_index(text)).to_pylist()
            lettered = [i for i, t in enumerate(texts) if t and names and has_letter(t.lower())]
            predicted, score, mixtures, fits = [UNDETERMINED] * len(texts), np.zeros(len(texts)), [[] for _ in texts], [None] * len(texts)
            at = 0
            while at < len(lettered):  # about a megabyte of text at a time
                end, size = at, 0
                while end < len(lettered) and (end == at or size < 1 << 20):
                    size += len(texts[lettered[end]])
                    end += 1
                part = lettered[at:end]
                for i, s, gain in zip(part, *shares([texts[i] for i in part])):
                    k, fits[i] = int(s.argmax()), float(gain)
                    predicted[i], score[i] = names[k], min(1.0, s[k])
                    mixtures[i] = [(names[j], float(s[j])) for j in np.flatnonzero(s > 0)]
                at = end
            yield pa.RecordBatch.from_arrays(
                [*b.columns, pa.array(predicted, pa.string()), pa.array(score), pa.array(mixtures, pa.map_(pa.string(), pa.float64())), pa.array(fits, pa.float64())],
                names=[*b.schema.names, "lang_pred", "score", "mixture", "fit"],
            )

    fields = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in df.schema)
    return df.mapInArrow(run, f"{fields}lang_pred string, score double, mixture map<string,double>, fit double")


def language_report(docs: DataFrame) -> DataFrame:
    """Digest: predictions for all documents of a model learnt from those not held out."""
    held_out = crc32_remainder(F.col("doc_id"), 4) == 2
    model = train(docs.select("doc_id", "lang", "text").filter(~held_out))
    narrow = docs.select("doc_id", held_out.alias("held_out"), "text")
    return predict(narrow, model).select("doc_id", "held_out", "lang_pred", "score", "mixture", "fit")
