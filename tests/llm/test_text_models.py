import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchnn.llm import langid, quality, token_lengths

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def test_languages_of_held_out_documents(spark, docs):
    got = langid.language_report(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert len(got) == docs.count()
    held = [r for r in got if r.held_out]
    assert all((zlib.crc32(str(r.doc_id).encode()) % 4 == 2) == r.held_out for r in got)
    assert np.mean([r.lang == r.lang_pred for r in held]) > 0.97
    assert all(0 <= r.score <= 1 for r in got)


def test_language_edges(spark, docs):
    model = langid.train(docs)
    texts = [None, "", "   ", "123 !? ***", "the", "の " * 3, "der und die " * 4000, "²³"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").selectExpr("*", "1 as lang", "2 as known")
    got = {r.doc_id: (r.lang_pred, r.score) for r in langid.predict(df, model).collect()}
    assert all(got[i] == ("und", 0.0) for i in (0, 1, 2, 3, 7))
    assert got[4][0] in model.languages and got[5][0] in model.languages and got[6][0] == "de"
    assert langid.predict(df.limit(0), model).count() == 0
    nothing = langid.train(docs.withColumn("lang", F.lit(None).cast("string")))
    assert {r.lang_pred for r in langid.predict(df, nothing).collect()} == {"und"}
    assert {r.score for r in langid.predict(df.withColumn("score", F.lit(7)), model).collect()} <= {got[i][1] for i in got}


def test_mixture_finds_both_languages(spark, docs):
    model = langid.train(docs)
    by = {r.lang: r.text for r in docs.filter("n_chars between 2000 and 4000").dropDuplicates(["lang"]).collect()}
    both = spark.createDataFrame([(0, by["de"] + " " + by["es"]), (1, by["de"])], "doc_id long, text string")
    got = {r.doc_id: r.mixture for r in langid.predict(both, model).collect()}
    assert set(got[0]) == {"de", "es"} and abs(sum(got[0].values()) - 1) < 1e-6
    assert set(got[1]) == {"de"}


def test_mixture_likelihood_against_a_plain_loop():
    """Each round tries every language outside the set; the batch form against one document at a time, written out."""
    rng = np.random.default_rng(0)
    ends = np.cumsum(rng.integers(5, 30, 40))
    logs, counts = rng.normal(size=(ends[-1], 4)) * 3, rng.integers(1, 5, ends[-1]).astype(float)
    starts = np.concatenate(([0], ends[:-1]))
    words = np.add.reduceat(counts, starts)
    got, reached_at = langid._mixtures(logs, counts, starts, words)
    sizes = set()
    for d, (a, b) in enumerate(zip(starts, ends)):
        lg, ct = logs[a:b], counts[a:b]
        held = [int((lg * ct[:, None]).sum(axis=0).argmax())]
        reached, share = (lg[:, held[0]] * ct).sum(), np.eye(4)[held[0]]
        while len(held) < 4:
            tried = []
            for new in (k for k in range(4) if k not in held):
                trial = held + [new]
                t, p = np.full(len(trial), 1 / len(trial)), np.exp(lg[:, trial])
                for _ in range(langid.ROUNDS):
                    r = p * t / (p * t).sum(axis=1, keepdims=True)
                    t = (r * ct[:, None]).sum(axis=0) / ct.sum()
                tried.append(((np.log((p * t).sum(axis=1)) * ct).sum(), trial, t))
            best = max(tried, key=lambda x: x[0])
            if best[0] - reached <= langid.PENALTY * np.log(ct.sum() + 1):
                break
            reached, held, share = best[0], best[1], np.bincount(best[1], best[2], 4)
        sizes.add(len(held))
        assert got[d] == pytest.approx(share, abs=1e-6) and reached_at[d] == pytest.approx(reached)
    assert len(sizes) > 1


def test_ngram_counts_and_fit_against_a_plain_loop(spark):
    """Training counts and a text's fit from n-grams cut one by one."""
    texts = [("aa", "ab ab c1d"), ("aa", "b\u00e9"), ("bb", "xyz 12 xy")]
    model = langid.train(spark.createDataFrame([(i, t, n) for i, (n, t) in enumerate(texts)], "doc_id long, text string, lang string"))

    def grams(token):
        out = []
        marked = " " + token + " "
        for i, c in enumerate(marked):
            if c.isalpha():
                out += [c, *((marked[i - 1 : i + 2],) if 0 < i < len(marked) - 1 else ())]
        out += [marked[i : i + 2] for i in range(len(marked) - 1) if any(map(str.isalpha, marked[i : i + 2]))]
        return ["".join(c if c.isalpha() else " " for c in g) for g in out]

    counts = {n: Counter(g for m, t in texts if m == n for token in t.split() for g in grams(token)) for n in ("aa", "bb")}
    total = {n: sum(c.values()) + langid.ADD * langid.BUCKETS for n, c in counts.items()}
    log_p = lambda g, n: math.log((counts[n][g] + langid.ADD) / total[n])
    for k, n in enumerate(model.languages):
        assert sorted(np.round(np.exp(model.log_p[:, k]) * total[n] - langid.ADD).astype(int))[-len(counts[n]) :] == sorted(counts[n].values())
    token = "abc"
    own = grams(token)
    scale = min(1, langid.GRAMS_COUNTED / len(own))
    best = max(scale * sum(log_p(g, n) for g in own) for n in counts)
    chance = min(len(own), langid.GRAMS_COUNTED) * -math.log(langid.BUCKETS)
    row = langid.predict(spark.createDataFrame([(0, token)], "doc_id long, text string"), model).first()
    assert row.lang_pred == "aa" and row.fit == pytest.approx(best - chance)


def test_training_equals_a_plain_gradient_descent():
    """One bucket at a time, in lists: what the vectorised steps must give."""
    rows = [(i % 2, np.array(sorted({0, 5 + i, 9, 100 + 3 * (i % 2)})), np.array([1, 2, 1, 3][: len({0, 5 + i, 9, 100 + 3 * (i % 2)})])) for i in range(7)]
    model = quality.fit(rows)
    rng = np.random.default_rng(13)
    d = quality.DIMENSIONS
    start = rng.uniform(-1 / d, 1 / d, (quality.BUCKETS, d)).astype(np.float32)
    vectors = {int(b): [float(x) for x in start[b]] for _, at, _ in rows for b in at}
    classes, steps, done = [[0.0] * d, [0.0] * d], quality.EPOCHS * len(rows), 0
    for _ in range(quality.EPOCHS):
        for i in rng.permutation(len(rows)):
            y, at, n = rows[i]
            share = [x / sum(n) for x in n]
            rate, done = quality.RATE * (1 - done / steps), done + 1
            hidden = [sum(s * vectors[int(b)][j] for b, s in zip(at, share)) for j in range(d)]
            z = [sum(c * h for c, h in zip(row, hidden)) for row in classes]
            p = [math.exp(x) / sum(map(math.exp, z)) for x in z]
            error = [(k == y) - p[k] for k in range(2)]
            back = [sum(error[k] * classes[k][j] for k in range(2)) for j in range(d)]
            classes = [[classes[k][j] + rate * error[k] * hidden[j] for j in range(d)] for k in range(2)]
            for b, s in zip(at, share):
                vectors[int(b)] = [v + rate * min(s * len(at), 10) * g for v, g in zip(vectors[int(b)], back)]
    for b, v in vectors.items():
        assert model.log_odds[b] == pytest.approx(sum((one - zero) * x for zero, one, x in zip(*classes, v)), abs=1e-4)


def test_training_sample_is_bounded(spark):
    """Repeated ids and long texts cannot pass the bounds, and the sample is the same however rows arrive."""
    docs = spark.createDataFrame([(i % 5, f"word{i} other{i * 7}") for i in range(400)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(5)], "doc_id long, label int")
    seen = []
    real = quality.fit
    try:
        quality.fit = lambda rows, seed=13: seen.append(rows) or real(rows, seed)
        quality.train(docs, labels, rows=10)
        quality.train(docs.repartition(7), labels, rows=10)
        quality.train(docs, labels, most_features=100)
    finally:
        quality.fit = real
    assert len(seen[0]) == 20 and all(np.array_equal(a[1], b[1]) for a, b in zip(seen[0], seen[1]))
    assert sum(len(r[1]) for r in seen[2]) <= 100


def test_quality_of_held_out_documents(spark, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    got = quality.quality_report(docs, labels).join(labels, "doc_id", "left").collect()
    assert all((zlib.crc32(str(r.doc_id).encode()) % 5 == 0) == r.held_out and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in got)
    held = [(r.score, r.quality) for r in got if r.held_out and r.quality is not None]
    good, bad = [s for s, q in held if q == 1], [s for s, q in held if q == 0]
    assert np.mean([g > b for g in good for b in bad]) > 0.95


def test_quality_edges_and_determinism(spark, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet").select("doc_id", F.col("quality").alias("label"))
    some = docs.filter("doc_id < 300")
    model = quality.train(some, labels)
    assert np.array_equal(model.log_odds, quality.train(some.repartition(7), labels.repartition(3)).log_odds)
    df = spark.createDataFrame([(0, None), (1, ""), (2, "a"), (3, "word " * 30000)], "doc_id long, text string").selectExpr("*", "1 as label", "2 as at")
    got = {r.doc_id: r.score for r in quality.score(df, model).collect()}
    assert got[0] == got[1] and len(got) == 4
    at, n = quality.features("word " * 30000)
    assert got[3] == pytest.approx(1 / (1 + np.exp(-(model.log_odds[at] * n).sum() / n.sum())), abs=1e-9)
    none = quality.train(some, labels.limit(0))
    assert {r.score for r in quality.score(df, none).collect()} == {0.5}


def test_token_lengths_against_brute_force(spark, docs):
    import tiktoken

    encode = tiktoken.Encoding("t", pat_str=token_lengths.PATTERN, mergeable_ranks=token_lengths.read_ranks(token_lengths.TOKENIZER), special_tokens={}).encode_ordinary
    some = docs.filter("doc_id < 150").select("text").union(spark.createDataFrame([(None,), ("",), ("a " * 20000,)], "text string"))
    lengths = sorted(len(encode(r.text or "")) for r in some.collect())
    got = token_lengths.length_report(some.withColumn("n_tokens", F.lit(1))).orderBy("n_tokens").collect()
    assert [r.n_tokens for r in got] == sorted(set(lengths))
    for r in got:
        n = r.n_tokens
        assert (r.documents, r.documents_at_least, r.tokens_at_least) == (lengths.count(n), sum(x >= n for x in lengths), sum(x for x in lengths if x >= n))
        assert r.truncated_total == sum(min(x, n) for x in lengths) and r.share_up_to == pytest.approx(sum(x <= n for x in lengths) / len(lengths))
    hist = token_lengths.length_histogram(some)
    for r in token_lengths.at_limits(hist, [0, 1, 100, 10**9]).collect():
        assert (r.truncated_total, r.documents_over) == (sum(min(x, r.context_limit) for x in lengths), sum(x > r.context_limit for x in lengths))
    for r in token_lengths.quantiles(hist, [0.1, 0.5, 1.0]).collect():
        assert r.n_tokens == lengths[max(0, int(np.ceil(r.share * len(lengths))) - 1)]
    assert token_lengths.length_report(some.limit(0)).count() == 0
    assert random.Random(0) is not None
