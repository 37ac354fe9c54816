import random

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from sketchnn.llm import similar
from tests.llm.test_simhash import brute_components


def shingles(text):
    words = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "").split()
    return frozenset(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))) if words else frozenset()


def near(a, b):
    if 5 * min(len(a), len(b)) < 4 * max(len(a), len(b)):
        return False
    both = len(a & b)
    return a == b or 5 * both >= 4 * (len(a) + len(b) - both)


def brute_kept(rows):
    """Least ids of the groups among (id, text)."""
    sets = {}
    for i, t in sorted(rows):
        sets.setdefault(shingles(t), i)
    by_id = {i: s for s, i in sets.items()}
    return set(brute_components(sorted(by_id), lambda a, b: a < b and near(by_id[a], by_id[b])).values())


def test_stage_against_all_pairs(spark):
    """All groups of sf0.001, among them documents 1 and 177, whose fingerprints differ in 9 bits."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    stage = dict(corpus_pipeline.STAGES)["near_dedup"]
    got = sorted(r.doc_id for r in stage(spark, docs, "/root/testdata/sf0.001").select("doc_id").collect())
    assert got == sorted(brute_kept([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]))
    assert 1 in got and 177 not in got


def test_groups_and_edge_cases(spark):
    """A large group joined by chains, pairs on either side of 0.8, repeated, empty and short texts."""
    rng = random.Random(4)
    word = lambda: "w" + str(rng.randrange(10**9))
    rows, text = [], [word() for _ in range(100)]
    for i in range(120):
        rows.append((i, " ".join(text)))
        text[rng.randrange(100)] = word()
    for i in range(200, 260, 2):
        base = [word() for _ in range(94)]
        other = base[: 94 - rng.randint(8, 13)]
        rows += [(i, " ".join(base)), (i + 1, " ".join([*other, *(word() for _ in range(rng.randint(0, 3)))]))]
    # 10 shingles and 8 of them: on the line.
    rows += [(300, "a b c d e f g h i j k l m n"), (301, "A b c d e f g h i j k l")]
    rows += [(302, None), (303, " "), (304, "one"), (305, "One"), (306, "two"), (304, "one")]
    got = sorted(r.doc_id for r in similar.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == sorted(brute_kept(rows))
    assert 300 in got and 301 not in got


def test_overfull_buckets_are_dealt_out(spark, monkeypatch):
    """Texts that share half a passage, and near copies among them, with buckets of more than two dealt out by their other bands."""
    monkeypatch.setattr(similar, "BUCKET_NODES", 2)
    rng = random.Random(8)
    word = lambda: "w" + str(rng.randrange(10**9))
    shared, rows = [word() for _ in range(60)], []
    for i in range(0, 160, 2):
        text = shared + [word() for _ in range(rng.randint(20, 60))]
        rows.append((i, " ".join(text)))
        if i % 8 == 0:
            rows.append((i + 1, " ".join([*text[: len(text) - 3], word()])))
    got = sorted(r.doc_id for r in similar.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == sorted(brute_kept(rows))
    assert len(got) < len(rows)


def test_traits_of_similar_sets():
    """Sets of similarity 0.8 stay within MOST_APART, unlike ones don't."""
    rng = np.random.default_rng(2)
    bits = lambda s: [(x >> i) & 1 for x in similar.traits(s) for i in range(64)]
    pairs = lambda s: list(zip(bits(s)[: similar.TRAITS], bits(s)[similar.TRAITS :]))
    spread = lambda a, b: sum(x != y for x, y in zip(pairs(a), pairs(b)))
    for _ in range(20):
        pool = rng.integers(0, 1 << 63, 2000).astype(np.uint64)
        assert spread(pool[:900], pool[100:1000]) <= similar.MOST_APART
        assert spread(pool[:900], pool[700:1600]) > similar.MOST_APART


def test_heads_lose_no_pair(spark):
    """Heads of sets as similar as asked for always meet, whatever their sizes; those of a family whose members differ in shingles of their own do not."""
    rng = np.random.default_rng(3)
    base = rng.integers(-(1 << 63), 1 << 63, 120, np.int64)
    sets = [np.unique(np.concatenate([rng.permutation(base)[: int(rng.integers(90, 121))], rng.integers(0, 99, int(rng.integers(0, 12)), np.int64)])) for _ in range(60)]
    sets += [np.array([i], np.int64) for i in (1, 1, 2)]
    family = [np.unique(np.concatenate([base[:100], rng.integers(1 << 40, 1 << 60, 15, np.int64)])) for _ in range(40)]
    for group, own in ((sets, False), (family, True)):
        rows = spark.createDataFrame([(i, len(s), s.tolist()) for i, s in enumerate(group)], "node long, size int, shingles array<bigint>")
        held = rows.select("node", "size").join(similar._heads(rows), "node")
        other = held.toDF("o_node", "o_size", "o_rare")
        met = {(r.node, r.o_node) for r in held.join(other, F.expr("node < o_node")).filter(similar._heads_meet("rare", "o_rare", "size", "o_size")).select("node", "o_node").collect()}
        alike = set()
        for i, a in enumerate(group):
            for j in range(i + 1, len(group)):
                both = len(np.intersect1d(a, group[j]))
                if 5 * both >= 4 * (len(a) + len(group[j]) - both):
                    alike.add((i, j))
        assert alike <= met and (not met if own else len(alike) > 50)


def test_large_bucket_gives_similar_pairs_only(spark):
    """A bucket of 1,100 sets, most of them just below the bound: the rows are the similar pairs of other roots, and no others."""
    rng = np.random.default_rng(4)
    base = rng.integers(-(1 << 63), 1 << 63, 40, np.int64)
    group = [np.unique(np.concatenate([rng.permutation(base)[: int(rng.integers(30, 36))], rng.integers(0, 1 << 40, 2, np.int64)])) for _ in range(1100)]
    rows = spark.createDataFrame([(7, i, i // 2, s.tolist()) for i, s in enumerate(group)], "bucket long, node long, root long, shingles array<bigint>")
    got = sorted((r.node, r.o_node) for r in similar._similar_within(rows).collect())
    want, plain = [], [set(s.tolist()) for s in group]
    for i, a in enumerate(plain):
        for j in range(i + 1, len(plain)):
            both = len(a & plain[j])
            if i // 2 != j // 2 and 5 * both >= 4 * (len(a) + len(plain[j]) - both):
                want.append((i, j))
    assert got == want and 0 < len(got) < 1100 * 1099 // 4
