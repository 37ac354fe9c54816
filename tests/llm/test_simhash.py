import random

import numpy as np
import pytest

from sketchnn.llm import simhash
from sketchnn.llm.components import component_roots


def test_masks_cover_radius_four():
    rng = random.Random(1)
    for level in (0, 1, 2):
        masks = [m % (1 << 64) for m in simhash.covering_masks(4, level)]
        assert len(masks) == 31
        for _ in range(2000):
            diff = sum(1 << b for b in rng.sample(range(64), rng.randint(1, 4)))
            assert any(m & diff == 0 for m in masks)


def brute_fingerprint(text):
    import re

    import xxhash

    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    hashes = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


@pytest.mark.parametrize("text", [None, "", "  \n ", "One", "a b c", "A b C d", "É à a b C d e f g a b c d a b c d", "x " * 500])
def test_fingerprint(text):
    assert simhash.fingerprint(text) == brute_fingerprint(text)


def brute_components(nodes, near):
    roots = {n: n for n in nodes}

    def find(x):
        while roots[x] != x:
            x = roots[x]
        return x

    for a in nodes:
        for b in nodes:
            if near(a, b):
                x, y = find(a), find(b)
                roots[max(x, y)] = min(x, y)
    return {n: find(n) for n in nodes}


def test_components(spark):
    rng = random.Random(3)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(180)] + [(i, i + 1) for i in range(400, 460)]
    got = {r.node: r.root for r in component_roots(spark.createDataFrame(edges, "a long, b long")).collect()}
    near = {(a, b) for a, b in edges} | {(b, a) for a, b in edges}
    assert got == brute_components(sorted(got), lambda a, b: (a, b) in near)
    assert set(got) == {x for e in edges for x in e}


@pytest.mark.parametrize("bucket_rows", [4096, 3])
def test_links_against_all_pairs(spark, monkeypatch, bucket_rows):
    """Also with buckets so small that most are dealt out again."""
    monkeypatch.setattr(simhash, "BUCKET_ROWS", bucket_rows)
    rng = random.Random(5)
    marks = {rng.getrandbits(64) for _ in range(40)} | {0, 1, 3}
    for m in list(marks)[:15]:
        for _ in range(8):
            m ^= sum(1 << b for b in rng.sample(range(64), rng.randint(1, 5)))
            marks.add(m)
    signed = [int(np.uint64(m).view(np.int64)) for m in marks]
    links = simhash.covering_links(spark.createDataFrame([(s,) for s in signed], "fp long")).collect()
    got = {r.node: r.root for r in component_roots(spark.createDataFrame(links or [], "a long, b long")).collect()}
    near = lambda a, b: ((a ^ b) % (1 << 64)).bit_count() <= 4
    want = brute_components(sorted(signed), near)
    assert {s: got.get(s, s) for s in signed} == want


def test_report_edge_cases(spark):
    rows = [(1, None), (2, ""), (3, "a b c d e"), (4, "A B c d e"), (5, "zz yy xx ww vv uu"), (5, "zz yy xx ww vv uu"), (None, "q w e r t y")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as fingerprint", "2 as bucket")
    got = sorted((r.doc_id or -1, r.fingerprint, r.component_id) for r in simhash.near_duplicate_report(docs).collect())
    assert [(g[0], g[2]) for g in got] == [(-1, None), (1, 1), (2, 1), (3, 3), (4, 3), (5, 5), (5, 5)]
    assert got[1][1] == "0" * 16
    kept = simhash.keep_one(docs).collect()
    assert sorted(r.doc_id or -1 for r in kept) == [-1, 1, 3, 5]
    assert simhash.near_duplicate_report(docs.limit(0)).count() == 0
