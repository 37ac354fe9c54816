import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from sketchnn.llm import decontam

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(text):
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))


def brute(docs, items, length=10):
    windows = {}
    for i, text in items:
        w = words(text)
        for k in range(len(w) - min(length, len(w)) + 1) if w else ():
            windows.setdefault(tuple(w[k : k + length]), set()).add(str(i))
    out = []
    for i, text in docs:
        w, hit, found = words(text), set(), set()
        for window, ids in windows.items():
            for k in range(len(w) - len(window) + 1):
                if tuple(w[k : k + len(window)]) == window:
                    hit |= set(range(k, k + len(window)))
                    found |= ids
        out.append((i, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


@pytest.fixture(scope="module")
def tables(spark):
    rng = random.Random(4)
    vocabulary = ["a", "b", "c", "dd", "É", "x9", "7"]
    some = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    items = [(i, some(rng.choice([0, 1, 3, 9, 10, 14, 25]))) for i in range(25)] + [(100, None), (101, "A-b;C"), (2, "dd dd dd dd dd dd dd dd dd dd dd")]
    docs = [(i, some(rng.randint(0, 60)) + ("! " + items[rng.randrange(25)][1].upper() if rng.random() < 0.5 else "")) for i in range(120)]
    docs += [(500, None), (501, ""), (502, "..."), (503, "dd " * 5000), (503, "dd " * 5000), (None, "a,B,c")]
    return docs, items, spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")


@pytest.mark.parametrize("index_words,query_words", [(1 << 20, 500_000), (50, 500_000), (1 << 20, 40), (70, 30)])
def test_report(spark, monkeypatch, tables, index_words, query_words):
    """Also with tiny index rows and several blocks of items."""
    monkeypatch.setattr(decontam, "INDEX_WORDS", index_words)
    monkeypatch.setattr(decontam, "QUERY_WORDS", query_words)
    docs, items, d, b = tables
    got = decontam.contamination_report(d.repartition(3).withColumn("block", F.lit(1)), b).collect()
    assert sorted(map(tuple, got), key=str) == brute(docs, items)


def test_empty_tables_and_filter(spark, tables):
    docs, items, d, b = tables
    assert decontam.contamination_report(d.limit(0), b).count() == 0
    clean = decontam.contamination_report(d, b.limit(0)).collect()
    assert len(clean) == len(docs) and not any(r.contaminated for r in clean)
    want = sorted((r[0] for r in brute(docs, items) if not r[5]), key=str)
    assert sorted((r.doc_id for r in decontam.without_contaminated(d, b).collect()), key=str) == want


def test_proximity(spark):
    items = spark.createDataFrame([(1, "red green blue")], "item_id long, text string")
    docs = spark.createDataFrame([(1, "blue x green y red"), (2, "blue x x x green y red"), (3, "red green"), (4, "red green blue")], "doc_id long, text string")
    index = decontam.build_index(docs)
    got = {r.doc_id: (r["items"], r.near_items) for r in decontam.find_phrases(index, items, within=5).collect()}
    assert got == {1: ([], ["1"]), 2: ([], []), 3: ([], []), 4: (["1"], ["1"])}


def test_spans(spark):
    items = spark.createDataFrame([("q", "one two three")], "item_id string, text string")
    docs = spark.createDataFrame([(1, "zero one two three one two three four")], "doc_id long, text string")
    r = decontam.find_phrases(decontam.build_index(docs), items).first()
    assert [(s.start, s.end) for s in r.spans] == [(1, 7)]
