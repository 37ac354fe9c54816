import math
import random
import re
import zlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from sketchnn.llm import mixing, sharding


def jump(key, n):
    b, j, key = -1, 0, key % (1 << 64)
    while j < n:
        b = j
        key = (key * 2862933555777941757 + 1) % (1 << 64)
        j = int((b + 1) * ((1 << 31) / ((key >> 33) + 1)))
    return b


@pytest.mark.parametrize("n", [1, 2, 8, 100, 5000])
def test_jump_hash(spark, n):
    keys = [0, 1, -1, 2**63 - 1, -(2**63), *(random.Random(n).getrandbits(64) - 2**63 for _ in range(1))]
    keys += [rng.getrandbits(64) - 2**63 for rng in [random.Random(n + 1)] for _ in range(300)]
    df = spark.createDataFrame([(k,) for k in keys], "k long")
    for r in sharding.assign_shards(df, "k", n, "s", "g").collect():
        assert (r.s, r.g) == (jump(r.k, n), jump(r.k, n + 1))
        assert r.g in (r.s, n)


def test_shard_report(spark):
    rows = [(i, "x" * (i % 7)) for i in range(500)] + [(3, "again"), (3, "again"), (None, None), (None, "é")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as shard", "2 as _sort", "3 as slot")
    got = sharding.shard_report(df).collect()
    assert len(got) == len(rows)
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
        if r.doc_id is not None:
            assert r.shard == jump(r.doc_id, 8) and r.grown_shard == jump(r.doc_id, 9)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    want = Counter((i, len((t or "").encode()) + 1, None if t is None else zlib.crc32(t.encode())) for i, t in rows)
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in got) == want
    assert sharding.shard_report(df.limit(0)).count() == 0
    strings = spark.createDataFrame([("a",), ("b",), (None,)], "k string")
    assert sharding.assign_shards(strings, "k", 4).filter("shard is null").count() == 0
    assert sharding.assign_shards(df, "doc_id", 8).filter("doc_id = 0").first().shard == jump(0, 8)
    with pytest.raises(ValueError):
        sharding.assign_shards(df, "shard", 8)


def fill(sizes, weights, most):
    """Rounds of redistribution, as the method is usually told."""
    total, target = sum(sizes), [0.0] * len(sizes)
    clamped = set()
    while True:
        left = total - sum(most * sizes[i] for i in clamped)
        w = sum(weights[i] for i in range(len(sizes)) if i not in clamped)
        over = [i for i in range(len(sizes)) if i not in clamped and left * weights[i] / w > most * sizes[i] + 1e-9]
        if not over:
            for i in range(len(sizes)):
                target[i] = most * sizes[i] if i in clamped else left * weights[i] / w
            return target
        clamped |= set(over)


@pytest.mark.parametrize("sizes", [[100, 100, 100], [1, 1000, 5], [7, 0, 3, 9000, 2, 1], [5], [1, 1, 1, 100000]])
def test_water_fill(spark, sizes):
    df = spark.createDataFrame([(f"s{i}", n, i % 3 + 1) for i, n in enumerate(sizes)], "source string, source_size long, weight long")
    got = {r.source: r.target for r in mixing.water_fill(df, 3).collect()}
    want = fill(sizes, [i % 3 + 1 for i in range(len(sizes))], 3)
    assert [got[f"s{i}"] for i in range(len(sizes))] == pytest.approx(want)


def test_mix(spark):
    rng = random.Random(2)
    rows = [(i, " ".join(["w"] * rng.randint(0, 30)), rng.choice(["b", "a", None, "é", "big", "big", "big"])) for i in range(800)]
    rows += [(7, None, "a"), (8, "\t \n", None), (9, "no\x0bbreak space", "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").selectExpr("*", "1 as _hash", "2 as target_")
    got = mixing.mix_report(df.repartition(5)).collect()
    assert Counter(map(tuple, got)) == Counter(map(tuple, mixing.mix_report(df).collect()))
    words = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    assert Counter((r.doc_id, r["size"]) for r in got) == Counter((i, words(t)) for i, t, _ in rows)
    names = sorted({s for *_, s in rows if s is not None}) + [None]
    sizes = [sum(words(t) for _, t, s in rows if s == n) for n in names]
    target = dict(zip(names, fill(sizes, [i % 3 + 1 for i in range(len(names))], 3)))
    taken = defaultdict(int)
    source = {(i, words(t)): s for i, t, s in rows}
    for r in got:
        assert r.taken <= 3 * r["size"] and r.taken % max(r["size"], 1) == 0
        taken[source[r.doc_id, r["size"]]] += r.taken
    for n in names:
        assert abs(taken[n] - target[n]) <= 31
    full = mixing.mix(df)
    assert {"doc_id", "text", "_hash", "copies"} <= set(full.columns)
    repeated = mixing.repeat_rows(full, df.columns)
    assert repeated.columns == df.columns and repeated.count() == sum(r.copies for r in full.collect())
    assert mixing.mix_report(df.limit(0)).count() == 0
    assert mixing.mix_report(df.withColumn("text", F.lit(""))).filter("taken > 0 or target > 0").count() == 0
    assert mixing.mix(df.withColumn("copies", F.lit(-1))).filter("copies < 0").count() == 0
    assert math.isclose(sum(target.values()), sum(sizes))


@pytest.mark.parametrize("copies", [1, 1000])
def test_alike_rows_are_split_at_the_cut(spark, copies):
    """A source of alike rows misses its target by less than a document, whatever the partitions; other columns stay theirs."""
    rows = [(1, "ten words " * 5, "a")] * 1000 + [(i, "one two three", "b") for i in range(2000)] + [(None, "x y", "c")] * copies
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").selectExpr("*", "1 as _part", "2 as _row")
    for frame in (df.repartition(7), df.coalesce(1)):
        taken, targets = defaultdict(int), {}
        out = mixing.mix(frame)
        assert {"_part", "_row"} <= set(out.columns) and out.count() == len(rows)
        for r in out.collect():
            assert 0 <= r.copies <= 3
            taken[r.source] += r.copies * r["size"]
            targets[r.source] = r.target
        for s, size in (("a", 10), ("b", 3), ("c", 2)):
            assert abs(taken[s] - targets[s]) < size
