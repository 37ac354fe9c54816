import base64
import datetime
import gzip
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchnn.llm import pii, topk, warc


def test_chunked_framing():
    for size in (1, 7, 4096):
        for payload in (b"", b"x", b"\r\n" * 50, bytes(range(256)) * 40):
            assert warc.dechunked(warc.chunked(payload, size)) == payload
    assert warc.dechunked(b"3;a=b\r\nabc\r\n0\r\nTrailer: x\r\n\r\n") == b"abc"
    for bad in (b"", b"5\r\nabc\r\n0\r\n\r\n", b"zz\r\n\r\n", b"3\r\nabcd\r\n0\r\n\r\n"):
        with pytest.raises(ValueError):
            warc.dechunked(bad)


@pytest.mark.parametrize("segment,least", [(64, 0), (100_000, 0), (200, 20)])
def test_round_trip(spark, tmp_path, segment, least):
    rng = random.Random(1)
    big = "".join(rng.choice("abé\r\n<>") for _ in range(5000)) + "\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\n\r\n"
    rows = [(1, "http://a", "same text"), (2, "http://b", "same text"), (3, "u", None), (4, "u\r\nX: y", ""), (5, None, big), (6, "http://f", big), (7, "http://g", "é" * 300), (7, "http://g", "é" * 300), (9, "h", "short")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit(1))
    records = warc.with_revisits(pages.repartition(3), "page_id", "url", F.coalesce("html", F.lit("")).cast("binary"), least)
    warc.write_archives(records, str(tmp_path / "w"), segment, 32)
    got = warc.resolve_revisits(warc.records_of(spark, str(tmp_path / "w"))).collect()
    assert len(got) == len(rows) and {r.status for r in got} == {"ok"}
    want = []
    for i, _, html in rows:
        payload = (html or "").encode()
        keeper = max(j for j, _, h in rows if (h or "") == (html or "")) if len(payload) >= least else i
        want.append((i, len(payload), base64.b32encode(hashlib.sha1(payload).digest()).decode(), "response" if i == keeper else "revisit", None if i == keeper else keeper))
    assert sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.warc_type, r.refers_to) for r in got), key=str) == sorted(want, key=str)
    assert all(r.payload == (dict((a, c) for a, _, c in rows)[r.page_id] or "").encode() for r in got if r.warc_type == "response")
    assert (max(r.segments for r in got) > 1) == (segment < 10_000)
    assert warc.archive_report(pages.limit(0)).count() == 0


def test_broken_segments(spark, tmp_path):
    http = b"HTTP/1.1 200 OK\r\n\r\n" + b"payload"

    def record(kind, name, block, **more):
        head = "".join(f"{k.replace('_', '-')}: {v}\r\n" for k, v in more.items())
        return f"WARC/1.1\r\nWARC-Type: {kind}\r\nWARC-Record-ID: {name}\r\n{head}Content-Length: {len(block)}\r\n\r\n".encode() + block + b"\r\n\r\n"

    cut = lambda n: (http[:n], http[n:])
    a, b = cut(10)
    out = record("response", "<ok>", a, WARC_Segment_Number=1) + record("continuation", "<x1>", b, WARC_Segment_Number=2, WARC_Segment_Origin_ID="<ok>", WARC_Segment_Total_Length=len(http))
    out += record("continuation", "<x1>", b, WARC_Segment_Number=2, WARC_Segment_Origin_ID="<ok>", WARC_Segment_Total_Length=len(http))
    out += record("response", "<gap>", a, WARC_Segment_Number=1) + record("continuation", "<x2>", b, WARC_Segment_Number=3, WARC_Segment_Origin_ID="<gap>", WARC_Segment_Total_Length=len(http))
    out += record("response", "<long>", a, WARC_Segment_Number=1) + record("continuation", "<x3>", b, WARC_Segment_Number=2, WARC_Segment_Origin_ID="<long>", WARC_Segment_Total_Length=5)
    out += record("continuation", "<x4>", b, WARC_Segment_Number=2, WARC_Segment_Origin_ID="<lost>", WARC_Segment_Total_Length=5) + record("response", "<open>", a, WARC_Segment_Number=1)
    out += record("response", "<frame>", b"HTTP/1.1 200 OK\r\nTransfer-Encoding: chunked\r\n\r\nzz") + b"WARC/1.1\r\nWARC-Record-ID: <cut>\r\nContent-Length: 99\r\n\r\nabc"
    (tmp_path / "a.warc.gz").write_bytes(gzip.compress(out[:300]) + gzip.compress(out[300:]))
    (tmp_path / "empty.warc").write_bytes(b"")
    got = {r.record_id: (r.status, r.payload) for r in warc.records_of(spark, str(tmp_path)).collect()}
    assert got == {
        "<ok>": ("ok", bytearray(b"payload")), "<gap>": ("missing segment", None), "<long>": ("wrong length", None), "<lost>": ("missing segment", None),
        "<open>": ("missing segment", None), "<frame>": ("bad framing", None), "<cut>": ("cut short", None),
    }


def test_foreign_and_broken_archives(spark, tmp_path):
    """Each fault gives a row that says so; records before it stand, and other archives are read."""
    good = b"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <a>\r\nContent-Length: 21\r\n\r\nHTTP/1.1 200 OK\r\n\r\nhi\r\n\r\n"
    odd = good.replace(b"<a>", b"<b>").replace(b"WARC-Type", b"X-Bytes: \xff\xfe\r\nX-Page-Id: --1\r\nWARC-Type")
    numbers = good.replace(b"<a>", b"<n>").replace(b"WARC-Type", "WARC-Segment-Number: \u00b2\r\nX-Page-Id: 99999999999999999999\r\nWARC-Type".encode())
    huge = good.replace(b"<a>", b"<h>").replace(b"Length: 21", b"Length: 999999999999999999")
    whole = gzip.compress(good) + gzip.compress(odd)
    files = {"cut.gz": whole[:-20], "bad.gz": gzip.compress(good) + b"\x1f\x8b\x08" + b"\x00" * 40, "plain": good + odd + numbers + huge, "none": b"not an archive", "length": good.replace(b"Length: 21", "Length: \u00b2".encode()), "negative": good.replace(b"Length: 21", b"Length: -5")}
    for name, data in files.items():
        (tmp_path / name).write_bytes(data)
    got = {}
    for r in warc.records_of(spark, str(tmp_path)).collect():
        got.setdefault(r.status, []).append((r.record_id, r.page_id))
    assert sorted(got["ok"]) == sorted([("<a>", None)] * 3 + [("<b>", None), ("<n>", None)])
    assert len(got["broken archive"]) == 2 and len(got["no record"]) == 1 and len(got["cut short"]) == 3


def test_each_record_is_a_member(spark, tmp_path):
    pages = spark.createDataFrame([(i, f"http://{i}", "x" * i) for i in range(1, 9)], "page_id long, url string, html string")
    warc.write_archives(warc.with_revisits(pages, "page_id", "url", F.col("html").cast("binary")).coalesce(1), str(tmp_path / "w"))
    (path,) = (tmp_path / "w").glob("part*")
    data, members = path.read_bytes(), 0
    while data:
        one = zlib.decompressobj(31)
        text = one.decompress(data)
        assert not text or (text.startswith(b"WARC/1.1") and text.endswith(b"\r\n\r\n") and text.count(b"WARC-Record-ID") == 1)
        members, data = members + bool(text), one.unused_data
    assert members == 8


def test_copies_leave_a_batch_once(spark):
    pages = spark.createDataFrame([(i, "u", "same") for i in range(500)] + [(None, "u", "same"), (7, "v", "other")], "page_id long, url string, html string").coalesce(1)
    rows = pages.select("page_id", "url", F.col("html").cast("binary").alias("payload"))
    assert warc._digested(rows, 0).filter("payload IS NOT NULL").count() == 3
    assert warc._digested(rows, 5).filter("payload IS NOT NULL").count() == 502


def luhn(digits):
    d = [int(c) for c in digits][::-1]
    return (sum(d[::2]) + sum(sum(divmod(2 * c, 10)) for c in d[1::2])) % 10


def test_pseudonyms(spark):
    rng = random.Random(3)
    cards = []
    while len(cards) < 40:
        c = "".join(rng.choice("0123456789") for _ in range(rng.choice([13, 15, 16, 19])))
        if luhn(c) == 0:
            cards.append(c)
    bad = [c[:-1] + str((int(c[-1]) + 1) % 10) for c in cards]
    dates = [f"{rng.randint(1900, 2099)}-{rng.randint(1, 12):02d}-{rng.randint(1, 28):02d}" for _ in range(30)]
    rows = [(i, f"a {c} b") for i, c in enumerate(cards)] + [(100 + i, f"a {c} b") for i, c in enumerate(bad)] + [(200 + i, d) for i, d in enumerate(dates)]
    rows += [(300, cards[0] + "!!"), (301, None), (302, ""), (303, "x" * 200_000 + " 8.8.8.8"), (304, "999.1.1.1 2023-02-30 666-12-1234 1.2.3.4.5 12345678901234567890"), (305, "123-45-6789 +1 (212) 555-0100 und.34@mail7.example.com, 255.255.255.255.")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("_parts", F.lit(1))
    done = pii.pseudonymise(df, "secret").cache()
    got = {r.doc_id: (r.text, [(f.kind, f.value) for f in r.found]) for r in done.collect()}
    for i, c in enumerate(cards):
        new = re.fullmatch(r"a (\d+) b", got[i][0])[1]
        assert len(new) == len(c) and luhn(new) == 0 and got[i][1] == [("card", new)]
    assert len({got[i][0] for i in range(40)}) == len(set(cards))
    assert all(got[100 + i] == (f"a {c} b", []) for i, c in enumerate(bad))
    assert all(re.fullmatch(r"\d{4}-\d\d-\d\d", got[200 + i][0]) and got[200 + i][1][0][0] == "date" for i in range(30))
    assert got[300][0] == got[0][0][2:-2] + "!!"
    assert got[301] == (None, []) and got[302] == ("", []) and got[304] == (rows[-2][1], [])
    assert got[303][1][0][0] == "ip" and got[303][0].startswith("x" * 200_000)
    assert [k for k, _ in got[305][1]] == ["ssn", "phone", "email", "ip"] and got[305][0].endswith(".") and "@mail7.example.com," in got[305][0]
    back = {r.doc_id: r.text for r in pii.pseudonymise(done.drop("found"), "secret", undo=True).collect()}
    assert back == dict(rows)
    other = {r.doc_id: r.text for r in pii.pseudonymise(df, "other").collect()}
    assert other[0] != got[0][0]
    assert pii.pseudonym_report(df.limit(0), "secret").count() == 0
    with pytest.raises(ValueError):
        pii.pseudonymise(df, "")


def plain_feistel(text, key, tweak):
    """The network written out: halves take turns in moving each digit or letter by a keyed hash of the other."""
    half = len(text) // 2
    sides = [text[:half], text[half:]]
    for i in range(pii.ROUNDS):
        own, other = sides[i % 2], sides[1 - i % 2]
        stream = "".join(hashlib.sha256(f"{key}|{tweak}|{i}|{other}|{n}".encode()).hexdigest() for n in (0, 1))
        moved = ""
        for n, ch in enumerate(own):
            by = int(stream[4 * n : 4 * n + 4], 16)
            base, size = (48, 10) if ch.isdigit() else (97, 26) if ch.islower() else (65, 26) if ch.isupper() else (0, 0)
            moved += chr((ord(ch) - base + by) % size + base) if size else ch
        sides[i % 2] = moved
    return "".join(sides)


def plain_numbers(l, r, sides, key, tweak):
    pair = [l, r]
    for i in range(pii.ROUNDS):
        by = int(hashlib.sha256(f"{key}|{tweak}|{i}|{pair[1 - i % 2]}".encode()).hexdigest()[:12], 16)
        pair[i % 2] = (pair[i % 2] + by) % sides[i % 2]
    return pair


def phone_valid(d):
    return d[0] in "23456789" and d[1:3] != "11" and d[3] in "23456789" and d[4:6] != "11"


def plain_pseudonym(kind, digits, key="secret"):
    if kind == "card":
        body = plain_feistel(digits[:-1], key, "card")
        return next(body + str(c) for c in range(10) if luhn(body + str(c)) == 0)
    if kind == "phone":
        new = plain_feistel(digits[1:], key, "phone")
        while phone_valid(new) != phone_valid(digits[1:]):
            new = plain_feistel(new, key, "phone")
        return "1" + new
    if kind == "ssn":
        new = plain_feistel(digits, key, "ssn")
        while new[:3] in ("000", "666") or new[0] == "9" or new[3:5] == "00" or new[5:] == "0000":
            new = plain_feistel(new, key, "ssn")
        return new
    day = datetime.date(int(digits[:4]), int(digits[4:6]), int(digits[6:])) - datetime.date(1900, 1, 1)
    n = day.days
    while True:
        l, r = plain_numbers(n // 270, n % 270, (271, 270), key, "date")
        n = l * 270 + r
        if n < 73049:
            return (datetime.date(1900, 1, 1) + datetime.timedelta(n)).strftime("%Y%m%d")


def test_pseudonyms_against_a_plain_network(spark):
    """An independent Feistel gives the same values, whatever the separators; formats outside the rules stay."""
    values = [("card", "4111 1111 1111 1111"), ("card", "4111-1111-1111-1111"), ("card", "4111111111111111"), ("phone", "+1 (743) 555-3824"), ("phone", "+1 743 555 3824"), ("phone", "+1-743-555-3824"),
              ("phone", "+1 (017) 555-7713"), ("phone", "+1 (911) 555-1477"), ("ssn", "123-45-6789"), ("date", "1999-12-31"), ("date", "1999/12/31"), ("date", "2024-02-29")]
    df = spark.createDataFrame([(i, f"see {v}, ok") for i, (_, v) in enumerate(values)] + [(90, "10.0.0.7 and 010.0.0.7 and 1.02.3.4"), (91, "Al.B-9@x.org")], "doc_id long, text string")
    got = {r.doc_id: (r.text, [tuple(f) for f in r.found]) for r in pii.pseudonymise(df, "secret").collect()}
    for i, (kind, v) in enumerate(values):
        (k, new), = got[i][1]
        assert (k, re.sub(r"\D", "", new)) == (kind, plain_pseudonym(kind, re.sub(r"\D", "", v))) and got[i][0] == f"see {new}, ok"
        assert re.sub(r"\d", "0", new) == re.sub(r"\d", "0", v)
    l, r = plain_numbers(10 * 256, 7, (65536, 65536), "secret", "ip")
    assert got[90][1] == [("ip", f"{l // 256}.{l % 256}.{r // 256}.{r % 256}")] and got[90][0].endswith(" and 010.0.0.7 and 1.02.3.4")
    assert got[91][1] == [("email", plain_feistel("Al.B-9", "secret", "email") + "@x.org")]
    back = {r.doc_id: r.text for r in pii.pseudonymise(pii.pseudonymise(df, "secret").drop("found"), "secret", undo=True).collect()}
    assert back == {r.doc_id: r.text for r in df.collect()}


def test_hint_is_in_every_match():
    for text in ("a@b.co", "+1 (212) 555-0100", "+12125550100", "2020-01-01", "123-45-6789", "1.2.3.4", "4111 1111 1111 1"):
        assert re.search(pii.ANY, text) and re.search(pii.HINT, text)


@pytest.mark.parametrize("equal_length", [True, False])
def test_top_k(spark, equal_length):
    rng = np.random.default_rng(0)
    x = rng.normal(size=(400, 12)) * (1 if equal_length else rng.exponential(2, size=(400, 1)))
    x[50:60] = x[50]
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(1000, None), (1020, [float("nan")] * 12), (1040, [None] + [0.0] * 11), (1060, [float("inf")] * 12), (1080, [0.0] * 12), (1100, [1.5, -0.25]), (1120, [1e300] + [0.0] * 11), (1140, [1e8] * 12), (1160, [2.0**24] + [0.0] * 11)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("score", F.lit(1))
    whole = {i: np.floor(64 * np.pad(np.array(v, float), (0, 12 - len(v)))).astype(int) for i, v in rows if v and all(e is not None and np.isfinite(e) for e in v) and i not in (1120, 1140)}
    want = set()
    for q in (i for i in whole if i % 20 == 0):
        ranked = sorted((-int(whole[q] @ v), i) for i, v in whole.items() if i != q)[:20]
        want |= {(q, r + 1, i, -s) for r, (s, i) in enumerate(ranked)}
    got = {(r.query_id, r["rank"], r.vec_id, r.score) for r in topk.top_k_report(df.repartition(5)).collect()}
    assert got == want
    assert topk.top_k_report(df.limit(0)).count() == 0
    assert topk.top_k_report(df.filter("vec_id in (0, 3)")).count() == 1
    seeds, block = topk.SEED_ROWS, topk.QUERY_NUMBERS
    try:
        topk.SEED_ROWS, topk.QUERY_NUMBERS = 30, 60
        assert {(r.query_id, r["rank"], r.vec_id, r.score) for r in topk.top_k_report(df).collect()} == want
    finally:
        topk.SEED_ROWS, topk.QUERY_NUMBERS = seeds, block
