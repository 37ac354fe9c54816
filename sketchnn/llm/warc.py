"""WARC archives: writing with revisits and segments, and reading with segment reassembly.

A long record is cut into segments: the first carries segment number 1, each continuation
names the first's id as its origin and its own number, and the last states the total
length. Reading groups continuations by origin, orders them by number, checks that none is
missing and that the lengths add up, and decodes the chunked transfer framing inside.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.plans.storage import fresh_path, materialize

# Fixed values of the format.
VERSION = b"WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: A gzip member that holds nothing: it stands between records, each a member of its own.
_EMPTY_MEMBER = gzip.compress(b"", mtime=0)
_HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n"

SEGMENT_BYTES = 32 * 1024
CHUNK_BYTES = 4 * 1024
#: A record is at most a segment, so this bounds an archive file before compression.
RECORDS_PER_FILE = 1500

_READ = "path string, record_id string, warc_type string, target_uri string, page_id bigint, payload_digest string, segment int, origin_id string, total_length bigint, block binary, payload binary, payload_bytes bigint, sha1 string, status string"


def sha1_text(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


# ---- chunked transfer framing ------------------------------------------------------------


def chunked(payload: bytes, size: int = CHUNK_BYTES) -> bytes:
    """The payload in chunked transfer framing."""
    out = []
    for at in range(0, len(payload), size):
        part = payload[at : at + size]
        out += [b"%x\r\n" % len(part), part, b"\r\n"]
    return b"".join([*out, b"0\r\n\r\n"])


def dechunked(body: bytes) -> bytes:
    """Undo chunked framing; extensions and trailers are skipped. ValueError if it is broken."""
    out, at = [], 0
    while True:
        end = body.find(b"\r\n", at)
        digits = body[at:end].split(b";")[0].strip()
        if end < 0 or not digits or digits.strip(b"0123456789abcdefABCDEF"):
            raise ValueError("no chunk size")
        size, at = int(digits, 16), end + 2
        if not size:
            return b"".join(out)
        if body[at + size : at + size + 2] != b"\r\n":
            raise ValueError("chunk cut short")
        out.append(body[at : at + size])
        at += size + 2


def http_payload(message: bytes) -> bytes:
    """The payload of an HTTP message. ValueError if its framing is broken."""
    head, blank, body = message.partition(b"\r\n\r\n")
    if not blank:
        raise ValueError("no end of headers")
    fields = dict(x.lower().split(b":", 1) for x in head.split(b"\r\n")[1:] if b":" in x)
    return dechunked(body) if b"chunked" in fields.get(b"transfer-encoding", b"") else body


# ---- writing -----------------------------------------------------------------------------


def _record(fields: list[tuple[str, object]], block: bytes) -> bytes:
    # A line break inside a value would end its header.
    lines = [f"{k}: {' '.join(str(v).splitlines())}" for k, v in fields if v is not None]
    return b"\r\n".join([VERSION, *[x.encode("utf-8", "surrogatepass") for x in lines], b"Content-Length: %d" % len(block), b"", block])


def _digested(pages: DataFrame, min_bytes: int) -> DataFrame:
    """``pages(page_id, url, payload)`` with ``digest`` and ``bytes``, and without the payloads that a batch already shows to be revisits. Map only.

    Of equal payloads in one batch only that of the largest page_id can be the response, so
    a payload shared by very many pages leaves each batch once.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, payloads = b.column(0).to_pylist(), b.column(2).to_pylist()
            digests, largest = [sha1_text(p) for p in payloads], {}
            for i, d in zip(ids, digests):
                if i is not None and i >= largest.get(d, i):
                    largest[d] = i
            kept = [p if len(p) < min_bytes or i is None or i == largest[d] else None for i, p, d in zip(ids, payloads, digests)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(kept, pa.binary()), pa.array(digests, pa.string()), pc.binary_length(b.column(2)).cast(pa.int64())], names=["page_id", "url", "payload", "digest", "bytes"])

    return pages.mapInArrow(run, "page_id bigint, url string, payload binary, digest string, bytes bigint")


def with_revisits(pages: DataFrame, page_id: str, url: str, payload: Column, min_bytes: int = 0) -> DataFrame:
    """(page_id, url, payload, digest, keeper): keeper is the page a revisit refers to, null for a response; only responses have a payload.

    Of pages with equal payloads of at least ``min_bytes`` that with the largest id is the
    response (all of them, if an id repeats with its payload). Digests are grouped first,
    ids only; payloads cross the network once, in the join, and those of copies mostly not
    at all. ``payload`` is binary and not null; other columns of ``pages`` are not read.
    """
    rows = _digested(pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).alias("url"), payload.alias("payload")), min_bytes)
    largest = rows.filter(F.col("bytes") >= min_bytes).groupBy("digest").agg(F.max("page_id").alias("keeper"))
    keeper = F.when((F.col("bytes") >= min_bytes) & ~F.col("page_id").eqNullSafe(F.col("keeper")), F.col("keeper"))
    named = rows.join(largest, "digest", "left").withColumn("keeper", keeper)
    return named.select("page_id", "url", F.when(F.col("keeper").isNull(), F.col("payload")).alias("payload"), "digest", "keeper")


def write_archives(records: DataFrame, path: str, segment_bytes: int = SEGMENT_BYTES, chunk_bytes: int = CHUNK_BYTES, date: str = "2020-01-01T00:00:00Z") -> None:
    """Write rows of ``with_revisits`` as WARC files under ``path``, each record a gzip member of its own, to be read from its offset alone.

    Spark's text writer puts the members as they are and an empty member after each, so
    files go wherever Spark can write, and a failed task's file is dropped with its attempt.
    """
    run_id = uuid.uuid4()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, number = TaskContext.get().partitionId(), 0
        out: list[bytes] = []
        size = 0
        for b in batches:
            for i in range(b.num_rows):
                page, url, payload, digest, keeper = (b.column(k)[i].as_py() for k in range(5))

                def name() -> str:
                    nonlocal number
                    number += 1
                    return f"<urn:uuid:{uuid.uuid5(run_id, f'{task}-{number}')}>"

                first = name()
                common = [("WARC-Target-URI", url), ("WARC-Date", date), ("X-Page-Id", page), ("Content-Type", "application/http;msgtype=response")]
                if keeper is not None:
                    made = [_record([("WARC-Type", "revisit"), ("WARC-Record-ID", first), *common, ("WARC-Payload-Digest", f"sha1:{digest}"), ("WARC-Profile", REVISIT_PROFILE)], _HTTP)]
                else:
                    block = _HTTP + chunked(payload, chunk_bytes)
                    parts = [block[at : at + segment_bytes] for at in range(0, len(block), segment_bytes)]
                    made = []
                    for n, part in enumerate(parts, 1):
                        cut = [("WARC-Segment-Number", n)] if len(parts) > 1 else []
                        if n == 1:
                            cut += [("WARC-Payload-Digest", f"sha1:{digest}")]
                        else:
                            cut += [("WARC-Segment-Origin-ID", first), ("WARC-Segment-Total-Length", len(block) if n == len(parts) else None)]
                        made.append(_record([("WARC-Type", "response" if n == 1 else "continuation"), ("WARC-Record-ID", first if n == 1 else name()), *common, *cut], part))
                out += [gzip.compress(r + b"\r\n\r\n", 6, mtime=0) for r in made]
                size += sum(map(len, made))
                if size > 1 << 22:
                    yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["value"])
                    out, size = [], 0
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["value"])

    made = records.select("page_id", "url", "payload", "digest", "keeper").mapInArrow(run, "value binary")
    between = _EMPTY_MEMBER.decode("iso-8859-1")
    made.select(F.col("value").cast("string")).write.option("encoding", "ISO-8859-1").option("lineSep", between).option("compression", "none").option("maxRecordsPerFile", RECORDS_PER_FILE).text(path)


# ---- reading -----------------------------------------------------------------------------


def _integer(text: str | None, digits: int) -> int | None:
    """The number that ``text`` writes in at most so many ASCII digits, else null."""
    return int(text) if text and re.fullmatch(r"-?[0-9]{1,%d}" % digits, text) else None


def _read(stream: io.BufferedReader, length: int) -> bytes:
    """Up to ``length`` bytes; a header may claim any length, so no more is asked for at once than a part."""
    parts = []
    while length > 0 and (part := stream.read(min(length, 1 << 20))):
        parts.append(part)
        length -= len(part)
    return b"".join(parts)


class _Members(io.RawIOBase):
    """The content of gzip members one after the other, up to where one ends early or fails: then ``broken`` is set and the stream ends."""

    def __init__(self, data: bytes):
        self.left, self.member, self.broken = memoryview(data), None, False

    def readable(self) -> bool:
        return True

    def readinto(self, buffer) -> int:
        while not self.broken:
            if self.member is None:
                if not bytes(self.left[:64]).strip(b"\0"):
                    return 0  # the end, padded or not
                self.member = zlib.decompressobj(31)
            try:
                out = self.member.decompress(self.left, len(buffer))
            except zlib.error:
                self.broken = True
                break
            if self.member.eof:
                self.left, self.member = memoryview(self.member.unused_data), None
            else:
                self.left = memoryview(self.member.unconsumed_tail)
                self.broken = not out and not len(self.left)
            if out:
                buffer[: len(out)] = out
                return len(out)
        return 0


def parse_records(data: bytes) -> Iterator[tuple[dict[str, str], bytes, str]]:
    """(headers in lower case, block, status) of each record of an archive, gzipped or not, read as a stream.

    Bytes of a header that are not UTF-8 become replacement characters. What cannot be read
    ends the archive with a row that says why: no record, cut short, or broken archive for a
    gzip stream that ends or fails; records before it stand.
    """
    raw = _Members(data) if data[:2] == b"\x1f\x8b" else io.BytesIO(data)
    stream, fields = io.BufferedReader(raw, 1 << 20), {}
    while line := stream.readline():
        fields = {}
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            yield fields, b"", "no record"
            return
        while (line := stream.readline()).strip():
            key, _, value = line.decode("utf-8", "replace").partition(":")
            fields[key.strip().lower()] = value.strip()
        length = _integer(fields.get("content-length"), 18)
        if getattr(raw, "broken", False) and length is None:
            break
        if length is None or length < 0:
            yield fields, b"", "cut short"
            return
        block = _read(stream, length)
        if len(block) == length:
            yield fields, block, "ok"
            fields = {}
        elif not getattr(raw, "broken", False):
            yield fields, block, "cut short"
            fields = {}
    if getattr(raw, "broken", False):
        yield fields, b"", "broken archive"


def read_archives(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """One row for each record of the archives under ``path``, by Spark's own file reader.

    Whole responses are decoded at once (``payload``, its length and SHA-1); segments keep
    their ``block`` for ``reassemble``. ``status``: ok, segment, cut short, bad framing, no
    record, broken archive. Numbers that are none, or too long for their column, are null. A
    file is one row of Spark's binary reader, so archives and payloads are bounded by what a
    cell holds (2 GB); empty files have no records.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("path", pa.string()), ("record_id", pa.string()), ("warc_type", pa.string()), ("target_uri", pa.string()), ("page_id", pa.int64()), ("payload_digest", pa.string()), ("segment", pa.int32()), ("origin_id", pa.string()), ("total_length", pa.int64()), ("block", pa.binary()), ("payload", pa.binary()), ("payload_bytes", pa.int64()), ("sha1", pa.string()), ("status", pa.string())])
        rows: list[dict] = []
        size = 0
        for b in batches:
            for i in range(b.num_rows):
                name = b.column(0)[i].as_py()
                for f, block, status in parse_records(b.column(1)[i].as_py()):
                    segment = _integer(f.get("warc-segment-number"), 9)
                    row = {
                        "path": name, "record_id": f.get("warc-record-id"), "warc_type": f.get("warc-type"), "target_uri": f.get("warc-target-uri"), "page_id": _integer(f.get("x-page-id"), 18),
                        "payload_digest": f["warc-payload-digest"].removeprefix("sha1:") if "warc-payload-digest" in f else None, "segment": segment, "origin_id": f.get("warc-segment-origin-id"), "total_length": _integer(f.get("warc-segment-total-length"), 18), "status": status,
                    }
                    if segment is not None and status == "ok":
                        row |= {"block": block, "status": "segment", "origin_id": row["origin_id"] or row["record_id"]}
                        size += len(block)
                    elif row["warc_type"] == "response" and status == "ok":
                        try:
                            payload = http_payload(block)
                            row |= {"payload": payload if payloads else None, "payload_bytes": len(payload), "sha1": sha1_text(payload)}
                            size += len(payload) if payloads else 0
                        except ValueError:
                            row["status"] = "bad framing"
                    rows.append(row)
                    size += 300
                    if size > 1 << 22:
                        yield pa.RecordBatch.from_pylist(rows, schema)
                        rows, size = [], 0
        yield pa.RecordBatch.from_pylist(rows, schema)

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return files.select("path", "content").mapInArrow(run, _READ)


def reassemble(records: DataFrame, payloads: bool = True) -> DataFrame:
    """One row for each segmented record of ``read_archives``: grouped by origin, ordered by segment number, checked and decoded.

    A group is one record, so its size is bounded by what a cell can hold. ``status`` is
    ok, missing segment (numbers are not 1..n, or one repeats with another content, or no
    first or no last one), wrong length (the total is not the sum) or bad framing; a
    segment that occurs twice alike counts once. Then payload, length and digest are null.
    """
    segments = records.filter("status = 'segment'").select("origin_id", "segment", F.struct(
        "segment", "block", "total_length", "warc_type", "target_uri", "page_id", "payload_digest").alias("s"))
    grouped = segments.groupBy("origin_id").agg(F.collect_list("s").alias("s"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for i in range(b.num_rows):
                parts = {(s["segment"], s["block"]): s for s in b.column(1)[i].as_py()}
                parts = [parts[k] for k in sorted(parts)]
                first, last = parts[0], parts[-1]
                row = {"record_id": b.column(0)[i].as_py(), "warc_type": first["warc_type"], "target_uri": first["target_uri"], "page_id": first["page_id"], "payload_digest": first["payload_digest"], "segments": len(parts)}
                if [s["segment"] for s in parts] != [*range(1, len(parts) + 1)] or last["total_length"] is None:
                    row["status"] = "missing segment"
                elif last["total_length"] != sum(len(s["block"]) for s in parts):
                    row["status"] = "wrong length"
                else:
                    try:
                        payload = http_payload(b"".join(s["block"] for s in parts))
                        row |= {"status": "ok", "payload": payload if payloads else None, "payload_bytes": len(payload), "sha1": sha1_text(payload)}
                    except ValueError:
                        row["status"] = "bad framing"
                rows.append(row)
            yield pa.RecordBatch.from_pylist(rows, pa.schema([("record_id", pa.string()), ("warc_type", pa.string()), ("target_uri", pa.string()), ("page_id", pa.int64()), ("payload_digest", pa.string()), ("segments", pa.int32()), ("payload", pa.binary()), ("payload_bytes", pa.int64()), ("sha1", pa.string()), ("status", pa.string())]))

    return grouped.mapInArrow(run, "record_id string, warc_type string, target_uri string, page_id bigint, payload_digest string, segments int, payload binary, payload_bytes bigint, sha1 string, status string")


def records_of(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """All records of the archives, whole: those in one piece and those put together again.

    The parsed records are written to the shared folder once (segments with their blocks,
    other records without unless ``payloads``), so no archive is decoded twice.
    """
    parsed = materialize(read_archives(spark, path, payloads), "warc-records")
    names = ["record_id", "warc_type", "target_uri", "page_id", "payload_digest", "payload", "payload_bytes", "sha1", "status"]
    whole = parsed.filter("status <> 'segment'").select(*names, F.lit(1).alias("segments"))
    return whole.unionByName(reassemble(parsed, payloads).select(*names, "segments"))


def resolve_revisits(records: DataFrame) -> DataFrame:
    """Adds ``refers_to``, and the payload's length for revisits: from the response with the same digest (of several, the largest page_id)."""
    responses = records.filter("warc_type = 'response' AND status = 'ok'").groupBy(F.col("sha1").alias("_sha1")).agg(
        F.max("page_id").alias("_page"), F.max("payload_bytes").alias("_bytes")
    )
    revisit = F.coalesce(F.col("warc_type") == "revisit", F.lit(False))
    # Only revisits join, so rows without a digest do not meet in one partition.
    joined = records.filter(revisit).join(responses, F.col("payload_digest") == F.col("_sha1"), "left")
    others = records.filter(~revisit).withColumn("refers_to", F.lit(None).cast("long"))
    names = [c for c in records.columns if c != "payload_bytes"]
    resolved = joined.select(*names, F.coalesce("payload_bytes", "_bytes").alias("payload_bytes"), F.col("_page").alias("refers_to"))
    return others.select(*names, "payload_bytes", "refers_to").unionByName(resolved)


def archive_report(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Digest: write every page (page_id, url, html) as a record, read the archives back, and tell what they hold.

    Null html is an empty payload; repeated rows give a record each. Empty tables give an
    empty result. Long payloads are cut into segments and put together again whole. Other
    columns of ``pages``, whatever their names, are not read.
    """
    spark = pages.sparkSession
    path = fresh_path(spark, "archives")
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    write_archives(with_revisits(pages, "page_id", "url", payload, min_bytes), path)
    found = resolve_revisits(materialize(records_of(spark, path, payloads=False).drop("payload"), "warc-whole"))
    digest = F.when(F.col("warc_type") == "revisit", F.col("payload_digest")).otherwise(F.col("sha1"))
    return found.select(
        "page_id", "payload_bytes", digest.alias("payload_digest"), F.col("warc_type").alias("record_type"), "refers_to", "segments", "status"
    )
