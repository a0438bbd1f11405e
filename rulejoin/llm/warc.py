"""WARC archives: segmented records, revisits, and reassembly.

Writing: each page is an HTTP response whose body has chunked transfer framing. A body longer
than a segment is spread over a first record and continuation records, which name the first
one's id, their number and, on the last, the total length. A page whose payload equals that of
a response becomes a revisit record without body. Records are single gzip members, written by
Spark's committed text writer: a member below 16 MB ends in a zero byte (the top byte of its
length), which the writer's line separator supplies. So the files are plain ``.warc.gz``
content on any file system Spark can write to, and a lost executor leaves no half file.

Reading: files are split into members and records. Whole records are decoded where they are;
segments are grouped by their origin id, ordered by number, checked for gaps and for the total
length, joined, and their chunked framing is decoded; digests are checked against the payload.

Defined cases: a null html counts as empty; pages with the same id and html are repeated rows
and come back as often; a null page id is kept; of equal payloads from LEAST_REVISIT bytes on,
the largest page id is the response (null ids are lower than all); an empty table writes no
record; columns other than id, url and html are left out.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from urllib.parse import quote

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import chunks, maybe_broadcast, new_path, settle, tidy

LEAST_REVISIT = 1000
#: Bytes of a record's block, of a chunk in the transfer framing, and records of a file.
SEGMENT, CHUNK, FILE_RECORDS = 16_384, 4096, 4096
#: Bytes that the gzip reader takes at a time.
STEP = 8192
#: Digests with several pages that may be broadcast.
BROADCAST_DIGESTS = 200_000
DATE = "2020-01-01T00:00:00Z"
_HTTP = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n"


class Damaged(ValueError):
    """An archive whose parts do not fit together."""


def chunked(body: bytes, size: int = CHUNK) -> bytes:
    parts = [b"%x\r\n%b\r\n" % (len(body[k : k + size]), body[k : k + size]) for k in range(0, len(body), size)]
    return b"".join([*parts, b"0\r\n\r\n"])


def unchunked(body: bytes) -> bytes:
    """The content of chunked framing; extensions of a chunk's size and trailers are allowed."""
    out, at = [], 0
    while True:
        end = body.find(b"\r\n", at)
        if end < 0:
            raise Damaged("chunk size missing")
        size = int(body[at:end].split(b";")[0], 16)
        at = end + 2
        if size == 0:
            return b"".join(out)
        if body[at + size : at + size + 2] != b"\r\n":
            raise Damaged("chunk shorter than its size")
        out.append(body[at : at + size])
        at += size + 2


def http_payload(block: bytes) -> bytes:
    head, gap, body = block.partition(b"\r\n\r\n")
    if not gap:
        raise Damaged("no end of the HTTP head")
    coded = any(k.strip().lower() == b"transfer-encoding" and b"chunked" in v.lower() for k, _, v in (x.partition(b":") for x in head.split(b"\r\n")))
    return unchunked(body) if coded else body


def record(headers: list[tuple[str, str]], block: bytes) -> bytes:
    head = "".join(f"{k}: {v}\r\n" for k, v in [*headers, ("Content-Length", str(len(block)))])
    return b"WARC/1.1\r\n" + head.encode() + b"\r\n" + block + b"\r\n\r\n"


def member(data: bytes) -> bytes:
    c = zlib.compressobj(6, zlib.DEFLATED, 31)
    return c.compress(data) + c.flush()


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:page:{page_id}:{digest}>"


def page_records(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, is_revisit: bool, segment: int = SEGMENT) -> Iterator[bytes]:
    digest = hashlib.sha1(payload).hexdigest()
    own = record_id(page_id, digest)
    common = [("WARC-Date", DATE), ("WARC-Target-URI", quote(url or "", safe=":/?#[]@!$&'()*+,;=%~-._")), ("WARC-Payload-Digest", f"sha1:{digest}")]
    kind = [("Content-Type", "application/http; msgtype=response")]
    if is_revisit:
        profile = [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", record_id(refers_to, digest)), ("X-Payload-Length", str(len(payload)))]
        yield record([("WARC-Type", "revisit"), ("WARC-Record-ID", own), *common, *kind, *profile], _HTTP.encode())
        return
    block = _HTTP.encode() + chunked(payload)
    if len(block) <= segment:
        yield record([("WARC-Type", "response"), ("WARC-Record-ID", own), *common, *kind], block)
        return
    pieces = [block[k : k + segment] for k in range(0, len(block), segment)]
    yield record([("WARC-Type", "response"), ("WARC-Record-ID", own), *common, *kind, ("WARC-Segment-Number", "1")], pieces[0])
    for n, piece in enumerate(pieces[1:], 2):
        total = [("WARC-Segment-Total-Length", str(len(block)))] if n == len(pieces) else []
        marks = [("WARC-Segment-Origin-ID", own), ("WARC-Segment-Number", str(n)), *total]
        yield record([("WARC-Type", "continuation"), ("WARC-Record-ID", f"{own[:-1]}:{n}>"), ("WARC-Date", DATE), *marks], piece)


def members(data: bytes) -> Iterator[bytes]:
    """The contents of the gzip members of a file, one after another, fed in small steps: what
    a member leaves over is copied, so it must not be the rest of the file."""
    view, at = memoryview(data), 0
    while at < len(view):
        d, out = zlib.decompressobj(31), []
        while not d.eof:
            piece = view[at : at + STEP]
            if not len(piece):
                raise Damaged("gzip member cut short")
            out.append(d.decompress(piece))
            at += len(piece) - len(d.unused_data)
        yield b"".join(out)


def records(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers in lower case, block) of the records of uncompressed data."""
    at = 0
    while at < len(data):
        end = data.find(b"\r\n\r\n", at)
        lines = data[at:end].decode("utf-8").split("\r\n") if end >= 0 else []
        if not lines or not lines[0].startswith("WARC/"):
            raise Damaged("no WARC record here")
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        at = end + 4 + int(headers["content-length"])
        if data[at : at + 4] != b"\r\n\r\n":
            raise Damaged("record longer or shorter than its length")
        yield headers, data[end + 4 : at]
        at += 4


def write_archive(pages: DataFrame, path: str, page_id: str = "page_id", html: str = "html", url: str = "url") -> None:
    spark = pages.sparkSession
    payload = F.encode(F.coalesce(F.col(html), F.lit("")), "UTF-8")
    link = F.col(url) if url in pages.columns else F.lit(None).cast("string")
    rows = pages.select(F.col(page_id).cast("long").alias("page_id"), link.alias("url"), payload.alias("payload"))
    rows = rows.withColumn("digest", F.when(F.octet_length("payload") >= LEAST_REVISIT, F.sha1("payload")))
    shared = rows.where("digest is not null").groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count(F.lit(1)).alias("n")).where("n > 1")
    shared = settle(shared.select("digest", "keeper"), "revisits")
    joined = rows.join(maybe_broadcast(shared, BROADCAST_DIGESTS), "digest", "left")
    revisit = F.col("keeper").isNotNull() & ~F.col("keeper").eqNullSafe(F.col("page_id"))
    joined = joined.select("page_id", "url", "payload", "keeper", revisit.alias("revisit"))

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                out = [member(r)[:-1] for row in zip(*(c.to_pylist() for c in part.columns), strict=True) for r in page_records(row[0], row[1], row[2], row[3], row[4])]
                yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["value"])

    lines = joined.mapInArrow(tidy(run), "value binary").select(F.col("value").cast("string").alias("value"))
    lines.write.option("lineSep", "\0").option("maxRecordsPerFile", FILE_RECORDS).text(path)


_ROW = "record_id string, record_type string, payload_bytes long, payload_digest string, refers_to string, segment int, total long, block binary"


def _parsed(headers: dict[str, str], block: bytes) -> tuple:
    kind, own = headers["warc-type"], headers["warc-record-id"]
    digest = headers.get("warc-payload-digest", "").partition(":")[2]
    if "warc-segment-number" in headers:
        total = headers.get("warc-segment-total-length")
        origin = own if kind == "response" else headers["warc-segment-origin-id"]
        return origin, kind, None, digest or None, None, int(headers["warc-segment-number"]), int(total) if total else None, block
    if kind == "revisit":
        return own, kind, int(headers["x-payload-length"]), digest, headers["warc-refers-to"], None, None, None
    payload = http_payload(block)
    if hashlib.sha1(payload).hexdigest() != digest:
        raise Damaged("payload does not match its digest")
    return own, kind, len(payload), digest, None, None, None, None


def reassemble(parts: list[tuple[int, int | None, bytes]], digest: str) -> bytes:
    """The payload of a record from its (number, total length, block) segments."""
    parts = sorted(parts, key=lambda p: p[0])
    if [p[0] for p in parts] != list(range(1, len(parts) + 1)):
        raise Damaged("segments missing or repeated")
    block = b"".join(bytes(p[2]) for p in parts)
    if parts[-1][1] != len(block):
        raise Damaged("total length does not match the segments")
    payload = http_payload(block)
    if hashlib.sha1(payload).hexdigest() != digest:
        raise Damaged("payload does not match its digest")
    return payload


def read_archive(spark: SparkSession, path: str) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to) of every record."""
    files = spark.read.format("binaryFile").load(path).select("content")

    def run(batches):
        for batch in batches:
            for data in batch.column(0):
                rows: list[tuple] = []
                held = 0
                for text in members(data.as_py()):
                    for h, b in records(text):
                        rows.append(_parsed(h, b))
                        held += len(rows[-1][-1] or b"")
                    if len(rows) >= 2000 or held > 8 << 20:
                        yield _batch(rows)
                        rows, held = [], 0
                yield _batch(rows)

    found = settle(files.mapInArrow(tidy(run), _ROW), "records")
    whole = found.where("segment is null").select("record_id", "record_type", "payload_bytes", "payload_digest", "refers_to")
    # repeated rows of one page wrote the same segments: each is kept once, with a count
    pieces = found.where("segment is not null").groupBy("record_id", "segment", "total", F.xxhash64("block").alias("h")).agg(
        F.first("block").alias("block"), F.max("payload_digest").alias("payload_digest"), F.count(F.lit(1)).alias("times")
    )

    def join(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("segment")
        digest = pdf["payload_digest"].iloc[0]
        got = reassemble([(int(s), None if pd.isna(t) else int(t), b) for s, t, b in zip(pdf["segment"], pdf["total"], pdf["block"], strict=True)], digest)
        return pd.DataFrame({"record_id": [pdf["record_id"].iloc[0]], "payload_bytes": [len(got)], "payload_digest": [digest], "times": [int(pdf["times"].iloc[0])]})

    long = pieces.groupBy("record_id").applyInPandas(join, "record_id string, payload_bytes long, payload_digest string, times long")
    long = long.select("record_id", F.lit("response").alias("record_type"), "payload_bytes", "payload_digest", F.lit(None).cast("string").alias("refers_to"), F.explode(F.sequence(F.lit(1), F.col("times").cast("int")))).drop("col")
    page = lambda c: F.when(F.split_part(F.col(c), F.lit(":"), F.lit(3)) != "None", F.split_part(F.col(c), F.lit(":"), F.lit(3))).cast("long")
    return whole.unionByName(long).select(page("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", page("refers_to").alias("refers_to"))


_TYPES = (pa.string(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int64(), pa.binary())


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    names = [x.split()[0] for x in _ROW.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(_TYPES)], names=names)


def round_trip(pages: DataFrame) -> DataFrame:
    path = new_path(pages.sparkSession, "warc")
    write_archive(pages, path)
    return read_archive(pages.sparkSession, path)
