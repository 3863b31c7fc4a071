"""Legacy ARC archives and their conversion to WARC 1.1.

ARC version 1 heads each record with five fields (URL, IP address, 14-digit
date, content type, length), version 2 with ten (result code, checksum,
location, offset and file name besides). A ``filedesc:`` record opens an
archive and states the version. Only the declared length says where a record
ends, so payloads may hold anything, header lines included.

The converter parses both versions and synthesises what WARC asks for and ARC
lacks: record identifiers (name-based UUIDs, so reruns agree), ISO dates,
record types, block and payload digests (SHA-1, base32). Records with equal
payloads become one response and revisits of it.

Both kinds of archive are written by Spark's text writer with the format's own
record separator, so they work on any store Spark can write to; they are read
back as whole (bounded) files and parsed by length.

Defined results: a null payload is empty; a null URL is written as
``about:blank``; blanks and control characters in URLs are percent-encoded;
rows that share the smallest page_id of a payload are all responses; a null
page_id never becomes the response of a payload that has ids; no rows give no
records.

Scale: records are joined into parts of ``PART_BYTES`` (or one record more), and
an archive is closed after ``PARTS`` of them, so its size is bounded by bytes
however sizes are spread. Payload classes are counted with map-side combining
over (digest, page_id) only; labels of very common payloads are broadcast, a
bounded number. Payloads are shuffled once, to meet the decision rows, which are
small, by page_id.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewroute.llm.common import fresh_path, join_labels, materialize

PART_BYTES, PARTS = 8_000_000, 8  # a file holds at most PARTS parts
#: Name of the gzip level in Hadoop's terms; most of the work is compression.
ZLIB_LEVEL = "THREE"
ARC_FIELDS = {1: "URL IP-address Archive-date Content-type Archive-length", 2: "URL IP-address Archive-date Content-type Result-code Checksum Location Offset Filename Archive-length"}
WARC_END = "\r\n\r\n"
UNKNOWN_DATE, UNKNOWN_IP = "19700101000000", "0.0.0.0"
RECORDS = "page_id bigint, url string, ip string, date string, mime string, status int, head string, payload binary, payload_bytes bigint, payload_digest string"
READ_BACK = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint"

_UNSAFE = re.compile(r"[\x00-\x20\x7f]")


def digest32(data: bytes) -> str:
    """SHA-1 in base32: always 32 characters, no padding."""
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def clean_url(url: str | None) -> str:
    return _UNSAFE.sub(lambda m: f"%{ord(m[0]):02X}", url) if url else "about:blank"


# ---------------------------------------------------------------- ARC

def arc_open(version: int, name: str = "legacy.arc") -> str:
    """The version block that opens an archive, without its closing line feed."""
    body = f"{version} 0 skewroute\n{ARC_FIELDS[version]}\n"
    extra = " 200 - - 0 " + name if version == 2 else ""
    return f"filedesc://{name} {UNKNOWN_IP} {UNKNOWN_DATE} text/plain{extra} {len(body)}\n{body}"


def arc_record(version: int, page_id: int | None, url: str | None, payload: str, ip: str = UNKNOWN_IP, date: str = UNKNOWN_DATE, status: int = 200) -> str:
    """One record: header line, HTTP head (which carries the page's id) and payload."""
    size = len(payload.encode("utf-8", "surrogatepass"))
    head = f"HTTP/1.1 {status} OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n" + (f"X-Page-Id: {page_id}\r\n" if page_id is not None else "") + "\r\n"
    extra = f" {status} - - 0 legacy.arc" if version == 2 else ""
    return f"{clean_url(url)} {ip} {date} text/html{extra} {len(head) + size}\n{head}{payload}"


def parse_arc(data: bytes) -> Iterator[dict]:
    """Records of an ARC file of either version, in order, without version blocks."""
    at, n = 0, len(data)
    while at < n:
        end = data.find(b"\n", at)
        if end < 0:
            break
        line = data[at:end].strip()
        if not line:  # the line feed between records
            at = end + 1
            continue
        part = line.decode("utf-8", "replace").split(" ")
        if len(part) not in (5, 10):
            raise ValueError(f"not an ARC header line: {line[:80]!r}")
        size = int(part[-1])
        body = data[end + 1 : end + 1 + size]
        if len(body) != size:
            raise ValueError("archive ends within a record")
        at = end + 1 + size
        if part[0].startswith("filedesc:"):
            continue
        cut = body.find(b"\r\n\r\n")
        head, payload = (body[: cut + 4], body[cut + 4 :]) if body.startswith(b"HTTP/") and cut >= 0 else (b"", body)
        own = re.search(rb"\r\nX-Page-Id: (-?\d+)\r\n", head)
        status = re.match(rb"HTTP/\S+ (\d+)", head)
        yield {
            "page_id": int(own[1]) if own else None, "url": part[0], "ip": part[1], "date": part[2], "mime": part[3],
            "status": int(part[4]) if len(part) == 10 else int(status[1]) if status else None,
            "head": head.decode("latin-1"), "payload": payload, "payload_bytes": len(payload), "payload_digest": digest32(payload),
        }


# ---------------------------------------------------------------- WARC

def iso_date(date: str) -> str:
    """The WARC date of an ARC date; ARC writers also left off the time of day."""
    d = (date + "0" * 14)[:14] if len(date) != 8 else date + "000000"
    return f"{d[:4]}-{d[4:6]}-{d[6:8]}T{d[8:10]}:{d[10:12]}:{d[12:14]}Z"


def record_id(kind: str, page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{kind}:{page_id}:{digest}')}>"


def warc_record(r: dict, refers_to: int | None, revisit: bool) -> bytes:
    """A response, or a revisit that has the HTTP head alone."""
    head = r["head"].encode("latin-1")
    block = head if revisit else head + r["payload"]
    kind = "revisit" if revisit else "response"
    lines = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: {record_id(kind, r['page_id'], r['payload_digest'])}",
        f"WARC-Date: {iso_date(r['date'])}",
        f"WARC-Target-URI: {r['url']}",
        f"WARC-IP-Address: {r['ip']}",
        f"WARC-Payload-Digest: sha1:{r['payload_digest']}",
        f"WARC-Block-Digest: sha1:{digest32(block)}",
        "Content-Type: application/http;msgtype=response",
        f"X-Payload-Length: {r['payload_bytes']}",
        f"Content-Length: {len(block)}",
    ]
    if r["page_id"] is not None:
        lines.append(f"X-Page-Id: {r['page_id']}")
    if revisit:
        lines += [
            "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest",
            f"WARC-Refers-To: {record_id('response', refers_to, r['payload_digest'])}",
        ]
        if refers_to is not None:
            lines.append(f"X-Refers-To-Page-Id: {refers_to}")
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block


def parse_warc(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers, block) of each record; the declared length alone ends a block."""
    at = 0
    while at < len(data):
        if data[at : at + 2] == b"\r\n":
            at += 2
            continue
        end = data.find(b"\r\n\r\n", at)
        if end < 0 or not data.startswith(b"WARC/", at):
            raise ValueError(f"not a WARC header: {data[at : at + 40]!r}")
        headers = dict(x.split(": ", 1) for x in data[at:end].decode("utf-8").split("\r\n")[1:])
        size = int(headers["Content-Length"])
        block = data[end + 4 : end + 4 + size]
        if len(block) != size:
            raise ValueError("archive ends within a record")
        yield headers, block
        at = end + 4 + size


def summary(headers: dict[str, str], block: bytes) -> dict:
    """What a reader tells of a record; a response's digest and length are those of the bytes read."""
    kind, said = headers["WARC-Type"], headers["WARC-Payload-Digest"].removeprefix("sha1:")
    size = int(headers["X-Payload-Length"])
    if kind == "response":
        payload = block[block.find(b"\r\n\r\n") + 4 :] if block.startswith(b"HTTP/") else block
        if digest32(payload) != said or len(payload) != size:
            raise ValueError(f"payload of {headers['WARC-Record-ID']} differs from its digest")
    own, to = headers.get("X-Page-Id"), headers.get("X-Refers-To-Page-Id")
    return {"page_id": own and int(own), "payload_bytes": size, "payload_digest": said, "record_type": kind, "refers_to": to and int(to)}


# ---------------------------------------------------------------- on Spark

def _table(rows: list[dict], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_pylist(rows, schema=schema)


def _plain(content: bytes) -> bytes:
    return gzip.decompress(content) if content[:2] == b"\x1f\x8b" else content


def _arrow(ddl: str) -> pa.Schema:
    kinds = {"bigint": pa.int64(), "int": pa.int32(), "string": pa.string(), "binary": pa.binary()}
    return pa.schema([(n, kinds[k]) for n, k in (x.split() for x in ddl.split(", "))])


def _in_parts(rows: Iterator[dict], schema: pa.Schema, limit: int = 8_000_000, weigh=lambda r: 200) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for r in rows:
        held.append(r)
        size += weigh(r)
        if size >= limit:
            yield _table(held, schema)
            held, size = [], 0
    if held:
        yield _table(held, schema)


def write_arc(pages: DataFrame, path: str, *, id_col="page_id", url_col="url", payload_col="html", version: int = 1) -> None:
    """ARC files (gzip) of a table of pages, each opened by a version block."""
    rows = pages.select(F.col(id_col).cast("long").alias("i"), F.col(url_col).cast("string").alias("u"), F.coalesce(F.col(payload_col).cast("string"), F.lit("")).alias("p"))
    text, limit, parts = pa.schema([("value", pa.string())]), PART_BYTES, PARTS

    def records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pages = ((i, u, p) for b in batches for i, u, p in zip(*(c.to_pylist() for c in b.columns), strict=True))
        for n, part in enumerate(_joined((arc_record(version, *page) for page in pages), "\n", limit)):
            opening = arc_open(version) + "\n" if n % parts == 0 else ""
            yield pa.RecordBatch.from_arrays([pa.array([opening + part])], schema=text)

    out = rows.mapInArrow(records, "value string")
    out.write.option("lineSep", "\n").option("maxRecordsPerFile", PARTS).option("compression", "gzip").option("zlib.compress.level", ZLIB_LEVEL).text(path)


def _joined(records: Iterator, between, limit: int):
    """Records in parts of ``limit`` bytes, or one record more."""
    held, size = [], 0
    for r in records:
        held.append(r)
        size += len(r)
        if size >= limit:
            yield between.join(held)
            held, size = [], 0
    if held:
        yield between.join(held)


def read_arc(spark: SparkSession, path: str, payload: bool = True) -> DataFrame:
    """The records of ARC files; without ``payload``, only ids, lengths and digests."""
    ddl = RECORDS if payload else "page_id bigint, payload_bytes bigint, payload_digest string"
    schema = _arrow(ddl)
    names = schema.names

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for content in b.column(0):
                found = ({n: r[n] for n in names} for r in parse_arc(_plain(content.as_py())))
                yield from _in_parts(found, schema, weigh=lambda r: 300 + payload * r["payload_bytes"])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(parse, ddl)


def payload_classes(records: DataFrame, least_bytes: int = 0) -> DataFrame:
    """(payload_digest, payload_bytes, first_id, copies): the response of each payload of at least ``least_bytes``."""
    return records.where(F.col("payload_bytes") >= least_bytes).groupBy("payload_digest", "payload_bytes").agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("copies"))


def arc_to_warc(spark: SparkSession, arc: str, warc: str, least_bytes: int = 0) -> None:
    """Convert all ARC files under ``arc`` to WARC files (gzip) under ``warc``."""
    records = read_arc(spark, arc)
    ids = materialize(read_arc(spark, arc, payload=False), "arc-ids")
    # Only payloads that more than one page has need a decision; the rest are responses.
    first = materialize(payload_classes(ids, least_bytes).where("copies > 1"), "arc-payloads")
    decided = join_labels(ids, first, ["payload_digest", "payload_bytes"], "copies").where(~F.col("page_id").eqNullSafe(F.col("first_id")))
    decided = decided.select(F.col("page_id").alias("of_id"), F.col("payload_digest").alias("of_digest"), "first_id").distinct()
    joined = records.join(decided, F.col("page_id").eqNullSafe(F.col("of_id")) & (F.col("payload_digest") == F.col("of_digest")), "left")
    joined = joined.select(*[c.split()[0] for c in RECORDS.split(", ")], "first_id", F.col("of_digest").isNotNull().alias("revisit"))

    limit = PART_BYTES

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _joined((warc_record(r, r["first_id"], r["revisit"]) for b in batches for r in b.to_pylist()), WARC_END.encode(), limit):
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.binary())], ["value"])

    out = joined.mapInArrow(build, "value binary").select(F.col("value").cast("string"))
    out.write.option("lineSep", WARC_END).option("maxRecordsPerFile", PARTS).option("compression", "gzip").option("zlib.compress.level", ZLIB_LEVEL).text(warc)


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """One row a WARC record: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    schema = _arrow(READ_BACK)

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for content in b.column(0):
                yield from _in_parts((summary(*x) for x in parse_warc(_plain(content.as_py()))), schema, limit=2_000_000)

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(parse, READ_BACK)


def archive_pages(spark: SparkSession, pages: DataFrame, version: int = 1, least_bytes: int = 0) -> DataFrame:
    """Pages to ARC, ARC to WARC, and what a reader finds in the WARC files."""
    arc, warc = fresh_path(spark, "arc"), fresh_path(spark, "warc")
    write_arc(pages.select("page_id", "url", "html"), arc, version=version)
    arc_to_warc(spark, arc, warc, least_bytes)
    return read_warc(spark, warc)


ARCHIVE_SQL = """
WITH p AS (
  SELECT page_id, CAST(octet_length(encode(coalesce(html, ''))) AS BIGINT) AS payload_bytes, sha1(coalesce(html, '')) AS hex FROM pages
), d AS (
  SELECT page_id, payload_bytes, array_to_string([
    substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST((CAST('0x' || substr(hex, CAST(5 * (i // 4) + 1 AS INT), 5) AS BIGINT) >> CAST(15 - 5 * (i % 4) AS INT)) & 31 AS INT) + 1, 1)
    for i in range(32)], '') AS payload_digest FROM p
), f AS (
  SELECT *, min(page_id) OVER (PARTITION BY payload_digest, payload_bytes) AS first_id FROM d
)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id IS NOT DISTINCT FROM first_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id IS NOT DISTINCT FROM first_id THEN NULL ELSE first_id END AS refers_to
FROM f
"""
