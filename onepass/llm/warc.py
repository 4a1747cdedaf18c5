"""WARC archives: a writer with deduplicated payloads and a reader that salvages damaged files.

An archive is the bytes of one WARC file, a gzip member a record, and is kept
as a row of a table, so that any file system Spark knows can hold it.  The
reader checks every member and record; after a failed check it searches for the
next valid member (or version line, in files that are not compressed), goes on
from there, and logs the bytes between as a quarantined gap.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import Tables

VERSION = b"WARC/1.1"
MAGIC = b"\x1f\x8b\x08"
VERSION_LINE = re.compile(rb"(?:^|(?<=\n))WARC/1\.[01]\r\n")
MEMBER_LIMIT = 1 << 31
#: Bytes of an archive that are decompressed at a time.
PIECE = 1 << 14
ARCHIVE_BYTES = 8 << 20


def b32(sha1: bytes) -> str:
    return base64.b32encode(sha1).decode()


def record(kind: str, uri: str | None, body: bytes, headers: dict[str, str], date: str = "2024-01-01T00:00:00Z") -> bytes:
    """One record, not compressed; the block digest is of ``body``."""
    lines = [VERSION.decode(), f"WARC-Type: {kind}", f"WARC-Date: {date}", f"WARC-Block-Digest: sha1:{b32(hashlib.sha1(body).digest())}"]
    if uri is not None:
        lines.append(f"WARC-Target-URI: {_line(uri)}")
    lines += [f"{k}: {_line(v)}" for k, v in headers.items()]
    lines.append(f"Content-Length: {len(body)}")
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def _line(v: str) -> str:
    return re.sub(r"[\r\n]+", " ", v)


def member(raw: bytes, level: int = 1) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(raw) + z.flush()


def http_block(payload: bytes, status: str = "200 OK") -> bytes:
    return f"HTTP/1.1 {status}\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode() + payload


@dataclass
class Record:
    offset: int
    length: int
    headers: dict[str, str]
    block: bytes

    @property
    def payload(self) -> bytes:
        """The block without its HTTP head."""
        if self.headers.get("content-type", "").startswith("application/http"):
            return self.block.partition(b"\r\n\r\n")[2]
        return self.block


@dataclass
class Gap:
    offset: int
    length: int
    reason: str


def _record_at(raw: bytes, at: int) -> tuple[dict[str, str], bytes, int]:
    """Headers, block and end of the record at ``at``; ``ValueError`` where a check fails."""
    if not VERSION_LINE.match(raw, at):
        raise ValueError("no version line")
    stop = raw.find(b"\r\n\r\n", at)
    if stop < 0:
        raise ValueError("headers do not end")
    headers = {}
    for line in raw[at:stop].split(b"\r\n")[1:]:
        k, colon, v = line.partition(b":")
        if not colon:
            raise ValueError("a header without colon")
        headers[k.decode("utf-8", "replace").strip().lower()] = v.decode("utf-8", "replace").strip()
    n = headers.get("content-length", "")
    if not n.isdigit():
        raise ValueError("no content length")
    a, b = stop + 4, stop + 4 + int(n)
    if raw[b : b + 4] != b"\r\n\r\n":
        raise ValueError("the block does not end where its length says")
    block = raw[a:b]
    digest = headers.get("warc-block-digest", "")
    if digest.startswith("sha1:") and digest[5:] != b32(hashlib.sha1(block).digest()):
        raise ValueError("the block digest differs")
    return headers, block, b + 4


def _member(raw: bytes, at: int) -> tuple[bytes, int]:
    """What the member at ``at`` holds, and its end; the archive is read on in pieces, so that its rest is never copied."""
    z, view, held, size = zlib.decompressobj(31), memoryview(raw), [], 0
    while not z.eof and at < len(raw):
        piece = view[at : at + PIECE]
        held.append(z.decompress(piece))
        size += len(held[-1])
        at += len(piece)
        if size > MEMBER_LIMIT:
            break
    if not z.eof:
        raise ValueError("the member does not end")
    return b"".join(held), at - len(z.unused_data)


def read(raw: bytes) -> Iterator[Record | Gap]:
    """Records and gaps in the order of the file."""
    at = 0
    while at < len(raw):
        try:
            if raw[at : at + 3] == MAGIC:
                inner, stop = _member(raw, at)
                headers, block, end = _record_at(inner, 0)
                if end != len(inner):
                    raise ValueError("the member holds more than a record")
            else:
                headers, block, stop = _record_at(raw, at)
        except (ValueError, zlib.error) as e:
            stop = _next_valid(raw, at + 1)
            yield Gap(at, stop - at, str(e)[:200])
        else:
            yield Record(at, stop - at, headers, block)
        at = stop


def _next_valid(raw: bytes, at: int) -> int:
    """The next place where a member opens on a version line, or where a version line stands."""
    line = VERSION_LINE.search(raw, at)
    plain = line.start() if line else len(raw)
    while True:
        p = raw.find(MAGIC, at, plain)
        if p < 0:
            return plain
        try:
            if zlib.decompressobj(31).decompress(raw[p : p + 4096], 16).startswith(b"WARC/1."):
                return p
        except zlib.error:
            pass
        at = p + 1


ARCHIVES = "archive string, content binary"
RECORDS = "archive string, offset long, length long, kind string, record_id string, uri string, refers_to string, payload_digest string, payload_bytes long, payload binary, gap string"


def read_archives(archives: DataFrame, payloads: bool = True) -> DataFrame:
    """A row for each record or gap of ``archives(archive, content)``; ``gap`` is the reason of a quarantined range, else null.

    Null or empty contents have no rows.  A revisit's payload is empty; its
    digest and length are those of the full payload, from its headers.
    """

    def run(batches):
        for b in batches:
            for name, raw in zip(b.column(0).to_pylist(), b.column(1)):
                rows, held = [], 0
                for r in read(raw.as_py() or b""):
                    if isinstance(r, Gap):
                        rows.append((name, r.offset, r.length, *[None] * 7, r.reason))
                        continue
                    h, body = r.headers, r.payload
                    if h.get("warc-type") == "revisit":
                        digest, n = h.get("warc-payload-digest", "").removeprefix("sha1:"), h.get("warc-payload-length", "")
                        n = int(n) if n.isdigit() else None
                    else:
                        digest, n = b32(hashlib.sha1(body).digest()), len(body)
                    rows.append((name, r.offset, r.length, h.get("warc-type"), h.get("warc-record-id"), h.get("warc-target-uri"), h.get("warc-refers-to"), digest, n, body if payloads else None, None))
                    held += len(body)
                    if held > 8 << 20:
                        yield _rows(rows)
                        rows, held = [], 0
                yield _rows(rows)

    return archives.select("archive", "content").mapInArrow(run, RECORDS)


_ARROW = {"string": pa.string(), "long": pa.int64(), "binary": pa.binary()}


def _rows(rows: list[tuple], schema: str = RECORDS) -> pa.RecordBatch:
    fields = [x.split() for x in schema.split(", ")]
    cols = list(zip(*rows)) if rows else [()] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(list(c), _ARROW[t]) for c, (_, t) in zip(cols, fields)], names=[n for n, _ in fields])


def write_archives(pages: DataFrame, id_col: str = "page_id", uri_col: str = "url", body_col: str = "html", min_bytes: int = 0) -> DataFrame:
    """``(archive, content)``: a record for each row of ``pages``, a gzip member each.

    Of records with equal payloads of at least ``min_bytes`` bytes, those with
    the largest id are responses; the others are revisits without a payload
    that name it.  Smaller ones are all responses.  A null body is an empty
    payload; a null id is smaller than any other, and null ids alone are all
    responses.  Rows that repeat the largest id are all responses.  The group
    of a digest is aggregated before any join, and pages are joined by id, so a
    payload that a third of all pages share stays spread.
    """
    rows = pages.select(F.col(id_col).cast("long").alias("id"), F.col(uri_col).alias("uri"), F.col(body_col).alias("body"))
    rows = rows.withColumn("sha", F.sha1(F.coalesce("body", F.lit("")).cast("binary")))
    small = rows.select("id", "sha", F.octet_length(F.coalesce("body", F.lit(""))).alias("n"))
    first = small.filter(F.col("n") >= min_bytes).groupBy("sha").agg(F.max("id").alias("first_id"), F.count("*").alias("copies")).filter("copies > 1").select("sha", "first_id")
    revisits = small.filter(F.col("n") >= min_bytes).select("id", "sha").distinct().join(first, "sha").filter("first_id is not null and not id <=> first_id")
    key = F.coalesce("id", F.lit(-(1 << 63)))
    found = rows.withColumn("k", key).join(revisits.select(key.alias("k"), "sha", "first_id"), ["k", "sha"], "left").select("id", "uri", "body", "first_id")

    def run(batches):
        from pyspark import TaskContext

        part, n, held, size = TaskContext.get().partitionId(), 0, [], 0
        for b in batches:
            for i, uri, raw, first_id in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3).to_pylist()):
                body = raw.as_buffer().to_pybytes() if raw.is_valid else b""
                h = {"WARC-Record-ID": f"<urn:page:{i}>", "WARC-Payload-Digest": f"sha1:{b32(hashlib.sha1(body).digest())}", "Content-Type": "application/http; msgtype=response"}
                if first_id is None:
                    m = member(record("response", uri, http_block(body), h))
                else:
                    h |= {"WARC-Refers-To": f"<urn:page:{first_id}>", "WARC-Payload-Length": str(len(body)), "WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"}
                    m = member(record("revisit", uri, http_block(b""), h))
                held.append(m)
                size += len(m)
                if size > ARCHIVE_BYTES:
                    yield _rows([(f"part-{part:06d}-{n:05d}.warc.gz", b"".join(held))], ARCHIVES)
                    n, held, size = n + 1, [], 0
        if held:
            yield _rows([(f"part-{part:06d}-{n:05d}.warc.gz", b"".join(held))], ARCHIVES)

    return found.mapInArrow(run, ARCHIVES)


def archive_and_read(pages: DataFrame, **columns) -> DataFrame:
    """``(page_id, payload_bytes, payload_digest, record_type, refers_to)`` of each page, as read back from its archive."""
    tables = Tables(pages.sparkSession)
    back = read_archives(tables.save(write_archives(pages, **columns)), payloads=False)

    def page(c):
        return F.expr(f"try_cast(regexp_extract({c}, 'page:(-?[0-9]+)', 1) as bigint)")

    return back.filter("gap is null").select(page("record_id").alias("page_id"), "payload_bytes", "payload_digest", F.col("kind").alias("record_type"), page("refers_to").alias("refers_to"))


ORACLE = r"""
WITH p AS (SELECT page_id, sha1(coalesce(html, '')) AS h, CAST(strlen(coalesce(html, '')) AS BIGINT) AS n FROM pages),
g AS (SELECT h, max(page_id) AS first_id FROM p GROUP BY h)
SELECT p.page_id, n AS payload_bytes,
       array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
         1 + CAST((CAST('0x' || substr(p.h, 1 + 5 * CAST(i // 4 AS BIGINT), 5) AS BIGINT) >> CAST(5 * (3 - i % 4) AS BIGINT)) & 31 AS BIGINT), 1)), '') AS payload_digest,
       CASE WHEN p.page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN p.page_id = first_id THEN NULL ELSE first_id END AS refers_to
FROM p JOIN g USING (h)
"""
