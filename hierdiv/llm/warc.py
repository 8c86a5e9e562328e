"""WARC archives: a writer with one gzip member per record, and a sequential reader.

Archives are held as rows ``(archive, seq, data)``: the data of an archive's rows, in order, are the
bytes of one valid ``.warc.gz`` file, and every row starts at a record. Rows live in the store that
Spark writes to, so executors need no folder of their own; ``read_archives`` also takes the rows of
``spark.read.format("binaryFile")``.

Edge cases: a null payload is written as an empty one; a null id as ``null``; repeated rows of one page
are each written; an empty table gives no archive and no record. A damaged member raises ``ValueError``
unless ``strict`` is off, when the record is returned with ``digest_ok`` false and null fields, and reading goes on with the next gzip member
that begins a record. Other columns than page_id, url and html are not read.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table

#: Bytes of an archive row at which a new one begins.
SEGMENT_BYTES = 4 << 20
#: Payloads smaller than this are never stored as revisits.
MIN_REVISIT_BYTES = 100
_READ = 64 << 10
_MAGIC = b"\x1f\x8b\x08"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def with_revisits(pages: DataFrame, min_bytes: int = MIN_REVISIT_BYTES) -> DataFrame:
    """Adds payload digest, record type and the page referred to; equal payloads meet by digest only.

    The digests that occur twice are found by a partial aggregate, so a payload on a third of all pages
    costs a row per task; the join back is left to the planner, which splits a skewed side.
    """
    own = pages.select(
        F.col("page_id"), F.col("url"), F.coalesce(F.col("html"), F.lit("")).alias("html")
    ).withColumn("digest", F.sha2(F.col("html"), 256))
    first = (
        own.where(F.octet_length("html") >= min_bytes)
        .groupBy("digest")
        .agg(F.min("page_id").alias("first_id"), F.count("*").alias("copies"))
        .where("copies > 1")
        .select("digest", "first_id")
    )
    again = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return own.join(first, "digest", "left").select(
        "page_id", "url", "html", "digest", F.when(again, F.col("first_id")).alias("refers_to")
    )


def record(page_id, url, payload: bytes, digest: str, refers_to) -> bytes:
    """One record as a gzip member. A revisit keeps the response's header, which has the payload's length."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if refers_to is not None else head + payload
    lines = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{'null' if page_id is None else page_id}>",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Target-URI: {''.join((url or '').splitlines())}",
        f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}",
        f"WARC-Payload-Digest: sha256:{digest}",
        "Content-Type: application/http;msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if refers_to is not None:
        lines += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {_PROFILE}"]
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    whole = "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"
    return packer.compress(whole) + packer.flush()


def _write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    context = TaskContext.get()
    name, seq, held, size = f"part-{context.partitionId() if context else 0:06d}.warc.gz", 0, [], 0

    def flush():
        return pa.RecordBatch.from_pydict(
            {"archive": pa.array([name]), "seq": pa.array([seq], pa.int32()), "data": pa.array([b"".join(held)], pa.binary())}
        )

    for batch in batches:
        for page_id, url, html, digest, refers_to in zip(*(batch.column(c) for c in ("page_id", "url", "html", "digest", "refers_to")), strict=True):
            held.append(record(page_id.as_py(), url.as_py(), html.as_buffer().to_pybytes(), digest.as_py(), refers_to.as_py()))
            size += len(held[-1])
            if size >= SEGMENT_BYTES:
                yield flush()
                seq, held, size = seq + 1, [], 0
    if held:
        yield flush()


def write_archives(pages: DataFrame) -> DataFrame:
    """Archive rows of ``with_revisits(pages)``."""
    return pages.mapInArrow(_write, "archive string, seq int, data binary")


class SequentialReader:
    """Reads gzip members one after another: inflates in steps, frames by Content-Length, checks digests."""

    def __init__(self, data, strict: bool = True):
        self.data, self.at, self.strict = memoryview(data), 0, strict

    def _member(self) -> bytes:
        inflater, out = zlib.decompressobj(31), []
        while not inflater.eof:
            step = self.data[self.at : self.at + _READ]
            if not step:
                raise ValueError("a gzip member ends early")
            out.append(inflater.decompress(step))
            self.at += len(step) - len(inflater.unused_data)
        return b"".join(out)

    def _resume(self, begin: int) -> None:
        """Goes to the next place after ``begin`` where a member begins whose text is a record."""
        whole, at = bytes(self.data), begin
        while (at := whole.find(_MAGIC, at + 1)) >= 0:
            try:
                if zlib.decompressobj(31).decompress(whole[at : at + _READ], 5) == b"WARC/":
                    self.at = at
                    return
            except zlib.error:
                continue
        self.at = len(whole)

    def __iter__(self) -> Iterator[dict]:
        while self.at < len(self.data):
            begin = self.at
            try:
                yield parse_record(self._member())
            except (ValueError, KeyError, zlib.error) as error:
                if self.strict:
                    raise ValueError(f"damaged record before byte {self.at}: {error}") from error
                yield {"page_id": None, "payload_bytes": None, "payload_digest": None, "record_type": None, "refers_to": None, "url": None, "digest_ok": False}
                self._resume(begin)


def _headers(raw: bytes) -> dict[str, str]:
    return {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in raw.decode().split("\r\n")[1:])}


def _page(urn: str | None) -> int | None:
    value = urn[len("<urn:page:") : -1] if urn else "null"
    return None if value == "null" else int(value)


def parse_record(member: bytes) -> dict:
    head, found, rest = member.partition(b"\r\n\r\n")
    if not found or not head.startswith(b"WARC/"):
        raise ValueError("no record header")
    fields = _headers(head)
    length = int(fields["content-length"])
    block, tail = rest[:length], rest[length:]
    if len(block) != length or tail != b"\r\n\r\n":
        raise ValueError("the block's length differs from Content-Length")
    http, _, payload = block.partition(b"\r\n\r\n")
    digest = fields["warc-payload-digest"].removeprefix("sha256:")
    revisit = fields["warc-type"] == "revisit"
    good = hashlib.sha256(block).hexdigest() == fields["warc-block-digest"].removeprefix("sha256:")
    size = int(_headers(http)["content-length"])
    if not revisit:
        good = good and hashlib.sha256(payload).hexdigest() == digest and len(payload) == size
    if not good:
        raise ValueError("a digest differs")
    return {
        "page_id": _page(fields["warc-record-id"]), "payload_bytes": size, "payload_digest": digest, "record_type": fields["warc-type"],
        "refers_to": _page(fields.get("warc-refers-to")), "url": fields["warc-target-uri"], "digest_ok": good,
    }


_RECORDS = pa.schema(
    [("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("url", pa.string()), ("digest_ok", pa.bool_())]
)


def _reader(column: str, strict: bool):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data in batch.column(column):
                if data.as_py() is not None:
                    yield pa.RecordBatch.from_pylist(list(SequentialReader(data.as_buffer(), strict)), _RECORDS)

    return read


def read_archives(archives: DataFrame, column: str = "data", strict: bool = True) -> DataFrame:
    """One row per record of the archives, in the rows' column ``column`` (``content`` for binaryFile)."""
    return archives.select(column).mapInArrow(
        _reader(column, strict),
        "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, digest_ok boolean",
    )


def op3_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return read_archives(stored(write_archives(with_revisits(pages)), "warc")).drop("url")


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html, sha256(coalesce(html, '')) AS d, octet_length(encode(coalesce(html, ''))) AS n FROM pages),
f AS (SELECT d, min(page_id) AS first_id FROM p WHERE n >= 100 GROUP BY d)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d AS payload_digest,
       CASE WHEN first_id IS NOT NULL AND first_id IS DISTINCT FROM page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN first_id IS DISTINCT FROM page_id THEN first_id END AS refers_to, TRUE AS digest_ok
FROM p LEFT JOIN f USING (d)
"""
