"""WARC archives: a writer with deduplicated payloads and a splittable reader.

Writing: every record is a gzip member of its own. Of records with equal payloads of at least ``min_bytes``, the
one with the largest id is the response and the others are revisits that refer to it. Spark's text writer stores
the members, through its commit protocol and on any file system; the separator it puts between rows is an empty
gzip member, so that a part file is one valid multi-member gzip file.

Reading: files are cut into byte ranges. A task scans its range for the gzip magic, takes a candidate as a record
only if it decodes (checksum included) to WARC headers, and owns the records that start inside its range, reading
past its end for the last one. Corrupt bytes are skipped up to the next magic.

Null html is the empty payload. A page with a null id is a response of its own. Repeated rows are separate records.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator
from urllib.parse import unquote, urlparse

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import scratch_path

MAGIC = b"\x1f\x8b\x08"
#: An empty gzip member (fixed value of the format).
EMPTY_MEMBER = bytes.fromhex("1f8b08000000000000ff03000000000000000000")
RANGE_BYTES = 4 << 20
#: Most tasks of a read; beyond so many ranges a task reads several, one after the other.
READ_TASKS = 100_000
DATE = "2024-01-01T00:00:00Z"
SCHEMA = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary, archive string, member_start long"


def _member(data: bytes) -> bytes:
    press = zlib.compressobj(6, zlib.DEFLATED, 31)
    return press.compress(data) + press.flush()


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_bytes(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One WARC record: the HTTP header, and the payload unless it is a revisit."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    target = "".join(c for c in (url or "") if c > " ")
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'none' if page_id is None else page_id}>", f"WARC-Date: {DATE}",
        *([f"WARC-Target-URI: {target}"] if url is not None else []), f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}",
        *([f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"] if refers_to is not None else []),
        "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def with_references(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Add refers_to. The largest id of each payload combines before it shuffles; the join back may be split by AQE."""
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    keyed = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", payload.alias("payload")).withColumn("print", F.unhex(F.sha1("payload")))
    copies = keyed.where((F.octet_length("payload") >= min_bytes) & F.col("page_id").isNotNull()).groupBy("print").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1").select("print", "keeper")
    refers = F.when(F.col("page_id") < F.col("keeper"), F.col("keeper"))
    return keyed.join(copies, "print", "left").select("page_id", "url", "payload", refers.alias("refers_to"))


def write_archives(pages: DataFrame, path: str, min_bytes: int = 0) -> None:
    """Write a record per row of (page_id, url, html) under ``path``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                rows = batch.slice(lo, 256).to_pylist()
                yield pa.RecordBatch.from_arrays([pa.array([_member(record_bytes(r["page_id"], r["url"], r["payload"], r["refers_to"])) for r in rows], pa.binary())], ["member"])

    members = with_references(pages, min_bytes).mapInArrow(run, "member binary")
    members.select(F.col("member").cast("string").alias("value")).write.option("lineSep", EMPTY_MEMBER.decode("latin-1")).option("encoding", "ISO-8859-1").text(path)


def _open(path: str):
    parts = urlparse(path)
    if parts.scheme in ("", "file"):
        return open(unquote(parts.path), "rb")
    from pyarrow import fs

    system, inner = fs.FileSystem.from_uri(path)
    return system.open_input_file(inner)


class _Window:
    """Bytes of a file from a position on, read as they are needed."""

    STEP = 1 << 20

    def __init__(self, file, start: int, size: int):
        self.file, self.base, self.size, self.data = file, start, size, b""

    def more(self) -> bool:
        at = self.base + len(self.data)
        if at >= self.size:
            return False
        self.file.seek(at)
        got = self.file.read(min(self.STEP, self.size - at))
        self.data += got
        return bool(got)

    def forget(self, upto: int) -> None:
        self.data, self.base = self.data[upto - self.base :], upto


def _inflate(window: _Window, start: int) -> tuple[bytes, int] | None:
    """The WARC member at ``start`` and where it ends; None if no WARC member begins there."""
    inflater, out, at, checked = zlib.decompressobj(31), bytearray(), start - window.base, False
    while True:
        chunk = window.data[at : at + _Window.STEP]
        if not chunk:
            if not window.more():
                return None
            continue
        at += len(chunk)
        try:
            out += inflater.decompress(chunk)
        except zlib.error:
            return None
        if not checked and len(out) >= 7:
            if out[:6] != b"WARC/1":
                return None
            checked = True
        if inflater.eof:
            return (bytes(out), window.base + at - len(inflater.unused_data)) if checked else None


def _headers(data: bytes) -> dict[str, str]:
    lines = data.decode("utf-8", "replace").split("\r\n")
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}


def _page(urn: str | None) -> int | None:
    tail = (urn or "").strip("<>").rpartition(":")[2]
    return int(tail) if tail.lstrip("-").isdigit() else None


def parse(data: bytes) -> dict | None:
    """A decoded member as a row; None for record types without a payload (warcinfo, request, ...)."""
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = _headers(head)
    kind = fields.get("warc-type")
    if kind not in ("response", "revisit"):
        return None
    block = rest[: int(fields.get("content-length", len(rest)))]
    http, _, payload = block.partition(b"\r\n\r\n")
    digest = fields.get("warc-payload-digest", "").rpartition(":")[2]
    size = len(payload) if kind == "response" else int(_headers(http).get("content-length", 0))
    return {
        "page_id": _page(fields.get("warc-record-id")), "url": fields.get("warc-target-uri"), "payload_bytes": size, "payload_digest": base32_sha1(payload) if kind == "response" else digest,
        "record_type": kind, "refers_to": _page(fields.get("warc-refers-to")), "payload": payload if kind == "response" else None,
    }


def records_in(path: str, start: int, end: int, size: int) -> Iterator[dict]:
    """The records that start in [start, end) of one file."""
    with _open(path) as file:
        window, at = _Window(file, start, size), start
        while at < end:
            found = window.data.find(MAGIC, at - window.base)
            if found < 0:
                keep = max(at, window.base + len(window.data) - len(MAGIC) + 1)
                if keep >= end or not window.more():
                    return
                at = keep
                continue
            at = window.base + found
            if at >= end:
                return
            window.forget(at)
            member = _inflate(window, at)
            if member is None:
                at += 1
                continue
            row = parse(member[0])
            if row is not None:
                yield row | {"archive": path, "member_start": at}
            at = member[1]


def read_archives(spark: SparkSession, path: str, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """All response and revisit records under ``path``; the list of files comes from Spark, without their content.

    Ranges are dealt in turn to a stated number of tasks, which adaptive execution does not merge again."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path", "length").where("length > 0")
    step = F.lit(range_bytes).cast("long")
    count = files.agg(F.sum(F.ceil(F.col("length") / step))).first()[0] or 0
    tasks = int(min(max(count, 1), READ_TASKS))
    ranges = files.select("path", "length", F.explode(F.sequence(F.lit(0).cast("long"), F.col("length") - 1, step)).alias("start")).repartition(tasks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary()), ("archive", pa.string()), ("member_start", pa.int64())])
        for batch in batches:
            for job in batch.to_pylist():
                rows: list[dict] = []
                for row in records_in(job["path"], job["start"], min(job["start"] + range_bytes, job["length"]), job["length"]):
                    rows.append(row)
                    if len(rows) >= 256:
                        yield pa.RecordBatch.from_pylist(rows, schema)
                        rows = []
                yield pa.RecordBatch.from_pylist(rows, schema)

    return ranges.mapInArrow(run, SCHEMA)


def digest(pages: DataFrame) -> DataFrame:
    """Write all pages, read the archives back, one row per record."""
    path = scratch_path(pages.sparkSession, "warc")
    write_archives(pages.select("page_id", "url", "html"), path)
    return read_archives(pages.sparkSession, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
