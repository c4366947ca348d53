"""WARC archives: a writer with revisit records and a splittable reader.

Writing: pages whose payloads are equal (at least ``MIN_REVISIT`` bytes) keep one
``response`` record, that of the smallest page_id; the others become ``revisit``
records that refer to it.  Every record is a gzip member of its own.

Reading: files are cut into byte ranges.  A task looks for the gzip magic from its
range's start, takes a candidate for a member only if it decodes to a WARC header, and
owns the records that start inside its range, reading past its end where the last one
does.  Bytes that are no valid member are skipped, so a damaged record costs itself alone.

Defined cases: null html is an empty payload; a null url or page_id leaves its header
out; a page without an id is never the target of a revisit; rows that repeat the
smallest page_id are all responses; a very long payload is one record, so it must fit into a
task; columns other than page_id, url and html are not read; no pages make no archive and no
rows.  Records of other writers: an id that is no ``urn:page`` number is null, digests of
algorithms that this reader does not know are not checked, and a revisit without a length
has none.
"""

from __future__ import annotations

import base64
import hashlib
import re
import urllib.parse
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import lookup, materialise, small_batches, table, work_path
from ._files import Commit, opened, qualified

MIN_REVISIT = 100
SPLIT = 32 << 20
READ = 1 << 18
MAGIC = b"\x1f\x8b\x08"
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n"


def linked(pages: DataFrame) -> DataFrame:
    """Pages with payload_digest, payload_bytes, record_type and refers_to."""
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("payload_digest", F.sha2(F.col("html").cast("binary"), 256)).withColumn("payload_bytes", F.octet_length("html").cast("long"))
    big = rows.where(F.col("payload_bytes") >= MIN_REVISIT)
    same = big.groupBy("payload_digest").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n_rows")).where("n_rows > 1 and first_id is not null")
    found = lookup(rows, materialise(same, "warc-same"), ["payload_digest"], F.col("page_id"))
    other = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return found.withColumn("record_type", F.when(other, "revisit").otherwise("response")).withColumn("refers_to", F.when(other, F.col("first_id"))).drop("first_id")


def record(kind: str, page_id: int | None, url: str | None, digest: str, size: int, refers_to: int | None, payload: bytes) -> bytes:
    """One record, uncompressed."""
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Date: {DATE}"]
    if page_id is not None:
        head.append(f"WARC-Record-ID: <urn:page:{page_id}>")
    if url is not None:
        head.append(f"WARC-Target-URI: {urllib.parse.quote(url, safe=':/?#[]@!$&()*+,;=%~')}")
    head += [f"WARC-Payload-Digest: sha256:{digest}", "Content-Type: application/http; msgtype=response"]
    body = HTTP % size
    if kind == "revisit":
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Refers-To-Payload-Length: {size}"]
    else:
        body += payload
    return ("\r\n".join([*head, f"Content-Length: {len(body)}"]) + "\r\n\r\n").encode() + body + b"\r\n\r\n"


def member(data: bytes, level: int = 6) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def write(pages: DataFrame, root: str | None = None) -> DataFrame:
    """Writes ``pages`` (page_id, url, html) to archives; their (uri, size), one row per file."""
    spark = pages.sparkSession
    small_batches(spark)
    root = qualified(spark, root or work_path(spark, "warc"))

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, out, uri = TaskContext.get(), None, ""
        for b in batches:
            for r in b.to_pylist():
                if out is None:
                    uri = f"{root}/part-{task.partitionId():08d}.warc.gz"
                    out = Commit(uri, task.taskAttemptId())
                    out.write(member(f"WARC/1.1\r\nWARC-Type: warcinfo\r\nWARC-Date: {DATE}\r\nContent-Length: 0\r\n\r\n\r\n\r\n".encode()))
                out.write(member(record(r["record_type"], r["page_id"], r["url"], r["payload_digest"], r["payload_bytes"], r["refers_to"], r["html"].encode())))
        if out is not None:
            out.done()
            yield pa.RecordBatch.from_arrays([pa.array([uri]), pa.array([out.at], pa.int64())], ["uri", "size"])

    return materialise(linked(pages).mapInArrow(store, "uri string, size long"), "warc-files")


def parse(data: bytes) -> tuple[dict[str, str], bytes] | None:
    """Headers (lower-case names) and block of a decoded member, or None if it is no WARC record."""
    head, mark, rest = data.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "replace").split("\r\n")
    if not mark or not lines[0].startswith("WARC/1."):
        return None
    headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    size = headers.get("content-length", "")
    if not size.isdigit() or len(rest) < int(size):
        return None
    return headers, rest[: int(size)]


def decode(file: pa.NativeFile, at: int) -> tuple[bytes, int] | None:
    """The content of the gzip member at ``at`` and the offset after it, or None if that is no member with a WARC header."""
    z, held, pos = zlib.decompressobj(31), [], at
    try:
        while not z.eof:
            block = file.read_at(READ, pos)
            if not block:
                return None
            held.append(z.decompress(block))
            pos += len(block)
            if len(held) == 1 and not b"WARC/1.".startswith(held[0][:7]):
                return None
    except zlib.error:
        return None
    return b"".join(held), pos - len(z.unused_data)


def records(file: pa.NativeFile, start: int, end: int) -> Iterator[tuple[int, dict[str, str], bytes]]:
    """(offset, headers, block) of the records whose members start in [start, end)."""
    at = start
    while at < end:
        block = file.read_at(READ + len(MAGIC) - 1, at)
        hit = block.find(MAGIC)
        if hit < 0:
            if len(block) < READ:
                return
            at += READ
            continue
        at += hit
        if at >= end:
            return
        found = decode(file, at)
        parsed = parse(found[0]) if found else None
        if parsed is None:
            at += 1
            continue
        yield at, *parsed
        at = found[1]


def _number(name: str | None) -> int | None:
    """The page id in a record id of this writer; other writers' ids hold none."""
    number = (name or "").removeprefix("<urn:page:").removesuffix(">")
    return int(number) if re.fullmatch(r"-?[0-9]{1,18}", number) else None


def _checked(told: str, payload: bytes) -> bool:
    """Does a payload match a digest label?  Labels of unknown algorithms and encodings are not held against it."""
    name, _, value = told.partition(":")
    try:
        digest = hashlib.new(name.strip().lower().replace("-", ""), payload)
    except ValueError:
        return True
    value = value.strip()
    if len(value) == 2 * digest.digest_size:
        return value.lower() == digest.hexdigest()
    return len(value.rstrip("=")) != -(-digest.digest_size * 8 // 5) or value.rstrip("=").upper() == base64.b32encode(digest.digest()).decode().rstrip("=")


def _payload(block: bytes) -> bytes:
    """The body of an HTTP response, its transfer encodings left as they are; a block without HTTP headers is its own payload."""
    head, mark, body = block.partition(b"\r\n\r\n")
    return body if mark and head.startswith(b"HTTP/") else block


def splits(files: DataFrame, size: int = SPLIT) -> DataFrame:
    """(uri, start, end) byte ranges, dealt over tasks."""
    ranges = files.where("size > 0").select("uri", "size", F.explode(F.sequence(F.lit(0).cast("long"), F.col("size") - 1, F.lit(size).cast("long"))).alias("start"))
    tasks = int(files.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return ranges.select("uri", "start", F.least("size", F.col("start") + size).alias("end")).repartition(tasks, "uri", "start")


def read(files: DataFrame, html: bool = True, split: int = SPLIT) -> DataFrame:
    """Pages from archives listed as (uri, size): ids, url, record type, the payload's size and digest, and with ``html`` the payload of responses."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part in b.to_pylist():
                system, path = opened(part["uri"])
                rows, held = [], 0
                with system.open_input_file(path) as file:
                    for _, headers, block in records(file, part["start"], part["end"]):
                        if headers.get("warc-type") not in ("response", "revisit"):
                            continue
                        payload, told = _payload(block), headers.get("warc-payload-digest", "")
                        revisit = headers["warc-type"] == "revisit"
                        if revisit:
                            length = headers.get("warc-refers-to-payload-length", "")
                            digest, size, refers = told.removeprefix("sha256:") or None, int(length) if length.isdigit() else None, _number(headers.get("warc-refers-to"))
                        else:
                            digest, size, refers = hashlib.sha256(payload).hexdigest(), len(payload), None
                            if told and not _checked(told, payload):
                                raise ValueError(f"the payload of a record in {part['uri']} does not match its digest")
                        url = headers.get("warc-target-uri")
                        rows.append({"page_id": _number(headers.get("warc-record-id")), "url": None if url is None else urllib.parse.unquote(url), "record_type": headers["warc-type"], "refers_to": refers, "payload_bytes": size, "payload_digest": digest})
                        if html:
                            rows[-1]["html"] = None if revisit else payload.decode("utf-8", "replace")
                        held += len(payload) if html else 0
                        if len(rows) >= 5000 or held > 1 << 23:
                            yield pa.RecordBatch.from_pylist(rows, schema)
                            rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema)

    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string())] + [("html", pa.string())] * html)
    columns = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string" + ", html string" * html
    return splits(files, split).mapInArrow(scan, columns)


def list_files(spark: SparkSession, root: str) -> DataFrame:
    """(uri, size) of the archives in a folder, for archives that this writer did not make."""
    system, path = opened(root := qualified(spark, root))
    before = root[: -len(path)] if root.endswith(path) else ""
    found = [(before + i.path, i.size) for i in system.get_file_info(fs.FileSelector(path, recursive=True)) if i.is_file and i.path.endswith(".warc.gz")]
    return spark.createDataFrame(sorted(found), "uri string, size long")


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(write(table(spark, sf_dir, "pages")), html=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP4_SQL = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS html FROM pages
), d AS (
  SELECT page_id, strlen(html)::BIGINT AS payload_bytes, sha256(html) AS payload_digest FROM p
), f AS (
  SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first_id FROM d
)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 100 AND page_id <> first_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND page_id <> first_id THEN first_id END AS refers_to
FROM f
"""
