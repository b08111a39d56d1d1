"""WARC writing with revisit resolution.

Headers are folded by payload digest: per digest the smallest page id is the response, all other pages with a
payload of at least ``min_bytes`` revisit it. Pages are joined with the digests that several share, and every task writes
its records to archives of its own, one gzip member each, and starts another archive beyond ``FILE_BYTES``. What a task
wrote is named in a table that Spark commits (``manifest`` beside the archives), so archives of failed or repeated
attempts are never read. Reading streams the named archives member by member and parses records by their Content-Length,
so payloads may hold anything that is valid UTF-8, and no more than one record is held. Archives are written and read
through Arrow's file systems (local or mounted folders, HDFS, object stores).

A null html is an empty payload, a null url an empty target; equal payloads are found by SHA-1. Rows that
share the smallest id of their payload are all responses, and so is a page without an id. An empty table gives no archives.
Columns other than the three named ones are not carried.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator
from datetime import UTC, datetime

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, give_back, load

#: Bytes beyond which a task starts another archive, bytes read at a time, effort of compression, and payload bytes returned together.
FILE_BYTES, READ_BYTES, EFFORT, BATCH_BYTES = 64 << 20, 1 << 18, 4, 2 << 20
END = "\r\n\r\n"
RECORD_SCHEMA = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, url string, payload binary"
#: The alphabet of base 32.
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def digest_column(payload: F.Column) -> F.Column:
    """SHA-1 in base 32 without leaving the JVM: four groups of 40 bits, eight letters each."""
    hex_ = F.sha1(payload)
    letters = []
    for group in range(4):
        bits = F.conv(F.substring(hex_, 1 + 10 * group, 10), 16, 10).cast("bigint")
        letters += [F.substr(F.lit(ALPHABET), (F.shiftright(bits, 35 - 5 * k).bitwiseAND(31) + 1).cast("int"), F.lit(1)) for k in range(8)]
    return F.concat(*letters)


def payload_headers(pages: DataFrame, key: str = "page_id", html: str = "html") -> DataFrame:
    """Per page: id, payload length and digest."""
    body = F.coalesce(F.col(html), F.lit(""))
    return pages.select(F.col(key).cast("bigint").alias("page_id"), F.octet_length(body).cast("bigint").alias("payload_bytes"), digest_column(body.cast("binary")).alias("payload_digest"))


def first_holders(headers: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Digests of payloads that several pages share, with the smallest of their ids; folded before the shuffle."""
    return headers.filter(F.col("payload_bytes") >= min_bytes).groupBy("payload_digest").agg(F.min("page_id").alias("_first"), F.count("*").alias("_n")).filter("_n > 1").drop("_n")


def resolve_revisits(headers: DataFrame, min_bytes: int = 0, holders: DataFrame | None = None) -> DataFrame:
    """Adds ``refers_to``: null for responses, else the id of the response with the same payload."""
    same = headers.join(first_holders(headers, min_bytes) if holders is None else holders, "payload_digest", "left")
    return same.withColumn("refers_to", F.when((F.col("payload_bytes") >= min_bytes) & (F.col("_first") != F.col("page_id")), F.col("_first"))).drop("_first")


def _uuid(key, digest) -> F.Column:
    """A record id that depends on page and payload only, so that a retried task writes the same record."""
    h = F.md5(F.concat_ws("/", key.cast("string"), digest))
    return F.concat(F.lit("<urn:uuid:"), *[x for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12)) for x in (F.substring(h, a, n), F.lit("-" if a < 21 else ">"))])


def records(pages: DataFrame, min_bytes: int = 0, key: str = "page_id", url: str = "url", html: str = "html", date: str | None = None) -> DataFrame:
    """One string per page: a whole WARC record without its closing separator. date: when the pages were met, by default now."""
    date = date or datetime.now(UTC).strftime("%Y-%m-%dT%H:%M:%SZ")
    body = F.coalesce(F.col(html), F.lit(""))
    headers = payload_headers(pages, key, html)
    own = pages.select(F.col(key).cast("bigint").alias("page_id"), F.coalesce(F.col(url), F.lit("")).alias("_url"), body.alias("_body"), F.octet_length(body).cast("bigint").alias("payload_bytes"), digest_column(body.cast("binary")).alias("payload_digest"))
    rows = resolve_revisits(own, min_bytes, first_holders(headers, min_bytes))
    target, size, digest, to = F.regexp_replace("_url", "[\r\n]", ""), F.col("payload_bytes").cast("string"), F.col("payload_digest"), F.col("refers_to")
    line = lambda *x: F.concat(*[F.lit(y) if isinstance(y, str) else y for y in x], F.lit("\r\n"))
    head = F.concat(
        line("WARC/1.1"), line("WARC-Type: ", F.when(to.isNull(), "response").otherwise("revisit")), line("WARC-Record-ID: ", _uuid(F.col("page_id"), digest)), line("WARC-Date: ", date), line("WARC-Target-URI: ", target),
        line("WARC-Payload-Digest: sha1:", digest), line("X-Page-Id: ", F.coalesce(F.col("page_id").cast("string"), F.lit(""))), line("X-Payload-Length: ", size),
        F.when(to.isNull(), F.lit("")).otherwise(F.concat(line("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), line("WARC-Refers-To: ", _uuid(to, digest)), line("X-Refers-To-Page: ", to.cast("string")))),
        line("Content-Type: text/html; charset=utf-8"), F.concat(F.lit("Content-Length: "), F.when(to.isNull(), size).otherwise(F.lit("0")), F.lit(END)),
    )
    return rows.select(F.concat(head, F.when(to.isNull(), F.col("_body")).otherwise(F.lit(""))).alias("record"))


def _place(path: str) -> tuple[pa.fs.FileSystem, str]:
    return pa.fs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")


def write_archives(pages: DataFrame, path: str, min_bytes: int = 0, compressed: bool = True, file_bytes: int | None = None) -> DataFrame:
    """Writes deduplicated archives into a new folder that all executors reach; returns its manifest (file, records, bytes)."""
    limit = file_bytes or FILE_BYTES
    files, base = _place(path)
    files.create_dir(f"{base}/archives", recursive=True)

    def run(batches):
        files, base = _place(path)
        done, name, out, records, size = [], None, None, 0, 0
        for batch in batches:
            for record in batch.column("record"):
                raw = record.as_buffer().to_pybytes() + END.encode()
                if compressed:
                    packer = zlib.compressobj(EFFORT, zlib.DEFLATED, 31)
                    raw = packer.compress(raw) + packer.flush()
                if out is None:
                    name = f"{uuid.uuid4().hex}.warc{'.gz' if compressed else ''}"
                    out, records, size = files.open_output_stream(f"{base}/archives/{name}", compression=None), 0, 0
                out.write(raw)
                records, size = records + 1, size + len(raw)
                if size >= limit:
                    out.close()
                    done.append((name, records, size))
                    out = None
        if out is not None:
            out.close()
            done.append((name, records, size))
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*done, strict=True)], names=["file", "records", "bytes"])
        give_back()

    records(pages, min_bytes).mapInArrow(run, "file string, records bigint, bytes bigint").write.parquet(f"{path}/manifest")
    return pages.sparkSession.read.parquet(f"{path}/manifest")


_FIELD = re.compile(rb"^([A-Za-z0-9-]+):[ \t]*(.*)$", re.M)


def _plain(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """The content of archives, compressed or not, piece by piece; a member ends a piece."""
    packed, tail = None, b""
    for chunk in chunks:
        chunk = tail + chunk
        tail = b""
        if packed is None:
            if len(chunk) < 2:
                tail = chunk
                continue
            packed = zlib.decompressobj(31) if chunk[:2] == b"\x1f\x8b" else False
        if packed is False:
            yield chunk
            continue
        while chunk:
            yield packed.decompress(chunk)
            chunk = packed.unused_data
            if packed.eof:
                packed = zlib.decompressobj(31)
    if tail:
        yield tail


def parse_archive(chunks) -> Iterator[tuple[dict[bytes, bytes], bytes]]:
    """Yields (headers, payload) of every record of an archive, given as bytes or as an iterator over its parts."""
    held, at, head, size = bytearray(), 0, None, 0
    for part in _plain(iter([chunks]) if isinstance(chunks, bytes) else chunks):
        held += part
        while True:
            if head is None:
                stop = held.find(b"\r\n\r\n", at)
                if stop < 0:
                    break
                head = {k.lower(): v.rstrip(b"\r") for k, v in _FIELD.findall(bytes(held[at:stop]))}
                at, size = stop + 4, int(head[b"content-length"])
            if len(held) < at + size + 4:
                break
            yield head, bytes(held[at : at + size])
            at, head = at + size + 4, None
        del held[:at]
        at = 0
    if held:
        raise ValueError("an archive ends within a record")


def _chunks(stream) -> Iterator[bytes]:
    while data := stream.read(READ_BYTES):
        yield data


def read_archives(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """The records of archives: of revisits the payload is null, length and digest are the full payload's."""
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary())
    names = [x.split()[0] for x in RECORD_SCHEMA.split(", ")]

    def run(batches):
        files, base = _place(path)
        rows, size = [], 0
        out = lambda: pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
        for batch in batches:
            for name in batch.column("file").to_pylist():
                with files.open_input_stream(f"{base}/archives/{name}", compression=None) as stream:
                    for head, payload in parse_archive(_chunks(stream)):
                        revisit = head[b"warc-type"] == b"revisit"
                        digest = head[b"warc-payload-digest"].removeprefix(b"sha1:").decode()
                        if not revisit and (len(payload) != int(head[b"x-payload-length"]) or base32_sha1(payload) != digest):
                            raise ValueError("an archived payload differs from its digest")
                        rows.append((int(head[b"x-page-id"]) if head[b"x-page-id"] else None, int(head[b"x-payload-length"]), digest, head[b"warc-type"].decode(), int(head[b"x-refers-to-page"]) if revisit else None, head[b"warc-target-uri"].decode(), None if revisit or not payloads else payload))
                        size += 200 + (len(payload) if payloads else 0)
                        if size >= BATCH_BYTES:
                            yield out()
                            rows, size = [], 0
        if rows:
            yield out()
        rows = None
        give_back()

    manifest = spark.read.schema("file string, records bigint, bytes bigint").parquet(f"{path}/manifest")
    files = max(1, manifest.count())
    return manifest.select("file").repartition(min(files, 100_000), "file").mapInArrow(run, RECORD_SCHEMA)


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages archived, revisits resolved, and the archives read back."""
    path = Scratch(spark, "warc").path()
    write_archives(load(spark, sf_dir, "pages").select("page_id", "url", "html"), path)
    return read_archives(spark, path, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
