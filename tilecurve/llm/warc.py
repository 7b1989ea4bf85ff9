"""WARC archives with revisit records.

Headers (id, payload digest, length) are shuffled by digest; of the captures with equal payloads
of at least `least_bytes` bytes the one with the largest page_id keeps its payload and the
others become revisit records that refer to it by record id, uri and date.  Every archive file
begins with a warcinfo record and holds one gzip member a record, so that a record can be read
from its offset alone; files are closed at FILE_BYTES whatever their number of records, and
only one file and one record are held at a time.

A file travels as one row to Spark's own text writer, whatever store the session uses.  That
writer ends each row with a separator; as the last byte of a gzip member is zero below 16 MB,
the separator is that byte (after a larger record an empty member ends the file).

Record ids are unique: a response that others refer to has one from its digest and the archive,
other records one from their place in the scan.  WARC-Date is the time of writing.  The page_id
travels in a field of its own, as does that of the response.

Null html is an empty payload; payloads are kept whole, however long; null urls become
`urn:page:unknown`, other urls have their white space and control characters percent-encoded.
Null page_ids have no such field and count as smallest.  If the row of the largest page_id
repeats, all its copies are responses, and revisits name page, uri and date alone.  Columns of
other names are ignored.  An empty table gives an archive without records.
"""

from __future__ import annotations

import gzip
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm.common import shared_dir, table

LEAST_BYTES = 1000
RECORD_END = b"\r\n\r\n"
FILE_BYTES = 32 << 20
PIECE = 1 << 16
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def headers(pages: DataFrame) -> DataFrame:
    """page_id, url, digest (bare lower-case hex SHA-1), payload_bytes."""
    payload = F.coalesce(F.col("html"), F.lit(""))
    return pages.select("page_id", "url", F.sha1(payload).alias("digest"), F.octet_length(payload).cast("long").alias("payload_bytes"))


def resolved(pages: DataFrame, least_bytes: int = LEAST_BYTES) -> DataFrame:
    """pages with digest, payload_bytes, refers_to (null for responses), and of the response original, original_url, original_rows.

    The originals are one pre-aggregated row a digest; only digests that repeat meet the pages
    again, in an equi-join that Spark splits where one payload is hot.
    """
    pages = pages.select("page_id", "url", "html")
    found = headers(pages).where(F.col("payload_bytes") >= least_bytes)
    by_page = found.groupBy("digest", "page_id").agg(F.count("*").alias("rows"), F.max("url").alias("url"))
    top = F.max(F.struct("page_id", "rows", "url")).alias("top")
    originals = by_page.groupBy("digest").agg(top, F.sum("rows").alias("n")).where("n > 1 AND top.page_id IS NOT NULL")
    originals = originals.select(F.col("digest").alias("_digest"), F.col("top.page_id").alias("original"), F.col("top.url").alias("original_url"), F.col("top.rows").alias("original_rows"))
    payload = F.coalesce(F.col("html"), F.lit(""))
    full = pages.select("*", F.sha1(payload).alias("_digest"), F.octet_length(payload).cast("long").alias("payload_bytes"))
    met = full.join(originals, "_digest", "left")
    refers = F.when((F.col("payload_bytes") >= least_bytes) & ~F.col("page_id").eqNullSafe(F.col("original")), F.col("original"))
    return met.select("page_id", "url", "html", F.col("_digest").alias("digest"), "payload_bytes", refers.alias("refers_to"), "original", "original_url", "original_rows")


def _safe(url: Column) -> Column:
    encoded = F.coalesce(url, F.lit("urn:page:unknown"))
    for c in [*range(33), 127]:
        encoded = F.replace(encoded, F.lit(chr(c)), F.lit(f"%{c:02X}")) if c in (9, 10, 13, 32) else encoded
    return F.regexp_replace(encoded, r"[\x00-\x1F\x7F]", "%00")


def _urn(*parts: Column) -> Column:
    h = F.md5(F.concat_ws("/", *parts))
    cut = [F.substring(h, at, n) for at, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cut), F.lit(">"))


def records(captures: DataFrame, archive: str = "") -> DataFrame:
    """One WARC record (without its end) a row, in column `value`.  archive: sets record ids of archives apart."""
    eol = "\r\n"
    payload = F.coalesce(F.col("html"), F.lit(""))
    revisit = F.col("refers_to").isNotNull()
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{eol}Content-Type: text/html; charset=utf-8{eol}Content-Length: "), F.col("payload_bytes"), F.lit(eol + eol))
    block = F.when(revisit, http).otherwise(F.concat(http, payload))
    alone = F.col("original_rows") == 1
    original = _urn(F.lit(archive), F.col("digest"))
    own = _urn(F.lit(archive), F.lit("row"), F.monotonically_increasing_id().cast("string"))
    date = F.date_format(F.to_utc_timestamp(F.current_timestamp(), F.current_timezone()), "yyyy-MM-dd'T'HH:mm:ss'Z'")
    field = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(eol))
    optional = lambda when, *fields: F.when(when, F.concat(*fields)).otherwise(F.lit(""))
    head = F.concat(
        F.lit(f"WARC/1.1{eol}"),
        field("WARC-Type", F.when(revisit, F.lit("revisit")).otherwise(F.lit("response"))),
        field("WARC-Record-ID", F.when(alone & ~revisit, original).otherwise(own)),
        field("WARC-Date", date),
        field("WARC-Target-URI", _safe(F.col("url"))),
        field("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest"))),
        optional(F.col("page_id").isNotNull(), field("Page-ID", F.col("page_id").cast("string"))),
        optional(
            revisit,
            F.lit(f"WARC-Profile: {PROFILE}{eol}"),
            optional(alone, field("WARC-Refers-To", original)),
            field("WARC-Refers-To-Target-URI", _safe(F.col("original_url"))),
            field("WARC-Refers-To-Date", date),
            field("Refers-To-Page-ID", F.col("refers_to").cast("string")),
        ),
        F.lit(f"Content-Type: application/http; msgtype=response{eol}Content-Length: "),
        F.octet_length(block),
        F.lit(eol + eol),
    )
    return captures.select(F.concat(head, block).alias("value"))


def _member(record: bytes) -> bytes:
    return gzip.compress(record + RECORD_END, 6, mtime=0)


def _information() -> bytes:
    body = b"software: tilecurve\r\nformat: WARC File Format 1.1\r\n"
    head = f"WARC/1.1\r\nWARC-Type: warcinfo\r\nWARC-Record-ID: <urn:uuid:{uuid.uuid4()}>\r\nContent-Type: application/warc-fields\r\nContent-Length: {len(body)}\r\n\r\n"
    return _member(head.encode() + body)


def _files(file_bytes: int):
    """Runs of records as whole files, less their last byte, a zero."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        members, size = [], 0

        def flush() -> pa.RecordBatch:
            data = b"".join([_information(), *members, *([] if members[-1][-1] == 0 else [gzip.compress(b"", mtime=0)])])[:-1]
            ends = pa.array([0, len(data)], pa.int32()).buffers()[1]
            # raw bytes in a string column: the text writer copies them as they are
            return pa.RecordBatch.from_arrays([pa.Array.from_buffers(pa.string(), 1, [None, ends, pa.py_buffer(data)])], ["value"])

        for batch in batches:
            for value in batch["value"]:
                members.append(_member(value.as_buffer().to_pybytes()))
                size += len(members[-1])
                if size >= file_bytes:
                    yield flush()
                    members, size = [], 0
        if members:
            yield flush()

    return run


def write_archives(captures: DataFrame, path: str, file_bytes: int = FILE_BYTES) -> None:
    """Part files of about file_bytes, or of one larger record, each a WARC file of its own."""
    files = records(captures, path).mapInArrow(_files(file_bytes), "value string")
    files.write.option("lineSep", "\0").option("maxRecordsPerFile", 1).text(path)


READ = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"
INDEX = "file string, offset long, length long, record_id string, record_type string, page_id long"


def members(data: bytes) -> Iterator[tuple[int, int, bytes]]:
    """(offset, length, content) of each gzip member, a piece at a time."""
    at, view = 0, memoryview(data)
    while at < len(data):
        z, fed, out = zlib.decompressobj(31), at, []
        while not z.eof:
            if fed >= len(data):
                raise ValueError(f"gzip member without end at byte {at}")
            out.append(z.decompress(view[fed : fed + PIECE]))
            fed = min(fed + PIECE, len(data))
        end = fed - len(z.unused_data)
        yield at, end - at, b"".join(out)
        at = end


def parse(data: bytes) -> Iterator[dict]:
    """Header fields (lower case) and block of every record."""
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        lines = data[at:end].decode().split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"no WARC record at byte {at}")
        fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        n = int(fields["content-length"])
        yield fields | {"block": data[end + 4 : end + 4 + n]}
        at = end + 4 + n
        if data[at : at + 4] != b"\r\n\r\n":
            raise ValueError(f"record without end at byte {at}")
        at += 4


def _page(number: str | None) -> int | None:
    return None if number is None else int(number)


def _held(content: bytes) -> Iterator[tuple[int, int, dict]]:
    """(offset, length, record) of the captures in a file."""
    for at, n, data in members(content):
        for r in parse(data):
            if r["warc-type"] != "warcinfo":
                yield at, n, r


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())])
    for batch in batches:
        for content in batch["content"]:
            out = []
            for _, _, r in _held(content.as_buffer()):
                head, _, payload = r["block"].partition(b"\r\n\r\n")
                digest = r["warc-payload-digest"].removeprefix("sha1:")
                if r["warc-type"] == "response":
                    if hashlib.sha1(payload).hexdigest() != digest:
                        raise ValueError(f"damaged payload of {r['warc-record-id']}")
                    size = len(payload)
                else:
                    http = dict(x.split(b": ", 1) for x in head.split(b"\r\n")[1:])
                    size = int(http[b"Content-Length"])
                out.append({"page_id": _page(r.get("page-id")), "payload_bytes": size, "payload_digest": digest, "record_type": r["warc-type"], "refers_to": _page(r.get("refers-to-page-id"))})
            yield pa.RecordBatch.from_pylist(out, schema)


def _indexed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for path, content in zip(batch["path"].to_pylist(), batch["content"], strict=True):
            rows = [(path, at, n, r["warc-record-id"], r["warc-type"], _page(r.get("page-id"))) for at, n, r in _held(content.as_buffer())]
            columns = list(zip(*rows, strict=True)) or [[]] * 6
            kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["file", "offset", "length", "record_id", "record_type", "page_id"])


def _archive(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """One row a record; payloads of responses are checked against their digests."""
    return _archive(spark, path).select("content").mapInArrow(_read, READ)


def index_archives(spark: SparkSession, path: str) -> DataFrame:
    """Where each record lies: its gzip member is `length` bytes at `offset` of the file."""
    return _archive(spark, path).select("path", "content").mapInArrow(_indexed, INDEX)


def op6_revisit_archives(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{shared_dir(spark).rstrip('/')}/warc-{uuid.uuid4().hex}"
    write_archives(resolved(table(spark, sf_dir, "pages").select("page_id", "url", "html")), path)
    return read_archives(spark, path)


_SQL = f"""
WITH p AS (SELECT page_id, sha1(coalesce(html, '')) AS d, strlen(coalesce(html, '')) AS n FROM pages),
o AS (SELECT *, CASE WHEN n >= {LEAST_BYTES} THEN max(page_id) OVER (PARTITION BY d, n >= {LEAST_BYTES}) ELSE page_id END AS top FROM p)
SELECT page_id, n AS payload_bytes, d AS payload_digest, CASE WHEN top = page_id THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN top <> page_id THEN top END AS refers_to FROM o"""

QUERIES = {"op6_revisit_archives": op6_revisit_archives}
SQL = {"op6_revisit_archives": _SQL}
