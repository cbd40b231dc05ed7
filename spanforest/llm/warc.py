"""WARC archives as a chunked record table: writing, revisits, streaming reads."""

from __future__ import annotations

import base64
import hashlib
import itertools
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from spanforest.session import new_path, stage

#: Most digests of repeated payloads that are broadcast (about 100 bytes each).
BROADCAST_ROWS = 200_000
#: Digits of Java's radix 32 and of base32.
_RADIX32, _BASE32 = "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_HTTP = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "


def sha1_base32(data: Column) -> Column:
    """Bare upper-case base32 SHA-1: 20 bits (5 hex digits) give 4 base32 digits."""
    h = F.sha1(data)
    part = [F.lpad(F.conv(F.substring(h, 5 * i + 1, 5), 16, 32), 4, "0") for i in range(8)]
    return F.translate(F.concat(*part), _RADIX32, _BASE32)


def record_roles(pages: DataFrame, id_col: str, payload: Column, min_bytes: int) -> DataFrame:
    """Adds digest, size and role columns to each page.

    Of payloads that are equal and at least ``min_bytes`` long, that of the largest id is the response.
    Only digests that occur more than once are joined back: broadcast up to ``BROADCAST_ROWS``,
    else by a shuffle of the pages.
    """
    marked = pages.withColumn("_payload", payload).withColumn("_digest", sha1_base32(F.col("_payload"))).withColumn(
        "_bytes", F.octet_length("_payload").cast("long")
    )
    again = stage(
        marked.filter(F.col("_bytes") >= min_bytes)
        .groupBy("_digest")
        .agg(F.max(id_col).alias("_first"), F.count("*").alias("_n"))
        .filter("_n > 1")
        .drop("_n"),
        "repeated-payloads",
    )
    side = F.broadcast(again) if again.count() <= BROADCAST_ROWS else again
    same = F.col("_bytes") >= min_bytes
    return marked.join(side, "_digest", "left").withColumn(
        "_refers", F.when(same & (F.col("_first") != F.col(id_col)), F.col("_first"))
    )


def write_archives(
    pages: DataFrame,
    path: str,
    id_col: str = "page_id",
    url_col: str = "url",
    payload_col: str = "html",
    min_bytes: int = 0,
    segment_bytes: int = 4 << 20,
    records_per_file: int = 4096,
    date: str = "1970-01-01T00:00:00Z",
) -> None:
    """Writes a WARC 1.1 record per row below ``path``, as gzip files of a bounded number of records.

    A payload longer than ``segment_bytes`` becomes a segmented record: its first part and then
    ``continuation`` records, each a row of its own, next to each other in one file.  Files go through
    Spark's committer, so a lost executor leaves no half archive.  A repeated payload becomes a
    ``revisit`` with its HTTP header alone.  NULL payloads are empty, NULL addresses are left out; of rows
    that repeat both id and payload each is a response; a row without an id is a response without a number.
    """
    payload = F.coalesce(F.col(payload_col).cast("binary"), F.lit(b""))
    url = F.regexp_replace(F.col(url_col).cast("string"), r"[\r\n]", " ")
    rows = record_roles(pages.select(F.col(id_col).cast("long").alias("id"), url.alias("url"), F.col(payload_col)), "id", payload, min_bytes)
    crlf = "\r\n"
    http = F.concat(F.lit(_HTTP), F.col("_bytes").cast("string"), F.lit(crlf * 2))
    revisit = F.col("_refers").isNotNull()
    parts = F.when(revisit | (F.col("_bytes") <= segment_bytes), F.lit(1)).otherwise(F.ceil(F.col("_bytes") / segment_bytes).cast("int"))
    # a row carries its own part of the payload alone, so all parts together are as long as the payload
    whole = F.when(revisit, F.lit(b"")).otherwise(F.col("_payload"))
    bodies = F.when(parts == 1, F.array(whole)).otherwise(
        F.transform(F.sequence(F.lit(1), parts), lambda i: F.substring("_payload", (i - 1) * segment_bytes + 1, F.lit(segment_bytes)))
    )
    cut = rows.select("id", "url", "_digest", "_bytes", "_refers", parts.alias("parts"), F.posexplode(bodies).alias("part", "body"))
    cut = cut.withColumn("part", F.col("part") + 1)
    body = F.col("body")
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(crlf))
    when = lambda cond, value: F.coalesce(F.when(cond, value), F.lit(""))
    first, last, many = F.col("part") == 1, F.col("part") == F.col("parts"), F.col("parts") > 1
    number = F.coalesce(F.col("id").cast("string"), F.lit(""))
    name = F.concat(F.lit("<urn:page:"), number, F.lit(">"))
    block = F.concat(F.when(first, http).otherwise(F.lit("")).cast("binary"), body)
    full = F.octet_length(http) + F.col("_bytes")
    head = F.concat(
        F.lit("WARC/1.1\r\n"),
        line("WARC-Type", F.when(revisit, "revisit").when(first, "response").otherwise("continuation")),
        line("WARC-Record-ID", F.when(first, name).otherwise(F.concat(F.lit("<urn:page:"), number, F.lit(":"), F.col("part").cast("string"), F.lit(">")))),
        line("WARC-Date", F.lit(date)),
        when(F.col("url").isNotNull(), line("WARC-Target-URI", F.col("url"))),
        when(first, line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("_digest")))),
        when(many, line("WARC-Segment-Number", F.col("part").cast("string"))),
        when(many & ~first, line("WARC-Segment-Origin-ID", name)),
        when(many & last, line("WARC-Segment-Total-Length", full.cast("string"))),
        when(revisit, F.concat(line("WARC-Refers-To", F.concat(F.lit("<urn:page:"), F.col("_refers").cast("string"), F.lit(">"))), line("WARC-Profile", F.lit(_PROFILE)))),
        F.lit("Content-Type: application/http; msgtype=response\r\n"),
        line("Content-Length", F.octet_length("block").cast("string")),
        F.lit(crlf),
    )
    # the record separator of the format is the line separator of Spark's text writer
    cut.withColumn("block", block).select(F.concat(head.cast("binary"), F.col("block")).cast("string").alias("value")).write.option(
        "lineSep", crlf * 2
    ).option("compression", "gzip").option("maxRecordsPerFile", records_per_file).text(path)


class _Stream:
    """Bytes of one archive, put together from the rows between its separators as they are asked for."""

    def __init__(self, rows: Iterator[bytes]) -> None:
        self.rows, self.buffer = rows, bytearray()

    def more(self) -> bool:
        row = next(self.rows, None)
        if row is None:
            return False
        self.buffer += row
        self.buffer += _SEPARATOR
        return True

    def until(self, mark: bytes) -> bytes | None:
        seen = 0
        while (i := self.buffer.find(mark, seen)) < 0:
            seen = max(len(self.buffer) - len(mark), 0)
            if not self.more():
                return None
        out = bytes(self.buffer[:i])
        del self.buffer[: i + len(mark)]
        return out

    def take(self, n: int) -> bytes:
        """Up to n bytes, at least one."""
        while not self.buffer:
            if not self.more():
                raise ValueError("an archive ends inside a record")
        out = bytes(self.buffer[:n])
        del self.buffer[: len(out)]
        return out


_CHUNKS = (
    "record_id string, record_type string, refers_to string, target_uri string, chunk_no long, chunk binary, "
    "bytes_so_far long, digest_so_far string, is_last boolean, declared_digest string, declared_bytes long"
)
_SEPARATOR = b"\r\n\r\n"
_HEADER = re.compile(r"^([\w-]+):[ \t]*(.*?)\r?$", re.M)


def _records(rows: Iterator[bytes], chunk_bytes: int, with_payload: bool) -> Iterator[tuple]:
    """Chunk rows of one archive; a segmented record goes on with its digest over its continuations."""
    stream = _Stream(rows)
    meta: dict = {}
    sha, size, no, declared, waiting = hashlib.sha1(), 0, 0, 0, b""

    def row(chunk: bytes, last: bool) -> tuple:
        digest = base64.b32encode(sha.digest()).decode()
        return (meta["id"], meta["type"], meta["refers"], meta["uri"], no, chunk if with_payload else None, size, digest, last, meta["digest"], declared)

    while (head := stream.until(_SEPARATOR)) is not None:
        if not head.strip():
            continue  # line ends at the end of an archive, behind a payload that ends in some
        h = {k.lower(): v for k, v in _HEADER.findall(head.decode("utf-8", "replace"))}
        todo = int(h["content-length"])
        if h["warc-type"] != "continuation":
            meta = {"id": h["warc-record-id"], "type": h["warc-type"], "refers": h.get("warc-refers-to"), "uri": h.get("warc-target-uri"), "digest": h.get("warc-payload-digest", "").removeprefix("sha1:")}
            sha, size, no, waiting = hashlib.sha1(), 0, 0, b""
            http = stream.until(_SEPARATOR)
            todo -= len(http) + 4
            declared = int(dict(_HEADER.findall(http.decode("latin-1")))["Content-Length"])
        while todo:
            got = stream.take(min(todo, chunk_bytes - len(waiting)))
            todo -= len(got)
            sha.update(got)
            size += len(got)
            waiting += got
            if len(waiting) == chunk_bytes and size < declared:
                yield row(waiting, False)
                no, waiting = no + 1, b""
        if size == declared or meta["type"] == "revisit":
            yield row(waiting, True)
        if stream.until(_SEPARATOR) is None:
            break


def read_archives(spark: SparkSession, path: str, chunk_bytes: int = 1 << 16, with_payload: bool = True) -> DataFrame:
    """The chunked record table of archives: a row per record and chunk, in order of ``chunk_no``.

    Each row carries the payload's SHA-1 and size up to and with its chunk; the last row of a record
    (``is_last``) so has those of the whole payload.  Spark's text reader inflates an archive as a stream and
    hands on what lies between two separators, at most a segment; a task holds that and one chunk at a time,
    never a whole archive or record.  ``with_payload=False`` leaves the bytes out.  Empty payloads and
    revisits give one row.
    """
    lines = spark.read.option("lineSep", _SEPARATOR.decode()).option("pathGlobFilter", "*.gz").text(path)
    rows = lines.select(F.col("_metadata.file_path").alias("file"), F.col("value").cast("binary").alias("row"))
    schema = pa.schema([("record_id", pa.string()), ("record_type", pa.string()), ("refers_to", pa.string()), ("target_uri", pa.string()), ("chunk_no", pa.int64()), ("chunk", pa.binary()), ("bytes_so_far", pa.int64()), ("digest_so_far", pa.string()), ("is_last", pa.bool_()), ("declared_digest", pa.string()), ("declared_bytes", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        every = ((f.as_py(), r) for b in batches for f, r in zip(b.column(0), b.column(1)))
        # a compressed file is never split: its rows come one after another in one task
        for _, own in itertools.groupby(every, key=lambda x: x[0]):
            held: list[tuple] = []
            for r in _records((x[1].as_py() for x in own), chunk_bytes, with_payload):
                held.append(r)
                if len(held) >= 64:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held), schema)], schema=schema)
                    held = []
            if held:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held), schema)], schema=schema)

    return rows.mapInArrow(run, _CHUNKS)


def archived_pages(pages: DataFrame, path: str | None = None, min_bytes: int = 0, **options) -> DataFrame:
    """Writes archives of ``pages`` and reads them back: one row per page with what its record says.

    A response's size and digest come from its streamed payload; the row is marked ``intact`` if they
    agree with its header.  A revisit has those of the payload that it refers to, from its header.  Each
    input row gives one row, rows that repeat an id or lack one included.
    """
    spark = pages.sparkSession
    path = path or new_path(spark, "warc")
    write_archives(pages, path, min_bytes=min_bytes, **options)
    number = lambda c: F.regexp_extract(c, r"<urn:page:(-?\d+)>", 1).try_cast("long")
    revisit = F.col("record_type") == "revisit"
    return (
        read_archives(spark, path, with_payload=False)
        .filter("is_last")
        .select(
            number("record_id").alias("page_id"),
            F.when(revisit, F.col("declared_bytes")).otherwise(F.col("bytes_so_far")).alias("payload_bytes"),
            F.when(revisit, F.col("declared_digest")).otherwise(F.col("digest_so_far")).alias("payload_digest"),
            "record_type",
            F.when(revisit, number("refers_to")).alias("refers_to"),
            (revisit | ((F.col("declared_digest") == F.col("digest_so_far")) & (F.col("declared_bytes") == F.col("bytes_so_far")))).alias("intact"),
        )
    )


#: DuckDB has no SHA-1 in base32 of bytes, but everything else; the digest comes from its hex digits.
ORACLE = r"""
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
x AS (SELECT page_id, strlen(h) AS b, sha1(h) AS s FROM p),
d AS (SELECT page_id, b, array_to_string(list_transform(range(0, 32), lambda i:
        substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + (((('0x' || substr(s, (1 + 5 * (i // 4))::BIGINT, 5))::BIGINT) >> (15 - 5 * (i % 4))::BIGINT) & 31)::BIGINT, 1)), '') AS g FROM x),
m AS (SELECT g, max(page_id) AS r FROM d GROUP BY g)
SELECT page_id, b AS payload_bytes, d.g AS payload_digest,
  CASE WHEN r = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN r <> page_id THEN r END AS refers_to, true AS intact
FROM d JOIN m ON d.g = m.g
"""
