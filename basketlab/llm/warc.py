"""WARC writing and a sequential reader.

Writing: one gzip member per record; archives of bounded size are values of a string column holding raw
bytes, written as files by Spark's own text writer, so commits, retries and any file system Spark knows
work as usual. The writer ends each value with a line separator; here that is an empty gzip member, which
is valid between records and after the last one.

Reading: bytes are fed to an incremental decompressor in small pieces, one gzip member at a time; a record
is framed by its Content-Length and its block and payload digests are verified.

Of records with equal payloads of at least `least` bytes, the one with the smallest page id is a response
and the others are revisits that name it. Defined cases: a null payload is empty; a null page id is kept,
never chosen as the response unless all ids of the payload are null (then all are responses); rows that
share the smallest id are all responses; a null url becomes urn:page:<id>; control characters of a url are
percent-encoded; empty tables give no archive and no rows; columns beyond page_id, url and html are not read.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.exchange import arrow_schema, to_batches
from basketlab.llm.textkit import binary_parts
from basketlab.runtime import Stage, delete, settings, shared_dir, ship

ARCHIVE_BYTES = 4 << 20
FEED = 1 << 16
DATE = "2000-01-01T00:00:00Z"  # records carry no capture time; a fixed one keeps archives reproducible
OUT = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, verified boolean"


def member(raw: bytes) -> bytes:
    z = zlib.compressobj(6, zlib.DEFLATED, 31)
    return z.compress(raw) + z.flush()


def empty_member() -> bytes:
    return member(b"")


def record(kind: str, page: int | None, url: str, payload: bytes, digest: str, refers: int | None) -> bytes:
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + (payload if kind == "response" else b"")
    name = uuid.uuid5(uuid.NAMESPACE_URL, f"{page}|{url}|{digest}|{kind}")
    head = [f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:uuid:{name}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {url}", "Content-Type: application/http; msgtype=response"]
    if page is not None:
        head.append(f"X-Page-ID: {page}")
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"X-Refers-To-Page: {refers}"]
    head += [f"WARC-Payload-Digest: sha256:{digest}", f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}", f"Content-Length: {len(block)}"]
    return b"WARC/1.1\r\n" + "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def members(data: memoryview | bytes) -> Iterator[bytes]:
    """Decompressed gzip members, one after the other, fed piece by piece."""
    data = memoryview(data)
    at = 0
    while at < len(data):
        z, out = zlib.decompressobj(31), []
        while not z.eof:
            if at >= len(data):
                raise ValueError("the archive ends inside a gzip member")
            piece = data[at : at + FEED]
            out.append(z.decompress(piece))
            at += len(piece) - len(z.unused_data)
        yield b"".join(out)


def read_records(data: memoryview | bytes) -> Iterator[tuple[dict[str, str], bytes, bool]]:
    """Headers (names in lower case), block, and whether its digests hold, of each record of an archive."""
    for raw in members(data):
        at = 0
        while at < len(raw):
            end = raw.find(b"\r\n\r\n", at)
            if not raw.startswith(b"WARC/", at) or end < 0:
                raise ValueError("a record does not begin with a WARC version line")
            lines = raw[at:end].decode("utf-8", "surrogateescape").split("\r\n")
            head = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
            length = int(head["content-length"])
            block = raw[end + 4 : end + 4 + length]
            if len(block) != length or raw[end + 4 + length : end + 8 + length] != b"\r\n\r\n":
                raise ValueError("a record's block does not end where its Content-Length says")
            good = head.get("warc-block-digest", "") == f"sha256:{hashlib.sha256(block).hexdigest()}"
            if head["warc-type"] == "response" and good:
                payload = block[block.index(b"\r\n\r\n") + 4 :]
                good = head.get("warc-payload-digest", "") == f"sha256:{hashlib.sha256(payload).hexdigest()}"
            yield head, block, good
            at = end + 8 + length


def plan_records(pages: DataFrame, least: int = 100) -> DataFrame:
    """page_id, url, html, digest, kind and refers of every record to write."""
    p = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    keyed = p.select("page_id", F.sha2("html", 256).alias("digest"), F.octet_length("html").alias("size"))
    # copies are counted before any shuffle of payloads; only payloads that repeat are looked up again
    first = keyed.where(F.col("size") >= least).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1 and first is not null").drop("n")
    out = p.withColumn("digest", F.sha2("html", 256)).join(first, "digest", "left")
    again = F.col("first").isNotNull() & (F.col("page_id").isNull() | (F.col("page_id") != F.col("first")))
    return out.select("page_id", "url", "html", "digest", F.when(again, "revisit").otherwise("response").alias("kind"), F.when(again, F.col("first")).alias("refers"))


def write_archives(spark: SparkSession, pages: DataFrame, path: str, least: int = 100) -> None:
    """Write archives of about ARCHIVE_BYTES (compressed) each under path."""
    ship(spark)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in batches:
            page, url, kind, refers, digest = (b.column(i).to_pylist() for i in range(5))
            buf, offs = binary_parts(b.column(5))
            for i in range(b.num_rows):
                target = quote(url[i], safe="!#$%&'()*+,/:;=?@[]~-._") if url[i] else f"urn:page:{page[i]}"
                raw = member(record(kind[i], page[i], target, buf[offs[i] : offs[i + 1]].tobytes(), digest[i], refers[i]))
                held.append(raw)
                size += len(raw)
                if size >= ARCHIVE_BYTES:
                    yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)], pa.binary())], names=["archive"])
                    held, size = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)], pa.binary())], names=["archive"])

    plan = plan_records(pages, least).select("page_id", "url", "kind", "refers", "digest", F.col("html").alias("payload"))
    with settings(spark, spark__sql__execution__arrow__maxRecordsPerBatch=256):
        (plan.mapInArrow(run, "archive binary").select(F.col("archive").cast("string").alias("value")).write.option("encoding", "ISO-8859-1").option("lineSep", empty_member().decode("latin-1")).option("maxRecordsPerFile", 1).text(path))


def read_archives(spark: SparkSession, path: str, pattern: str = "*") -> DataFrame:
    """One row per record of the archives under path: the columns of OUT."""
    ship(spark)
    schema = arrow_schema(OUT)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows() -> Iterator[tuple]:
            for b in batches:
                for i in range(b.num_rows):
                    for head, block, good in read_records(b.column(0)[i].as_buffer()):
                        http = block[: block.index(b"\r\n\r\n")].decode("latin-1")
                        size = next(int(x.split(":")[1]) for x in http.split("\r\n") if x.lower().startswith("content-length:"))
                        page, refers = head.get("x-page-id"), head.get("x-refers-to-page")
                        yield int(page) if page is not None else None, size, head["warc-payload-digest"].removeprefix("sha256:"), head["warc-type"], int(refers) if refers is not None else None, head["warc-target-uri"], good

        yield from to_batches(rows(), schema)

    files = spark.read.format("binaryFile").option("pathGlobFilter", pattern).load(path)
    return files.select("content").mapInArrow(run, OUT)


def round_trip(spark: SparkSession, pages: DataFrame, least: int = 100) -> DataFrame:
    """Write pages as archives, read them back; a digest that does not hold raises."""
    path = f"{shared_dir(spark)}/basketlab-warc-{uuid.uuid4().hex}"
    write_archives(spark, pages, path, least)
    got = read_archives(spark, path, "part-*")
    checked = got.withColumn("record_type", F.when(F.col("verified"), F.col("record_type")).otherwise(F.raise_error(F.concat(F.lit("digest does not hold: "), "url"))))
    with settings(spark, spark__sql__execution__arrow__maxRecordsPerBatch=4):
        stage = Stage(spark, checked, "warc-result")
    delete(spark, path)
    return stage.df


def op3_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(spark, spark.read.parquet(f"{sf_dir}/pages.parquet")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
f AS (SELECT sha256(html) AS d, min(page_id) AS low FROM p WHERE strlen(html) >= 100 GROUP BY 1)
SELECT page_id, strlen(html)::BIGINT AS payload_bytes, sha256(html) AS payload_digest,
  CASE WHEN low IS NOT NULL AND page_id <> low THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN low IS NOT NULL AND page_id <> low THEN low END AS refers_to
FROM p LEFT JOIN f ON f.d = sha256(html)
"""
