"""WARC archives with revisit resolution.

Only headers (page, length, payload digest) are shuffled to find equal payloads: counts and the last page of
each digest are combined before the shuffle, and joined back to the headers by digest. Payloads then meet
their page's decision once and are written as WARC 1.1 records with fresh headers (date of the run, a custom UUID that
holds the page's number): a response carries its payload behind an HTTP head, a revisit the head alone and the response's name. Archives are written by Spark's own text sink,
record by record, so any file system and retried tasks will do, and read back as whole files of
bounded size that are parsed by their Content-Length.

Cases: null html is empty, an empty payload is a payload like any other; repeated page_ids are
records each, equal ones resolved to the one page; null urls are written empty; an empty table writes
no record; very long pages are whole; further columns of the input are ignored.
"""

from __future__ import annotations

import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, table

#: A file holds so many records at most, so that reading one back stays within a task's memory.
RECORDS_A_FILE = 2000
BLANK = "\r\n\r\n"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"


def base32_sha1(payload: Column) -> Column:
    """SHA-1 in base 32: five hexadecimal digits at a time make four of 32 signs."""
    digits = F.sha1(payload)
    four = lambda i: F.lpad(F.conv(F.substring(digits, 5 * i + 1, 5), 16, 32), 4, "0")
    return F.translate(F.concat(*[four(i) for i in range(8)]), "0123456789ABCDEFGHIJKLMNOPQRSTUV", ALPHABET)


def resolve(headers: DataFrame, least_bytes: int = 0) -> DataFrame:
    """headers(page_id, payload_bytes, payload_digest) with the page that holds the response, null for responses."""
    large = F.col("payload_bytes") >= least_bytes
    copies = headers.where(large).groupBy("payload_digest", "payload_bytes").agg(F.max("page_id").alias("_last"), F.count(F.lit(1)).alias("_n")).where("_n > 1").drop("_n")
    rows = headers.join(copies, ["payload_digest", "payload_bytes"], "left")
    return rows.select(*headers.columns, F.when(F.col("_last") != F.col("page_id"), F.col("_last")).alias("refers_to"))


def payload_of() -> Column:
    return F.coalesce("html", F.lit(""))


def headers_of(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", F.coalesce("url", F.lit("")).alias("url"), F.octet_length(payload_of()).cast("long").alias("payload_bytes"), base32_sha1(payload_of()).alias("payload_digest"))


def identity(page: Column, digest: Column) -> Column:
    """A version 8 UUID of a page's number (a null has another variant digit) and eight digits of its payload's digest."""
    h = F.lpad(F.lower(F.hex(F.coalesce(page, F.lit(0)))), 16, "0")
    part = lambda at, n: F.substring(h, at, n)
    return F.concat(F.lit("<urn:uuid:"), part(1, 8), F.lit("-"), part(9, 4), F.lit("-8000-"), F.when(page.isNull(), "a000").otherwise("8000"), F.lit("-"), F.substring(F.md5(digest), 1, 8), part(13, 4), F.lit(">"))


def page_of(uri: str | None) -> int | None:
    """The page's number in such a name."""
    if not uri or uri[29] == "a":
        return None
    n = int(uri[10:18] + uri[19:23] + uri[42:46], 16)
    return n - (1 << 64) if n >> 63 else n


def records(pages: DataFrame, date: str | None = None) -> DataFrame:
    """value: one WARC record a page, without the two line ends that close it. date: of the run where none is given."""
    now = F.date_format(F.to_utc_timestamp(F.current_timestamp(), F.current_timezone()), "yyyy-MM-dd'T'HH:mm:ss'Z'")
    plan = resolve(headers_of(pages).drop("url"))
    rows = pages.select(F.col("page_id").alias("_id"), F.coalesce("url", F.lit("")).alias("_url"), payload_of().alias("_payload")).withColumn("_digest", base32_sha1(F.col("_payload")))
    plan = plan.groupBy("page_id", "payload_digest", "payload_bytes").agg(F.max("refers_to").alias("refers_to"))  # repeated rows are alike
    rows = rows.join(plan, F.col("_id").eqNullSafe(F.col("page_id")) & (F.col("_digest") == F.col("payload_digest")))
    revisit = F.col("refers_to").isNotNull()
    uri = lambda c: F.regexp_replace(c, r"[\x00-\x20\x7F]", "%20")  # noqa: E731  a header is one line
    line = lambda name, *value: F.concat(F.lit(f"{name}: "), *value, F.lit("\r\n"))
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("payload_bytes").cast("string"), F.lit("\r\n\r\n"))
    digest = F.col("payload_digest")
    head = F.concat(
        F.lit("WARC/1.1\r\n"),
        line("WARC-Type", F.when(revisit, "revisit").otherwise("response")),
        line("WARC-Record-ID", identity(F.col("page_id"), digest)),
        line("WARC-Date", now if date is None else F.lit(date)),
        line("WARC-Target-URI", uri(F.col("_url"))),
        line("WARC-Payload-Digest", F.lit("sha1:"), F.col("payload_digest")),
        F.when(revisit, F.concat(line("WARC-Refers-To", identity(F.col("refers_to"), digest)), line("WARC-Profile", F.lit("http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")))).otherwise(""),
        line("Content-Type", F.lit("application/http; msgtype=response")),
        line("Content-Length", (F.when(revisit, F.lit(0)).otherwise(F.col("payload_bytes")) + F.length(http)).cast("string")),
        F.lit("\r\n"),
    )
    return rows.select(F.concat(head, http, F.when(revisit, "").otherwise(F.col("_payload"))).alias("value"))


def write_archives(pages: DataFrame, path: str) -> None:
    records(pages).write.option("lineSep", BLANK).option("maxRecordsPerFile", RECORDS_A_FILE).option("compression", "gzip").text(path)


def parse(data: bytes):
    """(headers, block) of each record of an archive."""
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        first, *lines = data[at:end].decode().split("\r\n")
        if first != "WARC/1.1":
            raise ValueError(f"no record at byte {at}")
        head = dict(x.split(": ", 1) for x in lines)
        at = end + 4 + int(head["Content-Length"])
        yield head, data[end + 4 : at]
        if data[at : at + 4] != b"\r\n\r\n":
            raise ValueError(f"record not closed at byte {at}")
        at += 4


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """page_id, url, payload_bytes, payload_digest, record_type, refers_to, intact; a response's payload is digested again."""
    import base64
    import gzip
    import hashlib

    def rows(batches):
        for batch in batches:
            for data in batch.column("content"):
                out = []
                for head, block in parse(gzip.decompress(data.as_py())):
                    http, _, payload = block.partition(b"\r\n\r\n")
                    length = int(http.rpartition(b"Content-Length: ")[2])
                    kind, digest = head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha1:")
                    own = base64.b32encode(hashlib.sha1(payload).digest()).decode()
                    out.append((page_of(head["WARC-Record-ID"]), head["WARC-Target-URI"], len(payload) if kind == "response" else length, own if kind == "response" else digest, kind, page_of(head.get("WARC-Refers-To")), kind == "revisit" or (own == digest and len(payload) == length)))
                types = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.bool_())
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True), types, strict=True)] if out else [pa.array([], t) for t in types], names=["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "intact"])

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("content")
    return files.mapInArrow(rows, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, intact boolean")


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS t, sha1(coalesce(html, '')) AS h FROM pages),
d AS (SELECT page_id, strlen(t) AS payload_bytes, array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(((('0x' || substr(h, CAST(i // 4 * 5 + 1 AS INT), 5))::BIGINT >> CAST(15 - 5 * (i % 4) AS INT)) & 31) AS INT) + 1, 1)), '') AS payload_digest FROM p),
m AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest, payload_bytes) AS last FROM d)
SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes, payload_digest, CASE WHEN page_id = last THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id = last THEN NULL ELSE last END AS refers_to FROM m
"""


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    write_archives(table(spark, sf_dir, "pages"), path)
    return read_archives(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
