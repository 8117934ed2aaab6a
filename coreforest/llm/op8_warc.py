"""Web archives with revisit resolution.

Headers (page_id, digest, length), not payloads, are grouped by payload digest; of equal payloads of at least
`min_bytes` bytes the record with the largest page_id stays a response and the others become revisit records that refer
to it.  Records get fresh headers and are written by Spark's own committed writer (a lost task is simply run again), then
the archives are read back and every response's digest is checked.

Layout: an archive part is a gzip stream of WARC/1.0 records, as Spark's writer makes it; a part holds at most a shuffle or
scan partition of pages, which Spark bounds by bytes, and RECORDS_PER_FILE records.  It is read as a stream, one record's
header and a piece of its block at a time.  White space and controls in a URL, which would end its header, become %20.
A response block is an HTTP status line with headers and
the payload; a revisit block has the HTTP headers alone.  `X-Page-Id` and `X-Payload-Length` are extension fields.

Nulls: a null html is an empty payload, a null url leaves WARC-Target-URI out, a null page_id leaves X-Page-Id out and
such a record is never merged.  Repeated rows each give a record: copies of the winning (page_id, payload) row are all
responses.  An empty table gives an archive without records and an empty result.
"""

from __future__ import annotations

import gzip
import hashlib
import io
from collections.abc import Iterator
from itertools import islice
from typing import BinaryIO

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest.llm import shared

MIN_BYTES = 1000
RECORDS_PER_FILE = 5000
HTTP = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.0/revisit/identical-payload-digest"
READ = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to_id string, record_id string"


def _record_id(page_id, digest):
    h = F.sha1(F.concat_ws(":", page_id.cast("string"), digest))
    part = lambda a, n: F.substring(h, a, n)
    return F.concat_ws("-", part(1, 8), part(9, 4), part(13, 4), part(17, 4), part(21, 12))


def resolved(pages: DataFrame, min_bytes: int = MIN_BYTES) -> DataFrame:
    """pages plus payload_bytes, payload_digest, refers_to and refers_url (null for responses)."""
    html = F.coalesce("html", F.lit(""))
    rows = pages.select("page_id", "url", html.alias("html"))
    rows = rows.withColumn("payload_bytes", F.octet_length("html").cast("long")).withColumn("payload_digest", F.sha1(F.encode("html", "UTF-8")))
    heads = rows.select("page_id", "payload_digest", "url").where((F.col("payload_bytes") >= min_bytes) & F.col("page_id").isNotNull())
    last = F.max(F.struct("page_id", "url")).alias("last")
    groups = shared.stored(heads.groupBy("payload_digest").agg(last, F.min("page_id").alias("least"), F.count(F.lit(1)).alias("size")), "digests")
    total = groups.agg(F.sum("size")).first()[0] or 0
    winners = groups.where("least < last.page_id").select("payload_digest", F.col("last.page_id").alias("refers_to"), F.col("last.url").alias("refers_url"), "size")
    revisits = shared.hot_join(heads.drop("url"), winners, ["payload_digest"], "size", total).where("page_id < refers_to").distinct()
    return rows.join(revisits, ["page_id", "payload_digest"], "left")


def records(pages: DataFrame, date: str) -> DataFrame:
    """One text per record of `resolved` pages, without the closing blank lines."""
    head = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))
    uri = lambda c: F.regexp_replace(F.trim(c), r"[\x00-\x20\x7f]", "%20")
    revisit = F.col("refers_to").isNotNull()
    block = F.when(revisit, F.lit(HTTP)).otherwise(F.concat(F.lit(HTTP), F.col("html")))
    uuid = lambda page_id: F.concat(F.lit("<urn:uuid:"), _record_id(page_id, F.col("payload_digest")), F.lit(">"))
    length = F.octet_length(F.lit(HTTP)) + F.when(revisit, 0).otherwise(F.col("payload_bytes"))
    parts = [
        F.lit("WARC/1.0\r\n"),
        head("WARC-Type", F.when(revisit, "revisit").otherwise("response")),
        head("WARC-Record-ID", uuid(F.col("page_id"))),
        F.coalesce(head("X-Page-Id", F.col("page_id").cast("string")), F.lit("")),
        head("WARC-Date", F.lit(date)),
        F.coalesce(head("WARC-Target-URI", uri("url")), F.lit("")),
        head("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("payload_digest"))),
        head("X-Payload-Length", F.col("payload_bytes").cast("string")),
        F.when(revisit, F.concat(head("WARC-Profile", F.lit(PROFILE)), head("WARC-Refers-To", uuid(F.col("refers_to"))), F.coalesce(head("WARC-Refers-To-Target-URI", uri("refers_url")), F.lit("")), head("WARC-Refers-To-Date", F.lit(date)), head("X-Refers-To-Page-Id", F.col("refers_to").cast("string")))).otherwise(""),
        head("Content-Type", F.lit("application/http;msgtype=response")),
        head("Content-Length", length.cast("string")),
        F.lit("\r\n"),
        block,
    ]
    return pages.select(F.concat(*parts).alias("value"))


def write(pages: DataFrame, path: str, date: str = "2024-01-01T00:00:00Z", min_bytes: int = MIN_BYTES) -> None:
    """Writes deduplicated archives; the record separator is the blank-line pair that WARC asks for."""
    out = records(resolved(pages, min_bytes), date).write.option("lineSep", "\r\n\r\n").option("compression", "gzip")
    out.option("maxRecordsPerFile", RECORDS_PER_FILE).mode("overwrite").text(path)


def parse(stream: BinaryIO, piece: int = 1 << 20) -> Iterator[tuple]:
    """(page_id, url, record_type, payload_bytes, payload_digest, refers_to, record_id) of each record of an archive."""
    while first := stream.readline():
        if first != b"WARC/1.0\r\n":
            raise ValueError(f"no record: {first[:40]!r}")
        fields = {}
        while (line := stream.readline()) != b"\r\n":
            name, found, value = line.decode("utf-8").removesuffix("\r\n").partition(": ")
            if not found:
                raise ValueError(f"no header: {line[:40]!r}")
            fields[name] = value
        left, skip, sha = int(fields["Content-Length"]), len(HTTP), hashlib.sha1()
        while left:
            part = stream.read(min(piece, left))
            if not part:
                raise ValueError(f"{fields['WARC-Record-ID']} ends early")
            left -= len(part)
            sha.update(part[skip:])
            skip = max(0, skip - len(part))
        stream.read(4)
        digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
        if fields["WARC-Type"] == "response" and sha.hexdigest() != digest:
            raise ValueError(f"payload of {fields['WARC-Record-ID']} does not match its digest")
        page = fields.get("X-Page-Id")
        yield (page and int(page), fields.get("WARC-Target-URI"), fields["WARC-Type"], int(fields["X-Payload-Length"]), digest, fields.get("X-Refers-To-Page-Id"), fields["WARC-Record-ID"])


def read(spark: SparkSession, path: str) -> DataFrame:
    """A row per record of the archives under `path`; a part's compressed bytes and a record are in memory at a time."""

    def parsed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        columns = ["page_id", "url", "record_type", "payload_bytes", "payload_digest", "refers_to_id", "record_id"]
        for batch in batches:
            for content in batch["content"]:
                found = parse(io.BufferedReader(gzip.GzipFile(fileobj=io.BytesIO(content))))
                while rows := list(islice(found, 10_000)):
                    yield pd.DataFrame(rows, columns=columns).astype({"page_id": "Int64"})

    return spark.read.format("binaryFile").load(path).where("length > 0").select("content").mapInPandas(parsed, READ)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared.folder(spark, "warc")
    write(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"), path)
    return read(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", F.col("refers_to_id").cast("long").alias("refers_to"))


ORACLE = f"""
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes, sha1(encode(coalesce(html, ''))) AS payload_digest FROM pages),
w AS (SELECT payload_digest, max(page_id) AS top FROM p WHERE payload_bytes >= {MIN_BYTES} GROUP BY payload_digest)
SELECT page_id, payload_bytes, p.payload_digest, CASE WHEN page_id < top THEN 'revisit' ELSE 'response' END AS record_type,
    CASE WHEN page_id < top THEN top END AS refers_to
FROM p LEFT JOIN w ON p.payload_digest = w.payload_digest AND p.payload_bytes >= {MIN_BYTES}"""
