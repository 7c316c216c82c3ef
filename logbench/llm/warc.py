"""WARC archives: write captures as records, read archives back, assemble transactions, resolve revisits.

A capture is three records: request, response (or revisit, when its payload has been stored already) and metadata, the
first and last pointing to the middle one by WARC-Concurrent-To. Archives are gzip files of WARC/1.1 records. The reader
takes records one by one in file order, trusts Content-Length alone, and assembles captures by joining through the
concurrent-to identifiers into one nested row each.

Null payloads are empty ones. Of equal payloads the smallest key is stored; rows that tie on payload and that key are all
responses. Rows with a null key are stored as captures with no key. An empty table gives an archive without records.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from logbench.llm.common import map_rows, materialize, scratch_dir
from logbench.session import expire

#: Fixed values of the format.
VERSION = "WARC/1.1\r\n"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
DIGITS32 = "0123456789ABCDEFGHIJKLMNOPQRSTUV"

#: Records of one archive file at most.
FILE_RECORDS = 300_000


def base32_sha1(data: Column) -> Column:
    """Bare upper-case base32 SHA-1: ten hexadecimal digits are eight of base 32."""
    digits = F.upper(F.sha1(data))
    parts = [F.lpad(F.conv(F.substring(digits, 1 + 10 * k, 10), 16, 32), 8, "0") for k in range(4)]
    return F.translate(F.concat(*parts), DIGITS32, BASE32)


def urn(role: str, *of: Column) -> Column:
    d = F.md5(F.concat_ws("|", F.lit(role), *of))
    return F.concat(F.lit("<urn:uuid:"), *(p for k, (a, n) in enumerate(((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))) for p in ([F.lit("-")] if k else []) + [F.substring(d, a, n)]), F.lit(">"))


def _record(kind: str | Column, fields: list[tuple[str, Column]], block: Column) -> Column:
    """Version line, fields (null ones left out), block and the first of two closing line ends; the sink adds the second."""
    kind = F.lit(kind) if isinstance(kind, str) else kind
    lines = [F.concat(F.lit("WARC-Type: "), kind, F.lit("\r\n"))]
    lines += [F.coalesce(F.concat(F.lit(f"{name}: "), value.cast("string"), F.lit("\r\n")), F.lit("")) for name, value in fields]
    lines += [F.concat(F.lit("Content-Length: "), F.octet_length(block).cast("string"), F.lit("\r\n\r\n"))]
    return F.concat(F.lit(VERSION), *lines, block, F.lit("\r\n"))


def store(pages: DataFrame, path: str, key: str = "page_id", uri: str = "url", payload: str = "html", date: str = "2024-01-01T00:00:00Z", least_bytes: int = 0) -> None:
    """Write pages as WARC archives under path; equal payloads of at least least_bytes are stored once."""
    body = F.coalesce(F.col(payload).cast("string"), F.lit(""))
    rows = pages.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(uri).cast("string"), F.lit("")).alias("uri"), body.alias("body"))
    rows = rows.withColumn("digest", base32_sha1(F.col("body").cast("binary")))
    first = rows.groupBy("digest").agg(F.min("key").alias("first"), F.count("*").alias("n")).filter("n > 1").select("digest", "first")
    rows = rows.join(first, "digest", "left")
    revisit = (F.octet_length("body") >= least_bytes) & F.col("first").isNotNull() & ~F.col("key").eqNullSafe(F.col("first"))
    uri_line = F.regexp_replace(F.col("uri"), r"[\x00-\x20\x7F]", "%20")
    here = urn("capture", F.col("key").cast("string"), F.col("digest"))
    rows = rows.select("body", "key", "digest", revisit.alias("again"), uri_line.alias("uri"), here.alias("here"), urn("capture", F.col("first").cast("string"), F.col("digest")).alias("there"))
    status = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.octet_length("body").cast("string"), F.lit("\r\n\r\n"))
    common = [("WARC-Target-URI", F.col("uri")), ("WARC-Date", F.lit(date))]
    main = _record(
        F.when(F.col("again"), F.lit("revisit")).otherwise(F.lit("response")),
        [("WARC-Record-ID", F.col("here")), *common, ("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest"))), ("WARC-Refers-To", F.when(F.col("again"), F.col("there"))), ("WARC-Profile", F.when(F.col("again"), F.lit(REVISIT_PROFILE))), ("Content-Type", F.lit("application/http; msgtype=response"))],
        F.concat(status, F.when(F.col("again"), F.lit("")).otherwise(F.col("body"))),
    )
    mine = F.concat_ws("|", F.col("key").cast("string"), F.col("digest"))
    request = _record(
        "request",
        [("WARC-Record-ID", urn("request", mine)), ("WARC-Concurrent-To", F.col("here")), *common, ("Content-Type", F.lit("application/http; msgtype=request"))],
        F.concat(F.lit("GET "), F.col("uri"), F.lit(" HTTP/1.1\r\n\r\n")),
    )
    about = _record(
        "metadata",
        [("WARC-Record-ID", urn("metadata", mine)), ("WARC-Concurrent-To", F.col("here")), *common, ("Content-Type", F.lit("application/warc-fields"))],
        F.concat(F.coalesce(F.concat(F.lit("capture-key: "), F.col("key").cast("string"), F.lit("\r\n")), F.lit("")), F.lit("fetchTimeMs: 0\r\n")),
    )
    records = rows.select(F.explode(F.array(request, main, about)).alias("value"))
    records.write.option("compression", "gzip").option("lineSep", "\r\n").option("maxRecordsPerFile", FILE_RECORDS).text(path)


def sha1_base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


class _Reader:
    """Rebuild records from what stands between version lines; a payload may hold such lines itself."""

    def __init__(self, with_payload: bool):
        self.file, self.parts, self.with_payload = None, [], with_payload

    def __call__(self, rows: list[tuple]) -> Iterable[tuple]:
        for file, value in rows:
            if file != self.file:
                if self.parts:
                    raise ValueError(f"{self.file} ends within a record")
                self.file = file
                if not value:
                    continue
            self.parts.append(bytes(value))
            found = self.complete()
            if found:
                self.parts = []
                yield found

    def finish(self) -> Iterable[tuple]:
        if self.parts:
            raise ValueError(f"{self.file} ends within a record")
        return ()

    def complete(self) -> tuple | None:
        data = self.parts[0] if len(self.parts) == 1 else VERSION.encode().join(self.parts)
        head, gap, rest = data.partition(b"\r\n\r\n")
        if not gap:
            return None
        fields = {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in head.decode("utf-8", "replace").split("\r\n"))}
        size = int(fields["content-length"])
        if len(rest) < size + 4:
            self.parts = [data]
            return None
        block, kind = rest[:size], fields["warc-type"]
        payload = block.partition(b"\r\n\r\n")[2] if kind == "response" else None
        notes = {k.strip(): v.strip() for k, _, v in (line.partition(":") for line in block.decode("utf-8", "replace").split("\r\n"))} if kind == "metadata" else {}
        key = notes.get("capture-key")
        return (
            fields.get("warc-record-id"), kind, fields.get("warc-concurrent-to"), fields.get("warc-refers-to"), fields.get("warc-target-uri"), fields.get("warc-date"),
            (fields.get("warc-payload-digest") or "").removeprefix("sha1:") or None, size, None if payload is None else len(payload), None if payload is None else sha1_base32(payload),
            int(key) if key else None, payload if self.with_payload else None,
        )


RECORD_DDL = "record_id string, type string, concurrent_to string, refers_to string, uri string, date string, digest string, block_bytes long, payload_bytes long, payload_digest string, capture_key long, payload binary"


def records(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """One row per record of the gzip archives under path. Gzip files are not split, so a task reads whole files in order."""
    chunks = spark.read.option("lineSep", VERSION).text(path).select(F.input_file_name().alias("file"), F.col("value").cast("binary").alias("value"))
    return map_rows(chunks, lambda: _Reader(with_payload), RECORD_DDL)


def captures(found: DataFrame) -> DataFrame:
    """Join request, response or revisit, and metadata of each capture; one nested row each.

    capture_id; response: struct of the response or revisit (null when only others point to it); requests and metadata:
    arrays of structs. Repeats of a capture share its id and give one row each.
    """
    kept = F.struct("record_id", "type", "refers_to", "uri", "date", "digest", "block_bytes", "payload_bytes", "payload_digest", "capture_key", "payload")
    gathered = found.groupBy(F.coalesce("concurrent_to", "record_id").alias("capture_id")).agg(
        F.collect_list(F.when(F.col("type").isin("response", "revisit"), kept)).alias("responses"),
        F.collect_list(F.when(F.col("type") == "request", kept)).alias("requests"),
        F.collect_list(F.when(F.col("type") == "metadata", kept)).alias("metadata"),
    )
    return gathered.select("capture_id", F.explode_outer("responses").alias("response"), "requests", "metadata")


def resolved(spark: SparkSession, path: str) -> DataFrame:
    """Per capture read back: key, payload size and digest (a revisit's from the response it refers to), type, refers_to."""
    flat = captures(records(spark, path, with_payload=False)).select(
        F.col("capture_id"), F.element_at(F.col("metadata.capture_key"), 1).alias("page_id"), F.col("response.type").alias("record_type"),
        F.col("response.refers_to").alias("target"), F.col("response.payload_bytes").alias("payload_bytes"), F.col("response.payload_digest").alias("payload_digest"),
    )
    flat = materialize(flat)
    out = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    stored = flat.filter("record_type = 'response'").withColumn("refers_to", F.lit(None).cast("long")).select(*out)
    originals = flat.filter("record_type = 'response'").groupBy(F.col("capture_id").alias("target")).agg(F.min("page_id").alias("refers_to"), F.min("payload_bytes").alias("payload_bytes"), F.min("payload_digest").alias("payload_digest"))
    again = flat.filter("record_type = 'revisit'").select("page_id", "record_type", "target").join(originals, "target", "left").select(*out)
    return stored.unionByName(again)


def round_trip(pages: DataFrame, **options) -> DataFrame:
    """Store pages in the shared scratch folder, read the archives back and resolve them."""
    spark = pages.sparkSession
    path = f"{scratch_dir(spark)}/warc-{uuid.uuid4().hex}"
    store(pages, path, **options)
    expire(spark, path)
    return resolved(spark, path)


def oracle() -> str:
    """DuckDB SQL of round_trip over pages: base32 of SHA-1 from four groups of forty bits."""
    places = ", ".join(str(p) for p in range(35, -1, -5))
    digit = f"list_aggregate(list_transform([{places}], lambda k: substr('{BASE32}', (1 + ((v >> k) & 31))::BIGINT, 1)), 'string_agg', '')"
    groups = " || ".join(digit.replace("(v >> k)", f"((('0x' || substr(h, {1 + 10 * k}, 10))::BIGINT) >> k)") for k in range(4))
    return f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS body, sha1(coalesce(html, '')) AS h FROM pages),
d AS (SELECT page_id, strlen(body)::BIGINT AS payload_bytes, {groups} AS payload_digest, min(page_id) OVER (PARTITION BY body) AS f FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id = f THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id = f THEN NULL ELSE f END AS refers_to FROM d
"""
