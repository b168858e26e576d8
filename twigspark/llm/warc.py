"""WARC transactions: archives are written with a request, a response (or revisit) and a metadata record for each capture, and
read back by joining the records of a capture through their concurrent-to identifiers into one nested row.

Writing is built from DataFrame functions and Spark's text writer (a record ends with two line ends, the writer's row
separator), so archives can be in any store that Spark writes to. Reading parses whole archive files, whose size the writer
bounds, in Arrow batches; payloads are digested where they are parsed and only travel if asked for.

Captures with equal payloads are stored once: the one with the largest page id is the response, the others are revisits that
refer to it and carry no payload. What their full payload was (length) stands in their metadata record.

Defined cases: null html is an empty payload (also deduplicated, if payloads from 0 bytes on are); null url becomes an empty
target; line ends in a url are dropped, so that no header can be forged; null page ids are written as an empty field and come
back null; among repeated rows one is the response; payload bytes may hold anything, record ends included, since lengths rule;
an empty table gives archives without records and an empty result; further columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twigspark.llm.common import fresh_path, settled

#: Fixed values of the archive format.
VERSION = "WARC/1.1"
LINE = "\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

#: Equal payloads of at least so many bytes are stored once.
DEDUP_FROM = 0
#: Payload bytes of one archive file, about; bounds what a reading task holds.
FILE_BYTES = 16 << 20
CAPTURED = "2024-01-01T00:00:00Z"

RECORD = "record_id string, concurrent_to string, kind string, target_uri string, refers_to string, page_id long, payload_bytes long, payload_digest string, full_bytes long, headers map<string,string>, payload binary"


def base32_sha1(data: Column) -> Column:
    """SHA-1 in bare upper-case base32: 40 hex digits are four groups of 40 bits, each eight digits."""
    digest = F.sha1(data)
    parts = []
    for g in range(4):
        value = F.conv(F.substring(digest, 10 * g + 1, 10), 16, 10).cast("long")
        for d in range(8):
            at = F.shiftright(value, 35 - 5 * d).bitwiseAND(F.lit(31).cast("long")).cast("int") + 1
            parts.append(F.substring(F.lit(ALPHABET), at, F.lit(1)))
    return F.concat(*parts)


def _record(headers: list[tuple[str, Column]], block: Column) -> Column:
    lines = [F.lit(VERSION + LINE)]
    for name, value in [*headers, ("Content-Length", F.octet_length(block).cast("string"))]:
        lines += [F.lit(f"{name}: "), value, F.lit(LINE)]
    return F.concat(*lines, F.lit(LINE), block)


def with_revisits(captures: DataFrame, from_bytes: int = DEDUP_FROM) -> DataFrame:
    """Adds ``_first`` (struct of page id and row of the response) to rows with ``page_id, _row, payload, digest, bytes``.
    One winner for each digest is found by a partial aggregation; only digests seen twice are joined back."""
    large = captures.where(F.col("bytes") >= from_bytes)
    winners = large.groupBy(F.col("digest").alias("_digest")).agg(F.count("*").alias("_n"), F.max(F.struct("page_id", "_row")).alias("_first")).where("_n > 1").drop("_n")
    return captures.join(winners, (F.col("digest") == F.col("_digest")) & (F.col("bytes") >= from_bytes), "left").drop("_digest")


def transaction_records(pages: DataFrame, from_bytes: int = DEDUP_FROM) -> DataFrame:
    """``record`` (text of one WARC record): three rows for every page, linked by concurrent-to identifiers."""
    rows = pages.select("page_id", "url", F.coalesce(F.col("html").cast("string"), F.lit("")).alias("payload")).withColumn("_row", F.monotonically_increasing_id())
    rows = rows.withColumn("digest", base32_sha1(F.col("payload").cast("binary"))).withColumn("bytes", F.octet_length("payload").cast("long"))
    seen = with_revisits(rows, from_bytes)
    revisit = F.col("_first").isNotNull() & (F.col("_first._row") != F.col("_row"))
    urn = lambda kind, row: F.concat(F.lit(f"<urn:twig:{kind}:"), row.cast("string"), F.lit(">"))
    uri = F.regexp_replace(F.coalesce("url", F.lit("")), r"[\r\n]", "")
    number = F.coalesce(F.col("page_id").cast("string"), F.lit(""))
    own = urn("response", F.col("_row"))
    common = lambda kind, name: [("WARC-Type", kind), ("WARC-Record-ID", name), ("WARC-Date", F.lit(CAPTURED)), ("WARC-Target-URI", uri)]
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{LINE}Content-Type: text/html; charset=utf-8{LINE}Content-Length: "), F.col("bytes").cast("string"), F.lit(LINE + LINE))
    digest = F.concat(F.lit("sha1:"), F.col("digest"))
    answer = ("Content-Type", F.lit("application/http; msgtype=response"))
    response = _record([*common(F.lit("response"), own), ("WARC-Payload-Digest", digest), answer], F.concat(http, F.col("payload")))
    first = F.coalesce(F.col("_first.page_id").cast("string"), F.lit(""))
    again = _record([*common(F.lit("revisit"), own), ("WARC-Payload-Digest", digest), ("WARC-Profile", F.lit(PROFILE)), ("WARC-Refers-To", urn("response", F.col("_first._row"))), answer], http)
    ask = _record([*common(F.lit("request"), urn("request", F.col("_row"))), ("WARC-Concurrent-To", own), ("Content-Type", F.lit("application/http; msgtype=request"))], F.concat(F.lit("GET "), uri, F.lit(f" HTTP/1.1{LINE}{LINE}")))
    fields = F.concat(F.lit("page-id: "), number, F.lit(f"{LINE}payload-bytes: "), F.col("bytes").cast("string"), F.lit(f"{LINE}first-page-id: "), F.when(revisit, first).otherwise(""), F.lit(LINE))
    about = _record([*common(F.lit("metadata"), urn("metadata", F.col("_row"))), ("WARC-Concurrent-To", own), ("Content-Type", F.lit("application/warc-fields"))], fields)
    return seen.select(F.explode(F.array(ask, F.when(revisit, again).otherwise(response), about)).alias("record"))


def write_archives(pages: DataFrame, path: str, from_bytes: int = DEDUP_FROM, file_bytes: int = FILE_BYTES) -> None:
    """Write the transactions of ``pages`` as gzip-compressed WARC files of about ``file_bytes`` of payload. Records need not
    be with the others of their capture: readers join them."""
    shape = pages.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length(F.col("html").cast("string"))), F.lit(0)).alias("b")).first()
    most = max(3, 3 * shape["n"] * file_bytes // max(1, shape["b"]))
    records = transaction_records(pages, from_bytes)
    records.write.option("lineSep", LINE + LINE).option("compression", "gzip").option("maxRecordsPerFile", most).text(path)


def parse_records(data: bytes) -> Iterator[dict]:
    """The records of one archive (gzip members, or plain). Content-Length alone says where a block ends; a truncated last
    record is dropped."""
    if data[:2] == b"\x1f\x8b":
        data = gzip.decompress(data)
    at, end = 0, len(data)
    while True:
        while data.startswith(b"\r\n", at):
            at += 2
        stop = data.find(b"\r\n\r\n", at)
        if at >= end or stop < 0:
            return
        lines = data[at:stop].decode("utf-8", "replace").split("\r\n")
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        length = int(headers.get("content-length", 0))
        begin = stop + 4
        if begin + length > end:
            return
        yield {"headers": headers, "block": data[begin : begin + length]}
        at = begin + length


def _number(text: str | None) -> int | None:
    return int(text) if text else None


def _row(record: dict, with_payload: bool) -> tuple:
    headers, block = record["headers"], record["block"]
    kind = headers.get("warc-type")
    page = full = first = payload = digest = None
    if kind == "response":
        payload = block.partition(b"\r\n\r\n")[2]
        digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
    elif kind == "revisit":
        digest = headers.get("warc-payload-digest", "").partition(":")[2]
    elif kind == "metadata":
        fields = {k.strip(): v.strip() for k, _, v in (x.partition(":") for x in block.decode("utf-8", "replace").split("\r\n") if x)}
        page, full, first = _number(fields.get("page-id")), _number(fields.get("payload-bytes")), fields.get("first-page-id") or None
    concurrent = headers.get("warc-concurrent-to")
    length = None if payload is None else len(payload)
    return headers.get("warc-record-id"), concurrent, kind, headers.get("warc-target-uri"), first, page, length, digest, full, headers, payload if with_payload else None


def read_records(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """One row for each record of the archives below ``path``."""
    columns = [x.split()[0] for x in RECORD.split(", ")]

    def parse(batches):
        for batch in batches:
            for data in batch["content"]:
                rows = []
                for record in parse_records(bytes(data)):
                    rows.append(_row(record, with_payload))
                    if len(rows) >= 2000:
                        yield _frame(rows, columns)
                        rows = []
                yield _frame(rows, columns)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt*").load(path).select("content")
    return files.mapInPandas(parse, RECORD)


def _frame(rows: list[tuple], columns: list[str]) -> pd.DataFrame:
    frame = pd.DataFrame(rows, columns=columns)
    for c in ("page_id", "payload_bytes", "full_bytes"):
        frame[c] = frame[c].astype("Int64")
    return frame


def assemble(records: DataFrame) -> DataFrame:
    """One nested row for each capture: ``capture_id, page_id, response, request, metadata``. Requests and metadata name the
    response (or revisit) they are concurrent to; a response that names another record instead takes part under that name.
    A record whose partners are missing still gives a row."""
    answer = F.col("kind").isin("response", "revisit", "resource")
    capture = F.coalesce("concurrent_to", "record_id")
    inner = F.struct("record_id", "kind", "target_uri", "payload_bytes", "payload_digest", "payload")
    return records.groupBy(capture.alias("capture_id")).agg(
        F.max("page_id").alias("page_id"),
        F.first(F.when(answer, inner), True).alias("response"),
        F.first(F.when(F.col("kind") == "request", F.struct("record_id", "target_uri", "headers")), True).alias("request"),
        F.first(F.when(F.col("kind") == "metadata", F.struct("record_id", "full_bytes", "refers_to")), True).alias("metadata"),
    )


def captures_query(pages: DataFrame) -> DataFrame:
    """Write the archives of ``pages``, read them back, and describe every capture."""
    path = fresh_path(pages.sparkSession, "warc")
    write_archives(settled(pages.select("page_id", "url", "html")), path)
    whole = assemble(read_records(pages.sparkSession, path, with_payload=False))
    answer = F.col("response")
    revisit = answer["kind"] == "revisit"
    return whole.select("page_id", F.when(revisit, F.col("metadata.full_bytes")).otherwise(answer["payload_bytes"]).alias("payload_bytes"), answer["payload_digest"].alias("payload_digest"), answer["kind"].alias("record_type"), F.when(revisit, F.col("metadata.refers_to")).cast("long").alias("refers_to"))


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h, row_number() OVER (PARTITION BY coalesce(html, '') ORDER BY page_id DESC NULLS LAST) AS n,
   first_value(page_id) OVER (PARTITION BY coalesce(html, '') ORDER BY page_id DESC NULLS LAST) AS top FROM pages),
x AS (SELECT *, sha1(encode(h)) AS s FROM p)
SELECT page_id, strlen(h)::BIGINT AS payload_bytes,
   list_aggregate(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((('0x' || substr(s, (i // 8 * 10 + 1)::INTEGER, 10))::BIGINT >> (35 - 5 * (i % 8))::INTEGER) & 31)::INTEGER + 1, 1)), 'string_agg', '') AS payload_digest,
   CASE WHEN n = 1 THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN n > 1 THEN top END AS refers_to FROM x
"""
