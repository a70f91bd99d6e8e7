"""A content-addressed web archive.

Payload bytes are stored once, in a table of blobs keyed by their SHA-256; exact record headers are stored
apart, one per record, with the digest of the payload they belong to. Reading verifies every blob against
its key, then joins headers to blobs, so the original records come back byte for byte, and what is told of a
record is read from its rebuilt bytes. Of records with equal payloads, the one of the largest page_id is the
response; the others are revisits that refer to it.

Skew: which record holds a payload is decided on digests only, with map-side maxima. Payloads that occur
once, nearly all, are written straight from the scan; only those that occur several times are checked
against the list of such digests, which is broadcast below BROADCAST_ROWS rows and shuffled beyond. On
reading, the records of a payload that very many share are dealt over several tasks.

Defined results: null html is an empty payload; records of equal page_id and payload count as several, one
of them the response; a null page_id loses to any other; a null url gives a record without a target;
line breaks in urls are percent-encoded; record ids are unique whatever the page_ids are; an empty table
gives an empty archive; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import durable, hot_keys, row_count_at_most, spread_join

#: About 50 bytes each.
BROADCAST_ROWS = 200_000
#: Fixed values of the format.
VERSION, REVISIT_PROFILE, BASE32 = "WARC/1.1", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
NL = "\r\n"


def base32_of_hex(hexed: Column) -> Column:
    """Upper-case base32 of 40 hex digits (20 bytes)."""
    letters = []
    for group in range(4):
        bits = F.conv(F.substring(hexed, 10 * group + 1, 10), 16, 10).cast("long")
        letters += [F.substring(F.lit(BASE32), F.shiftright(bits, 35 - 5 * k).bitwiseAND(F.lit(31)).cast("int") + F.lit(1), F.lit(1)) for k in range(8)]
    return F.concat(*letters)


def _payload(html: Column) -> Column:
    return F.coalesce(html, F.lit("")).cast("binary")


@dataclass
class Archive:
    """headers: page_id, digest, header (all bytes of the record before its payload); blobs: digest, payload."""

    headers: DataFrame
    blobs: DataFrame


def write_archive(pages: DataFrame, date: str = "2026-01-01T00:00:00Z", least_bytes: int = 0) -> Archive:
    """Write both tables. Payloads shorter than least_bytes aren't shared: each is a response with a blob of its own address."""
    body = _payload(F.col("html"))
    slim = durable(
        pages.select(
            F.col("page_id").cast("long"), F.regexp_replace(F.regexp_replace("url", "\r", "%0D"), "\n", "%0A").alias("url"),
            F.octet_length(body).cast("long").alias("bytes"), F.sha2(body, 256).alias("digest"), F.sha1(body).alias("sha1"), F.monotonically_increasing_id().alias("record"),
        ),
        "digests",
    )
    groups = durable(slim.groupBy("digest").agg(F.max(F.struct(F.col("page_id"), F.col("record"))).alias("holder"), F.count(F.lit(1)).alias("rows")), "holders")
    held = spread_join(slim, groups.select("digest", "holder"), "digest", hot_keys(groups, "digest", slim.count()), F.xxhash64("record")).withColumn("is_response", (F.col("record") == F.col("holder.record")) | (F.col("bytes") < least_bytes))
    sha1 = base32_of_hex(F.col("sha1"))
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{NL}Content-Type: text/html; charset=utf-8{NL}Content-Length: "), F.col("bytes"), F.lit(NL + NL))
    urn = lambda c, record: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("none")), F.lit(":"), record.cast("string"), F.lit(">"))
    header = F.concat(
        F.lit(f"{VERSION}{NL}WARC-Type: "), F.when(F.col("is_response"), "response").otherwise("revisit"),
        F.lit(f"{NL}WARC-Record-ID: "), urn(F.col("page_id"), F.col("record")), F.lit(f"{NL}WARC-Date: {date}"),
        F.coalesce(F.concat(F.lit(f"{NL}WARC-Target-URI: "), F.col("url")), F.lit("")),
        F.lit(f"{NL}WARC-Payload-Digest: sha1:"), sha1,
        F.when(F.col("is_response"), "").otherwise(F.concat(F.lit(f"{NL}WARC-Profile: {REVISIT_PROFILE}{NL}WARC-Refers-To: "), urn(F.col("holder.page_id"), F.col("holder.record")))),
        F.lit(f"{NL}Content-Type: application/http;msgtype=response{NL}Content-Length: "),
        F.octet_length(http) + F.when(F.col("is_response"), F.col("bytes")).otherwise(0), F.lit(NL + NL), http,
    )
    headers = durable(held.select("page_id", "record", "digest", header.alias("header")), "headers")
    return Archive(headers, durable(_blobs(pages, groups), "blobs"))


def _blobs(pages: DataFrame, groups: DataFrame) -> DataFrame:
    """digest, payload: each payload once."""
    shared = durable(groups.filter(F.col("rows") > 1).select(F.col("digest").alias("shared"), F.col("holder.page_id").alias("holder")), "shared")
    if row_count_at_most(shared, BROADCAST_ROWS):
        shared = F.broadcast(shared)
    body = _payload(F.col("html"))
    all_rows = pages.select(F.col("page_id").cast("long"), body.alias("payload"), F.sha2(body, 256).alias("digest"))
    seen = all_rows.join(shared, F.col("digest") == F.col("shared"), "left")
    single = seen.filter(F.col("shared").isNull()).select("digest", "payload")
    # equal page_ids may still hold several copies: one row per digest is left of these few
    several = seen.filter(F.col("shared").isNotNull() & F.col("page_id").eqNullSafe(F.col("holder"))).select("digest", "payload").groupBy("digest").agg(F.max("payload").alias("payload"))
    return single.unionByName(several)


def verified_blobs(blobs: DataFrame) -> DataFrame:
    """digest, payload of each blob as read; fails on a blob whose bytes don't hash to its address."""
    ok = F.sha2("payload", 256) == F.col("digest")
    return blobs.select(F.when(ok, F.col("digest")).otherwise(F.raise_error(F.concat(F.lit("blob doesn't match its digest "), F.col("digest")))).alias("digest"), "payload")


def _field(name: str) -> Column:
    got = F.regexp_extract("header", rf"\r\n{name}: ([^\r\n]*)\r\n", 1)
    return F.when(got == "", None).otherwise(got)


def rebuilt(archive: Archive) -> DataFrame:
    """header, payload of every record: headers joined to verified blobs. A record without its blob fails."""
    counts = archive.headers.groupBy("digest").agg(F.count(F.lit(1)).alias("rows"))
    hot = hot_keys(counts, "digest", archive.headers.count())
    alone = archive.headers.select("digest").distinct().join(archive.blobs.select("digest"), "digest", "left_anti")
    if not row_count_at_most(alone, 0):
        raise ValueError("a record's payload isn't in the archive")
    return spread_join(archive.headers.select("page_id", "record", "digest", "header"), verified_blobs(archive.blobs), "digest", hot, F.xxhash64("record"))


def reconstruct(archive: Archive, full_payloads: bool = True) -> DataFrame:
    """page_id, record_type, raw: the record's bytes. With full_payloads, revisits come with their payload too, as the pages had it."""
    kind = _field("WARC-Type")
    body = F.col("payload") if full_payloads else F.when(kind == "response", F.col("payload")).otherwise(F.lit(b""))
    return rebuilt(archive).select("page_id", kind.alias("record_type"), F.concat(F.col("header").cast("binary"), body, F.lit((NL + NL).encode())).alias("raw"))


def read_index(archive: Archive) -> DataFrame:
    """What the rebuilt records say: page_id, payload_bytes, payload_digest, record_type, refers_to.

    The digest is that of the payload behind the header, and fails where the header tells another; so does a Content-Length
    that isn't the length of the record's block.
    """
    told = F.substring_index(_field("WARC-Payload-Digest"), ":", -1)
    number = lambda name: F.regexp_extract(F.coalesce(_field(name), F.lit("")), r"^<urn:page:(-?\d+):\d+>$", 1)
    long_or_null = lambda c: F.when(c == "", None).otherwise(c).cast("long")
    # the record's own header ends at the first blank line; the HTTP header behind it belongs to the block
    http = F.octet_length("header") - F.octet_length(F.substring_index("header", NL + NL, 1)) - F.lit(len(NL + NL))
    block = http + F.when(F.col("kind") == "response", F.octet_length("payload")).otherwise(0)
    length = F.regexp_extract("header", r"\r\nContent-Length: (\d+)\r\n", 1).cast("long")
    read = rebuilt(archive).select("header", "payload", _field("WARC-Type").alias("kind"), base32_of_hex(F.sha1("payload")).alias("sha1"))
    whole = (told == F.col("sha1")) & (length == block)
    return read.select(
        long_or_null(number("WARC-Record-ID")).alias("page_id"), F.octet_length("payload").cast("long").alias("payload_bytes"),
        F.when(whole, told).otherwise(F.raise_error(F.lit("a header and its payload disagree"))).alias("payload_digest"),
        F.col("kind").alias("record_type"), long_or_null(number("WARC-Refers-To")).alias("refers_to"),
    )


def export_files(archive: Archive, path: str, records_per_file: int = 20_000) -> None:
    """Archive files of plain records (revisits without payload), on any file system Spark writes to."""
    raw = reconstruct(archive, full_payloads=False).select(F.expr("cast(substring(raw, 1, length(raw) - 4) as string)").alias("value"))
    raw.write.option("lineSep", NL + NL).option("maxRecordsPerFile", records_per_file).text(path)


def split_records(data: bytes) -> Iterator[tuple[bytes, bytes, int]]:
    """(WARC header, block, offset) of each record of a file; Content-Length alone says where a block ends."""
    at = 0
    while at < len(data):
        if not data.startswith(b"WARC/", at):
            raise ValueError(f"no record at byte {at}")
        end = data.index(b"\r\n\r\n", at) + 4
        fields = dict(x.split(b": ", 1) for x in data[at:end].split(b"\r\n")[1:] if b": " in x)
        stop = end + int(fields[b"Content-Length"])
        if data[stop : stop + 4] != b"\r\n\r\n":
            raise ValueError(f"the record at byte {at} doesn't end where it says")
        yield data[at:end], data[end:stop], at
        at = stop + 4


def read_files(spark: SparkSession, path: str) -> DataFrame:
    """path, offset, header, block of every record under path."""

    def parsed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                rows = [{"path": batch.column(0)[i].as_py(), "offset": at, "header": h, "block": b} for h, b, at in split_records(batch.column(1)[i].as_py())]
                yield pa.RecordBatch.from_pylist(rows, pa.schema([("path", pa.string()), ("offset", pa.int64()), ("header", pa.binary()), ("block", pa.binary())]))

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("path", "content")
    return files.mapInArrow(parsed, "path string, offset long, header binary, block binary")


ORACLE_SQL = rf"""
WITH p AS (SELECT row_number() OVER () AS k, page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT k, page_id, octet_length(encode(html)) AS payload_bytes, sha1(html) AS hex, html FROM p),
h AS (SELECT *, first_value(k) OVER (PARTITION BY html ORDER BY page_id DESC NULLS LAST, k DESC) AS holder, first_value(page_id) OVER (PARTITION BY html ORDER BY page_id DESC NULLS LAST, k DESC) AS first_id FROM d)
SELECT page_id, payload_bytes::BIGINT AS payload_bytes,
  array_to_string(list_transform(range(32), lambda i: substr('{BASE32}', 1 + ((('0x' || substr(hex, 1 + 10 * (i // 8)::INT, 10))::BIGINT >> (35 - 5 * (i % 8))::INT) & 31)::INT, 1)), '') AS payload_digest,
  CASE WHEN k = holder THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN k <> holder THEN first_id END AS refers_to
FROM h"""
