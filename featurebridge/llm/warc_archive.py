"""Content-addressed WARC archive: payload bytes once by verified digest, exact record headers apart, records by joins.

An archive is a folder with ``payloads`` (digest, SHA-256, bytes; one row a distinct payload) and ``records`` (id, the exact
header block of the record, digest, what it revisits).  Reading joins the two on the digest and recomputes the digest of every
payload.  ``export_warc`` writes ordinary WARC files of the records and ``import_warc`` parses them again by Content-Length.
"""

from __future__ import annotations

import gzip
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Steps, drop_rows, each_copy, new_path

CRLF = "\r\n"
#: The digits of base 32 in conv() and in RFC 4648.
_CONV_DIGITS, _BASE32_DIGITS = "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"


def base32_sha1(data: Column) -> Column:
    """Upper-case base 32 of the SHA-1: 160 bits are four groups of 40, each ten hex or eight base-32 digits."""
    hexed = F.sha1(data)
    part = lambda k: F.lpad(F.conv(F.substring(hexed, 10 * k + 1, 10), 16, 32), 8, "0")
    return F.translate(F.concat(*[part(k) for k in range(4)]), _CONV_DIGITS, _BASE32_DIGITS)


def _record_id(page_id: Column, url: Column, copy: Column) -> Column:
    """A UUID URN made from the row and its payload's digest, so that archiving again gives the same names; ``copy`` numbers equal rows."""
    h = F.md5(F.concat_ws(" ", F.lit("record"), F.coalesce(page_id.cast("string"), F.lit("-")), copy.cast("string"), F.col("payload_digest"), F.coalesce(url, F.lit(""))).cast("binary"))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *[F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]), F.lit(">"))


def _one_line(url: Column) -> Column:
    return F.regexp_replace(F.coalesce(url, F.lit("")), r"[\r\n]+", " ")


def _headers(date: str) -> Column:
    """The exact header block of a record, up to and with its empty line."""
    line = lambda name, value: F.concat(F.lit(name + ": "), value, F.lit(CRLF))
    revisit = F.col("record_type") == "revisit"
    none = F.lit("")
    return F.concat(
        F.lit("WARC/1.1" + CRLF),
        line("WARC-Type", F.col("record_type")),
        line("WARC-Record-ID", _record_id(F.col("page_id"), F.col("url"), F.col("copy"))),
        line("WARC-Date", F.lit(date)),
        line("WARC-Target-URI", _one_line(F.col("url"))),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("payload_digest"))),
        F.when(revisit, line("WARC-Profile", F.lit("http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"))).otherwise(none),
        F.when(revisit, line("WARC-Refers-To", _record_id(F.col("first.page_id"), F.col("first.url"), F.lit(1)))).otherwise(none),
        line("Page-ID", F.coalesce(F.col("page_id").cast("string"), none)),
        line("Content-Type", F.lit("text/html; charset=utf-8")),
        line("Content-Length", F.when(revisit, F.lit("0")).otherwise(F.col("payload_bytes").cast("string"))),
        F.lit(CRLF),
    )


_SAME = ["payload_digest", "sha256", "payload_bytes"]


def _digests(payload: Column) -> dict[str, Column]:
    return {"payload_digest": base32_sha1(payload), "sha256": F.sha2(payload, 256), "payload_bytes": F.octet_length(payload).cast("long")}


def write_archive(pages: DataFrame, path: str, date: str = "2024-01-01T00:00:00Z", least_revisit: int = 0, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> None:
    """Archive one record a row under ``path`` (payloads, records).

    Payload: the html in UTF-8, empty for null.  Of records whose payloads are equal (same SHA-1, SHA-256 and length) and of at
    least ``least_revisit`` bytes one is a response, that with the smallest id (null ids last, then the smallest URL, then any of
    equal rows), the others are revisits of it; smaller payloads are all responses.  Each payload is stored once, whatever ids
    and rows repeat.  Line breaks in a URL become a space.  An empty table makes an empty archive; other columns are ignored.

    A first scan writes the digests and reduces them to one row each; only then are the payloads read, without those of revisits.
    No payload meets others in an aggregate.  The join that tells the records what they revisit reads two written tables, so the
    adaptive planner splits it where a payload is hot.
    """
    steps, url = Steps(pages.sparkSession), F.col(f"`{url_col}`").cast("string")
    body = F.coalesce(F.col(f"`{html_col}`").cast("string"), F.lit("")).cast("binary")
    rows = pages.select(F.col(f"`{id_col}`").cast("long").alias("page_id"), F.coalesce(url, F.lit("")).alias("url"), body.alias("payload"))
    rows = steps.write(rows.withColumns(_digests(F.col("payload"))).groupBy(*_SAME, "page_id", "url").agg(F.count(F.lit(1)).alias("copies")), "page-digests")
    here = F.struct(F.col("page_id").isNull().alias("no_id"), "page_id", "url")
    firsts = steps.write(rows.groupBy(*_SAME).agg(F.min(here).alias("first")), "payload-firsts")
    told = steps.write(rows.join(firsts, _SAME), "page-decisions")
    is_response = ((here == F.col("first")) & (F.col("copy") == 1)) | (F.col("payload_bytes") < least_revisit)
    records = each_copy(told).withColumn("record_type", F.when(is_response, F.lit("response")).otherwise(F.lit("revisit")))
    records = records.withColumn("refers_to", F.when(~is_response, F.col("first.page_id")))
    records.select("page_id", "record_type", "refers_to", *_SAME, _headers(date).alias("headers")).write.parquet(f"{path}/records")
    by_id = told.groupBy("sha256", F.col("page_id").alias("doc_id"), F.col("first.page_id").alias("first_id")).agg(F.sum("copies").alias("copies"))
    by_id = steps.write(by_id.select("doc_id", F.unhex(F.substring("sha256", 1, 32)).alias("key"), F.col("doc_id").eqNullSafe(F.col("first_id")).alias("first"), "copies"), "payload-rows")
    stored = drop_rows(pages, by_id.where("NOT first"), by_id.where("first AND copies > 1"), id_col, html_col).select(body.alias("payload"))
    stored.withColumns(_digests(F.col("payload"))).select(*_SAME, "payload").write.option("compression", "zstd").parquet(f"{path}/payloads")
    steps.drop()


def read_archive(spark: SparkSession, path: str) -> DataFrame:
    """page_id, record_type, refers_to, headers, payload, payload_digest, payload_bytes of every record, payloads verified.

    Each stored payload's length and both digests are recomputed before records are joined to it; a mismatch or a record whose
    payload is missing raises.  Revisits get the payload of what they revisit.  The join reads two written tables, so the
    adaptive planner splits it where a payload is hot.
    """
    kept = spark.read.parquet(f"{path}/payloads")
    sound = (base32_sha1(F.col("payload")) == F.col("payload_digest")) & (F.sha2("payload", 256) == F.col("sha256")) & (F.octet_length("payload") == F.col("payload_bytes"))
    bad = F.raise_error(F.concat(F.lit("payload does not match its digest "), "payload_digest")).cast("binary")
    kept = kept.select(*_SAME, F.when(sound, F.col("payload")).otherwise(bad).alias("payload"))
    records = spark.read.parquet(f"{path}/records").join(kept, _SAME, "left")
    lost = F.raise_error(F.concat(F.lit("no payload is stored for "), "payload_digest")).cast("binary")
    return records.select("page_id", "record_type", "refers_to", "headers", F.coalesce("payload", lost).alias("payload"), "payload_digest", "payload_bytes")


def export_warc(records: DataFrame, path: str, compression: str = "gzip", most_records: int = 1_000) -> None:
    """Write the records of ``read_archive`` as WARC files of ``most_records`` at most, revisits without their payload.

    A record ends with two line breaks, which is just what the text writer puts after each row, so the files are plain WARC.
    """
    body = F.when(F.col("record_type") == "response", F.col("payload").cast("string")).otherwise(F.lit(""))
    writer = records.select(F.concat("headers", body)).write.option("lineSep", CRLF * 2).option("maxRecordsPerFile", most_records)
    writer.option("compression", compression).text(path)


def field(name: str) -> Column:
    """A named field of the column ``headers``; null where the record has none or an empty one."""
    return F.nullif(F.regexp_extract("headers", rf"(?m)^{name}: ?([^\r\n]*)", 1), F.lit(""))


def resolve_warc(records: DataFrame) -> DataFrame:
    """Records of ``import_warc`` with everything their fields tell: page_id, record_type, refers_to, payload_bytes, payload_digest.

    A response's payload is held against its digest; a mismatch raises.  A revisit is joined to the response that it names and
    has that one's size; a revisit of a record that is not there raises.  One row a record; a missing Page-ID is null.
    """
    steps = Steps(records.sparkSession)
    long = lambda c: c.try_cast("long")
    digest = F.regexp_extract(field("WARC-Payload-Digest"), r"^sha1:([A-Z2-7]{32})$", 1)
    told = records.select(field("WARC-Type").alias("record_type"), field("WARC-Record-ID").alias("record"), field("WARC-Refers-To").alias("refers"), long(field("Page-ID")).alias("page_id"), digest.alias("payload_digest"), base32_sha1(F.col("payload")).alias("found"), F.octet_length("payload").cast("long").alias("payload_bytes"))
    told = steps.write(told, "warc-records")  # the files are parsed once
    wrong = F.raise_error(F.concat(F.lit("payload does not match its digest "), "payload_digest")).cast("string")
    first = told.where("record_type = 'response'").withColumn("payload_digest", F.when(F.col("found") == F.col("payload_digest"), F.col("payload_digest")).otherwise(wrong))
    revisits = told.where("record_type = 'revisit'").select("page_id", "record_type", "refers", F.col("payload_digest").alias("said"))
    of = first.select("record", F.col("page_id").alias("refers_to"), "payload_bytes", "payload_digest")
    back = revisits.join(of, F.col("refers") == F.col("record"), "left")
    lost = F.raise_error(F.concat(F.lit("no response is stored for "), "refers")).cast("string")
    back = back.withColumn("payload_digest", F.when(F.col("payload_digest") == F.col("said"), F.col("said")).otherwise(lost))
    columns = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    return first.withColumn("refers_to", F.lit(None).cast("long")).select(*columns).unionByName(back.select(*columns))


def parse_warc(data: bytes) -> Iterator[tuple[bytes, bytes]]:
    """(header block, payload) of each record, by Content-Length; raises ValueError where the format is broken."""
    at = 0
    while at < len(data):
        end = data.find(b"\r\n\r\n", at) + 4
        if end < 4 or not data.startswith(b"WARC/", at):
            raise ValueError(f"no record begins at byte {at}")
        sizes = [x[15:] for x in data[at:end].split(b"\r\n") if x.lower().startswith(b"content-length:")]
        if len(sizes) != 1 or data[end + int(sizes[0]) : end + int(sizes[0]) + 4] != b"\r\n\r\n":
            raise ValueError(f"the record at byte {at} has no sound length")
        yield data[at:end], data[end : end + int(sizes[0])]
        at = end + int(sizes[0]) + 4


def import_warc(spark: SparkSession, path: str) -> DataFrame:
    """headers and payload of every record in WARC files, plain or gzip; a file is read by one task."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob in batch.column(0):
                data = blob.as_py()
                pairs = list(parse_warc(gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data))
                yield pa.record_batch([pa.array([h.decode() for h, _ in pairs], pa.string()), pa.array([p for _, p in pairs], pa.binary())], names=["headers", "payload"])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(parse, "headers string, payload binary")


def op4_warc_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archives ``pages`` by content, writes the records as WARC files and derives every column from the files read back.

    Null html counts as empty, null ids stay null, repeated rows are records of their own; see ``write_archive``.
    """
    path = new_path(spark, "archive")
    write_archive(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    export_warc(read_archive(spark, path), f"{path}/warc")
    return resolve_warc(import_warc(spark, f"{path}/warc"))


OP4_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
f AS (SELECT *, min(page_id) OVER (PARTITION BY body) AS first_id, unhex(sha1(body)) AS raw FROM p),
bits AS (SELECT *, list_transform(range(20), lambda k: ('0x' || substr(hex(raw), 2 * k + 1, 2))::BIGINT) AS o FROM f)
SELECT page_id, octet_length(encode(body))::BIGINT AS payload_bytes,
  array_to_string(list_transform(range(32), lambda j: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
    1 + ((((o[(5 * j) // 8 + 1] << 8) | coalesce(o[(5 * j) // 8 + 2], 0)) >> (11 - (5 * j) % 8)) & 31), 1)), '') AS payload_digest,
  CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> first_id THEN first_id END AS refers_to
FROM bits
"""
