"""Content-addressed WARC archive.

An archive is two tables.  ``payloads`` holds each distinct payload once, under
its SHA-256 and SHA-1; ``records`` holds the exact header bytes of every record
and the digest of its payload.  The join of both gives back the original
records byte for byte.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize

# Fixed values of the format.
VERSION = "WARC/1.1"
CRLF = "\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
RECORDS = "key bigint, url string, header binary, sha256 binary, bytes bigint"
PAYLOADS = "sha256 binary, sha1 string, bytes bigint, payload binary"


def _record_uri(key: Column) -> Column:
    """A record id that depends on key and payload alone, so that retries repeat it."""
    h = F.md5(F.concat(F.lit("record:"), F.coalesce(key.cast("string"), F.lit("null")), F.lit(":"), F.hex("sha256")))
    cuts = [F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cuts), F.lit(">"))


def make_records(
    pages: DataFrame,
    *,
    id_col: str = "page_id",
    url_col: str = "url",
    body_col: str = "html",
    min_bytes: int = 1000,
    date: str = "2024-01-01T00:00:00Z",
) -> DataFrame:
    """(key, url, header, sha256, bytes): the ledger of a record for each row.

    Of the rows with equal payloads of at least ``min_bytes``, that with the
    largest key gets a response record and the others revisit it; smaller
    payloads always get responses.  Only digests and lengths are shuffled.

    Cases: a null body is an empty payload.  Rows that repeat the largest key
    are all responses; rows that repeat key and payload share a record id, rows
    that repeat the key alone do not.  Null keys come before all others.  A null
    url leaves the target header out.  Very long payloads are values within a
    row.  An empty table gives an empty archive.
    """
    body = F.coalesce(F.col(body_col).cast("string"), F.lit("")).cast("binary")
    rows = pages.select(
        F.col(id_col).cast("bigint").alias("key"),
        F.col(url_col).cast("string").alias("url"),
        F.unhex(F.sha2(body, 256)).alias("sha256"),
        F.sha1(body).alias("sha1"),
        F.octet_length(body).cast("bigint").alias("bytes"),
    )
    first = rows.where(F.col("bytes") >= min_bytes).groupBy("sha256").agg(F.max("key").alias("head"))
    rows = rows.join(first, "sha256", "left")
    revisit = F.col("head").isNotNull() & ~F.col("key").eqNullSafe(F.col("head"))
    lines = [
        F.lit(VERSION),
        F.concat(F.lit("WARC-Type: "), F.when(revisit, "revisit").otherwise("response")),
        F.concat(F.lit("WARC-Record-ID: "), _record_uri(F.col("key"))),
        F.lit(f"WARC-Date: {date}"),
        F.concat(F.lit("WARC-Target-URI: "), F.regexp_replace("url", "[\\r\\n]", "")),
        F.concat(F.lit("WARC-Payload-Digest: sha1:"), F.col("sha1")),
        F.when(revisit, F.concat(F.lit("WARC-Refers-To: "), _record_uri(F.col("head")))),
        F.when(revisit, F.concat(F.lit("WARC-Refers-To-Key: "), F.col("head").cast("string"))),
        F.when(revisit, F.lit(f"WARC-Profile: {PROFILE}")),
        F.lit("Content-Type: text/html; charset=utf-8"),
        F.concat(F.lit("Content-Length: "), F.when(revisit, F.lit("0")).otherwise(F.col("bytes").cast("string"))),
    ]
    header = F.concat(F.concat_ws(CRLF, *lines), F.lit(CRLF + CRLF)).cast("binary")
    return rows.select("key", "url", header.alias("header"), "sha256", "bytes")


def make_payloads(pages: DataFrame, *, id_col: str = "page_id", body_col: str = "html") -> DataFrame:
    """(sha256, sha1, bytes, payload): each distinct payload once.

    Keepers are found by digest alone; then each payload moves at most once.
    """
    body = F.coalesce(F.col(body_col).cast("string"), F.lit("")).cast("binary")
    rows = pages.select(F.coalesce(F.col(id_col).cast("bigint"), F.lit(-(1 << 63))).alias("key"), F.unhex(F.sha2(body, 256)).alias("sha256"), body.alias("payload"))
    keep = rows.groupBy("sha256").agg(F.max("key").alias("key"))
    kept = rows.join(keep.hint("shuffle_hash"), ["key", "sha256"], "left_semi")
    kept = kept.dropDuplicates(["key", "sha256"])  # rows that repeat both lie in one partition already
    return kept.select("sha256", F.sha1("payload").alias("sha1"), F.octet_length("payload").cast("bigint").alias("bytes"), "payload")


def write_archive(pages: DataFrame, name: str = "archive", **how) -> tuple[DataFrame, DataFrame]:
    """Writes both tables to the shared folder; returns them as read again."""
    ids = {k: v for k, v in how.items() if k in ("id_col", "body_col")}
    return materialize(make_records(pages, **how), f"{name}-records"), materialize(make_payloads(pages, **ids), f"{name}-payloads")


def verified(payloads: DataFrame) -> DataFrame:
    """payloads with the digests taken anew from the stored bytes, and ok."""
    again = payloads.select(
        F.col("sha256").alias("claimed"),
        F.unhex(F.sha2("payload", 256)).alias("sha256"),
        F.sha1("payload").alias("sha1"),
        F.octet_length("payload").cast("bigint").alias("bytes"),
    )
    return again.withColumn("ok", F.col("claimed") == F.col("sha256")).drop("claimed")


def header_field(name: str, header: str = "header") -> Column:
    """A header field's value out of the stored bytes, null if absent."""
    found = F.regexp_extract(F.col(header).cast("string"), f"\\r\\n{name}: ([^\\r]*)\\r\\n", 1)
    return F.when(found != "", found)


def read_archive(records: DataFrame, payloads: DataFrame) -> DataFrame:
    """(key, url, payload_bytes, payload_digest, record_type, refers_to), read back.

    Sizes and digests come from the stored bytes, whose SHA-256 must be the one
    they are stored under; a record whose payload is missing or damaged raises.
    """
    found = records.join(verified(payloads).withColumnsRenamed({"bytes": "n", "sha1": "s"}), "sha256", "left")
    checked = F.when(F.col("ok") & (F.col("n") == F.col("bytes")), F.col("n")).otherwise(
        F.raise_error(F.concat(F.lit("payload missing or damaged: "), F.hex("sha256"))).cast("bigint")
    )
    return found.select(
        "key",
        "url",
        checked.alias("payload_bytes"),
        F.col("s").alias("payload_digest"),
        header_field("WARC-Type").alias("record_type"),
        header_field("WARC-Refers-To-Key").cast("bigint").alias("refers_to"),
    )


def original_records(records: DataFrame, payloads: DataFrame) -> DataFrame:
    """(key, record): each record's exact bytes, header, block and closing."""
    found = records.join(payloads.select("sha256", "payload"), "sha256")
    block = F.when(header_field("WARC-Type") == "revisit", F.lit(b"")).otherwise(F.col("payload"))
    return found.select("key", F.concat(F.col("header"), block, F.lit((CRLF + CRLF).encode())).alias("record"))


def export_warc(records: DataFrame, payloads: DataFrame, path: str, *, compression: str = "gzip", per_file: int = 10_000) -> None:
    """Writes standard WARC files.

    Spark's text writer puts its line separator after each value; with the two
    line ends that close a record as separator, its files are WARC files, and
    they are committed as any other output.
    """
    found = records.join(payloads.select("sha256", "payload"), "sha256")
    block = F.when(header_field("WARC-Type") == "revisit", F.lit(b"")).otherwise(F.col("payload"))
    value = F.concat(F.col("header"), block).cast("string")
    found.select(value.alias("value")).write.option("lineSep", CRLF + CRLF).option("compression", compression).option(
        "maxRecordsPerFile", per_file
    ).text(path)


def _split_records(data: bytes) -> Iterator[tuple[bytes, bytes]]:
    """(header, block) of each record, by the lengths that the headers state."""
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at) + 4
        fields = dict(x.split(b": ", 1) for x in data[at : end - 4].split(b"\r\n")[1:])
        size = int(fields[b"Content-Length"])
        yield data[at:end], data[end : end + size]
        at = end + size + 4


def import_warc(spark: SparkSession, path: str, *, names: str = "{part-*,*.warc,*.warc.gz}") -> DataFrame:
    """(header, block) of every record in the WARC files below path, gzip or plain.

    WARC files are those whose name fits ``names``; if there is none, this
    raises.  A file is read whole by one task, so files should stay below a few
    hundred MB, as export_warc's do.
    """
    import gzip

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data in batch.column(0):
                data = data.as_py()
                data = gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data
                out: list[tuple[bytes, bytes]] = []
                for record in _split_records(data):
                    out.append(record)
                    if len(out) == 256:
                        yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in zip(*out, strict=True)], ["header", "block"])
                        out = []
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in zip(*out, strict=True)], ["header", "block"])

    files = spark.read.format("binaryFile").option("pathGlobFilter", names).option("recursiveFileLookup", "true").load(path)
    if not files.inputFiles():
        raise FileNotFoundError(f"no WARC files named {names} below {path}")
    return files.select("content").mapInArrow(parse, "header binary, block binary")
