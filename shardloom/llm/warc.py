"""Content-addressed web archive.

An archive is a folder with two tables.  `payloads` holds the bytes of each distinct payload
once, under its SHA-256; `records` holds one row for each page with the exact header block
of its WARC record and the digest of its payload.  Reading joins them again, checks every
stored payload against its address, and gives back the original records byte for byte.

Of pages with equal payloads of `least` bytes or more, the one with the largest page_id is a
response record and the others are revisit records that point to it; shorter payloads are
always responses (and are still stored once).

Edge cases: a null html is an empty payload; a null url gives an empty target; null page_ids
sort below all others, and a group of only null page_ids holds responses; rows that repeat
the largest page_id of their group are each responses; an empty table gives an empty
archive; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, table

LEAST = 1000
_EOL = "\r\n"


def _block(*lines) -> Column:
    """Header lines, each ended, and the empty line after them."""
    return F.concat(*[F.concat(*line, F.lit(_EOL)) for line in lines], F.lit(_EOL))


def _http(size: Column) -> Column:
    return _block((F.lit("HTTP/1.1 200 OK"),), (F.lit("Content-Type: text/html; charset=utf-8"),), (F.lit("Content-Length: "), size.cast("string")))


def _header(kind: Column, date: str) -> Column:
    page = F.coalesce(F.col("page_id").cast("string"), F.lit(""))
    uri = F.regexp_replace(F.coalesce("url", F.lit("")), r"[\r\n]+", " ")
    record_id = lambda x: F.concat(F.lit("<urn:page:"), x, F.lit(">"))
    common = [
        (F.lit("WARC-Target-URI: "), uri),
        (F.lit(f"WARC-Date: {date}"),),
        (F.lit("WARC-Record-ID: "), record_id(page)),
        (F.lit("Content-Type: application/http; msgtype=response"),),
        (F.lit("WARC-Payload-Digest: sha1:"), F.col("sha1")),
        (F.lit("X-Payload-Length: "), F.col("size").cast("string")),
    ]
    http = F.octet_length(_http(F.col("size")))
    response = _block((F.lit("WARC/1.1"),), (F.lit("WARC-Type: response"),), *common, (F.lit("Content-Length: "), (http + F.col("size")).cast("string")))
    revisit = _block(
        (F.lit("WARC/1.1"),),
        (F.lit("WARC-Type: revisit"),),
        *common,
        (F.lit("WARC-Refers-To: "), record_id(F.col("keeper").cast("string"))),
        (F.lit("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"),),
        (F.lit("Content-Length: "), http.cast("string")),
    )
    return F.when(kind == "revisit", revisit).otherwise(response)


def write(pages: DataFrame, path: str, least: int = LEAST, date: str = "2024-01-01T00:00:00Z") -> None:
    """Writes the archive of pages (page_id, url, html) to an empty path."""
    body = F.coalesce("html", F.lit("")).cast("binary")
    keyed = pages.select("page_id", "url", F.sha2(body, 256).alias("address"), F.sha1(body).alias("sha1"), F.octet_length(body).cast("long").alias("size"), body.alias("payload"))
    keyed.groupBy("address").agg(F.first("payload").alias("payload"), F.max("page_id").alias("keeper"), F.count(F.lit(1)).alias("copies")).write.parquet(f"{path}/payloads")
    stored = pages.sparkSession.read.parquet(f"{path}/payloads").select("address", "keeper")
    kind = F.when((F.col("size") >= least) & (F.col("page_id").isNull() | (F.col("page_id") < F.col("keeper"))) & F.col("keeper").isNotNull(), "revisit").otherwise("response")
    keyed.drop("payload").join(stored, "address").select("address", _header(kind, date).alias("header")).write.parquet(f"{path}/records")


def _field(name: str) -> Column:
    return F.regexp_extract("header", rf"(?m)^{name}: ([^\r\n]*)", 1)


def verified(spark: SparkSession, path: str) -> DataFrame:
    """The payloads, each with digests taken anew from the stored bytes; fails if an address doesn't fit."""
    body = spark.read.parquet(f"{path}/payloads").select("address", "payload")
    fits = F.sha2("payload", 256) == F.col("address")
    address = F.when(fits, F.col("address")).otherwise(F.raise_error(F.concat(F.lit("payload does not fit its digest: "), F.col("address"))))
    return body.select(address.alias("address"), "payload", F.sha1("payload").alias("stored_sha1"), F.octet_length("payload").cast("long").alias("stored_size"))


def read(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """One row for each record, from its header block and its payload.

    payloads=False leaves the bytes out, for readers that need only what the headers say;
    the digests and lengths are still those of the stored bytes.
    """
    records = spark.read.parquet(f"{path}/records")
    bodies = verified(spark, path)
    joined = records.join(bodies if payloads else bodies.drop("payload"), "address")
    number = lambda x: F.when(x != "", x).cast("long")
    sha1 = F.when(_field("WARC-Payload-Digest") == F.concat(F.lit("sha1:"), F.col("stored_sha1")), F.col("stored_sha1")).otherwise(F.raise_error(F.concat(F.lit("header and payload disagree: "), F.col("header"))))
    size = F.when(_field("X-Payload-Length").cast("long") == F.col("stored_size"), F.col("stored_size")).otherwise(F.raise_error(F.lit("header and payload lengths disagree")))
    return joined.select(
        number(F.regexp_extract(_field("WARC-Record-ID"), r"<urn:page:(-?\d*)>", 1)).alias("page_id"),
        _field("WARC-Target-URI").alias("url"),
        size.alias("payload_bytes"),
        sha1.alias("payload_digest"),
        _field("WARC-Type").alias("record_type"),
        number(F.regexp_extract(_field("WARC-Refers-To"), r"<urn:page:(-?\d*)>", 1)).alias("refers_to"),
        "header",
        *(["payload"] if payloads else []),
    )


def record_bytes(read_rows: DataFrame) -> DataFrame:
    """The whole WARC record of each row of `read`: header block, HTTP block, payload of responses, two ends of line."""
    head = F.concat(F.col("header"), _http(F.col("payload_bytes"))).cast("binary")
    tail = F.lit(_EOL * 2).cast("binary")
    whole = F.when(F.col("record_type") == "response", F.concat(head, F.col("payload"), tail)).otherwise(F.concat(head, tail))
    return read_rows.select("page_id", whole.alias("record"))


def export(spark: SparkSession, path: str, target: str, compression: str = "gzip") -> None:
    """Writes the archive's records as WARC files."""
    rows = record_bytes(read(spark, path))
    text = F.expr("decode(substring(record, 1, octet_length(record) - 4), 'UTF-8')")
    rows.select(text.alias("value")).write.option("lineSep", _EOL * 2).option("compression", compression).text(target)


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "warc")
    write(table(spark, sf_dir, "pages"), path)
    return read(spark, path, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP3_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
k AS (SELECT page_id, strlen(h)::BIGINT AS payload_bytes, sha1(h) AS payload_digest, max(page_id) OVER (PARTITION BY h) AS keeper FROM p)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 1000 AND page_id < keeper THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 1000 AND page_id < keeper THEN keeper END AS refers_to
FROM k
"""
