"""A content-addressed web archive: payloads stored once by SHA-256, exact record headers beside them.

Two Parquet tables. ``headers`` has one row per record with the header block's exact text; ``payloads`` has
each payload once, under its digest. The original records are the join of both.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut

_REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_EOL = "\r\n"


def _record_id(page_id, row_id):
    """A urn:uuid from the page id and the row's number in the table of the archive's records."""
    h = F.md5(F.concat(F.lit("page|"), page_id, F.lit("|"), row_id.cast("string")))
    cut_at = [(1, 8), (9, 4), (13, 4), (17, 4), (21, 12)]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *[F.substring(h, a, n) for a, n in cut_at]), F.lit(">"))


def write(
    pages: DataFrame,
    path: str,
    id_col: str = "page_id",
    url_col: str = "url",
    html_col: str = "html",
    date: str = "1970-01-01T00:00:00Z",
    least_bytes: int = 100,
) -> None:
    """One WARC record per row, the payload being the html in UTF-8.

    Of records with equal payloads of ``least_bytes`` or more the smallest page_id becomes the response and
    the others revisit it; shorter ones are all responses. A null html is an empty payload, a null url an
    empty target. Rows that repeat a page_id are records of their own, under their own urls: with equal payloads
    the one with the smallest url responds and the others revisit it. Null page_ids come last among equals. An
    empty table makes an empty archive. Extra columns are ignored.
    """
    own = pages.select(
        F.col(id_col).cast("long").alias("page_id"),
        F.regexp_replace(F.coalesce(F.col(url_col).cast("string"), F.lit("")), r"[\r\n]", "").alias("url"),
        F.encode(F.coalesce(F.col(html_col).cast("string"), F.lit("")), "UTF-8").alias("payload"),
    ).select("page_id", "url", "payload", F.sha2("payload", 256).alias("digest"), F.octet_length("payload").cast("long").alias("bytes"))
    narrow = cut(own.drop("payload").withColumn("row_id", F.monotonically_increasing_id()), "warc-pages")
    first = narrow.groupBy("digest").agg(F.min(F.struct(F.col("page_id").isNull().alias("last"), F.col("page_id"), F.col("url"), F.col("row_id"))).alias("first"))
    first = cut(first.select("digest", F.col("first.page_id").alias("first_id"), F.col("first.row_id").alias("first_row")), "warc-first")
    revisit = (F.col("bytes") >= least_bytes) & (F.col("row_id") != F.col("first_row"))
    http = F.concat(
        F.lit(f"HTTP/1.1 200 OK{_EOL}Content-Type: text/html; charset=utf-8{_EOL}Content-Length: "), F.col("bytes").cast("string"), F.lit(_EOL * 2)
    )
    name = F.coalesce(F.col("page_id").cast("string"), F.lit(""))
    block_bytes = F.octet_length("http") + F.when(F.col("revisit"), F.lit(0)).otherwise(F.col("bytes"))
    lines = [
        F.lit("WARC/1.1"),
        F.concat(F.lit("WARC-Type: "), F.when(F.col("revisit"), "revisit").otherwise("response")),
        F.concat(F.lit("WARC-Record-ID: "), _record_id(name, F.col("row_id"))),
        F.concat(F.lit("WARC-Date: "), F.lit(date)),
        F.concat(F.lit("WARC-Target-URI: "), F.col("url")),
        F.concat(F.lit("WARC-Payload-Digest: sha256:"), F.col("digest")),
        F.when(F.col("revisit"), F.concat(F.lit("WARC-Refers-To: "), _record_id(F.coalesce(F.col("first_id").cast("string"), F.lit("")), F.col("first_row")))),
        F.when(F.col("revisit"), F.lit(f"WARC-Profile: {_REVISIT_PROFILE}")),
        F.concat(F.lit("X-Page-ID: "), name),
        F.when(F.col("revisit"), F.concat(F.lit("X-Refers-To-Page-ID: "), F.coalesce(F.col("first_id").cast("string"), F.lit("")))),
        F.lit("Content-Type: application/http; msgtype=response"),
        F.concat(F.lit("Content-Length: "), block_bytes.cast("string")),
    ]
    (
        narrow.join(first, "digest")
        .withColumn("revisit", revisit)
        .withColumn("http", http)
        .select(F.concat(F.concat_ws(_EOL, *lines), F.lit(_EOL * 2)).alias("header"), "http", "digest")
        .write.option("compression", "zstd")
        .parquet(f"{path}/headers")
    )
    # One row a digest goes on: a copy is sent only from the row that holds the first page of its digest.
    holders = first.select("digest", F.coalesce("first_id", F.lit(-1)).alias("holder"))
    sent = own.select("digest", F.coalesce("page_id", F.lit(-1)).alias("holder"), "payload")
    (
        sent.join(holders, ["digest", "holder"], "left_semi")
        .groupBy("digest", "holder")  # one holder a digest: the join's partitioning and order serve again
        .agg(F.first("payload").alias("payload"))
        .drop("holder")
        .write.option("compression", "zstd")
        .parquet(f"{path}/payloads")
    )


def _field(header, name: str):
    found = F.regexp_extract(header, rf"(?:^|\r\n){name}: ([^\r\n]*)", 1)
    return F.when(found != "", found)


def read_headers(spark: SparkSession, path: str) -> DataFrame:
    """The fields parsed back from the exact header blocks, with those blocks."""
    h = F.col("header")
    return spark.read.schema("header string, http string, digest string").parquet(f"{path}/headers").select(
        _field(h, "X-Page-ID").cast("long").alias("page_id"),
        _field(h, "WARC-Type").alias("record_type"),
        F.regexp_extract(h, r"WARC-Payload-Digest: sha256:([0-9a-f]+)", 1).alias("payload_digest"),
        _field(h, "X-Refers-To-Page-ID").cast("long").alias("refers_to"),
        F.col("header"),
        F.col("http"),
    )


def read_payloads(spark: SparkSession, path: str) -> DataFrame:
    """(payload_digest, payload, verified): verified tells whether the stored bytes have the digest they stand under."""
    return spark.read.schema("digest string, payload binary").parquet(f"{path}/payloads").select(
        F.col("digest").alias("payload_digest"), "payload", (F.sha2("payload", 256) == F.col("digest")).alias("verified")
    )


def _whole(spark: SparkSession, path: str) -> DataFrame:
    """(parsed header fields, header, http, payload, block): each record put together again; a damaged one fails the job.

    Responses are joined with their payloads, revisits only with the digests of payloads. A response is damaged
    when its payload is missing, doesn't have the digest that its header states or doesn't fill the block's
    stated length; a revisit when the payload it stands for isn't in the archive.
    """
    heads = read_headers(spark, path)
    payloads = spark.read.schema("digest string, payload binary").parquet(f"{path}/payloads").withColumnRenamed("digest", "payload_digest")
    responses = heads.where("record_type = 'response'").join(payloads, "payload_digest", "left")
    block = F.concat(F.encode("http", "UTF-8"), F.col("payload"))
    length = F.regexp_extract("header", r"\r\nContent-Length: (\d+)", 1).cast("long")
    sound = F.col("payload").isNotNull() & (F.sha2("payload", 256) == F.col("payload_digest")) & (F.octet_length("block") == length)
    responses = responses.withColumn("block", block)
    known = payloads.select("payload_digest", F.lit(True).alias("known"))
    revisits = heads.where("record_type <> 'response'").join(known, "payload_digest", "left").withColumn("block", F.encode("http", "UTF-8"))
    fail = lambda why: F.raise_error(F.concat(F.lit(f"{why}: page "), F.coalesce(F.col("page_id").cast("string"), F.lit("-")))).cast("binary")
    fields = ["page_id", "record_type", "payload_digest", "refers_to", "header", "http"]
    return responses.select(*fields, F.when(sound, F.col("block")).otherwise(fail("damaged record")).alias("block")).unionByName(
        revisits.select(*fields, F.when(F.col("known") & (F.octet_length("block") == length), F.col("block")).otherwise(fail("payload not in the archive")).alias("block"))
    )


def read(spark: SparkSession, path: str) -> DataFrame:
    """One row per record, from the archive alone: page_id, payload_bytes, payload_digest, record_type, refers_to.

    Every record is put together and checked on the way (see :func:`_whole`); a revisit's payload length is
    what its stored response head states.
    """
    stated = F.regexp_extract("http", r"\r\nContent-Length: (\d+)", 1).cast("long")
    in_block = F.octet_length("block").cast("long") - F.octet_length("http")
    own = F.when(F.col("record_type") == "response", in_block).otherwise(F.when(in_block == 0, stated))
    return _whole(spark, path).select("page_id", own.alias("payload_bytes"), "payload_digest", "record_type", "refers_to")


def records(spark: SparkSession, path: str) -> DataFrame:
    """(page_id, record): the exact bytes of each WARC record, a revisit without its payload."""
    return _whole(spark, path).select("page_id", F.concat(F.encode("header", "UTF-8"), F.col("block"), F.lit(b"\r\n\r\n")).alias("record"))


def export_text(spark: SparkSession, path: str, target: str) -> None:
    """The archive as plain WARC files: records end in two line breaks, which are the text sink's separators."""
    whole = records(spark, path).select(F.decode(F.expr("substring(record, 1, octet_length(record) - 4)"), "UTF-8").alias("value"))
    whole.write.option("lineSep", "\r\n\r\n").text(target)
