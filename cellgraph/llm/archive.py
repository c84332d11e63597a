"""Content-addressed web archive: payload bytes once per digest, exact record headers beside them.

``write_archive`` makes two Parquet tables below one path:

* ``payloads``: payload_key (SHA-256 of the bytes, hex), payload (binary), once for each key;
* ``headers``: record_no, page_id, header (the exact header block in bytes), payload_key.

``read_records`` joins them again and returns the original records; a record is header + CRLF + payload +
CRLF CRLF.  A payload whose bytes do not hash to its key raises an error when read.

Defined results: null html is an empty payload; a null url is written as an empty target; pages of one
page_id (or of a null page_id, which ranks below every number) are ordered by record_no, so each row makes one
record; an empty table makes an empty archive; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.runtime.staging import new_path, stage

CRLF = "\r\n"
#: Payloads below this many bytes are always stored as responses.
REVISIT_FROM = 1000


def plan_records(pages: DataFrame, revisit_from: int = REVISIT_FROM) -> DataFrame:
    """One row a page: which record it becomes.  The payload bytes are not in the result.

    The response of equal payloads is found by a map-side combined maximum over (page_id, record_no), so a hot
    payload never meets in one task as rows; the way back is a join that adaptive execution may split.
    """
    rows = pages.select(
        F.monotonically_increasing_id().alias("record_no"),
        F.col("page_id").cast("long").alias("page_id"),
        F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"),
        F.encode(F.coalesce(F.col("html").cast("string"), F.lit("")), "UTF-8").alias("payload"),
    ).select(
        "record_no", "page_id", "url",
        F.length("payload").cast("long").alias("payload_bytes"),
        F.sha1("payload").alias("payload_digest"),
        F.sha2("payload", 256).alias("payload_key"),
    )
    rows = stage(rows, "archive-rows")
    best = rows.groupBy("payload_key").agg(F.max(F.struct("page_id", "record_no")).alias("best"))
    again = (F.col("payload_bytes") >= revisit_from) & (F.col("record_no") != F.col("best.record_no"))
    return rows.join(best, "payload_key").select(
        "record_no", "page_id", "url", "payload_bytes", "payload_digest", "payload_key",
        F.when(again, "revisit").otherwise("response").alias("record_type"),
        F.when(again, F.col("best.page_id")).alias("refers_to"),
        (F.col("record_no") == F.col("best.record_no")).alias("holds_payload"),
    )


def header_bytes(r: dict[str, Column]) -> Column:
    """The header block of a record, in the order in which the fields are written."""
    refers = F.when(r["record_type"] == "revisit", F.concat(F.lit("WARC-Refers-To: <urn:page:"), F.coalesce(r["refers_to"].cast("string"), F.lit("")), F.lit(f">{CRLF}WARC-Profile: identical-payload-digest{CRLF}"))).otherwise("")
    return F.encode(
        F.concat(
            F.lit(f"WARC/1.1{CRLF}WARC-Type: "), r["record_type"],
            F.lit(f"{CRLF}WARC-Record-ID: <urn:page:"), F.coalesce(r["page_id"].cast("string"), F.lit("")), F.lit(":"), r["record_no"].cast("string"),
            F.lit(f">{CRLF}WARC-Target-URI: "), r["url"],
            F.lit(f"{CRLF}WARC-Payload-Digest: sha1:"), r["payload_digest"], F.lit(CRLF), refers,
            F.lit(f"Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "), r["payload_bytes"].cast("string"), F.lit(CRLF),
        ),
        "UTF-8",
    )


def write_archive(pages: DataFrame, path: str, revisit_from: int = REVISIT_FROM) -> None:
    """Write both tables of the archive.  The payload of each key is taken from its response row alone."""
    plan = stage(plan_records(pages, revisit_from), "archive-plan")
    plan.select("record_no", "page_id", header_bytes({c: plan[c] for c in plan.columns}).alias("header"), "payload_key").write.parquet(f"{path}/headers")
    # Rows are found again by page_id and key, not by record_no: another scan may number them otherwise.
    at = F.struct(F.coalesce("page_id", F.lit(0)).alias("page"), F.col("page_id").isNull().alias("none"), "payload_key")
    holders = plan.where("holds_payload").select(at.alias("at"))
    twins = plan.join(holders, at == F.col("at"), "left_semi").groupBy(at.alias("at")).count().where("count > 1").select("at")
    payload = F.encode(F.coalesce(F.col("html").cast("string"), F.lit("")), "UTF-8")
    sources = pages.select(F.col("page_id").cast("long").alias("page_id"), payload.alias("payload")).withColumn("payload_key", F.sha2("payload", 256)).select(at.alias("at"), "payload_key", "payload")
    twins = stage(twins, "archive-twins", narrow=True)
    kept = sources.join(holders.join(twins, "at", "left_anti"), "at", "left_semi").drop("at")
    if not twins.isEmpty():  # the response's page stands there more than once with these bytes
        kept = kept.unionByName(sources.join(twins, "at", "left_semi").groupBy("payload_key").agg(F.first("payload").alias("payload")))
    kept.write.parquet(f"{path}/payloads")


def _verified(payloads: DataFrame) -> DataFrame:
    return payloads.withColumn("payload", F.when(F.sha2("payload", 256) == F.col("payload_key"), F.col("payload")).otherwise(F.raise_error(F.concat(F.lit("payload does not match its key "), F.col("payload_key"))).cast("binary")))


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """The original records: record_no, page_id, header, payload, record (all bytes of the record)."""
    payloads = _verified(spark.read.parquet(f"{path}/payloads"))
    nl = F.encode(F.lit(CRLF), "UTF-8")
    rows = spark.read.parquet(f"{path}/headers").join(payloads, "payload_key")
    return rows.select("record_no", "page_id", "header", "payload", F.concat("header", nl, "payload", nl, nl).alias("record"))


def read_index(spark: SparkSession, path: str) -> DataFrame:
    """A row for each record, from its header and its stored payload, without a copy of the payload for each.

    Length and digest are taken from the stored bytes (once for each payload) and must agree with the header.
    """
    stored = spark.read.parquet(f"{path}/payloads").select(
        "payload_key", F.length("payload").cast("long").alias("payload_bytes"), F.sha1("payload").alias("payload_digest"), (F.sha2("payload", 256) == F.col("payload_key")).alias("sound"),
    )
    text = F.decode("header", "UTF-8")
    # The target is user text, so fields are looked up only where they stand alone on a line.
    field = lambda name, value: F.regexp_extract(text, rf"\r\n{name}: {value}\r\n", 1)
    rows = spark.read.parquet(f"{path}/headers").join(stored, "payload_key").select(
        "page_id", "payload_bytes", "payload_digest", "sound",
        field("WARC-Type", "(response|revisit)").alias("record_type"),
        F.regexp_extract(text, r"\r\nWARC-Refers-To: <urn:page:(-?[0-9]+)>\r\nWARC-Profile: [a-z-]+\r\nContent-Type: [^\r\n]*\r\nContent-Length: [0-9]+\r\n$", 1).alias("refers"),
        F.regexp_extract(text, r"\r\nContent-Length: ([0-9]+)\r\n$", 1).alias("says"),
    )
    good = F.col("sound") & (F.col("says") == F.col("payload_bytes").cast("string"))
    return rows.select(
        "page_id", "payload_bytes",
        F.when(good, F.col("payload_digest")).otherwise(F.raise_error(F.lit("a record does not match its payload")).cast("string")).alias("payload_digest"),
        "record_type",
        F.when((F.col("record_type") == "revisit") & (F.col("refers") != ""), F.col("refers").cast("long")).alias("refers_to"),
    )


def op9_web_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = new_path(spark, "archive")
    write_archive(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    return read_index(spark, path)


OP9_SQL = """
WITH p AS (
  SELECT page_id, encode(coalesce(html, '')) AS b FROM pages
), q AS (
  SELECT page_id, octet_length(b)::BIGINT AS n, sha1(b) AS d, max(page_id) OVER (PARTITION BY b) AS top FROM p
)
SELECT page_id, n AS payload_bytes, d AS payload_digest,
  CASE WHEN n >= 1000 AND page_id <> top THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN n >= 1000 AND page_id <> top THEN top END AS refers_to
FROM q
"""
