"""Content-addressed web archive: payload bytes once by digest, exact record headers apart, records rebuilt by joins."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.llm.shared import scratch_path, table

_DIGITS = "0123456789ABCDEFGHIJKLMNOPQRSTUV"
_BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
CRLF = "\r\n"


def base32_sha1(payload: Column) -> Column:
    """Upper-case base32 of the SHA-1 of a binary column: four groups of 40 bits, eight digits each."""
    digest = F.sha1(payload)
    part = [F.translate(F.lpad(F.conv(F.substring(digest, 1 + 10 * i, 10), 16, 32), 8, "0"), _DIGITS, _BASE32) for i in range(4)]
    return F.concat(*part)


def _uuid(page_id: Column) -> Column:
    h = F.md5(F.concat(F.lit("page:"), page_id.cast("string")).cast("binary"))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *[F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]), F.lit(">"))


def _name(path: str, part: str) -> str:
    return f"archive_{hashlib.md5(path.encode()).hexdigest()}_{part}"


def _parts(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """Headers and payloads of an archive: as bucketed tables where this session wrote it, as files elsewhere."""
    return tuple(spark.table(_name(path, p)) if spark.catalog.tableExists(_name(path, p)) else spark.read.parquet(f"{path}/{p}") for p in ("headers", "payloads"))


def write_archive(pages: DataFrame, path: str, date: str = "2024-01-01T00:00:00Z") -> None:
    """Write ``pages(page_id, url, html)`` as ``path/headers`` (a row per record) and ``path/payloads`` (a row per digest).

    The payload is the html in UTF-8, null being empty. Of equal payloads (equal SHA-256 and length) the smallest page_id
    is the response, the others are revisits that refer to it. Line ends in a url are dropped, since a header line cannot
    hold them; a null url leaves the line out. ``page_id`` must be unique; a row without one has no record id and is left
    out; further columns are ignored; an empty table gives an empty archive.
    """
    src = pages.select(F.col("page_id").cast("long").alias("page_id"), F.regexp_replace(F.col("url").cast("string"), "[\r\n]", "").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary").alias("payload"))
    src = src.withColumn("digest", F.sha2("payload", 256))
    lean = src.select("page_id", "url", "digest", F.octet_length("payload").cast("long").alias("bytes"), base32_sha1(F.col("payload")).alias("sha1"))
    first = lean.groupBy("digest", "bytes").agg(F.min("page_id").alias("first_id"))
    role = lean.join(first, ["digest", "bytes"]).withColumn("revisit", F.col("page_id") != F.col("first_id"))
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(CRLF))
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}"), line("Content-Length", F.col("bytes").cast("string")), F.lit(CRLF))
    head = F.concat(
        F.lit(f"WARC/1.1{CRLF}"),
        line("WARC-Type", F.when(F.col("revisit"), "revisit").otherwise("response")),
        line("WARC-Record-ID", _uuid(F.col("page_id"))),
        F.lit(f"WARC-Date: {date}{CRLF}"),
        F.coalesce(line("WARC-Target-URI", F.col("url")), F.lit("")),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), "sha1")),
        F.when(F.col("revisit"), F.concat(line("WARC-Refers-To", _uuid(F.col("first_id"))), F.lit(f"WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest{CRLF}"))).otherwise(""),
        F.lit(f"Content-Type: application/http; msgtype=response{CRLF}"),
        line("Content-Length", (F.octet_length("http") + F.when(F.col("revisit"), F.lit(0)).otherwise(F.col("bytes"))).cast("string")),
        F.lit(CRLF),
    )
    buckets = int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    headers = role.repartition("page_id", "digest").withColumn("http", http).select("page_id", "digest", "revisit", F.concat(head, "http").cast("binary").alias("header"))
    payloads = src.join(first.select(F.col("first_id").alias("page_id"), "digest"), ["page_id", "digest"], "left_semi").select("page_id", "digest", "payload")
    for part, rows in (("headers", headers), ("payloads", payloads)):
        # Bucketed by all keys of the join that rebuilds records, else Spark moves payloads again; rows are dealt alike before, so a bucket is one file.
        rows.write.option("path", f"{path}/{part}").option("compression", "zstd").bucketBy(buckets, "page_id", "digest").saveAsTable(_name(path, part))


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """``(page_id, record)``: the bytes of every WARC record of an archive, a revisit without payload, as such records are."""
    headers, payloads = _parts(spark, path)
    end = F.lit(CRLF + CRLF).cast("binary")
    full = headers.where("not revisit").join(payloads.hint("merge"), ["page_id", "digest"]).select("page_id", F.concat("header", "payload", end).alias("record"))
    return full.union(headers.where("revisit").select("page_id", F.concat("header", end).alias("record")))


def restore_pages(spark: SparkSession, path: str) -> DataFrame:
    """``(page_id, html)``: every page with its payload, revisits through the digest; hot digests are split by the skew join."""
    headers, payloads = _parts(spark, path)
    return headers.select("page_id", "digest").join(payloads.select("digest", "payload"), "digest").select("page_id", F.decode("payload", "UTF-8").alias("html"))


def parse_records(records: DataFrame) -> DataFrame:
    """Fields of WARC records, read from their bytes alone: ``(record_id, record_type, url, refers_id, digest, payload)``."""
    text = records.select("*", F.substring_index(F.decode("record", "UTF-8"), CRLF + CRLF, 2).alias("_head"))
    field = lambda name: F.nullif(F.regexp_extract(F.substring_index("_head", CRLF + CRLF, 1), rf"\r\n{name}: ([^\r\n]*)", 1), F.lit(""))
    size = F.octet_length(F.substring_index("_head", CRLF + CRLF, 1)) + 4
    body = F.octet_length("_head") + 4
    return text.select(
        *records.columns,
        field("WARC-Record-ID").alias("record_id"),
        field("WARC-Type").alias("record_type"),
        field("WARC-Target-URI").alias("url"),
        field("WARC-Refers-To").alias("refers_id"),
        F.regexp_replace(field("WARC-Payload-Digest"), "^sha1:", "").alias("digest"),
        F.substring(F.col("record"), body + 1, field("Content-Length").cast("int") + size - body).alias("payload"),
    )


def archive_summary(spark: SparkSession, path: str) -> DataFrame:
    """Read an archive back: ``(page_id, payload_bytes, payload_digest, record_type, refers_to)``, size and digest taken again from the stored bytes.

    A digest that doesn't match its stored payload stops the job.
    """
    parsed = parse_records(read_records(spark, path)).withColumn("found", F.when(F.col("record_type") == "response", base32_sha1(F.col("payload"))))
    parsed = parsed.withColumn("found", F.when(F.col("found") == F.col("digest"), F.col("found")).when(F.col("found").isNotNull(), F.raise_error(F.lit("payload digest mismatch"))))
    parsed = parsed.select("page_id", "record_id", "record_type", "refers_id", "found", F.octet_length("payload").cast("long").alias("n"))
    response = parsed.where("record_type = 'response'").select(F.col("record_id").alias("refers_id"), F.col("page_id").alias("refers_to"), F.col("n").alias("full_n"), F.col("found").alias("full"))
    out = parsed.where("record_type = 'revisit'").join(response, "refers_id").select("page_id", F.col("full_n").alias("payload_bytes"), F.col("full").alias("payload_digest"), "record_type", "refers_to")
    return out.union(parsed.where("record_type = 'response'").select("page_id", "n", "found", "record_type", F.lit(None).cast("long")))


def op10_web_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "archive")
    write_archive(table(spark, sf_dir, "pages"), path)
    return archive_summary(spark, path)


_GROUP = "('0x' || substr(h, {0}, 10))::BIGINT"
_LETTER = "substr('" + _BASE32 + "', 1 + ((v{0} >> {1}) & 31)::INT, 1)"
SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS body, sha1(coalesce(html, '')) AS h FROM pages),
q AS (SELECT page_id, strlen(body) AS n, {", ".join(_GROUP.format(1 + 10 * i) + f" AS v{i}" for i in range(4))}, min(page_id) OVER (PARTITION BY body) AS first_id FROM p)
SELECT page_id, n::BIGINT AS payload_bytes, {" || ".join(_LETTER.format(i, 35 - 5 * j) for i in range(4) for j in range(8))} AS payload_digest,
CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first_id THEN first_id END AS refers_to FROM q
"""
