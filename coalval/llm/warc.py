"""WARC derivatives: metadata and plain-text conversion records, linked to their responses."""

from __future__ import annotations

import gzip
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.llm.common import documents
from coalval.shipping import map_arrow

CRLF = "\r\n"
#: Replaced in this order to make text of HTML: (pattern, replacement); both regular-expression engines in use read them.
#: What is never closed goes to the end of the page, and tags end before the next "<", so each pattern is linear in the page.
TEXT_RULES = (
    (r"(?s)<!--.*?(?:-->|\z)", " "),
    (r"(?is)<(?:script|style)[^<>]*>.*?(?:</(?:script|style)>|\z)", " "),
    (r"(?i)</?(?:p|br|div|li|ul|ol|h[1-6]|tr|table|article|nav|title|head|body)[^<>]*>", "\n"),
    (r"<[^<>]*>", ""),
    ("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"),
    (r"[\x09\x0B\x0C\x0D\x20]+", " "),
    (r" ?\n[\n ]*", "\n"),
)
TITLE, LINK = r"(?i)<title[^<>]*>([^<]*)", r'(?i)href="([^"]*)"'


def plain_text(html: Column) -> Column:
    for pattern, by in TEXT_RULES:
        html = F.regexp_replace(html, pattern, by)
    return F.trim(F.regexp_replace(html, r"^\n|\n$", ""))


def uuid_of(*parts: Column) -> Column:
    h = F.md5(F.concat_ws("|", *parts))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", F.substring(h, 1, 8), F.substring(h, 9, 4), F.substring(h, 13, 4), F.substring(h, 17, 4), F.substring(h, 21, 12)), F.lit(">"))


def digest(text: Column) -> Column:
    return F.concat(F.lit("sha256:"), F.sha2(text, 256))


def responses(pages: DataFrame, date: str = "2024-01-01T00:00:00Z", id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Response records of crawled pages: (record_id, target_uri, date, http_header, payload, payload_digest).

    A null page has an empty payload, a null url an empty target. Equal pages with different ids are records of their own.
    """
    url, html = F.coalesce(url_col, F.lit("")), F.coalesce(html_col, F.lit(""))
    header = F.concat(F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "), F.octet_length(html).cast("string"), F.lit(CRLF))
    return pages.select(uuid_of(F.lit("response"), F.coalesce(F.col(id_col).cast("string"), F.lit("")), url).alias("record_id"), url.alias("target_uri"), F.lit(date).alias("date"), header.alias("http_header"), html.alias("payload"), digest(html).alias("payload_digest"))


def derivatives(response: DataFrame) -> DataFrame:
    """Two records for each response: ``metadata`` (title, outlinks and the source's header lines as warc-fields) and
    ``conversion`` (plain text). Both name the response in refers_to and keep its target, date, headers and payload digest.

    An empty payload gives an empty title and text. Equal responses give equal records, each its own. An empty table gives an
    empty result. Columns of other names are left out.
    """
    links = F.regexp_extract_all("payload", F.lit(LINK), F.lit(1))
    title = F.trim(F.regexp_replace(F.regexp_extract("payload", TITLE, 1), r"\s+", " "))
    heads = F.filter(F.split("http_header", CRLF), lambda x: x != "")
    lines = F.concat(F.array(F.concat(F.lit("title: "), title)), F.transform(links, lambda x: F.concat(F.lit("outlink: "), x)), F.transform(heads, lambda x: F.concat(F.lit("source-header: "), x)))
    meta = F.concat(F.array_join(lines, CRLF), F.lit(CRLF))
    blocks = F.array(F.struct(F.lit("metadata").alias("type"), F.lit("application/warc-fields").alias("content_type"), meta.alias("block")), F.struct(F.lit("conversion").alias("type"), F.lit("text/plain").alias("content_type"), plain_text(F.col("payload")).alias("block")))
    rows = response.select("record_id", "target_uri", "date", "http_header", "payload_digest", F.explode(blocks).alias("d"))
    return rows.select(
        uuid_of(F.col("d.type"), F.col("record_id")).alias("record_id"), F.col("d.type").alias("type"), F.col("record_id").alias("refers_to"), "target_uri", "date", F.col("http_header").alias("source_header"),
        F.col("payload_digest").alias("source_digest"), F.col("d.content_type").alias("content_type"), F.octet_length("d.block").cast("long").alias("content_length"), digest(F.col("d.block")).alias("block_digest"), F.col("d.block").alias("block"),
    )


def serialised(records: DataFrame) -> DataFrame:
    """(record_id, record): each derivative as the text of one WARC record, as a sink writes it.

    The source's digest and each of its header lines are named fields of the record.
    """
    head = [("WARC-Type", "type"), ("WARC-Record-ID", "record_id"), ("WARC-Refers-To", "refers_to"), ("WARC-Refers-To-Target-URI", "target_uri"), ("WARC-Refers-To-Date", "date"), ("WARC-Target-URI", "target_uri"), ("WARC-Date", "date"),
        ("WARC-Source-Digest", "source_digest"), ("WARC-Block-Digest", "block_digest"), ("Content-Type", "content_type"), ("Content-Length", "content_length")]
    lines = F.array(F.lit("WARC/1.1"), *[F.concat(F.lit(f"{name}: "), F.col(c).cast("string")) for name, c in head])
    source = F.transform(F.filter(F.split("source_header", CRLF), lambda x: x != ""), lambda x: F.concat(F.lit("WARC-Source-Header: "), x))
    return records.select("record_id", F.concat(F.array_join(F.concat(lines, source), CRLF), F.lit(CRLF * 2), F.col("block"), F.lit(CRLF * 2)).alias("record"))


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """(file, record_id, type, refers_to, source_digest, source_headers, block) of the WARC files under a path, plain or
    gzip, one task for each file, which is held whole (2 GB at most). A record whose length is no number ends its file."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                data = gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data
                rows, at = [], 0
                while (end := data.find(b"\r\n\r\n", at)) >= 0:
                    pairs = [x.split(": ", 1) for x in data[at:end].decode("utf-8", "replace").split(CRLF)[1:] if ": " in x]
                    head = {k.lower(): v for k, v in pairs}
                    size = head.get("content-length", "")
                    if not size.isdecimal():
                        break
                    stop = end + 4 + int(size)
                    rows.append((name, *(head.get(f"warc-{k}") for k in ("record-id", "type", "refers-to", "source-digest")), CRLF.join(v for k, v in pairs if k.lower() == "warc-source-header"), data[end + 4 : stop].decode("utf-8", "replace")))
                    at = stop + 4
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.string()) for c in (zip(*rows, strict=True) if rows else [[]] * 7)], names=["file", "record_id", "type", "refers_to", "source_digest", "source_headers", "block"])

    return map_arrow(spark.read.format("binaryFile").load(path).select("path", "content"), parse, "file string, record_id string, type string, refers_to string, source_digest string, source_headers string, block string")


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derivatives(responses(documents(spark, sf_dir, "pages")))


def _sql_text(column: str) -> str:
    for pattern, by in TEXT_RULES:
        p, b = (x.replace("'", "''").replace("\n", "' || chr(10) || '") for x in (pattern, by))
        column = f"regexp_replace({column}, '{p}', '{b}', 'g')"
    return f"trim(regexp_replace({column}, '^\\n|\\n$', '', 'g'), ' ')"


def _sql_uuid(text: str) -> str:
    return f"(SELECT '<urn:uuid:' || h[1:8] || '-' || h[9:12] || '-' || h[13:16] || '-' || h[17:20] || '-' || h[21:32] || '>' FROM (SELECT md5({text}) AS h))"


OP4_SQL = f"""
WITH r AS (SELECT {_sql_uuid("'response|' || coalesce(CAST(page_id AS VARCHAR), '') || '|' || coalesce(url, '')")} AS rid, coalesce(url, '') AS target_uri, coalesce(html, '') AS payload FROM pages),
d AS (SELECT *, 'metadata' AS type, 'application/warc-fields' AS content_type,
 array_to_string(list_concat(['title: ' || trim(regexp_replace(regexp_extract(payload, '{TITLE}', 1), '\\s+', ' ', 'g'), ' ')], list_concat(list_transform(regexp_extract_all(payload, '{LINK}', 1), lambda x: 'outlink: ' || x),
  ['source-header: HTTP/1.1 200 OK', 'source-header: Content-Type: text/html; charset=utf-8', 'source-header: Content-Length: ' || strlen(payload)])), chr(13) || chr(10)) || chr(13) || chr(10) AS block FROM r
 UNION ALL SELECT *, 'conversion', 'text/plain', {_sql_text("payload")} FROM r)
SELECT {_sql_uuid("type || '|' || rid")} AS record_id, type, rid AS refers_to, target_uri, '2024-01-01T00:00:00Z' AS date,
 'HTTP/1.1 200 OK' || chr(13) || chr(10) || 'Content-Type: text/html; charset=utf-8' || chr(13) || chr(10) || 'Content-Length: ' || strlen(payload) || chr(13) || chr(10) AS source_header,
 'sha256:' || sha256(payload) AS source_digest, content_type, CAST(strlen(block) AS BIGINT) AS content_length, 'sha256:' || sha256(block) AS block_digest, block FROM d
"""
