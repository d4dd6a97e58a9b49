"""WARC derivatives: metadata and plain-text conversion records of response records, with DataFrame functions.

Every derived record names its response in WARC-Refers-To, keeps its target, date and payload digest, and carries the
digest of its own block. Record ids are made from the response's id and the kind, so that a repeated run gives the same.
Digests are labelled sha256 in hex, which the format allows.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

DROPPED = r"(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->"
BREAKS = r"(?i)</?(?:p|div|br|li|ul|ol|h[1-6]|tr|table|article|section|nav|header|footer|title|head|body|html|blockquote|pre)\b[^>]*>"
TAGS = r"<[^>]*>"
#: Named characters of HTML that are decoded, & last.
ENTITIES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&"))
EPOCH = "2000-01-01T00:00:00Z"


def plain_text(html: Column) -> Column:
    """Text of a page: scripts, styles, comments and tags dropped, a line for each block, entities decoded."""
    text = F.regexp_replace(F.regexp_replace(F.regexp_replace(html, DROPPED, " "), BREAKS, "\n"), TAGS, "")
    for name, character in ENTITIES:
        text = F.replace(text, F.lit(name), F.lit(character))
    return F.trim(F.regexp_replace(F.regexp_replace(text, r"[ \t\r]+", " "), r" ?\n[ \n]*", "\n"), F.lit(" \n"))


def urn(*parts: Column) -> Column:
    """A record id made from its parts."""
    h = F.sha2(F.concat_ws("\u0001", *parts), 256)
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", F.substring(h, 1, 8), F.substring(h, 9, 4), F.concat(F.lit("8"), F.substring(h, 14, 3)), F.concat(F.lit("8"), F.substring(h, 18, 3)), F.substring(h, 21, 12)), F.lit(">"))


def digest(text: Column) -> Column:
    return F.concat(F.lit("sha256:"), F.sha2(text, 256))


def one_line(value: Column) -> Column:
    """A header's value: carriage returns and line ends are percent-encoded, so that no value can begin another header."""
    return F.replace(F.replace(value, F.lit("\r"), F.lit("%0D")), F.lit("\n"), F.lit("%0A"))


def responses(pages: DataFrame, date: str = EPOCH) -> DataFrame:
    """Response records (source_id, record_id, target_uri, date, http, payload, payload_digest) of pages (page_id, url, html).

    Pages carry no fetch time or HTTP header, so all have the given date and a plain header. Null urls and pages are
    empty; other columns aren't read. Repeated rows are the same response: each gives its records, with the same ids.
    """
    url, html = F.coalesce("url", F.lit("")), F.coalesce("html", F.lit(""))
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.octet_length(html).cast("string"), F.lit("\r\n\r\n"))
    rows = pages.select(F.col("page_id").alias("source_id"), url.alias("target_uri"), F.lit(date).alias("date"), http.alias("http"), html.alias("payload"), digest(html).alias("payload_digest"))
    return rows.withColumn("record_id", urn(F.lit("response"), F.coalesce(F.col("source_id").cast("string"), F.lit("")), F.col("target_uri"), F.col("payload_digest")))


def derivatives(rows: DataFrame) -> DataFrame:
    """Two rows for each response: (source_id, record_type, record_id, refers_to, target_uri, date, content_type, payload_digest, block_digest, block).

    metadata blocks are header-like lines with the source's HTTP header, title, number of links and the id of the
    conversion; conversion blocks are plain text. A response without text has an empty conversion. Other columns of the
    responses aren't read.
    """
    html = F.col("payload")
    title = F.trim(F.regexp_replace(F.regexp_extract(html, r"(?is)<title[^>]*>(.*?)</title", 1), r"\s+", " "))
    rows = rows.select(
        "source_id", "record_id", "target_uri", "date", "http", "payload_digest",
        plain_text(html).alias("text"),
        title.alias("title"),
        F.regexp_count(html, F.lit(r"(?i)<a\b[^>]*\bhref\s*=")).alias("links"),
        urn(F.lit("metadata"), F.col("record_id")).alias("metadata_id"),
        urn(F.lit("conversion"), F.col("record_id")).alias("conversion_id"),
    )
    source = F.regexp_replace(F.trim(F.col("http"), F.lit("\r\n")), "\r\n|\r|\n", "\r\nsource-header: ")
    meta = F.concat(
        F.lit("source-header: "), source, F.lit("\r\ntitle: "), F.col("title"), F.lit("\r\nlinks: "), F.col("links").cast("string"),
        F.lit("\r\nconversion: "), F.col("conversion_id"), F.lit("\r\ntext-length: "), F.octet_length("text").cast("string"), F.lit("\r\n"),
    )
    kind = lambda name, rid, mime, block: F.struct(F.lit(name).alias("record_type"), F.col(rid).alias("record_id"), F.lit(mime).alias("content_type"), block.alias("block"))
    both = F.explode(F.array(kind("metadata", "metadata_id", "application/warc-fields", meta), kind("conversion", "conversion_id", "text/plain", F.col("text")))).alias("r")
    rows = rows.select("source_id", F.col("record_id").alias("refers_to"), "target_uri", "date", "payload_digest", both)
    return rows.select("source_id", "r.record_type", "r.record_id", "refers_to", "target_uri", "date", "r.content_type", "payload_digest", digest(F.col("r.block")).alias("block_digest"), "r.block")


def serialised(rows: DataFrame) -> DataFrame:
    """derivatives() plus `record`: the whole record as it stands in a WARC file."""
    field = lambda name, value: F.concat(F.lit(f"{name}: "), one_line(value), F.lit("\r\n"))
    return rows.withColumn(
        "record",
        F.concat(
            F.lit("WARC/1.1\r\n"),
            field("WARC-Type", F.col("record_type")),
            field("WARC-Record-ID", F.col("record_id")),
            field("WARC-Refers-To", F.col("refers_to")),
            field("WARC-Target-URI", F.col("target_uri")),
            field("WARC-Date", F.col("date")),
            field("WARC-Payload-Digest", F.col("payload_digest")),
            field("WARC-Block-Digest", F.col("block_digest")),
            field("Content-Type", F.col("content_type")),
            field("Content-Length", F.octet_length("block").cast("string")),
            F.lit("\r\n"),
            F.col("block"),
            F.lit("\r\n\r\n"),
        ),
    )


def write_warc(rows: DataFrame, path: str) -> None:
    """Serialised records as gzip text files, one record after another; Spark's committer writes them. Rows with one record
    id, which repeated responses give, are written once."""
    rows.select("record_id", "record").dropDuplicates(["record_id"]).select("record").write.option("lineSep", "\r\n").option("compression", "gzip").text(path)


def parse_records(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """(headers, block) of each record of a WARC file's bytes; blank lines between records don't matter."""
    at = data.find(b"WARC/1.")
    while at >= 0:
        end = data.index(b"\r\n\r\n", at)
        headers = dict(x.split(": ", 1) for x in data[at:end].decode().split("\r\n")[1:])
        size = int(headers["Content-Length"])
        yield headers, data[end + 4 : end + 4 + size]
        at = data.find(b"WARC/1.", end + 4 + size)


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """(headers map, block binary) of all records of the WARC files under path, plain or gzip (one or many members)."""
    import zlib

    def plain(data: bytes) -> bytes:
        out = []
        while data[:2] == b"\x1f\x8b":
            z = zlib.decompressobj(31)
            out.append(z.decompress(data) + z.flush())
            data = z.unused_data
        return b"".join(out) if out else data

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("headers", pa.map_(pa.string(), pa.string())), ("block", pa.binary())])
        for batch in batches:
            for content in batch.column("content").to_pylist():
                for headers, block in parse_records(plain(content)):
                    yield pa.RecordBatch.from_pylist([{"headers": list(headers.items()), "block": block}], schema=schema)

    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("content").mapInArrow(kernel, "headers map<string,string>, block binary")


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both derivatives of all pages: ids, links, digests and sizes."""
    rows = serialised(derivatives(responses(spark.read.parquet(f"{sf_dir}/pages.parquet"))))
    return rows.select(F.col("source_id").alias("page_id"), "record_type", "record_id", "refers_to", "target_uri", "payload_digest", "block_digest", F.octet_length("block").cast("long").alias("block_bytes"), F.sha2("record", 256).alias("record_sha256"))


def _sql_urn(*parts: str) -> str:
    h = f"sha256(concat_ws(chr(1), {', '.join(parts)}))"
    return f"'<urn:uuid:' || substr({h}, 1, 8) || '-' || substr({h}, 9, 4) || '-8' || substr({h}, 14, 3) || '-8' || substr({h}, 18, 3) || '-' || substr({h}, 21, 12) || '>'"


def _sql_text() -> str:
    text = f"regexp_replace(regexp_replace(regexp_replace(html, '{DROPPED}', ' ', 'g'), '{BREAKS}', chr(10), 'g'), '{TAGS}', '', 'g')"
    for name, character in ENTITIES:
        text = f"replace({text}, '{name}', '{character.replace(chr(39), chr(39) * 2)}')"
    return rf"trim(regexp_replace(regexp_replace({text}, '[ \t\r]+', ' ', 'g'), ' ?\n[ \n]*', chr(10), 'g'), ' ' || chr(10))"


OP7_SQL = rf"""
WITH p AS (SELECT page_id, coalesce(url, '') AS url, coalesce(html, '') AS html FROM pages),
q AS (SELECT *, 'sha256:' || sha256(html) AS pd, chr(13) || chr(10) AS nl, {_sql_text()} AS text,
  trim(regexp_replace(regexp_extract(html, '(?is)<title[^>]*>(.*?)</title', 1), '\s+', ' ', 'g')) AS title,
  len(regexp_extract_all(html, '(?i)<a\b[^>]*\bhref\s*=')) AS links FROM p),
r AS (SELECT *, {_sql_urn("'response'", "CAST(page_id AS VARCHAR)", "url", "pd")} AS rid FROM q),
s AS (SELECT *, {_sql_urn("'metadata'", "rid")} AS mid, {_sql_urn("'conversion'", "rid")} AS cid FROM r),
t AS (
  SELECT page_id, 'conversion' AS record_type, cid AS record_id, rid AS refers_to, url, pd, nl, 'text/plain' AS mime, text AS block FROM s
  UNION ALL SELECT page_id, 'metadata', mid, rid, url, pd, nl, 'application/warc-fields',
    'source-header: HTTP/1.1 200 OK' || nl || 'source-header: Content-Type: text/html; charset=utf-8' || nl || 'source-header: Content-Length: ' || strlen(html)
    || nl || 'title: ' || title || nl || 'links: ' || links || nl || 'conversion: ' || cid || nl || 'text-length: ' || strlen(text) || nl FROM s
)
SELECT page_id, record_type, record_id, refers_to, url AS target_uri, pd AS payload_digest, 'sha256:' || sha256(block) AS block_digest, CAST(strlen(block) AS BIGINT) AS block_bytes,
  sha256('WARC/1.1' || nl || 'WARC-Type: ' || record_type || nl || 'WARC-Record-ID: ' || record_id || nl || 'WARC-Refers-To: ' || refers_to || nl || 'WARC-Target-URI: ' || url || nl
    || 'WARC-Date: {EPOCH}' || nl || 'WARC-Payload-Digest: ' || pd || nl || 'WARC-Block-Digest: sha256:' || sha256(block) || nl || 'Content-Type: ' || mime || nl
    || 'Content-Length: ' || strlen(block) || nl || nl || block || nl || nl) AS record_sha256
FROM t
"""
