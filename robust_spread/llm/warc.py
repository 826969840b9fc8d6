"""Derived WARC records: metadata and plain-text conversion records that refer to a response record.

Everything up to the records is DataFrame functions; only writing and reading .warc.gz files is Python.
"""

from __future__ import annotations

import gzip
from collections.abc import Iterable, Iterator
from urllib.parse import quote, unquote

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import filesystem, load, written

#: Named character references that text keeps as characters; the ampersand comes last.
REFERENCES = (("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"))
#: What is cut out with its content, and tags that end a line.
CUT = (r"(?is)<!--.*?-->", r"(?is)<script\b.*?</script\s*>", r"(?is)<style\b.*?</style\s*>", r"(?is)<(?:head|nav|footer)\b.*?</(?:head|nav|footer)\s*>")
LINE_ENDS = r"(?i)<(?:/?(?:p|div|h[1-6]|ul|ol|li|table|tr|article|section|header|blockquote|pre)\b[^>]*|(?:br|hr)\b[^>]*)>"
DATE = "2024-01-01T00:00:00Z"
RECORD = "record_id string, record_type string, refers_to string, target_uri string, date string, content_type string, payload_digest string, block_digest string, content_length long, block string, doc long"


def plain_text(html: Column) -> Column:
    out = html
    for pattern in CUT:
        out = F.regexp_replace(out, pattern, "\n")
    out = F.regexp_replace(out, LINE_ENDS, "\n")
    out = F.regexp_replace(out, r"<[^>]*>", "")
    for name, char in REFERENCES:
        out = F.replace(out, F.lit(name), F.lit(char))
    out = F.regexp_replace(out, r"[ \t]+", " ")
    out = F.regexp_replace(out, r" ?[\r\n][ \r\n]*", "\n")
    return F.regexp_replace(out, r"^[ \n]+|[ \n]+$", "")


def record_id(*parts: Column) -> Column:
    """A URN made from what the record is, so that a task that runs again names it alike."""
    h = F.md5(F.concat_ws("\n", *parts))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *[F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]), F.lit(">"))


def digest(block: Column) -> Column:
    return F.concat(F.lit("sha256:"), F.sha2(block, 256))


def responses(pages: DataFrame, date: str = DATE) -> DataFrame:
    """Response records of pages (page_id, url, html). Null html is an empty payload, null url an empty URI."""
    url, html = F.coalesce("url", F.lit("")), F.coalesce("html", F.lit(""))
    head = F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n")
    block = F.concat(head, html)
    return pages.select(
        F.col("page_id").cast("long").alias("doc"), record_id(F.lit("response"), F.coalesce(F.col("page_id").cast("string"), F.lit("")), url, F.lit(date)).alias("record_id"), F.lit("response").alias("record_type"), F.lit(None).cast("string").alias("refers_to"), url.alias("target_uri"), F.lit(date).alias("date"),
        F.lit("application/http; msgtype=response").alias("content_type"), digest(html).alias("payload_digest"), digest(block).alias("block_digest"), F.octet_length(block).cast("long").alias("content_length"), block.alias("block"),
    )


def derive(records: DataFrame) -> DataFrame:
    """A metadata and a conversion record for each response record; records of other types give none.

    Both keep the response's URI, date and source headers and refer to its id. The metadata block lists the HTTP status
    and headers, the payload's digest and length, and the id of the conversion record, so each finds the other. A block
    without an HTTP head counts as payload alone. Rows that repeat give repeated records with equal ids.
    """
    cut = F.instr("block", "\r\n\r\n")
    r = records.filter(F.col("record_type") == "response").withColumn("cut", cut)
    has_head = F.col("block").startswith("HTTP/") & (F.col("cut") > 0)
    r = r.withColumns({"http": F.when(has_head, F.substring(F.col("block"), F.lit(1), F.col("cut") - 1)).otherwise(F.lit("")), "payload": F.when(has_head, F.substring(F.col("block"), F.col("cut") + 4, F.length("block"))).otherwise(F.col("block"))})
    r = r.withColumns({"text": plain_text(F.col("payload")), "conversion_id": record_id(F.lit("conversion"), F.col("record_id")), "metadata_id": record_id(F.lit("metadata"), F.col("record_id"))})
    fields = F.concat_ws("\r\n", F.concat(F.lit("http-head: "), F.replace("http", F.lit("\r\n"), F.lit(" | "))), F.concat(F.lit("source-type: "), F.col("content_type")), F.concat(F.lit("source-digest: "), F.col("payload_digest")), F.concat(F.lit("source-length: "), F.octet_length("payload").cast("string")), F.concat(F.lit("derived: "), F.col("conversion_id")))
    r = r.withColumn("fields", F.concat(fields, F.lit("\r\n")))

    def made(kind: str, content_type: str, block: str, own: str) -> DataFrame:
        return F.struct(F.col(own).alias("record_id"), F.lit(kind).alias("record_type"), F.col("record_id").alias("refers_to"), F.col("target_uri"), F.col("date"), F.lit(content_type).alias("content_type"), F.col("payload_digest"), digest(F.col(block)).alias("block_digest"), F.octet_length(block).cast("long").alias("content_length"), F.col(block).alias("block"), F.col("doc"))

    both = F.array(made("metadata", "application/warc-fields", "fields", "metadata_id"), made("conversion", "text/plain; charset=utf-8", "text", "conversion_id"))
    return r.select(F.inline(both))


#: Header, column. Those after the first four lines of a head; a header without a value is left out.
HEADERS = (("WARC-Type", "record_type"), ("WARC-Record-ID", "record_id"), ("WARC-Date", "date"), ("WARC-Target-URI", "target_uri"), ("WARC-Refers-To", "refers_to"), ("WARC-Payload-Digest", "payload_digest"), ("WARC-Block-Digest", "block_digest"), ("Content-Type", "content_type"), ("X-Source-Number", "doc"))


def head_of(row: dict, length: int) -> str:
    """The head of a record. Values that would break a line are percent-encoded, and their headers listed in X-Encoded."""
    lines, encoded = ["WARC/1.1"], []
    for name, column in HEADERS:
        value = row[column]
        if value is None:
            continue
        value = str(value)
        if any(c in value for c in "\r\n\0") or value != value.strip(" "):
            encoded.append(name)
            value = quote(value, safe="")
        lines.append(f"{name}: {value}")
    if encoded:
        lines.append(f"X-Encoded: {' '.join(encoded)}")
    return "\r\n".join([*lines, f"Content-Length: {length}"]) + "\r\n\r\n"


def _write(batches: Iterable[pa.RecordBatch], folder: str) -> Iterator[pa.RecordBatch]:
    task = TaskContext.get()
    uri = f"{folder}/derived-{task.partitionId():06d}-{task.taskAttemptId()}.warc.gz"
    files, path = filesystem(uri)
    files.create_dir(path.rpartition("/")[0], recursive=True)
    n = 0
    with files.open_output_stream(path, compression=None) as out:
        for batch in batches:
            for row in batch.to_pylist():
                block = (row["block"] or "").encode()
                out.write(gzip.compress(head_of(row, len(block)).encode() + block + b"\r\n\r\n", 3))
                n += 1
    if n:
        yield pa.RecordBatch.from_arrays([pa.array([uri]), pa.array([n])], ["path", "n_records"])


def write_warc(records: DataFrame, folder: str) -> DataFrame:
    """One .warc.gz per partition, a gzip member a record; one row per file: path, n_records. Only files named there count.

    A null block is written as an empty one, other nulls are left out and read back as nulls.
    """
    return written(records.mapInArrow(lambda b: _write(b, f"{folder}/files"), "path string, n_records long"), folder, "files_written")


def _read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in RECORD.split(", ")]
    kinds = pa.schema([(x.split()[0], pa.int64() if x.split()[1] == "long" else pa.string()) for x in RECORD.split(", ")])
    for batch in batches:
        for uri in batch.column("path").to_pylist():
            files, path = filesystem(uri)
            with gzip.open(files.open_input_file(path)) as f:
                rows: list[dict] = []
                while line := f.readline():
                    head = {}
                    while (h := f.readline()) != b"\r\n":
                        name, _, value = h.decode().rstrip("\r\n").partition(": ")
                        head[name] = value
                    block = f.read(int(head["Content-Length"])).decode()
                    f.read(4)
                    assert line.startswith(b"WARC/")
                    for name in head.get("X-Encoded", "").split():
                        head[name] = unquote(head[name])
                    row = {column: head.get(name) for name, column in HEADERS}
                    row |= {"doc": None if row["doc"] is None else int(row["doc"]), "content_length": int(head["Content-Length"]), "block": block}
                    rows.append({c: row[c] for c in names})
                    if len(rows) == 1000:
                        yield pa.RecordBatch.from_pylist(rows, kinds)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, kinds)


def read_warc(files: DataFrame) -> DataFrame:
    """Records of files (path) that write_warc wrote."""
    return files.select("path").repartition(max(1, files.count()), "path").mapInArrow(_read, RECORD)


def op1_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Derived records of every page, text and headers included."""
    made = derive(responses(load(spark, sf_dir, "pages")))
    return made.select(F.col("doc").alias("page_id"), "record_type", "record_id", "refers_to", "target_uri", "date", "content_type", "payload_digest", "block_digest", "content_length", "block")


def _sql_uuid(of: str) -> str:
    h = f"md5({of})"
    return "'<urn:uuid:' || " + " || '-' || ".join(f"substr({h}, {a}, {n})" for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))) + " || '>'"


def _sql_text(of: str) -> str:
    for pattern in CUT:
        of = f"regexp_replace({of}, '{pattern}', chr(10), 'g')"
    of = f"regexp_replace(regexp_replace({of}, '{LINE_ENDS}', chr(10), 'g'), '<[^>]*>', '', 'g')"
    for name, char in REFERENCES:
        of = f"replace({of}, '{name}', '{char.replace(chr(39), chr(39) * 2)}')"
    of = rf"regexp_replace({of}, '[ \t]+', ' ', 'g')"
    return rf"regexp_replace(regexp_replace({of}, ' ?[\r\n][ \r\n]*', chr(10), 'g'), '^[ \n]+|[ \n]+$', '', 'g')"


OP1_SQL = f"""
WITH p AS (
  SELECT page_id, coalesce(url, '') AS u, coalesce(html, '') AS html, {_sql_uuid(f"'response' || chr(10) || coalesce(page_id::VARCHAR, '') || chr(10) || coalesce(url, '') || chr(10) || '{DATE}'")} AS response_id FROM pages
), t AS (
  SELECT *, {_sql_text("html")} AS body, {_sql_uuid("'conversion' || chr(10) || response_id")} AS conversion_id, {_sql_uuid("'metadata' || chr(10) || response_id")} AS metadata_id FROM p
), m AS (
  SELECT *, 'http-head: HTTP/1.1 200 OK | Content-Type: text/html; charset=utf-8' || chr(13) || chr(10) || 'source-type: application/http; msgtype=response' || chr(13) || chr(10)
    || 'source-digest: sha256:' || sha256(html) || chr(13) || chr(10) || 'source-length: ' || strlen(html) || chr(13) || chr(10) || 'derived: ' || conversion_id || chr(13) || chr(10) AS fields FROM t
)
SELECT page_id, 'metadata' AS record_type, metadata_id AS record_id, response_id AS refers_to, u AS target_uri, '{DATE}' AS date, 'application/warc-fields' AS content_type,
  'sha256:' || sha256(html) AS payload_digest, 'sha256:' || sha256(fields) AS block_digest, strlen(fields) AS content_length, fields AS block FROM m
UNION ALL
SELECT page_id, 'conversion', conversion_id, response_id, u, '{DATE}', 'text/plain; charset=utf-8', 'sha256:' || sha256(html), 'sha256:' || sha256(body), strlen(body), body FROM m
"""
