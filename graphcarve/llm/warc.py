"""WARC: pages written as request, response or revisit, and metadata records, read back and assembled into one nested row a capture.

Archives are written by Spark's own text writer (records are text, since payloads are UTF-8 strings), so output commits are atomic and need nothing but Spark's
file systems; files hold a bounded number of captures and are gzipped. Readers cut records by Content-Length.

Defined cases: a null payload is empty; a null url gets a urn; white space and controls in a url are escaped; a null id gets a random capture id, is never referred to
and refers to the response of its payload if there is one; rows that repeat an id are numbered and assembled pair by pair; an empty table
gives an empty result; other columns are not read.
"""

from __future__ import annotations

import gzip
import hashlib
import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, map_batches, new_path, tune, written

#: Payloads below this many bytes are always stored.
LEAST_SHARED = 1000
CAPTURES_PER_FILE = 1000
#: Rows of the table of shared payloads (56 bytes each) that may be broadcast; a larger table is joined by shuffle.
BROADCAST_ROWS = 100_000
DATE = "2026-01-01T00:00:00Z"
CRLF = "\r\n"
#: Fixed values of the formats.
VERSION = "WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
END = CRLF + CRLF


def lines(*parts: Column | str) -> Column:
    return F.concat(*[F.lit(p) if isinstance(p, str) else p for p in parts])


def record(kind: str | Column, block: Column, kind_of_block: str, *fields: tuple[str, Column]) -> Column:
    kind = F.lit(kind) if isinstance(kind, str) else kind
    head = [f"{VERSION}{CRLF}WARC-Type: ", kind, f"{CRLF}WARC-Date: {DATE}{CRLF}"]
    for name, value in fields:
        head.append(F.coalesce(F.concat(F.lit(f"{name}: "), value, F.lit(CRLF)), F.lit("")))
    return lines(*head, f"Content-Type: {kind_of_block}{CRLF}Content-Length: ", F.octet_length(block).cast("string"), END, block)


def shared_payloads(pages: DataFrame, key: str, payload: str) -> DataFrame:
    """(digest, first): payloads that several rows hold, with the greatest id among them."""
    p = F.coalesce(F.col(payload), F.lit(""))
    narrow = pages.select(F.col(key).alias("_id"), F.sha1(p.cast("binary")).alias("_sum"), F.octet_length(p).alias("_n"))
    groups = narrow.where(F.col("_n") >= LEAST_SHARED).groupBy("_sum").agg(F.max("_id").alias("_first"), F.count("*").alias("_rows"))
    return groups.where((F.col("_rows") > 1) & F.col("_first").isNotNull()).select("_sum", "_first")


def archive(pages: DataFrame, path: str, key: str = "page_id", url: str = "url", payload: str = "html") -> str:
    """Writes the pages to archives below path and returns it."""
    shared = written(shared_payloads(pages, key, payload), "warc-shared")
    p = F.coalesce(F.col(payload), F.lit(""))
    rows = pages.select(F.col(key).alias("_id"), F.col(url).alias("_url"), p.alias("_body"), F.sha1(p.cast("binary")).alias("_digest"), F.octet_length(p).alias("_n"))
    if shared.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        shared = F.broadcast(shared)
    rows = rows.join(shared, (F.col("_digest") == F.col("_sum")) & (F.col("_n") >= LEAST_SHARED), "left")
    again = F.col("_first").isNotNull() & ~F.col("_id").eqNullSafe(F.col("_first"))
    capture = lambda x: F.concat(F.lit("urn:capture:"), x.cast("string"))
    rows = rows.withColumns({"_again": again, "_capture": F.coalesce(capture(F.col("_id")), F.concat(F.lit("urn:uuid:"), F.uuid()))})
    rows = rows.withColumn("_target", F.coalesce(F.regexp_replace("_url", r"[\x00-\x20\x7F]", "%20"), F.col("_capture")))
    angle = lambda x: F.concat(F.lit("<"), x, F.lit(">"))
    uri, concurrent = ("WARC-Target-URI", F.col("_target")), ("WARC-Concurrent-To", angle(F.col("_capture")))
    request_line = lines("GET ", F.col("_target"), f" HTTP/1.1{END}")
    http = f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{END}"
    kind = F.when(F.col("_again"), F.lit("revisit")).otherwise(F.lit("response"))
    when_again = lambda x: F.when(F.col("_again"), x)
    request = record("request", request_line, "application/http; msgtype=request", ("WARC-Record-ID", angle(F.concat("_capture", F.lit(":request")))), concurrent, uri)
    head = record(
        kind, lines(http, F.when(F.col("_again"), "").otherwise(F.col("_body"))), "application/http; msgtype=response",
        ("WARC-Record-ID", angle(F.col("_capture"))), uri, ("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("_digest"))),
        ("WARC-Profile", when_again(F.lit(PROFILE))), ("WARC-Refers-To", when_again(angle(capture(F.col("_first"))))),
    )
    fields = lines("page-id: ", F.coalesce(F.col("_id").cast("string"), F.lit("")), f"{CRLF}payload-length: ", F.col("_n").cast("string"), CRLF)
    meta = record("metadata", fields, "application/warc-fields", ("WARC-Record-ID", angle(F.concat("_capture", F.lit(":metadata")))), concurrent, uri)
    out = rows.select(lines(request, END, head, END, meta).alias("value"))
    out.write.option("lineSep", END).option("compression", "gzip").option("maxRecordsPerFile", CAPTURES_PER_FILE).text(path)
    return path


def parse(data: bytes):
    """(offset, headers by lower-case name, block) of each record of an archive."""
    at, view = 0, memoryview(data)
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        head = data[at:end].decode("utf-8").split(CRLF)
        if not head[0].startswith("WARC/"):
            raise ValueError(f"no record at byte {at}")
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in head[1:])}
        n = int(headers["content-length"])
        yield at, headers, view[end + 4 : end + 4 + n]
        at = end + 4 + n + 4


RECORD = "file string, place long, kind string, record_id string, concurrent_to string, refers_to string, target_uri string, declared_digest string, payload_digest string, payload_bytes long, fields map<string,string>"


def records(spark: SparkSession, path: str) -> DataFrame:
    """The records of all archives below path, without their blocks: payloads are measured and hashed where they are read."""
    tune(spark)
    bare = lambda x: x and re.sub(r"^<|>$", "", x)

    def make():
        def step(batch: pa.RecordBatch):
            for file, content in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                data = content.as_py()
                data = gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data
                rows = []
                for place, h, block in parse(data):
                    kind, digest, size, fields = h["warc-type"], None, None, None
                    if kind == "response":
                        body = bytes(block).partition(b"\r\n\r\n")[2]
                        digest, size = hashlib.sha1(body).hexdigest(), len(body)
                    elif kind == "metadata":
                        fields = [(k.strip(), v.strip()) for k, _, v in (x.partition(":") for x in bytes(block).decode().split(CRLF) if x)]
                    declared = h.get("warc-payload-digest", "").removeprefix("sha1:") or None
                    rows.append((file, place, kind, bare(h["warc-record-id"]), bare(h.get("warc-concurrent-to")), bare(h.get("warc-refers-to")), h.get("warc-target-uri"), declared, digest, size, fields))
                kinds = [pa.string(), pa.int64(), *[pa.string()] * 7, pa.int64(), pa.map_(pa.string(), pa.string())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True) if rows else [()] * len(kinds), kinds, strict=True)], names=[x.split(" ")[0] for x in RECORD.split(", ")])

        return step

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return map_batches(files.where(F.col("length") > 0).select("path", "content"), make, RECORD)


def captures(found: DataFrame) -> DataFrame:
    """(capture_id, target_uri, response, request, metadata): transactions, joined through the concurrent-to identifiers. Copies of an id are paired in the order of files."""
    copy = F.row_number().over(Window.partitionBy("record_id").orderBy("file", "place"))
    rows = written(found.withColumn("copy", copy), "warc-records")
    part = lambda kind: rows.where(F.col("kind") == kind).select(F.col("concurrent_to").alias(f"{kind}_of"), F.col("copy").alias(f"{kind}_copy"), F.struct("record_id", "file", "place", "fields").alias(kind))
    heads = rows.where(F.col("kind").isin("response", "revisit"))
    heads = heads.select(F.col("record_id").alias("capture_id"), "copy", "target_uri", F.struct("kind", "file", "place", "refers_to", "declared_digest", "payload_digest", "payload_bytes").alias("response"))
    for kind in ("request", "metadata"):
        other = part(kind)
        heads = heads.join(other, (heads.capture_id == other[f"{kind}_of"]) & (heads["copy"] == other[f"{kind}_copy"]), "left").drop(f"{kind}_of", f"{kind}_copy")
    return heads.drop("copy")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    tune(spark)
    path = archive(documents(spark, sf_dir, "pages"), new_path(spark, "warc"))
    r, fields = F.col("response"), F.col("metadata")["fields"]
    page = F.when(fields["page-id"] != "", fields["page-id"].cast("long"))
    sound = F.when(r["payload_digest"].isNull() | (r["payload_digest"] == r["declared_digest"]), r["declared_digest"]).otherwise(F.raise_error(F.lit("payload digest differs")))
    return captures(records(spark, path)).select(
        page.alias("page_id"), F.coalesce(r["payload_bytes"], fields["payload-length"].cast("long")).alias("payload_bytes"), sound.alias("payload_digest"),
        r["kind"].alias("record_type"), F.regexp_extract(r["refers_to"], r"^urn:capture:(-?\d+)$", 1).cast("long").alias("refers_to"),
    )


def sql() -> str:
    return f"""
WITH p AS (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
g AS (SELECT payload_digest, max(page_id) AS first FROM p WHERE payload_bytes >= {LEAST_SHARED} GROUP BY payload_digest HAVING count(*) > 1)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN page_id <> first THEN first END AS refers_to FROM p LEFT JOIN g USING (payload_digest)"""
