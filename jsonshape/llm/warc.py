"""WARC archives: writing captures with identical-payload revisits, reading them back, and transaction assembly.

A capture is three records tied by WARC-Concurrent-To: a request, a response (or a revisit of an earlier payload) and a
metadata record. Records are composed in the JVM and written by Spark's text writer: a row is one record without its
last line break, which the writer's line separator adds. Files hold at most `captures_per_file` captures, so reading one
is bounded; the reader goes by Content-Length, so payloads may hold anything. `assemble` joins the records of a capture
on narrow rows.

Defined results: a null payload is an empty one; line breaks in a URL are percent-encoded and a null URL is left out.
Of captures with equal payloads of at least `min_bytes` bytes that with the smallest id is the response; equal rows are
all responses. Tables without rows give archives without records. Further columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# The base-32 alphabet and the revisit profile of the WARC 1.1 standard.
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
END = "\r\n"
RECORD = "record_id string, type string, concurrent_to string, refers_to string, target_uri string, header_digest string, payload_bytes long, payload_digest string, fields map<string,string>, payload binary"


def base32_sha1(hex_digest: Column) -> Column:
    """Upper-case base-32 of 40 hex digits: five digits are four letters."""
    letters = []
    for k in range(8):
        bits = F.conv(F.substring(hex_digest, 5 * k + 1, 5), 16, 10).cast("int")
        letters += [F.expr(f"'{BASE32}'").substr((F.shiftright(bits, s).bitwiseAND(31) + 1), F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*letters)


def record_id(kind: str, *parts: Column) -> Column:
    h = F.md5(F.concat_ws("|", F.lit(kind), *[F.coalesce(p.cast("string"), F.lit("-")) for p in parts]))
    return F.concat(F.lit("<urn:uuid:"), F.regexp_replace(h, "^(.{8})(.{4})(.{4})(.{4})(.{12})$", "$1-$2-$3-$4-$5"), F.lit(">"))


def _record(headers: list[tuple[str, Column]], block: Column) -> Column:
    lines = [F.when(v.isNotNull(), F.concat(F.lit(k + ": "), v, F.lit(END))).otherwise(F.lit("")) for k, v in headers]
    return F.concat(F.lit("WARC/1.1" + END), *lines, F.lit("Content-Length: "), F.octet_length(block).cast("string"), F.lit(END + END), block, F.lit(END))


def captures(pages: DataFrame, page_id: str = "page_id", url: str = "url", payload: str = "html", min_bytes: int = 0) -> DataFrame:
    """page_id, url, payload, sha1, first: the smallest id with an equal payload where this capture revisits it, else null."""
    body = F.coalesce(F.col(payload), F.lit(""))
    rows = pages.select(F.col(page_id).alias("page_id"), F.regexp_replace(F.regexp_replace(F.col(url), "\r", "%0D"), "\n", "%0A").alias("url"), body.alias("payload"), F.sha1(F.encode(body, "UTF-8")).alias("sha1"))
    narrow = pages.select(F.col(page_id).alias("page_id"), F.sha1(F.encode(body, "UTF-8")).alias("sha1"), F.octet_length(body).alias("n"))
    shared = narrow.where(F.col("n") >= min_bytes).groupBy("sha1").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("sha1", "first")
    return rows.join(shared, "sha1", "left").withColumn("first", F.when(~F.col("page_id").eqNullSafe(F.col("first")), F.col("first")))


def write(caps: DataFrame, path: str, date: str = "2024-01-01T00:00:00Z", captures_per_file: int = 2000, compression: str = "gzip") -> None:
    """Archives of captures() under `path`, in any file system Spark can write."""
    digest = F.concat(F.lit("sha1:"), base32_sha1(F.col("sha1")))
    me, to = record_id("response", F.col("page_id"), F.col("sha1")), record_id("response", F.col("first"), F.col("sha1"))
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{END}Content-Type: text/html; charset=utf-8{END}Content-Length: "), F.octet_length("payload").cast("string"), F.lit(END + END))
    common = [("WARC-Date", F.lit(date)), ("WARC-Target-URI", F.col("url"))]
    request = _record([("WARC-Type", F.lit("request")), ("WARC-Record-ID", record_id("request", F.col("page_id"), F.col("sha1"))), *common, ("WARC-Concurrent-To", me), ("Content-Type", F.lit("application/http;msgtype=request"))], F.concat(F.lit("GET "), F.coalesce(F.col("url"), F.lit("/")), F.lit(f" HTTP/1.1{END}{END}")))
    response = _record([("WARC-Type", F.lit("response")), ("WARC-Record-ID", me), *common, ("WARC-Payload-Digest", digest), ("Content-Type", F.lit("application/http;msgtype=response"))], F.concat(http, "payload"))
    revisit = _record([("WARC-Type", F.lit("revisit")), ("WARC-Record-ID", me), *common, ("WARC-Profile", F.lit(PROFILE)), ("WARC-Refers-To", to), ("WARC-Payload-Digest", digest), ("Content-Type", F.lit("application/http;msgtype=response"))], http)
    metadata = _record([("WARC-Type", F.lit("metadata")), ("WARC-Record-ID", record_id("metadata", F.col("page_id"), F.col("sha1"))), *common, ("WARC-Concurrent-To", me), ("Content-Type", F.lit("application/warc-fields"))], F.concat(F.lit("page_id: "), F.coalesce(F.col("page_id").cast("string"), F.lit("")), F.lit(END)))
    rows = caps.select(F.explode(F.array(request, F.when(F.col("first").isNull(), response).otherwise(revisit), metadata)).alias("value"))
    rows.write.option("lineSep", END).option("compression", compression).option("maxRecordsPerFile", 3 * captures_per_file).text(path)


HEADER = re.compile(rb"([^:\r\n]+):[ \t]*([^\r\n]*)\r\n")


def parse(data: bytes, with_payload: bool = False) -> Iterator[tuple]:
    """The records of an archive (plain, or gzip of one or many members), as RECORD."""
    if data[:2] == b"\x1f\x8b":
        import gzip

        data = gzip.decompress(data)
    at = 0
    while at < len(data):
        if not data.startswith(b"WARC/", at):
            raise ValueError(f"no WARC record at byte {at}")
        top = data.index(b"\r\n\r\n", at)
        head = {k.lower(): v.decode() for k, v in HEADER.findall(data, data.index(b"\r\n", at) + 2, top + 2)}
        block = memoryview(data)[top + 4 : top + 4 + int(head[b"content-length"])]
        at = top + 4 + len(block) + 4
        kind, size, digest, fields, body = head[b"warc-type"], None, None, None, None
        if kind in ("response", "revisit"):
            raw = bytes(block) if kind == "revisit" else block
            split = data.index(b"\r\n\r\n", top + 4) - top if kind == "response" else len(raw)
            http = {k.lower(): v for k, v in HEADER.findall(bytes(block[:split]))}
            body = block[split:] if kind == "response" else None
            size = len(body) if body is not None else int(http[b"content-length"])
            digest = base64.b32encode(hashlib.sha1(body).digest()).decode() if body is not None else head[b"warc-payload-digest"].removeprefix("sha1:")
        elif kind == "metadata":
            fields = {k.decode(): v.decode() for k, v in HEADER.findall(bytes(block))}
        yield (head[b"warc-record-id"], kind, head.get(b"warc-concurrent-to"), head.get(b"warc-refers-to"), head.get(b"warc-target-uri"), head.get(b"warc-payload-digest"), size, digest, fields, bytes(body) if with_payload and body is not None else None)


def read(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    names = [x.split()[0] for x in RECORD.split(", ")]
    types = [pa.string()] * 6 + [pa.int64(), pa.string(), pa.map_(pa.string(), pa.string()), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for content in b.column(0):
                rows = list(parse(content.as_py(), with_payload))
                cols = list(zip(*rows, strict=True)) or [[]] * len(names)
                cols[8] = [None if m is None else list(m.items()) for m in cols[8]]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=names)

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, RECORD)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row per capture: capture (response or revisit), request, metadata; either may be missing."""
    main = records.where(F.col("type").isin("response", "revisit")).select(F.col("record_id").alias("id"), F.struct("record_id", "type", "refers_to", "target_uri", "header_digest", "payload_bytes", "payload_digest", "payload").alias("capture"))
    side = records.where(F.col("type").isin("request", "metadata") & F.col("concurrent_to").isNotNull()).groupBy(F.col("concurrent_to").alias("id"))
    side = side.agg(F.min(F.when(F.col("type") == "request", F.struct("record_id", "target_uri"))).alias("request"), F.min(F.when(F.col("type") == "metadata", F.struct("record_id", F.map_entries("fields").alias("fields")))).alias("metadata"))
    return main.join(side, "id", "left").select("capture", "request", F.col("metadata.record_id").alias("metadata_id"), F.map_from_entries("metadata.fields").alias("metadata"))


def page_digests(assembled: DataFrame) -> DataFrame:
    """The digest row of each page. A payload that is not what its digest says stops the job."""
    page = F.nullif(F.get(F.map_values("metadata"), 0), F.lit("")).cast("long")
    rows = assembled.select(page.alias("page_id"), "capture.*")
    sound = F.col("header_digest") == F.concat(F.lit("sha1:"), "payload_digest")
    rows = rows.withColumn("payload_digest", F.when(sound, F.col("payload_digest")).otherwise(F.raise_error(F.lit("payload digest differs"))))
    wanted = rows.where("refers_to is not null").select("refers_to").distinct()
    origin = rows.where("type = 'response'").select(F.col("record_id").alias("refers_to"), F.col("page_id").alias("refers_page")).join(wanted, "refers_to", "left_semi").dropDuplicates(["refers_to"])
    out = rows.join(origin, "refers_to", "left")
    return out.select("page_id", "payload_bytes", "payload_digest", F.col("type").alias("record_type"), F.col("refers_page").alias("refers_to"))
