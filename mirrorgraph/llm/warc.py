"""WARC archives with revisit resolution.

Headers (digest, page_id) are shuffled by payload digest to find the original of each payload; the page with the
smallest page_id keeps its payload as a response, the others become revisit records without one. Payloads are never
shuffled by digest: they are read and hashed a second time, which costs less than to move them. Archives are text
files of WARC/1.1 records, one gzip member a file, written by Spark's own writer so that they may lie in any store; the
reader takes any number of members, and one record at a time.

Defined results: null html is an empty payload; null url becomes a urn; payloads under `LEAST` bytes are always
responses; rows that repeat page_id and payload of an original are responses too; no pages give no records.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, join_keys, lean, stage

LEAST = 100
DATE = "2024-01-01T00:00:00Z"
RECORDS_A_FILE = 2000
FILE_BYTES = 64 << 20
CRLF = "\r\n"
RECORD = "page_id long, record_id string, record_type string, refers_id string, payload_digest string, payload_bytes long, intact boolean"


KEY = "__page"  # page_id, with a number for a missing one


def with_digest(pages: DataFrame) -> DataFrame:
    payload = F.coalesce(F.col("html"), F.lit("")).alias("payload")
    return pages.select("page_id", F.col("url"), payload, F.coalesce("page_id", F.lit(-(1 << 63))).alias(KEY)).select(
        "*", F.octet_length("payload").cast("long").alias("size"), F.sha2("payload", 256).alias("digest")
    )


def revisits(headers: DataFrame) -> DataFrame:
    """KEY, digest, original: the pages whose payload an earlier page has. headers: page_id, KEY, size, digest."""
    large = headers.where(F.col("size") >= LEAST)
    originals = large.groupBy("digest").agg(F.min("page_id").alias("original"), F.count(F.lit(1)).alias("n")).where("n > 1 and original is not null")
    met = large.join(originals.select("digest", "original"), "digest").where(~F.col("page_id").eqNullSafe(F.col("original")))
    return met.select(KEY, "digest", "original").distinct()


def resolve_revisits(pages: DataFrame) -> DataFrame:
    """with_digest's rows and `original`: the page that holds the payload; payload is null in revisits.

    Only headers are shuffled by digest. What they say of revisits goes to the payloads: up to BROADCAST_ROWS short rows
    are broadcast and payloads stay where they are; more meet them by page, so equal payloads meet nowhere."""
    headers = with_digest(pages).select("page_id", KEY, "size", "digest")
    known = stage(revisits(headers), "revisits")
    joined = join_keys(with_digest(pages), known, [KEY, "digest"], "left").drop(KEY)
    return joined.withColumn("payload", F.when(F.col("original").isNull(), F.col("payload")))


def _uuid(page_id: Column, digest: Column) -> Column:
    h = F.md5(F.concat(F.coalesce(page_id.cast("string"), F.lit("null")), F.lit(":"), digest))
    parts = [F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *parts), F.lit(">"))


def records(resolved: DataFrame) -> DataFrame:
    """value: the text of each record without its last two line ends."""
    uri = F.coalesce(F.regexp_replace("url", r"[\r\n]+", ""), F.concat(F.lit("urn:page:"), F.col("page_id").cast("string")), F.lit("urn:page:none"))
    http = F.concat(
        F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "),
        F.col("size").cast("string"),
        F.lit(CRLF * 2),
    )
    revisit = F.col("payload").isNull()
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(CRLF))
    head = F.concat(
        F.lit("WARC/1.1" + CRLF),
        line("WARC-Type", F.when(revisit, F.lit("revisit")).otherwise(F.lit("response"))),
        line("WARC-Record-ID", _uuid(F.col("page_id"), F.col("digest"))),
        line("WARC-Date", F.lit(DATE)),
        line("WARC-Target-URI", uri),
        line("WARC-Payload-Digest", F.concat(F.lit("sha256:"), F.col("digest"))),
        F.when(
            revisit,
            F.concat(
                line("WARC-Profile", F.lit("http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")),
                line("WARC-Refers-To", _uuid(F.col("original"), F.col("digest"))),
            ),
        ).otherwise(F.lit("")),
        F.when(F.col("page_id").isNull(), F.lit("")).otherwise(line("X-Page-Id", F.col("page_id").cast("string"))),
        F.lit(f"Content-Type: application/http; msgtype=response{CRLF}"),
    )
    body = F.concat(http, F.coalesce("payload", F.lit("")))
    return resolved.select(F.concat(head, line("Content-Length", F.octet_length(body).cast("string")), F.lit(CRLF), body).alias("value"))


def write_archives(pages: DataFrame, path: str) -> None:
    """Files hold RECORDS_A_FILE records at most, and fewer where payloads are large, for FILE_BYTES of them on average."""
    mean = pages.agg(F.avg(F.octet_length("html"))).first()[0] or 0
    (
        records(resolve_revisits(pages))
        .write.option("compression", "gzip")
        .option("zlib.compress.level", "BEST_SPEED")
        .option("lineSep", CRLF * 2)
        .option("maxRecordsPerFile", max(1, min(RECORDS_A_FILE, int(FILE_BYTES / (mean + 500)))))
        .text(path)
    )


def unzipped(data: bytes, step: int = 1 << 18) -> Iterator[bytes]:
    """The content of a gzip file of any number of members, piece by piece."""
    at = 0
    while at < len(data):
        member = zlib.decompressobj(31)
        while not member.eof:
            if at >= len(data):
                raise ValueError("the archive is cut short")
            yield member.decompress(data[at : at + step])
            at = min(at + step, len(data))
        at -= len(member.unused_data)


def parse(chunks: bytes | Iterable[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of each record of an archive, which may come in pieces; one record is held at a time."""
    held, head, at, need = bytearray(), None, 0, 0
    for chunk in [chunks] if isinstance(chunks, bytes) else chunks:
        held += chunk
        while True:
            if head is None:
                end = held.find(b"\r\n\r\n")
                if end < 0:
                    break
                lines = held[:end].decode("utf-8").split(CRLF)
                if not lines[0].startswith("WARC/"):
                    raise ValueError(f"no record at byte {at}")
                head = dict(x.split(": ", 1) for x in lines[1:])
                need = end + 8 + int(head["Content-Length"])
            if len(held) < need:
                break
            if held[need - 4 : need] != b"\r\n\r\n":
                raise ValueError(f"the record at byte {at} is cut short")
            block = bytes(held[need - 4 - int(head["Content-Length"]) : need - 4])
            del held[:need]
            at += need
            yield head, block
            head = None
    if held or head is not None:
        raise ValueError(f"the record at byte {at} is cut short")


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["page_id", "record_id", "record_type", "refers_id", "payload_digest", "payload_bytes", "intact"]
    kinds = [pa.int64(), *[pa.string()] * 4, pa.int64(), pa.bool_()]
    for batch in lean(batches):
        for x in batch.column(0):
            out: list[list] = [[] for _ in names]
            for head, block in parse(unzipped(x.as_py())):
                kind, named = head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha256:")
                payload = block[block.index(b"\r\n\r\n") + 4 :]
                digest = hashlib.sha256(payload).hexdigest() if kind == "response" else named
                page = head.get("X-Page-Id")
                row = (page and int(page), head["WARC-Record-ID"], kind, head.get("WARC-Refers-To"), digest, len(payload) if kind == "response" else None, digest == named)
                for column, v in zip(out, row, strict=True):
                    column.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=names)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """One row per record, without payloads. A file is read packed and taken apart record by record."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(path).select("content")
    return files.mapInArrow(_parse, RECORD)


def archive_and_read(pages: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to; from the archives just written."""
    spark = pages.sparkSession
    path = fresh_path(spark, "warc")
    write_archives(pages, path)
    found = stage(read_archives(spark, path), "records")  # headers only; the archives are read once
    responses = found.where("record_type = 'response'")
    revisits = found.where("record_type = 'revisit'").select("page_id", "refers_id", "payload_digest", "intact")
    originals = responses.select(F.col("record_id").alias("refers_id"), F.col("page_id").alias("refers_to"), "payload_bytes").dropDuplicates(["refers_id"])
    out = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "intact"]
    return (
        responses.withColumn("refers_to", F.lit(None).cast("long"))
        .select(out)
        .unionByName(revisits.join(originals, "refers_id", "left").withColumn("record_type", F.lit("revisit")).select(out))
    )
