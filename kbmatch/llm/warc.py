"""WARC archives with revisit records, written by Spark's own text sink and read back with checked digests."""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import Scratch

#: Fixed values of RFC 4648.
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
#: A fixed date keeps archives of the same rows equal byte for byte.
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
END = "\r\n\r\n"


def base32(hexes: Column) -> Column:
    """Upper-case base32 of 40 hexadecimal digits: every 10 of them are 8 letters."""
    digits = "0123456789ABCDEFGHIJKLMNOPQRSTUV"  # of Spark's own base 32
    return F.concat(*[F.translate(F.lpad(F.conv(F.substring(hexes, 10 * i + 1, 10), 16, 32), 8, "0"), digits, BASE32) for i in range(4)])


def resolve(headers: DataFrame, least: int = 0) -> DataFrame:
    """Add `refers_to` to (page_id, payload_bytes, sha1, ...): the smallest page_id of an equal payload.

    It is null for responses: the smallest page_id itself, and payloads under `least` bytes. Only headers are
    shuffled; the minimum is taken before the shuffle, and a hot digest's rows may be split in the join.
    """
    same = ["sha1", "payload_bytes"]
    firsts = headers.where(F.col("payload_bytes") >= least).groupBy(*same).agg(F.min("page_id").alias("_first"))
    return headers.join(firsts, same, "left").withColumn("refers_to", F.when(F.col("_first") < F.col("page_id"), F.col("_first"))).drop("_first")


def _record(url: Column, payload: Column) -> Column:
    """A whole record but its closing blank lines; a revisit has no block."""
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))
    urn = lambda value: F.concat(F.lit("<urn:page:"), F.coalesce(value.cast("string"), F.lit("")), F.lit(">"))
    again = F.col("refers_to").isNotNull()
    return F.concat(
        F.lit("WARC/1.1\r\n"),
        line("WARC-Type", F.when(again, "revisit").otherwise("response")),
        line("WARC-Record-ID", urn(F.col("page_id"))),
        line("WARC-Date", F.lit(DATE)),
        line("WARC-Target-URI", F.regexp_replace(F.coalesce(url, F.lit("urn:unknown")), r"[\x00-\x20]", "%20")),
        F.when(url.isNull() | url.rlike(r"[\x00-\x20]"), line("X-Target-Text", F.coalesce(F.regexp_replace(F.base64(F.encode(url, "UTF-8")), r"\s", ""), F.lit("-")))).otherwise(""),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), "payload_digest")),
        F.when(again, F.concat(line("WARC-Profile", F.lit(PROFILE)), line("WARC-Refers-To", urn(F.col("refers_to"))))).otherwise(""),
        line("Content-Type", F.lit("text/html; charset=utf-8")),
        line("Content-Length", F.when(again, F.lit("0")).otherwise(F.col("payload_bytes").cast("string"))),
        F.lit("\r\n"),
        F.when(again, "").otherwise(payload),
    )


#: A file's payloads come to so many bytes at most, but for a single longer record; and classes of payload sizes that are written apart for that.
FILE_BYTES, SIZE_CLASSES = 1 << 27, (0, 1 << 16, 1 << 21, 1 << 26)


def write_archives(scratch: Scratch, pages: DataFrame, path: str, least: int = 0) -> None:
    """One record a row of pages (page_id, url, html) into WARC files of about FILE_BYTES at most under `path`/<size class>.

    The payload is the html in UTF-8; null is an empty payload. A url that no header can hold as it is comes along in
    base64. Rows that repeat both page_id and payload get records of the same kind; a row without a page_id can't be
    referred to and is a response. Other columns of pages don't matter, an empty table writes no file. Spark's commit protocol writes the files, so a lost
    executor's work is done again. Each class of payload sizes that occurs is a write of its own, with as many records a
    file as its largest may have; most tables have one class.
    """
    body = F.coalesce("html", F.lit(""))
    stated = pages.select("page_id", "url", body.alias("html"), F.octet_length(body).cast("long").alias("payload_bytes"), F.sha1(F.encode(body, "UTF-8")).alias("sha1"))
    headers = scratch.keep(stated.select("page_id", "payload_bytes", "sha1"), "headers")
    again = scratch.keep(resolve(headers, least).where("refers_to is not null").select("page_id", "sha1", "refers_to").distinct(), "revisits")  # written, so its size decides the join
    merged = stated.join(again, ["page_id", "sha1"], "left").withColumn("payload_digest", base32(F.col("sha1")))
    records = merged.select(_record(F.col("url"), F.col("html")).alias("value"), F.col("payload_bytes").alias("n"))
    bounds = [*SIZE_CLASSES[1:], 1 << 62]
    held = headers.agg(*[F.count_if((F.col("payload_bytes") >= a) & (F.col("payload_bytes") < b)) for a, b in zip(SIZE_CLASSES, bounds, strict=True)]).first()
    for i, (a, b) in enumerate(zip(SIZE_CLASSES, bounds, strict=True)):
        if held[i] or not i:
            own = records.where((F.col("n") >= a) & (F.col("n") < b)).select("value")
            own.write.option("lineSep", END).option("maxRecordsPerFile", max(1, FILE_BYTES // b)).option("compression", "gzip").text(f"{path}/{i}")


def _records(data: io.BufferedIOBase) -> Iterator[tuple[dict[str, str], bytes]]:
    """Records of one archive, one at a time."""
    while first := data.readline():
        if not first.startswith(b"WARC/"):
            raise ValueError(f"no WARC record, but {first[:40]!r}")
        head = {}
        while (line := data.readline()) != b"\r\n":
            if not line:
                raise ValueError("an archive ends in a header")
            name, _, value = line.decode().rstrip("\r\n").partition(": ")
            head[name.lower()] = value
        length = int(head["content-length"])
        block = data.read(length)
        if len(block) != length or data.read(4) != b"\r\n\r\n":
            raise ValueError(f"record {head['warc-record-id']} is cut short")
        yield head, block


READ = "page_id long, url string, record_type string, payload_digest string, block_bytes long, refers_to long"


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in READ.split(", ")]
    number = lambda urn: int(urn.removeprefix("<urn:page:").removesuffix(">")) if urn and urn != "<urn:page:>" else None
    for batch in batches:
        for content in batch.column("content"):
            out: dict[str, list] = {n: [] for n in names}
            for head, block in _records(gzip.GzipFile(fileobj=io.BytesIO(content.as_buffer()))):
                digest = head["warc-payload-digest"].removeprefix("sha1:")
                if head["warc-type"] == "response" and base64.b32encode(hashlib.sha1(block).digest()).decode() != digest:
                    raise ValueError(f"record {head['warc-record-id']} has another digest than its payload")
                text = head.get("x-target-text")
                url = head["warc-target-uri"] if text is None else None if text == "-" else base64.b64decode(text).decode()
                row = (number(head["warc-record-id"]), url, head["warc-type"], digest, len(block), number(head.get("warc-refers-to")))
                for n, v in zip(names, row, strict=True):
                    out[n].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[n], pa.int64() if n in ("page_id", "block_bytes", "refers_to") else pa.string()) for n in names], names)


def read_archives(spark, path: str) -> DataFrame:
    """Every record under `path`: headers, length of its block, digest checked against the block.

    A revisit takes its payload's length from the response that it refers to.
    """
    files = spark.read.format("binaryFile").option("recursiveFileLookup", True).option("pathGlobFilter", "*.gz").load(path).select("content")
    read = files.mapInArrow(_parse, READ)
    return read


def with_lengths(scratch: Scratch, read: DataFrame) -> DataFrame:
    read = scratch.keep(read, "records")
    responses = read.where("record_type = 'response'").groupBy("page_id", "payload_digest").agg(F.max("block_bytes").alias("payload_bytes"))
    whole = read.withColumn("_of", F.coalesce("refers_to", "page_id"))
    joined = whole.alias("l").join(responses.alias("r"), (F.col("l._of").eqNullSafe(F.col("r.page_id"))) & (F.col("l.payload_digest") == F.col("r.payload_digest")), "left")
    return joined.select("l.page_id", "l.url", "r.payload_bytes", "l.payload_digest", "l.record_type", "l.refers_to")


def archive(pages: DataFrame, least: int = 0) -> DataFrame:
    """page_id, url, payload_bytes, payload_digest, record_type, refers_to: the pages' archives, written into the shared folder and read back."""
    spark = pages.sparkSession
    scratch = Scratch(spark, "warc")
    path = scratch.path("archives")
    write_archives(scratch, pages, path, least)
    return with_lengths(scratch, read_archives(spark, path))
