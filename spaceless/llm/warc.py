"""WARC 1.1 archives: a writer of plain archives and a salvage reader.

The writer makes real ``.warc`` files with Spark's text sink: a row is a record without its closing
blank lines, which are the sink's line separator. Records whose payload occurred before become
``revisit`` records. The reader takes plain and gzip-member archives, checks each record, and after a
failed check searches for the next member or version line; the bytes between are logged as gaps.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import marked, new_path, written

VERSION = b"WARC/1."
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
BREAK = "\r\n\r\n"
#: Bytes of a file on which the number of its records is based, by the largest payloads of their size class.
FILE_BYTES, SIZE_CLASSES = 1 << 28, (1 << 14, 1 << 18, 1 << 22, 1 << 26)
#: Bytes that a record's headers take beside its url, at most.
HEADER_BYTES = 1024
GZIP = b"\x1f\x8b\x08"
#: Digits of base 32 as Spark's conv() and as RFC 4648 write them.
DIGITS, RFC4648 = "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"


def base32_sha1(binary: Column) -> Column:
    """Bare upper-case base32 of the SHA-1: four times ten hex digits give eight digits of base 32."""
    digest = F.sha1(binary)
    parts = [F.lpad(F.conv(F.substring(digest, i, 10), 16, 32), 8, "0") for i in (1, 11, 21, 31)]
    return F.translate(F.concat(*parts), DIGITS, RFC4648)


def records(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", least: int = 0) -> DataFrame:
    """page_id, url, payload (string), payload_bytes, payload_digest, record_type, refers_to of each row.

    Of rows with equal payloads of at least ``least`` bytes the smallest page_id is the response and
    the others revisit it; rows that repeat the smallest page_id are all responses, rows without a
    page_id never are what others refer to unless all are. A null html is an empty payload, a null url
    stays null. Digests are counted first; only rows whose digest may be repeated go through the join,
    which Spark splits when a payload is hot, and all other payloads stay where they were read.
    """
    rows = pages.select(F.col(key).alias("page_id"), F.col(url).alias("url"), F.coalesce(html, F.lit("")).alias("payload"))
    rows = rows.withColumn("payload_bytes", F.octet_length("payload").cast("long")).withColumn("payload_digest", base32_sha1(F.col("payload").cast("binary")))
    rows = rows.withColumn("__k", F.xxhash64("payload_digest", "payload_bytes"))
    first = rows.where(F.col("payload_bytes") >= least).groupBy("payload_digest", "payload_bytes", "__k").agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("copies"))
    repeated = written(first.where("copies > 1").drop("copies"), "repeated")
    rows = marked(rows, "__k", repeated.select("__k"))
    doubtful = rows.where("__maybe").join(repeated.drop("__k"), ["payload_digest", "payload_bytes"], "left")
    out = rows.where("not __maybe").withColumn("first_id", F.lit(None).cast(pages.schema[key].dataType)).unionByName(doubtful)
    refers = F.when(F.col("page_id").isNull() | (F.col("first_id") < F.col("page_id")), F.col("first_id"))
    out = out.withColumn("refers_to", refers)
    return out.withColumn("record_type", F.when(F.col("refers_to").isNull(), "response").otherwise("revisit")).select("page_id", "url", "payload", "payload_bytes", "payload_digest", "record_type", "refers_to")


def http_head(size: Column) -> Column:
    """The response head that stands before a payload of ``size`` bytes."""
    return F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), size.cast("string"), F.lit(BREAK))


def write_archives(recs: DataFrame, path: str, date: str = "2024-01-01T00:00:00Z", file_bytes: int = FILE_BYTES) -> None:
    """Write the rows of :func:`records` as ``.warc`` files below ``path``.

    A response's block is an HTTP response with the payload; a revisit's block is empty, and it names the record
    that it refers to, the full payload's digest and, in an extension field, its length. Line breaks in a
    url become percent signs and digits, since they would end a header line. Records are written by size
    class (:data:`SIZE_CLASSES`), each with as many records to a file as keep it within ``file_bytes``;
    a record that is larger has a file of its own.
    """
    urn = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("null")), F.lit(">"))
    revisit = F.col("record_type") == "revisit"
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))
    safe = F.replace(F.replace(F.col("url"), F.lit("\r"), F.lit("%0D")), F.lit("\n"), F.lit("%0A"))
    block = F.when(revisit, F.lit("")).otherwise(F.concat(http_head(F.col("payload_bytes")), F.col("payload")))
    header = F.concat(
        F.lit("WARC/1.1\r\n"),
        line("WARC-Type", F.col("record_type")),
        line("WARC-Record-ID", urn(F.col("page_id"))),
        line("WARC-Date", F.lit(date)),
        F.when(F.col("url").isNotNull(), line("WARC-Target-URI", safe)).otherwise(""),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), "payload_digest")),
        line("WARC-Block-Digest", F.concat(F.lit("sha1:"), base32_sha1(F.col("block").cast("binary")))),
        F.when(revisit, F.concat(line("WARC-Profile", F.lit(PROFILE)), line("WARC-Refers-To", urn(F.col("refers_to"))), line("X-Payload-Length", F.col("payload_bytes").cast("string")))).otherwise(""),
        line("Content-Type", F.lit("application/http;msgtype=response")),
        line("Content-Length", F.octet_length("block").cast("string")),
        F.lit("\r\n"),
    )
    held = F.when(revisit, F.lit(0)).otherwise(F.col("payload_bytes")) + 3 * F.coalesce(F.octet_length("url"), F.lit(0))
    limits = [*SIZE_CLASSES, None]
    kind = F.coalesce(*[F.when(held <= limit, i) for i, limit in enumerate(SIZE_CLASSES)], F.lit(len(SIZE_CLASSES)))
    rows = recs.withColumn("__kind", kind)
    for k in sorted(r["__kind"] for r in rows.select("__kind").distinct().collect()):
        per_file = max(1, file_bytes // (limits[k] + HEADER_BYTES)) if limits[k] else 1
        text = rows.where(F.col("__kind") == k).withColumn("block", block).select(F.concat(header, "block").alias("value"))
        text.write.option("lineSep", BREAK).option("maxRecordsPerFile", per_file).text(f"{path}/size-{k}")


@dataclass
class Record:
    offset: int
    headers: dict[str, str]
    payload: bytes


@dataclass
class Salvage:
    records: list[Record] = field(default_factory=list)
    gaps: list[tuple[int, int, str]] = field(default_factory=list)


def sha1_base32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


_VERSION_LINE = re.compile(rb"WARC/1\.[01]\r\n")


def _record(data: bytes, at: int) -> tuple[Record | None, int, str]:
    """The record that starts at ``at`` and where it ends, or why there is none."""
    if not _VERSION_LINE.match(data, at):
        return None, at, "no version line"
    end = data.find(b"\r\n\r\n", at)
    if end < 0:
        return None, at, "header does not end"
    headers = {}
    for raw in data[at:end].split(b"\r\n")[1:]:
        name, colon, value = raw.partition(b":")
        if not colon:
            return None, at, "header line without a colon"
        headers[name.strip().decode("utf-8", "replace").lower()] = value.strip().decode("utf-8", "replace")
    try:
        length = int(headers["content-length"])
    except (KeyError, ValueError):
        return None, at, "no content length"
    start = end + 4
    payload = data[start : start + length]
    if length < 0 or len(payload) < length:
        return None, at, "block is cut short"
    if data[start + length : start + length + 4] != b"\r\n\r\n":
        return None, at, "no end of record"
    said = headers.get("warc-block-digest", "")
    if said.startswith("sha1:") and said[5:] != sha1_base32(payload):
        return None, at, "block digest differs"
    return Record(at, headers, payload), start + length + 4, ""


def _plain(data: bytes, base: int, out: Salvage) -> None:
    at = 0
    while at < len(data):
        record, end, why = _record(data, at)
        if record:
            record.offset += base
            out.records.append(record)
            at = end
            continue
        following = _VERSION_LINE.search(data, at + 1)
        stop = following.start() if following else len(data)
        out.gaps.append((base + at, base + stop, why))
        at = stop


#: Where reading may resume after a failed check.
_RESUME = re.compile(_VERSION_LINE.pattern + b"|" + re.escape(GZIP))
PIECE = 1 << 16


def _member(data: bytes, at: int) -> tuple[bytes | None, int, str]:
    """What the gzip member at ``at`` inflates to and where it ends, or why it does not."""
    engine, out, view = zlib.decompressobj(31), [], memoryview(data)
    try:
        for k in range(at, len(data), PIECE):
            out.append(engine.decompress(view[k : k + PIECE]))
            if engine.eof:
                return b"".join(out), min(k + PIECE, len(data)) - len(engine.unused_data), ""
    except zlib.error:
        return None, at, "member does not inflate"
    return None, at, "member is cut short"


def salvage(data: bytes) -> Salvage:
    """All records that pass their checks, and the quarantined byte ranges (start, end, why).

    Plain records and gzip members may be mixed: what stands at a position says which is tried, and
    after a failed check the nearer of the next version line and the next gzip member is. Offsets are
    those of the archive; a record in a member has the member's offset. An empty archive gives nothing.
    """
    out, at = Salvage(), 0
    while at < len(data):
        packed = data.startswith(GZIP, at)
        if packed:
            inflated, end, why = _member(data, at)
            if inflated is not None:
                inner = Salvage()
                _plain(inflated, 0, inner)
                for r in inner.records:
                    r.offset = at
                out.records += inner.records
                if inner.gaps:
                    out.gaps.append((at, end, "in a member: " + inner.gaps[0][2]))
                at = end
                continue
        else:
            record, end, why = _record(data, at)
            if record:
                out.records.append(record)
                at = end
                continue
        following = _RESUME.search(data, at + 1)
        stop = following.start() if following else len(data)
        if packed and out.gaps and out.gaps[-1][1] == at and out.gaps[-1][2] == why:
            out.gaps[-1] = (out.gaps[-1][0], stop, why)
        else:
            out.gaps.append((at, stop, why))
        at = stop
    return out


READ_SCHEMA = "archive string, offset long, page_id long, url string, record_type string, payload binary, payload_bytes long, payload_digest string, refers_to long, gap_end long, gap_reason string"


def payload_of(record: Record) -> bytes:
    """The block of a record without the head of its HTTP message, if it is one."""
    block = record.payload
    if record.headers.get("content-type", "").startswith("application/http") and block.startswith(b"HTTP/"):
        end = block.find(b"\r\n\r\n")
        return block[end + 4 :] if end >= 0 else b""
    return block


def read_archives(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """Records and gaps of all archives below ``path`` (rows with ``gap_end`` are gaps).

    Files are read whole, one at a time in a task; the writer bounds their bytes. Digest and
    length of a response are computed from its block, those of a revisit are the headers'.
    """
    number = lambda text: int(m[1]) if (m := re.fullmatch(r"<urn:page:(-?\d+)>", text or "")) else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [f.split()[0] for f in READ_SCHEMA.split(", ")]
        types = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string()]
        for batch in batches:
            for i in range(batch.num_rows):
                archive = batch.column(0)[i].as_py()
                found = salvage(batch.column(1)[i].as_py())
                rows, held = [], 0
                for r in [*found.records, *found.gaps]:
                    if isinstance(r, tuple):
                        rows.append((archive, r[0], None, None, None, None, None, None, None, r[1], r[2]))
                    else:
                        h, own = r.headers, r.headers.get("warc-type") != "revisit"
                        payload = payload_of(r) if own else b""
                        said = h.get("x-payload-length", "0")
                        size = len(payload) if own else int(said) if said.isdigit() else None
                        digest = sha1_base32(payload) if own else h.get("warc-payload-digest", "").removeprefix("sha1:")
                        rows.append((archive, r.offset, number(h.get("warc-record-id")), h.get("warc-target-uri"), h.get("warc-type"), payload if with_payload else None, size, digest, number(h.get("warc-refers-to")), None, None))
                        held += len(payload) * with_payload
                    if len(rows) >= 2000 or held >= 1 << 24:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path", "content")
    return files.mapInArrow(run, READ_SCHEMA)


def round_trip(pages: DataFrame) -> DataFrame:
    """Write every row as a record in the shared folder, read the archives back, one row per page.

    A quarantined gap of an archive would be a row of its own with the record_type ``gap``, no page_id and the gap's
    length as payload_bytes, so that no record is lost without a word.
    """
    spark = pages.sparkSession
    path = new_path(spark, "warc")
    write_archives(records(pages), path)
    return as_pages(read_archives(spark, path, with_payload=False)) if _written(spark, path) else as_pages(spark.createDataFrame([], READ_SCHEMA))


def _written(spark: SparkSession, path: str) -> bool:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsc.hadoopConfiguration()).exists(target)


def as_pages(read: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of the rows of :func:`read_archives`."""
    gap = F.col("gap_end").isNotNull()
    size = F.when(gap, F.col("gap_end") - F.col("offset")).otherwise(F.col("payload_bytes"))
    return read.select("page_id", size.alias("payload_bytes"), "payload_digest", F.when(gap, "gap").otherwise(F.col("record_type")).alias("record_type"), "refers_to")
