"""WARC archives: writer with payload deduplication, and a salvage reader (operator 10).

The writer makes one record per page. Of pages with equal payloads the one with the largest id is the response; the
others revisit it (profile identical-payload-digest) and keep its HTTP header only, so the full length stays known.

The reader checks every record: version line, header block, stated length within the file, the two line ends behind
it, and the digests. After a failed check it searches for the next place where a record or a compressed member holds
up, goes on from there, and logs the bytes between as a quarantined gap with the reason. Plain files and files of
gzip members are read alike; a damaged member costs that member only.

Null html is the empty payload; a null page id is kept as null. Rows that repeat give records that repeat (of several
with the largest id and one payload each is a response). Columns other than the named ones are not read. An empty
table gives an empty archive.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import scratch, slices, written

PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Copies of payloads that are found in more than one page, at most, for which the writer broadcasts the responses'
#: ids (24 bytes a row); beyond it they are joined by a shuffle that splits hot payloads.
BROADCAST_ROWS = 100_000


def bare(digest: bytes) -> str:
    return base64.b32encode(digest).decode()


def record(kind: str, page: int | None, refers: int | None, url: str, date: str, payload: bytes, digest: str) -> bytes:
    """A record up to the end of its block; the two line ends that close it follow in the file."""
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    if kind == "response":
        block += payload
    lines = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{'' if page is None else page}>", f"WARC-Date: {date}", f"WARC-Target-URI: {url}",
        f"WARC-Payload-Digest: sha1:{digest}", f"WARC-Block-Digest: sha1:{bare(hashlib.sha1(block).digest())}", "Content-Type: application/http; msgtype=response",
    ]
    if kind == "revisit":
        lines += [f"WARC-Refers-To: <urn:page:{refers}>", f"WARC-Profile: {PROFILE}"]
    return "\r\n".join([*lines, f"Content-Length: {len(block)}", "", ""]).encode() + block


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", date: str = "2024-01-01T00:00:00Z", file_bytes: int = 16 << 20, budget: int = 4 << 20) -> None:
    """Writes the records as .warc text files below path, which may be in any store that Spark reaches.

    A file has file_bytes at most, or one record, so a reader's memory is bounded by the longest record."""
    spark = pages.sparkSession
    html = F.coalesce(F.col(html_col), F.lit(""))
    rows = pages.select(F.col(id_col).alias("page"), F.col(url_col).alias("url"), html.alias("html"), F.sha1(html).alias("digest"))
    # only payloads of more than one page; counts and maxima are taken before the shuffle
    shared = written(rows.groupBy("digest").agg(F.max("page").alias("first"), F.count("*").alias("n")).filter("n > 1").select(F.col("digest").alias("same"), "first"), "warc-shared")
    joined = rows.join(F.broadcast(shared) if shared.count() <= BROADCAST_ROWS else shared, F.col("digest") == F.col("same"), "left").drop("same", "digest")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        volume, filled = 0, 0
        for part in slices(batches, "html", budget):
            out, volumes = [], []
            for row in part.to_pylist():
                payload = row["html"].encode()
                again = row["first"] is not None and row["page"] != row["first"]
                url = re.sub(r"[\x00-\x20]", "", row["url"] or "")
                out.append(record("revisit" if again else "response", row["page"], row["first"], url, date, payload, bare(hashlib.sha1(payload).digest())))
                if filled and filled + len(out[-1]) > file_bytes:
                    volume, filled = volume + 1, 0
                filled += len(out[-1]) + 4
                volumes.append(volume)
            yield pa.RecordBatch.from_arrays([pa.array(volumes, pa.int32()), pa.array(out, pa.binary())], ["volume", "value"])

    # the closing line ends are the writer's line separator; each task writes a file for each of its volumes
    joined.mapInArrow(run, "volume int, value binary").select("volume", F.col("value").cast("string")).write.option("lineSep", "\r\n\r\n").partitionBy("volume").mode("overwrite").text(path)


_HEAD = re.compile(rb"WARC/1\.[01]\r\n((?:[!#$%&'*+.^_`|~0-9A-Za-z-]+:[^\r\n]*\r\n)+)\r\n")


class Damaged(Exception):
    """What a record or member fails on."""


def parsed(data: bytes, at: int) -> tuple[dict, bytes, int]:
    """Header fields (lower case), block and end of the record at the place; Damaged where any check fails."""
    head = _HEAD.match(data, at)
    if not head:
        raise Damaged("no version line or header")
    fields = {}
    for line in head[1].split(b"\r\n"):
        name, _, value = line.partition(b":")
        fields[name.decode("latin-1").lower()] = value.strip().decode("utf-8", "replace")
    if not fields.get("content-length", "").isdigit():
        raise Damaged("no length")
    begin, size = head.end(), int(fields["content-length"])
    if data[begin + size : begin + size + 4] != b"\r\n\r\n":
        raise Damaged("length and record end differ")
    block = data[begin : begin + size]
    claimed = fields.get("warc-block-digest", "")
    if claimed.startswith("sha1:") and claimed[5:] != bare(hashlib.sha1(block).digest()):
        raise Damaged("block digest differs")
    return fields, block, begin + size + 4


def member(data: bytes, at: int) -> tuple[bytes, int]:
    """The content of the gzip member at the place, and its end."""
    stream = zlib.decompressobj(31)
    try:
        out = [stream.decompress(data[at : at + 65536])]
        at += 65536
        while not stream.eof and at < len(data):
            out.append(stream.decompress(data[at : at + 65536]))
            at += 65536
    except zlib.error as e:
        raise Damaged("member is corrupt") from e
    if not stream.eof:
        raise Damaged("member is cut off")
    return b"".join(out), min(at, len(data)) - len(stream.unused_data)


#: Where reading may start again: a version line, wherever it stands, or a gzip member; both are checked from there on.
_RESTART = re.compile(rb"WARC/1\.[01]\r\n|\x1f\x8b\x08[\x00-\x1f]")


def salvage(data: bytes) -> tuple[list[tuple[int, dict, bytes]], list[tuple[int, int, str]]]:
    """All records that hold up, as offset, fields and block; and the gaps, as offset, length and reason."""
    records, gaps, at = [], [], 0
    torn = None  # where the present gap began, and why
    while at < len(data):
        try:
            if data.startswith(b"\x1f\x8b\x08", at):
                content, end = member(data, at)
                inner, lost = salvage(content)
                if not inner:
                    raise Damaged(lost[0][2] if lost else "member is empty")
                got = [(at, fields, block) for _, fields, block in inner]
                torn_inside = [(at, end - at, f"in a member: {why}") for _, _, why in lost]
            else:
                fields, block, end = parsed(data, at)
                got, torn_inside = [(at, fields, block)], []
        except Damaged as e:
            torn = torn or (at, str(e))
            onward = _RESTART.search(data, at + 1)
            at = onward.start() if onward else len(data)
            continue
        if torn:
            gaps.append((torn[0], at - torn[0], torn[1]))
            torn = None
        records += got
        gaps += torn_inside
        at = end
    if torn:
        gaps.append((torn[0], len(data) - torn[0], torn[1]))
    return records, gaps


def read_archives(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """One row for each record and for each gap below path: file, offset, kind (record type, or gap), page_id,
    refers_to, url, payload_bytes, payload_digest (bare), payload (null for revisits, or unless asked for), gap_bytes,
    reason. A file is read by one task as a whole; write_archives bounds its bytes."""
    shape = "file string, offset bigint, kind string, page_id bigint, refers_to bigint, url string, payload_bytes bigint, payload_digest string, payload binary, gap_bytes bigint, reason string"

    def number(field: str | None) -> int | None:
        found = re.fullmatch(r"<urn:page:(-?\d+)>", field or "")
        return int(found[1]) if found else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("file", pa.string()), ("offset", pa.int64()), ("kind", pa.string()), ("page_id", pa.int64()), ("refers_to", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("payload", pa.binary()), ("gap_bytes", pa.int64()), ("reason", pa.string())])
        for batch in batches:
            for name, content in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                records, gaps = salvage(content.as_py())
                rows = []
                for at, fields, block in records:
                    head, split, body = block.partition(b"\r\n\r\n")
                    stated = re.search(rb"(?im)^content-length: *(\d+)\r?$", head)
                    digest, kind = fields.get("warc-payload-digest", "").removeprefix("sha1:"), fields.get("warc-type")
                    if kind == "response" and (digest != bare(hashlib.sha1(body).digest()) or not stated or int(stated[1]) != len(body)):
                        gaps.append((at, len(block), "payload digest or length differs"))
                        continue
                    rows.append({"file": name, "offset": at, "kind": kind, "page_id": number(fields.get("warc-record-id")), "refers_to": number(fields.get("warc-refers-to")), "url": fields.get("warc-target-uri"), "payload_bytes": int(stated[1]) if stated else len(body), "payload_digest": digest, "payload": body if payloads and kind == "response" else None})
                rows += [{"file": name, "offset": at, "kind": "gap", "gap_bytes": n, "reason": why} for at, n, why in gaps]
                for k in range(0, len(rows), 2000):
                    yield pa.RecordBatch.from_pylist(rows[k : k + 2000], schema=schema)

    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path", "content").mapInArrow(run, shape)


def archived(pages: DataFrame, **options) -> DataFrame:
    """Writes the pages as archives in the shared folder and reads them back."""
    path = scratch(pages.sparkSession, "warc")
    write_archives(pages, path, **options)
    return read_archives(pages.sparkSession, path, payloads=False)
