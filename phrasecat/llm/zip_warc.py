"""WARC records in ZIP-packaged archives: writing, and reading by ranges without extraction.

An archive is a ZIP file with two stored (uncompressed) members: ``archive/data.warc`` and
``indexes/index.cdx``, a CDX index of eleven fields whose lines give each record's offset and length inside the first.
The reader needs only a function ``read(offset, length)``, or a seekable stream: it takes the end of the file, parses the
end record (and the ZIP64 one), then the central directory, finds the index member, and range-reads single records.

Archives are kept as rows ``(archive_id, content)`` of a Parquet table in the shared folder, so writing
is as safe against lost executors as any Spark write; their bytes stay in the Arrow buffer and are read through a
seekable view of it, record by record.

Defined results: null html -> an empty payload; records are all written, repeated rows as repeated
records; of records with equal payloads the one with the largest page_id is the response (of repeated
rows with that id every one), the others are revisits that refer to it; null page_id ranks below all
and, when no other id has the payload, its records are responses; an empty table gives an empty table.
"""

from __future__ import annotations

import base64
import hashlib
import io
import re
import struct
import urllib.parse
import uuid
import zipfile
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phrasecat.llm.shared import Layout, arrow_schema, from_columns, stored

ARCHIVE_BYTES = 4 << 20  # an archive is closed when its records reach this
WARC_MEMBER, INDEX_MEMBER = "archive/data.warc", "indexes/index.cdx"

# Record signatures of the ZIP format and the layouts behind them.
LOCAL, CENTRAL, END, END64, LOCATOR64 = b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07"
LOCAL_S, CENTRAL_S, END_S = Layout("<4s5H3I2H"), Layout("<4s6H3I5H2I"), Layout("<4s4H2IH")
LOCATOR64_S, END64_S = Layout("<4sIQI"), Layout("<4sQ2H2I4Q")

Range = Callable[[int, int], bytes]


@dataclass
class Member:
    name: str
    method: int
    crc: int
    packed: int
    size: int
    offset: int


class ZipReader:
    """Members of a ZIP file read by ranges; only the directory is parsed ahead."""

    def __init__(self, read: Range, length: int):
        self.read, self.length = read, length
        self.members = {m.name: m for m in self._directory()}

    def _directory(self) -> Iterator[Member]:
        tail_at = max(0, self.length - END_S.size - 65535)
        tail = self.read(tail_at, self.length - tail_at)
        at = len(tail)
        while True:
            at = tail.rfind(END, 0, at)
            if at < 0:
                raise ValueError("no end of central directory")
            if at + END_S.size <= len(tail):
                end = END_S.unpack_from(tail, at)
                if at + END_S.size + end[7] == len(tail):
                    break
        count, size, offset = end[4], end[5], end[6]
        locator_at = tail_at + at - LOCATOR64_S.size
        if locator_at >= 0 and (raw := self.read(locator_at, LOCATOR64_S.size))[:4] == LOCATOR64:
            end64 = END64_S.unpack(self.read(LOCATOR64_S.unpack(raw)[2], END64_S.size))
            if end64[0] != END64:
                raise ValueError("broken ZIP64 end record")
            count, size, offset = end64[7], end64[8], end64[9]
        raw, at = self.read(offset, size), 0
        for _ in range(count):
            sign, _, _, flags, method, _, _, crc, packed, full, n, x, c, _, _, _, where = CENTRAL_S.unpack_from(raw, at)
            if sign != CENTRAL:
                raise ValueError("broken central directory")
            at += CENTRAL_S.size
            name, extra = raw[at : at + n], raw[at + n : at + n + x]
            at += n + x + c
            full, packed, where = self._wide(extra, full, packed, where)
            yield Member(name.decode("utf-8" if flags & 0x800 else "cp437"), method, crc, packed, full, where)

    @classmethod
    def of(cls, stream) -> ZipReader:
        """Over a seekable binary stream."""

        def read(at: int, n: int) -> bytes:
            stream.seek(at)
            return stream.read(n)

        return cls(read, stream.seek(0, io.SEEK_END))

    @staticmethod
    def _wide(extra: bytes, *fields: int) -> list[int]:
        """Sizes and offset, those at their 32-bit limit taken from the ZIP64 extra field in order."""
        out, at = list(fields), 0
        while at + 4 <= len(extra):
            kind, n = struct.unpack_from("<HH", extra, at)
            if kind == 1:
                inner = at + 4
                for i, v in enumerate(out):
                    if v == 0xFFFFFFFF:
                        (out[i],) = struct.unpack_from("<Q", extra, inner)
                        inner += 8
            at += 4 + n
        return out

    def range(self, name: str, start: int, length: int) -> bytes:
        """Bytes of a stored member, without reading the rest of it."""
        m = self.members[name]
        if m.method:
            raise ValueError(f"{name} is not stored")
        if start < 0 or start + length > m.size:
            raise ValueError("outside the member")
        head = LOCAL_S.unpack(self.read(m.offset, LOCAL_S.size))
        if head[0] != LOCAL:
            raise ValueError("broken local header")
        return self.read(m.offset + LOCAL_S.size + head[9] + head[10] + start, length)

    def whole(self, name: str) -> bytes:
        return self.range(name, 0, self.members[name].size)


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(kind: str, url: str | None, page_id: int | None, payload: bytes, refers_to: int | None) -> bytes:
    """One record; a revisit has no payload of its own but names the original and the payload's size and digest."""
    name = lambda i: f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{i}')}>"
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    block = http + payload if kind == "response" else http
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {name(page_id)}", "WARC-Date: 2024-01-01T00:00:00Z",
        f"WARC-Target-URI: {(url or 'urn:none').replace(chr(13), ' ').replace(chr(10), ' ')}", f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}",
        f"X-Page-Id: {'' if page_id is None else page_id}", f"X-Payload-Length: {len(payload)}",
    ]
    if kind == "revisit":
        head += [f"WARC-Refers-To: {name(refers_to)}", f"X-Refers-To-Page-Id: {refers_to}", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode("utf-8", "replace") + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers (lower-cased names) and the HTTP payload; a response's digest is checked."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/1."):
        raise ValueError("not a WARC record")
    fields = {k.lower(): v.strip() for k, _, v in (line.partition(":") for line in lines[1:])}
    block = rest[: int(fields["content-length"])]
    payload = block.partition(b"\r\n\r\n")[2]
    if fields["warc-type"] == "response" and fields["warc-payload-digest"] != f"sha1:{base32_sha1(payload)}":
        raise ValueError("payload digest differs")
    return fields, payload


# The field letters of an index line - key, date, URL, type, status, digest, redirect, tags, length, offset, file.
CDX_HEAD = " CDX N b a m s k r M S V g"


def pack(records: list[bytes]) -> bytes:
    """A ZIP file with the records and their index, both stored; sizes of the first are in ZIP64 form."""
    out, at, index = io.BytesIO(), 0, [CDX_HEAD + "\n"]
    for r in records:
        fields, _ = parse_record(r)
        url = urllib.parse.quote(fields["warc-target-uri"] or "-", safe="".join(map(chr, range(33, 127))))  # no blanks in a line
        date, kind = re.sub("[^0-9]", "", fields["warc-date"]), "text/html" if fields["warc-type"] == "response" else "warc/revisit"
        index.append(f"{url.lower()} {date} {url} {kind} 200 {fields['warc-payload-digest'].removeprefix('sha1:')} - - {len(r)} {at} {WARC_MEMBER}\n")
        at += len(r)
    with zipfile.ZipFile(out, "w", zipfile.ZIP_STORED) as z:
        with z.open(zipfile.ZipInfo(WARC_MEMBER), "w", force_zip64=True) as member:
            for r in records:
                member.write(r)
        z.writestr(zipfile.ZipInfo(INDEX_MEMBER), "".join(index))
    return out.getvalue()


def records_of(stream) -> Iterator[tuple[dict[str, str], bytes]]:
    """All records of an archive (a seekable stream, or its bytes) through its index, each by its own range."""
    zipped = ZipReader.of(io.BytesIO(stream) if isinstance(stream, bytes) else stream)
    head, *lines = zipped.whole(INDEX_MEMBER).decode().splitlines()
    at = {letter: i for i, letter in enumerate(head.split()[1:])}
    for line in lines:
        fields = line.split(" ")
        yield parse_record(zipped.range(fields[at["g"]], int(fields[at["V"]]), int(fields[at["S"]])))


#: A payload of more than 1 / HOT of all pages is hot; there are fewer than HOT of them, so they may go to every task.
HOT = 1000


def with_originals(pages: DataFrame, revisit_least: int = 0) -> DataFrame:
    """page_id, url, payload, refers_to (null for responses).

    Originals are found on digests alone: a pre-aggregated largest page_id per payload, only of payloads
    that occur under several ids.  Pages of hot payloads meet that table by a broadcast of bounded size and are spread by their
    page_id; the others meet it on the digest.
    """
    full = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("payload")).withColumn(
        "digest", F.concat_ws(":", F.sha1("payload"), F.octet_length("payload"))
    )
    best = (
        full.filter(F.octet_length("payload") >= revisit_least)
        .groupBy("digest")
        .agg(F.max("page_id").alias("best"), F.count("*").alias("n"))
        .filter("n > 1 AND best IS NOT NULL")
    )
    best = stored(best, "warc-originals")
    hot = F.col("n") * HOT > pages.count()
    marked = full.join(F.broadcast(best.filter(hot).select("digest", F.col("best").alias("hot_best"))), "digest", "left")
    # a hot payload's pages carry a key of their own, which no digest equals
    key = F.when(F.col("hot_best").isNull(), F.col("digest")).otherwise(F.concat(F.lit("page "), F.coalesce(F.col("page_id").cast("string"), F.lit(""))))
    joined = marked.withColumn("digest", key).join(best.filter(~hot).select("digest", "best"), "digest", "left").withColumn("best", F.coalesce("hot_best", "best"))
    return joined.select("page_id", "url", "payload", F.expr("CASE WHEN best IS NOT NULL AND NOT (page_id <=> best) THEN best END").alias("refers_to"))


def write_archives(rows: DataFrame, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """(archive_id, content) of rows (page_id, url, payload, refers_to); each task closes archives as they fill."""
    ddl = "archive_id string, content binary"
    schema = arrow_schema(rows.sparkSession, ddl)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        held, size, n, part = [], 0, 0, TaskContext.get().partitionId()
        for batch in batches:
            for page_id, url, payload, refers_to in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.append(record("response" if refers_to is None else "revisit", url, page_id, payload.encode("utf-8", "surrogatepass"), refers_to))
                size += len(held[-1])
                if size >= archive_bytes:
                    yield from_columns([[f"{part:06d}-{n:06d}"], [pack(held)]], schema)
                    held, size, n = [], 0, n + 1
        if held:
            yield from_columns([[f"{part:06d}-{n:06d}"], [pack(held)]], schema)

    return rows.mapInArrow(run, ddl)


def read_archives(archives: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every record, read through the indexes.

    Size and digest of a response are those of the payload read; a revisit has only those that its record names.
    """
    ddl = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"
    schema = arrow_schema(archives.sparkSession, ddl)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for content in batch.column(0):
                out = []
                for f, payload in records_of(pa.BufferReader(content.as_buffer())):
                    kind, refers = f["warc-type"], f.get("x-refers-to-page-id")
                    size, digest = (len(payload), base32_sha1(payload)) if kind == "response" else (int(f["x-payload-length"]), f["warc-payload-digest"].removeprefix("sha1:"))
                    out.append((int(f["x-page-id"]) if f["x-page-id"] else None, size, digest, kind, int(refers) if refers else None))
                if out:
                    yield from_columns(list(zip(*out, strict=True)), schema)

    return archives.select("content").mapInArrow(run, ddl)


def warc_round_trip(pages: DataFrame, revisit_least: int = 0) -> DataFrame:
    """Write every page to archives in the shared folder, read them back, one row per record."""
    return read_archives(stored(write_archives(with_originals(pages, revisit_least)), "warc"))
