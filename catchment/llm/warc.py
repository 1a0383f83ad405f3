"""WARC records in ZIP-packaged archives: a writer, and a reader that range-reads records without extraction.

An archive is a ZIP file with two stored members: ``archive/data.warc.gz``, one gzip member a record, and
``indexes/index.cdxj``, one line a record with its offset and length in the first. Archives are always
written with ZIP64 records in the directory, so that no size needs another form.

The reader takes an archive apart from its end: end-of-directory record, ZIP64 locator and record, central
directory, local headers of the two members. It lists the index as spans of consecutive records of about
``SPAN_BYTES`` bytes; spans are dealt out evenly, and each is read by seeking to its bytes. So a big archive is read by many
tasks, and nothing is unpacked to disk.

Records of equal payloads share one ``response``, that of the greatest id; the others are ``revisit`` records
that carry the HTTP header and the digest and point at it. Digests are aggregated before they are shuffled.

Defined results: a null payload is empty; an empty payload is a payload like any other; rows that repeat an id
with the same payload are written each, all as the response if the id is the greatest; a null id never is
referred to unless it stands alone; an empty table writes no archive and reads back empty.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator
from typing import BinaryIO

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import Scratch, folder, local_path

DATA, INDEX = "archive/data.warc.gz", "indexes/index.cdxj"
SPAN_BYTES = 1 << 20
#: Archive bytes that a reading task gets on average.
TASK_BYTES = 8 << 20
#: Payload bytes after which a task begins its next archive.
ARCHIVE_BYTES = 64 << 20
DATE = "2020-01-01T00:00:00Z"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n"
#: Fixed values of the ZIP format: signatures and record layouts.
LOCAL, CENTRAL, END, END64, LOCATOR64 = b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07"
LOCAL_FORM, CENTRAL_FORM, END_FORM, END64_FORM, LOCATOR64_FORM = "<4s5H3I2H", "<4s6H3I5H2I", "<4s4H2IH", "<4sQ2H2I4Q", "<4sIQI"
WIDE16, WIDE32 = 0xFFFF, 0xFFFFFFFF


def digest32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(kind: str, page_id: str, url: str, payload: bytes, digest: str, refers_to: str | None) -> bytes:
    """One WARC record as a gzip member."""
    block = HTTP % len(payload) + (payload if kind == "response" else b"")
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>", f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {url.replace(chr(13), '%0D').replace(chr(10), '%0A')}", f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", f"X-Page-Id: {page_id}",
    ]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{refers_to}')}>", f"X-Refers-To-Page-Id: {refers_to}"]
    return gzip.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n", 1, mtime=0)


def parsed(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of one WARC record."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    return fields, rest[: int(fields["Content-Length"])]


class ArchiveWriter:
    """A ZIP file written in one pass to a temporary name and moved to its own at the end."""

    def __init__(self, path: str) -> None:
        self.path, self.part = path, f"{path}.{uuid.uuid4().hex}.part"
        self.out: BinaryIO = open(self.part, "wb")
        self.members: list[tuple[bytes, int, int, int]] = []
        self.lines: list[str] = []
        self.start = self.out.tell() + self._local(DATA)
        self.crc, self.load = 0, 0

    def _local(self, name: str) -> int:
        """A local header whose sizes are filled in later; its length."""
        self.at = self.out.tell()
        extra = struct.pack("<2H2Q", 1, 16, 0, 0)
        return self.out.write(struct.pack(LOCAL_FORM, LOCAL, 45, 0x0800, 0, 0, 33, 0, WIDE32, WIDE32, len(name), len(extra)) + name.encode() + extra)

    def _finish(self, name: str, crc: int, size: int) -> None:
        self.out.seek(self.at + 14)
        self.out.write(struct.pack("<I", crc))
        self.out.seek(self.at + struct.calcsize(LOCAL_FORM) + len(name) + 4)
        self.out.write(struct.pack("<2Q", size, size))
        self.out.seek(0, os.SEEK_END)
        self.members.append((name.encode(), crc, size, self.at))

    def add(self, key: str, member: bytes) -> None:
        self.lines.append(json.dumps({"page_id": key, "offset": self.load, "length": len(member)}))
        self.out.write(member)
        self.crc, self.load = zlib.crc32(member, self.crc), self.load + len(member)

    def close(self) -> str:
        self._finish(DATA, self.crc, self.load)
        index = "".join(f"{x}\n" for x in self.lines).encode()
        self._local(INDEX)
        self.out.write(index)
        self._finish(INDEX, zlib.crc32(index), len(index))
        at = self.out.tell()
        for name, crc, size, start in self.members:
            extra = struct.pack("<2H3Q", 1, 24, size, size, start)
            self.out.write(struct.pack(CENTRAL_FORM, CENTRAL, 45, 45, 0x0800, 0, 0, 33, crc, WIDE32, WIDE32, len(name), len(extra), 0, 0, 0, 0, WIDE32) + name + extra)
        end = self.out.tell()
        self.out.write(struct.pack(END64_FORM, END64, 44, 45, 45, 0, 0, len(self.members), len(self.members), end - at, at))
        self.out.write(struct.pack(LOCATOR64_FORM, LOCATOR64, 0, end, 1))
        self.out.write(struct.pack(END_FORM, END, 0, 0, WIDE16, WIDE16, WIDE32, WIDE32, 0))
        self.out.close()
        os.replace(self.part, self.path)
        return self.path


def directory(file: BinaryIO) -> dict[str, tuple[int, int]]:
    """Data offset and size of each stored member, from the (ZIP64) central directory."""
    size = file.seek(0, os.SEEK_END)
    tail_at = max(0, size - WIDE16 - struct.calcsize(END_FORM))
    file.seek(tail_at)
    tail = file.read()
    end = tail.rfind(END)
    if end < 0:
        raise ValueError("no end of central directory")
    _, _, _, _, n, length, at, _ = struct.unpack_from(END_FORM, tail, end)
    if WIDE16 in (n,) or WIDE32 in (length, at):
        file.seek(tail_at + end - struct.calcsize(LOCATOR64_FORM))
        mark, _, where, _ = struct.unpack(LOCATOR64_FORM, file.read(struct.calcsize(LOCATOR64_FORM)))
        if mark != LOCATOR64:
            raise ValueError("no ZIP64 locator")
        file.seek(where)
        mark, *_, n, length, at = struct.unpack(END64_FORM, file.read(struct.calcsize(END64_FORM)))
        if mark != END64:
            raise ValueError("no ZIP64 end of central directory")
    file.seek(at)
    central, found, k = file.read(length), {}, 0
    for _ in range(n):
        fields = struct.unpack_from(CENTRAL_FORM, central, k)
        method, packed, plain, name_len, extra_len, note_len, start = fields[4], fields[8], fields[9], fields[10], fields[11], fields[12], fields[16]
        k += struct.calcsize(CENTRAL_FORM)
        name, extra = central[k : k + name_len].decode(), central[k + name_len : k + name_len + extra_len]
        k += name_len + extra_len + note_len
        wide, e = [], 0
        while e + 4 <= len(extra):
            tag, width = struct.unpack_from("<2H", extra, e)
            if tag == 1:
                wide = list(struct.unpack_from(f"<{width // 8}Q", extra, e + 4))
            e += 4 + width
        plain, packed, start = (wide.pop(0) if v == WIDE32 else v for v in (plain, packed, start))
        if method:
            continue  # compressed members cannot be range-read
        file.seek(start)
        local = struct.unpack(LOCAL_FORM, file.read(struct.calcsize(LOCAL_FORM)))
        found[name] = (start + struct.calcsize(LOCAL_FORM) + local[-2] + local[-1], plain)
    return found


def index_spans(path: str, span_bytes: int = SPAN_BYTES) -> Iterator[tuple[str, int, int, list[int]]]:
    """(path, file offset, length, record lengths) of runs of consecutive records."""
    with open(path, "rb") as file:
        members = directory(file)
        if DATA not in members or INDEX not in members:
            raise ValueError(f"{path}: no stored archive and index")
        base = members[DATA][0]
        file.seek(members[INDEX][0])
        at, lengths, end = None, [], 0
        for line in io.BytesIO(file.read(members[INDEX][1])):
            entry = json.loads(line)
            if lengths and (end - at >= span_bytes or entry["offset"] != end):
                yield path, base + at, end - at, lengths
                at, lengths = None, []
            if at is None:
                at = entry["offset"]
            lengths.append(entry["length"])
            end = entry["offset"] + entry["length"]
        if lengths:
            yield path, base + at, end - at, lengths


def write_archives(pages: DataFrame, scratch: Scratch, *, key: str = "page_id", url: str = "url", payload: str = "html", archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Archives of all pages in the shared folder; ``path, records, bytes`` of each."""
    rows = pages.select(pages[key].cast("string").alias("key"), pages[key].alias("id"), F.coalesce(pages[url], F.lit("")).alias("url"), F.coalesce(pages[payload], F.lit("")).alias("payload"))
    rows = rows.withColumn("digest", F.sha1(F.col("payload").cast("binary")))
    # only digests that occur more than once need a decision; counted with map-side combination
    firsts = rows.groupBy("digest").agg(F.max("id").alias("response"), F.count("*").alias("n")).where("n > 1").drop("n")
    decided = rows.join(firsts, "digest", "left").withColumn("refers_to", F.when(~F.col("id").eqNullSafe(F.col("response")), F.col("response").cast("string")))
    root = local_path(scratch.path("archives"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        folder(root)
        paths, counts, sizes, writer = [], [], [], None
        for batch in batches:
            for k, u, p, r in zip(*(batch.column(i) for i in range(4)), strict=True):
                raw, refers_to = (p.as_py() or "").encode("utf-8", "surrogatepass"), r.as_py()
                if writer is None:
                    writer = ArchiveWriter(f"{root}/{uuid.uuid4().hex}.zip")
                name = k.as_py() if k.as_py() is not None else ""
                writer.add(name, record("revisit" if refers_to is not None else "response", name, u.as_py(), raw, digest32(raw), refers_to))
                if writer.load >= archive_bytes:
                    counts.append(len(writer.lines)), sizes.append(writer.load)
                    paths.append(writer.close())
                    writer = None
        if writer:
            counts.append(len(writer.lines)), sizes.append(writer.load)
            paths.append(writer.close())
        yield pa.RecordBatch.from_arrays([pa.array(paths, pa.string()), pa.array(counts, pa.int64()), pa.array(sizes, pa.int64())], ["path", "records", "bytes"])

    # the manifest names the archives of the attempts that succeeded; others are never read
    return scratch.table(decided.select("key", "url", "payload", "refers_to").mapInArrow(run, "path string, records long, bytes long"), "manifest")


def read_archives(manifest: DataFrame, *, key_type: str = "bigint", with_payload: bool = False, span_bytes: int = SPAN_BYTES) -> DataFrame:
    """Every record of the archives: ``page_id, url, payload_bytes, payload_digest, record_type, refers_to`` (and the payload of responses)."""

    def spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [s for p in batch.column(0).to_pylist() for s in index_spans(p, span_bytes)]
            path, at, size, lengths = (list(c) for c in zip(*rows, strict=True)) if rows else ([], [], [], [])
            yield pa.RecordBatch.from_arrays([pa.array(path, pa.string()), pa.array(at, pa.int64()), pa.array(size, pa.int64()), pa.array(lengths, pa.list_(pa.int64()))], ["path", "at", "size", "lengths"])

    def records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                with open(row["path"], "rb") as file:
                    file.seek(row["at"])
                    raw, k, out = file.read(row["size"]), 0, []
                for n in row["lengths"]:
                    fields, block = parsed(gzip.decompress(raw[k : k + n]))
                    k += n
                    head, _, body = block.partition(b"\r\n\r\n")
                    size = next(int(x.split(b":")[1]) for x in head.split(b"\r\n") if x.lower().startswith(b"content-length:"))
                    digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
                    if fields["WARC-Type"] == "response" and (len(body) != size or digest32(body) != digest):
                        raise ValueError(f"{row['path']}: a record does not match its digest")
                    out.append((fields["X-Page-Id"] or None, fields["WARC-Target-URI"], size, digest, fields["WARC-Type"], fields.get("X-Refers-To-Page-Id"), body if with_payload and fields["WARC-Type"] == "response" else None))
                columns = [pa.array(list(c), t) for c, t in zip(zip(*out, strict=True), (pa.string(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.binary()), strict=True)]
                yield pa.RecordBatch.from_arrays(columns, ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"])

    tasks = -(-(manifest.agg(F.sum("bytes")).first()[0] or 0) // TASK_BYTES) or 1
    listed = manifest.select("path").repartition("path").mapInArrow(spans, "path string, at long, size long, lengths array<long>")
    found = listed.repartition(tasks, "path", "at").mapInArrow(records, "page_id string, url string, payload_bytes long, payload_digest string, record_type string, refers_to string, payload binary")
    found = found.withColumns({c: found[c].cast(key_type) for c in ("page_id", "refers_to")})
    return found if with_payload else found.drop("payload")
