"""Web archives packaged in ZIP files, written and read without extraction.

A package holds two stored (uncompressed) members: ``archive/data.warc.gz``, in
which every record is a gzip member of its own, and ``indexes/index.cdx``, one
line per record with its offset and length inside the first.  The reader finds
the central directory from the end of the file (ZIP64 included), locates the
stored members, reads the index, and then reads just the bytes of the records.

Packages lie in a folder that all executors share.  A task writes under a name
that no other attempt has and only reports a package after it is complete, so
packages of failed attempts are never read.
"""

from __future__ import annotations

import hashlib
import io
import json
import struct
import uuid
import zipfile
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from typing import BinaryIO

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import slices
from graphsketch.plans.durable import materialize, scratch_path

DATA_MEMBER = "archive/data.warc.gz"
INDEX_MEMBER = "indexes/index.cdx"
PACKAGE_BYTES = 32 << 20
#: Payloads below this size are stored again and again, never as a revisit.
LEAST_SHARED = 100
DATE = "2024-01-01T00:00:00Z"

# Signatures of the ZIP format: fixed values.
_END, _END64, _LOCATOR64, _CENTRAL, _LOCAL = b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07", b"PK\x01\x02", b"PK\x03\x04"
_FULL32, _FULL16, _STORED, _EXTRA64 = 0xFFFFFFFF, 0xFFFF, 0, 1


@dataclass(frozen=True)
class Member:
    name: str
    method: int
    packed: int
    size: int
    header_at: int


def _read(file: BinaryIO, at: int, size: int) -> bytes:
    file.seek(at)
    got = file.read(size)
    if len(got) != size:
        raise ValueError(f"the package ends early: {size} bytes wanted at {at}, {len(got)} there")
    return got


def central_directory(file: BinaryIO, size: int) -> dict[str, Member]:
    """Members of a ZIP file by name, from its central directory."""
    tail_at = max(0, size - (1 << 16) - 22 - 20)
    tail = _read(file, tail_at, size - tail_at)
    end = tail.rfind(_END)
    if end < 0:
        raise ValueError("not a ZIP file: no end of central directory")
    entries, length, start = struct.unpack_from("<HII", tail, end + 10)
    if (entries == _FULL16 or length == _FULL32 or start == _FULL32) and end >= 20 and tail[end - 20 : end - 16] == _LOCATOR64:
        (at,) = struct.unpack_from("<Q", tail, end - 20 + 8)
        record = _read(file, at, 56)
        if record[:4] != _END64:
            raise ValueError("the ZIP64 end of central directory is missing")
        entries, length, start = struct.unpack_from("<QQQ", record, 32)
    raw, at, found = _read(file, start, length), 0, {}
    for _ in range(entries):
        if raw[at : at + 4] != _CENTRAL:
            raise ValueError("the central directory is damaged")
        (method,) = struct.unpack_from("<H", raw, at + 10)
        packed, whole, name_len, extra_len, note_len = struct.unpack_from("<IIHHH", raw, at + 20)
        (header_at,) = struct.unpack_from("<I", raw, at + 42)
        name = raw[at + 46 : at + 46 + name_len].decode("utf-8")
        extra = raw[at + 46 + name_len : at + 46 + name_len + extra_len]
        whole, packed, header_at = _widened(extra, whole, packed, header_at)
        found[name] = Member(name, method, packed, whole, header_at)
        at += 46 + name_len + extra_len + note_len
    return found


def _widened(extra: bytes, *values: int) -> list[int]:
    """The 64-bit values of the ZIP64 extra field, for those that are full in 32 bits, in their fixed order."""
    out, at = list(values), 0
    while at + 4 <= len(extra):
        tag, size = struct.unpack_from("<HH", extra, at)
        if tag == _EXTRA64:
            inner = at + 4
            for i, v in enumerate(out):
                if v == _FULL32:
                    (out[i],) = struct.unpack_from("<Q", extra, inner)
                    inner += 8
        at += 4 + size
    return out


def stored_at(file: BinaryIO, member: Member) -> int:
    """Where the bytes of a stored member begin."""
    if member.method != _STORED:
        raise ValueError(f"{member.name} is compressed; only stored members can be read by range")
    header = _read(file, member.header_at, 30)
    if header[:4] != _LOCAL:
        raise ValueError(f"no local header for {member.name}")
    name_len, extra_len = struct.unpack_from("<HH", header, 26)
    return member.header_at + 30 + name_len + extra_len


def _headers(kind: str, fields: list[tuple[str, object]]) -> bytes:
    lines = ["WARC/1.1", f"WARC-Type: {kind}", *(f"{k}: {v}" for k, v in fields if v is not None)]
    return ("\r\n".join(lines) + "\r\n\r\n").encode("utf-8")


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id}:{digest}')}>"


def _one_line(value: str | None) -> str | None:
    return None if value is None else "".join(c if c.isprintable() else "%{:02X}".format(ord(c)) for c in value)


def record_bytes(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    """One WARC record; a revisit has the HTTP head only."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if revisit else head + payload
    common = [
        ("WARC-Record-ID", record_id(page_id, digest)),
        ("WARC-Date", DATE),
        ("WARC-Target-URI", _one_line(url)),
        ("WARC-Payload-Digest", f"sha256:{digest}"),
        ("X-Page-Id", page_id),
        ("X-Payload-Length", len(payload)),
    ]
    if revisit:
        common += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", record_id(refers_to, digest)), ("X-Refers-To-Page-Id", refers_to)]
    common += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", len(block))]
    return _headers("revisit" if revisit else "response", common) + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers (names in lower case) and payload of one WARC record."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    version, *lines = head.decode("utf-8").split("\r\n")
    if not version.startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.lower(): v for k, v in (x.split(": ", 1) for x in lines)}
    block = rest[: int(fields["content-length"])]
    return fields, block.partition(b"\r\n\r\n")[2]


class PackageWriter:
    """Collects records and writes them as one package."""

    def __init__(self, folder: str):
        self.folder, self.data, self.index, self.count = folder, io.BytesIO(), [], 0

    def add(self, key: dict, record: bytes) -> None:
        at = self.data.tell()
        pressed = zlib.compressobj(3, zlib.DEFLATED, 31)
        self.data.write(pressed.compress(record) + pressed.flush())
        self.index.append(json.dumps(key | {"offset": at, "length": self.data.tell() - at}))
        self.count += 1

    def close(self) -> tuple[str, int, int]:
        """Path, bytes and number of records of the complete package."""
        packed = io.BytesIO()
        with zipfile.ZipFile(packed, "w", zipfile.ZIP_STORED, allowZip64=True) as z:
            z.writestr(DATA_MEMBER, self.data.getbuffer())
            z.writestr(INDEX_MEMBER, "\n".join(self.index))
        system, folder = fs.FileSystem.from_uri(self.folder)
        name = f"{folder}/package-{uuid.uuid4().hex}.zip"
        system.create_dir(folder, recursive=True)
        with system.open_output_stream(f"{name}.part") as out:
            out.write(packed.getbuffer())
        system.move(f"{name}.part", name)
        return name, packed.tell(), self.count


def write_archives(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", package_bytes: int = PACKAGE_BYTES) -> DataFrame:
    """Write one record per row of ``pages``; returns ``(path, bytes, records)`` per package, durable.

    The payload is the html in UTF-8, nothing for null.  Of the records with
    equal payloads of at least 100 bytes that with the least page_id is a
    response, the others revisit it (rows that repeat this id are responses
    too); smaller ones are all responses.  A row without page_id revisits if any
    row with an id has its payload.  Pages of any length are one record each;
    further columns are ignored.  An empty table gives no package.
    """
    payload = F.encode(F.coalesce(F.col(f"`{html_col}`").cast("string"), F.lit("")), "UTF-8")
    plain = pages.select(F.col(f"`{id_col}`").cast("long").alias("page_id"), F.col(f"`{url_col}`").cast("string").alias("url"), payload.alias("payload"))
    plain = plain.withColumn("digest", F.sha2("payload", 256))
    shared = plain.where(F.octet_length("payload") >= LEAST_SHARED).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("digest", "first")
    shared = materialize(shared, "warc-shared")
    marked = plain.join(shared, "digest", "left").withColumn("revisit", F.coalesce(~F.col("page_id").eqNullSafe(F.col("first")) & F.col("first").isNotNull(), F.lit(False)))
    marked = marked.select("page_id", "url", "payload", "digest", F.when(F.col("revisit"), F.col("first")).alias("refers_to"), "revisit")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer, done = PackageWriter(folder), []
        for batch in slices(batches, 128):
            for page, url, payload, digest, refers, revisit in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                writer.add({"page_id": page, "digest": digest}, record_bytes(page, url, payload, digest, refers, revisit))
                if writer.data.tell() >= package_bytes:
                    done.append(writer.close())
                    writer = PackageWriter(folder)
        if writer.count:
            done.append(writer.close())
        paths, sizes, counts = zip(*done, strict=True) if done else ([], [], [])
        yield pa.RecordBatch.from_arrays([pa.array(paths, pa.string()), pa.array(sizes, pa.int64()), pa.array(counts, pa.int64())], ["path", "bytes", "records"])

    return materialize(marked.mapInArrow(write, "path string, bytes long, records long"), "warc-packages")


def read_archives(packages: DataFrame, folder: str) -> DataFrame:
    """``(page_id, url, record_type, refers_to, payload_bytes, payload_digest, payload)`` of every record.

    ``packages`` holds one ``path`` per package, in the file system of
    ``folder``.  The payload of a revisit is null.  A payload that does not have
    the digest of its record's head raises an error.
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, _ = fs.FileSystem.from_uri(folder)
        for batch in batches:
            for path in batch.column(0).to_pylist():
                with system.open_input_file(path) as file:
                    members = central_directory(file, file.size())
                    index = members[INDEX_MEMBER]
                    start = stored_at(file, members[DATA_MEMBER])
                    lines = _read(file, stored_at(file, index), index.size).decode("utf-8").split("\n")
                    for at in range(0, len(lines), 128):
                        rows = []
                        for entry in map(json.loads, lines[at : at + 128]):
                            fields, payload = parse_record(zlib.decompress(_read(file, start + entry["offset"], entry["length"]), 31))
                            kind, digest = fields["warc-type"], fields["warc-payload-digest"].removeprefix("sha256:")
                            if kind == "response" and hashlib.sha256(payload).hexdigest() != digest:
                                raise ValueError(f"{path}: the payload at {entry['offset']} is damaged")
                            number = [int(fields[x]) if x in fields else None for x in ("x-page-id", "x-refers-to-page-id", "x-payload-length")]
                            rows.append((number[0], fields.get("warc-target-uri"), kind, number[1], number[2], digest, payload if kind == "response" else None))
                        kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
                        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["page_id", "url", "record_type", "refers_to", "payload_bytes", "payload_digest", "payload"])

    n = max(1, packages.count())
    spread = packages.select("path").repartition(n, "path") if n > 1 else packages.select("path")
    return spread.mapInArrow(read, "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, payload binary")


def round_trip(pages: DataFrame) -> DataFrame:
    """Write ``pages`` to packages in the shared folder and read all records back."""
    folder = scratch_path(pages.sparkSession, "warc")
    return read_archives(write_archives(pages, folder if "://" in folder else f"file://{folder.removeprefix('file:')}"), folder if "://" in folder else f"file://{folder.removeprefix('file:')}")
