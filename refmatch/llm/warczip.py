"""Web archives in ZIP packages: a writer, and a reader that never extracts.

A package holds stored (not compressed) members: archive/data.warc.gz, a
sequence of WARC records each in its own gzip member, and indexes/index.cdx, a
line of JSON for each record with its offset and length in that archive. The
reader takes the end of the file, parses the end record and the ZIP64 ones, the
central directory with its ZIP64 extras and the members' local headers, and
then reads the index and each record by its byte range.

A record goes to the open package as soon as it is made, and the reader gives
payloads on in slices of PAYLOAD_BYTES, so that a task holds one slice of texts
and one payload, however large a package or well compressed a page is. Which
record a payload gets is decided on its digest, page_id and a salt alone; pages
meet that decision dealt by digest and salt, so the copies of one page are
spread over up to SALTS tasks.

Packages lie in a shared folder and are opened through Arrow's file systems
(local and shared mounts, HDFS, object stores). Each is written under a name of
its own attempt and then moved, so a repeated task leaves one whole file.

A null payload counts as empty. Payloads of fewer than LEAST_SHARED bytes are
always responses. Rows that repeat the smallest page_id of equal payloads are
all responses; a null page_id is never referred to, and revisits another
response only if a named one exists.
"""

from __future__ import annotations

import json
import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refmatch.shipping import map_arrow

from .shared import new_path, written
from .textcore import steps

LEAST_SHARED = 100
#: Bytes of records after which a package is closed and another begun.
PACKAGE_BYTES = 64 << 20
#: Records of a package at most: its index is held in memory until the archive before it is complete.
PACKAGE_RECORDS = 1 << 16
ARCHIVE, INDEX = "archive/data.warc.gz", "indexes/index.cdx"
#: Bytes that the reader asks for at once, and bytes of payload that it gives at once, whatever they were compressed to.
RANGE_BYTES, PAYLOAD_BYTES = 4 << 20, 8 << 20
#: Parts that a digest's rows are dealt to, so that no group of equal payloads makes one task.
SALTS = 1024


def _open(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


# --- writing -----------------------------------------------------------------


def warc_record(kind: str, uri: str, page_id: int | None, payload: bytes, size: int, digest: str, refers_to: int | None) -> bytes:
    """One WARC record as a gzip member. A revisit has no payload, but its size and digest."""
    safe = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", uri)  # a header is one line; the index has the URL as it is
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id}|{uri}|{digest}')}>", "WARC-Date: 2000-01-01T00:00:00Z", f"WARC-Target-URI: {safe}", f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {size}"]
    if page_id is not None:
        lines.append(f"X-Page-Id: {page_id}")
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"X-Refers-To-Page-Id: {refers_to}"]
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    body = http if kind == "revisit" else http + payload
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    pack = zlib.compressobj(1, zlib.DEFLATED, 31)
    return pack.compress("\r\n".join(lines).encode() + b"\r\n\r\n" + body + b"\r\n\r\n") + pack.flush()


@dataclass
class PackageWriter:
    """A ZIP file of stored members that are written piece by piece: sizes and sums follow each member, and stand in the directory. All fields are ZIP64 ones."""

    out: pa.NativeFile
    at: int = 0
    members: list[tuple[bytes, int, int, int]] = field(default_factory=list)

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def begin(self, name: str) -> None:
        raw = name.encode()
        extra = struct.pack("<HHQQ", 1, 16, 0, 0)
        self.members.append((raw, 0, 0, self.at))
        # Bit 3 says that a descriptor behind the data has what is not known yet.
        self._put(struct.pack("<IHHHHHIIIHH", 0x04034B50, 45, 0x808, 0, 0, 0x21, 0, 0xFFFFFFFF, 0xFFFFFFFF, len(raw), len(extra)) + raw + extra)

    def add(self, data: bytes) -> None:
        raw, crc, size, head = self.members[-1]
        self._put(data)
        self.members[-1] = (raw, zlib.crc32(data, crc), size + len(data), head)

    def end(self) -> None:
        _, crc, size, _ = self.members[-1]
        self._put(struct.pack("<IIQQ", 0x08074B50, crc, size, size))

    def close(self) -> None:
        start = self.at
        for raw, crc, size, head in self.members:
            extra = struct.pack("<HHQQQ", 1, 24, size, size, head)
            self._put(struct.pack("<IHHHHHHIIIHHHHHII", 0x02014B50, 45, 45, 0x808, 0, 0, 0x21, crc, 0xFFFFFFFF, 0xFFFFFFFF, len(raw), len(extra), 0, 0, 0, 0, 0xFFFFFFFF) + raw + extra)
        end, n = self.at, len(self.members)
        self._put(struct.pack("<IQHHIIQQQQ", 0x06064B50, 44, 45, 45, 0, 0, n, n, end - start, start))
        self._put(struct.pack("<IIQI", 0x07064B50, 0, end, 1))
        self._put(struct.pack("<IHHHHIIH", 0x06054B50, 0, 0, 0xFFFF, 0xFFFF, 0xFFFFFFFF, 0xFFFFFFFF, 0))


class _Package:
    """A package that is being written under a name of its own attempt."""

    def __init__(self, folder: str):
        self.folder = folder
        self.system, path = _open(folder)
        self.system.create_dir(path, recursive=True)
        self.path = f"{path}/{uuid.uuid4().hex}"
        self.stream = self.system.open_output_stream(f"{self.path}.part")
        self.zip, self.index, self.size = PackageWriter(self.stream), [], 0
        self.zip.begin(ARCHIVE)

    def add(self, record: bytes, line: dict) -> None:
        self.index.append(json.dumps(line | {"offset": self.size, "length": len(record)}))
        self.zip.add(record)
        self.size += len(record)

    def close(self) -> pa.RecordBatch:
        self.zip.end()
        self.zip.begin(INDEX)
        for i in range(0, len(self.index), 4096):
            self.zip.add(("\n" if i else "").encode() + "\n".join(self.index[i : i + 4096]).encode())
        self.zip.end()
        self.zip.close()
        self.stream.close()
        self.system.move(f"{self.path}.part", f"{self.path}.zip")
        name = f"{self.folder}/{self.path.rpartition('/')[2]}.zip"
        return pa.RecordBatch.from_arrays([pa.array([name]), pa.array([len(self.index)], pa.int64())], names=["package", "n_records"])


def write_packages(pages: DataFrame, folder: str, package_bytes: int = PACKAGE_BYTES, package_records: int = PACKAGE_RECORDS) -> DataFrame:
    """Writes page_id, url, html, size, digest, kind, refers_to into packages under folder; rows (package, n_records)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_: _Package | None = None
        for batch in batches:
            for part in steps(batch, "html"):
                for page_id, url, html, size, digest, kind, refers in zip(*(c.to_pylist() for c in part.columns), strict=True):
                    open_ = open_ or _Package(folder)
                    record = warc_record(kind, url or "", page_id, (html or "").encode(), size, digest, refers)
                    open_.add(record, {"url": url, "digest": f"sha256:{digest}", "page_id": page_id, "size": size if kind == "response" else 0})
                    if open_.size >= package_bytes or len(open_.index) >= package_records:
                        yield open_.close()
                        open_ = None
        if open_:
            yield open_.close()

    return map_arrow(pages.select("page_id", "url", "html", "size", "digest", "kind", "refers_to"), run, "package string, n_records long")


# --- reading -----------------------------------------------------------------


def members(source: pa.NativeFile) -> dict[str, tuple[int, int]]:
    """Offset and size of the bytes of every stored member, from the directory at the end of the file."""
    size = source.size()
    source.seek(max(0, size - 65_557 - 76))
    tail = source.read()
    end = tail.rfind(b"PK\x05\x06")
    if end < 0:
        raise ValueError("not a ZIP file")
    n, length, start = struct.unpack_from("<HII", tail, end + 10)
    if tail[end - 20 : end - 16] == b"PK\x06\x07":
        (at,) = struct.unpack_from("<Q", tail, end - 12)
        source.seek(at)
        n, length, start = struct.unpack_from("<QQQ", source.read(56), 32)
    source.seek(start)
    directory, at, found = source.read(length), 0, {}
    for _ in range(n):
        if directory[at : at + 4] != b"PK\x01\x02":
            raise ValueError("broken central directory")
        (method,) = struct.unpack_from("<H", directory, at + 10)
        packed, plain, n_name, n_extra, n_note = struct.unpack_from("<IIHHH", directory, at + 20)
        (head,) = struct.unpack_from("<I", directory, at + 42)
        name = directory[at + 46 : at + 46 + n_name].decode()
        extra, x = directory[at + 46 + n_name : at + 46 + n_name + n_extra], 0
        while x + 4 <= len(extra):
            tag, n_tag = struct.unpack_from("<HH", extra, x)
            if tag == 1:
                wide, y = [], x + 4
                for value in (plain, packed, head):
                    if value == 0xFFFFFFFF:
                        wide.append(struct.unpack_from("<Q", extra, y)[0])
                        y += 8
                    else:
                        wide.append(value)
                plain, packed, head = wide
            x += 4 + n_tag
        if method == 0:
            source.seek(head)
            a, b = struct.unpack_from("<HH", source.read(30), 26)
            found[name] = (head + 30 + a + b, packed)
        at += 46 + n_name + n_extra + n_note
    return found


def parse_record(data: bytes) -> tuple[dict[str, str], bytes]:
    """Header fields and payload (what follows the HTTP head) of one record in its gzip member."""
    raw = zlib.decompress(data, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    body = rest[: int(fields["Content-Length"])]
    return fields, body.partition(b"\r\n\r\n")[2]


def read_packages(packages: DataFrame) -> DataFrame:
    """page_id, url, kind, digest, size, refers_to and payload of every record of the packages (column package)."""
    columns = [("page_id", pa.int64()), ("url", pa.string()), ("kind", pa.string()), ("digest", pa.string()), ("size", pa.int64()), ("refers_to", pa.int64()), ("payload", pa.binary())]

    def rows(found: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(v, k) for v, (_, k) in zip(zip(*found, strict=True), columns, strict=True)], names=[n for n, _ in columns])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for package in batch.column(0).to_pylist():
                system, path = _open(package)
                with system.open_input_file(path) as source:
                    found = members(source)
                    at, size = found[INDEX]
                    source.seek(at)
                    index = [json.loads(line) for line in source.read(size).decode().split("\n")]
                    base, i = found[ARCHIVE][0], 0
                    while i < len(index):
                        # Neighbouring records are asked for together, as far as their bytes and their payloads keep within bounds.
                        j, first, payloads, out = i + 1, index[i]["offset"], index[i]["size"], []
                        while j < len(index) and index[j]["offset"] + index[j]["length"] - first <= RANGE_BYTES and payloads + index[j]["size"] <= PAYLOAD_BYTES:
                            payloads += index[j]["size"]
                            j += 1
                        source.seek(base + first)
                        block = source.read(index[j - 1]["offset"] + index[j - 1]["length"] - first)
                        for line in index[i:j]:
                            a = line["offset"] - first
                            fields, payload = parse_record(block[a : a + line["length"]])
                            page, refers = fields.get("X-Page-Id"), fields.get("X-Refers-To-Page-Id")
                            out.append((int(page) if page else None, line["url"], fields["WARC-Type"], fields["WARC-Payload-Digest"].removeprefix("sha256:"), int(fields["X-Payload-Length"]), int(refers) if refers else None, payload))
                        yield rows(out)
                        i = j

    return map_arrow(packages.select("package"), run, "page_id long, url string, kind string, digest string, size long, refers_to long, payload binary")


def with_kinds(pages: DataFrame) -> DataFrame:
    """page_id, url, html with size, digest, kind and refers_to.

    Counts and least ids are gathered by digest and salt, then by digest; the
    outcome goes back to the parts that have rows, so that no step before the
    join with the pages moves a text, and none has all rows of one payload.
    """
    html = F.coalesce("html", F.lit(""))
    salt = F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")
    rows = pages.select("page_id", "url", html.alias("html"), F.octet_length(html).cast("long").alias("size"), F.sha2(html, 256).alias("digest"), salt.alias("salt"))
    parts = rows.filter(F.col("size") >= LEAST_SHARED).groupBy("digest", "salt").agg(F.count(F.lit(1)).alias("__n"), F.min("page_id").alias("__least"))
    shared = parts.groupBy("digest").agg(F.sum("__n").alias("__n"), F.min("__least").alias("__first")).filter("__n > 1 and __first is not null").select(F.col("digest").alias("__d"), "__first")
    known = parts.join(shared, F.col("digest") == F.col("__d")).select(F.col("digest").alias("__digest"), F.col("salt").alias("__salt"), "__first")
    out = rows.join(known, (F.col("digest") == F.col("__digest")) & (F.col("salt") == F.col("__salt")), "left")
    revisit = F.coalesce(~F.col("page_id").eqNullSafe(F.col("__first")), F.lit(False)) & F.col("__first").isNotNull()
    return out.select("page_id", "url", F.when(revisit, "").otherwise(F.col("html")).alias("html"), "size", "digest", F.when(revisit, "revisit").otherwise("response").alias("kind"), F.when(revisit, F.col("__first")).alias("refers_to"))


def round_trip(pages: DataFrame) -> DataFrame:
    """Writes all pages into packages in the shared folder and gives the records as read back from them."""
    folder = new_path(pages.sparkSession, "packages")
    done = written(write_packages(with_kinds(pages), folder), "package-list")
    spread = done.repartition(max(1, min(done.count(), int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")))))
    return read_packages(spread)


def digest(pages: DataFrame) -> DataFrame:
    """A response's size and digest are taken from the payload itself, a revisit's from its header."""
    out = round_trip(pages.select("page_id", "url", "html"))
    own = F.col("kind") == "response"
    return out.select("page_id", F.when(own, F.octet_length("payload").cast("long")).otherwise(F.col("size")).alias("payload_bytes"), F.when(own, F.sha2("payload", 256)).otherwise(F.col("digest")).alias("payload_digest"), F.col("kind").alias("record_type"), "refers_to")
