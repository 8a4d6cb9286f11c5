"""WARC records in ZIP packages: a writer, and a reader that never extracts a package.

A package is a ZIP file whose members are stored, not deflated: WARC segments in which
every record is a gzip member of its own, and an index with one line per record
(segment, offset, length). The reader fetches the end of the file, finds the end record
or its ZIP64 form, parses the central directory, resolves each member's data offset from
its local header, reads the index and then fetches single records by byte range.

Equal payloads (by SHA-1 and length) of at least ``min_bytes`` are written once: the
record with the smallest page_id is the response, all others are revisits that refer to
it. Rows that tie for the smallest page_id are all responses.

Edge cases: null payload = empty payload; null URL = empty URL; null page_id is kept as
null and never the smallest unless all are null (then all are responses); line breaks in
URLs are percent-encoded in the record; an empty table gives packages without records or
none; extra columns are ignored. A writer buffers one segment (``segment_bytes``, or one
record if that is longer) and starts a new package at ``package_bytes``. A task that
runs again writes new files; only files that the written manifest names are read.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import json
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from projclust.llm.store import open_store, tidy
from projclust.session import new_shared_path, ship_package, written

#: Fixed values of the ZIP format: signatures and the limit of 32-bit fields.
_LOCAL, _CENTRAL, _END, _END64, _LOCATOR64, _LIMIT = 0x04034B50, 0x02014B50, 0x06054B50, 0x06064B50, 0x07064B50, 0xFFFFFFFF
INDEX = "indexes/index.jsonl"


class ZipPackageWriter:
    """Appends stored members to a stream that can't seek."""

    def __init__(self, stream, zip64: bool = False):
        self.stream, self.at, self.zip64 = stream, 0, zip64
        self.central: list[bytes] = []

    def _put(self, data: bytes) -> None:
        self.stream.write(data)
        self.at += len(data)

    def add(self, name: str, data: bytes) -> None:
        raw, crc, n, start = name.encode(), zlib.crc32(data), len(data), self.at
        big_size, big_start = self.zip64 or n >= _LIMIT, self.zip64 or start >= _LIMIT
        extra = struct.pack("<HHQQ", 1, 16, n, n) if big_size else b""
        shown = _LIMIT if big_size else n
        self._put(struct.pack("<IHHHHHIIIHH", _LOCAL, 45, 0x800, 0, 0, 0x21, crc, shown, shown, len(raw), len(extra)) + raw + extra)
        self._put(data)
        fields = ([n, n] if big_size else []) + ([start] if big_start else [])
        extra = struct.pack(f"<HH{len(fields)}Q", 1, 8 * len(fields), *fields) if fields else b""
        self.central.append(struct.pack("<IHHHHHHIIIHHHHHII", _CENTRAL, 45, 45, 0x800, 0, 0, 0x21, crc, shown, shown, len(raw), len(extra), 0, 0, 0, 0, _LIMIT if big_start else start) + raw + extra)

    def close(self) -> None:
        start, n = self.at, len(self.central)
        for entry in self.central:
            self._put(entry)
        size, big = self.at - start, self.zip64 or n >= 0xFFFF or start >= _LIMIT
        if big:
            end64 = self.at
            self._put(struct.pack("<IQHHIIQQQQ", _END64, 44, 45, 45, 0, 0, n, n, size, start))
            self._put(struct.pack("<IIQI", _LOCATOR64, 0, end64, 1))
        few = 0xFFFF if big else n
        self._put(struct.pack("<IHHHHIIH", _END, 0, 0, few, few, _LIMIT if big else size, _LIMIT if big else start, 0))


@dataclass(frozen=True)
class Member:
    name: str
    method: int
    size: int
    header_at: int


class ZipPackageReader:
    """Random access to the stored members of a package by byte ranges."""

    def __init__(self, read_at, size: int):
        self.read_at = read_at
        tail_at = max(0, size - 65557)
        tail = read_at(tail_at, size - tail_at)
        end = tail.rfind(struct.pack("<I", _END))
        if end < 0:
            raise ValueError("no end-of-directory record")
        n, length, start = struct.unpack_from("<HII", tail, end + 10)
        if n == 0xFFFF or length == _LIMIT or start == _LIMIT:
            sign, _, end64, _ = struct.unpack("<IIQI", read_at(tail_at + end - 20, 20))
            if sign != _LOCATOR64:
                raise ValueError("no ZIP64 locator")
            n, length, start = struct.unpack_from("<QQQ", read_at(end64, 56), 32)
        self.members = {m.name: m for m in self._directory(read_at(start, length), n)}
        self._data_at: dict[str, int] = {}

    @staticmethod
    def _directory(raw: bytes, n: int) -> Iterator[Member]:
        at = 0
        for _ in range(n):
            sign, _, _, _, method, _, _, _, packed, size, a, b, c, _, _, _, header = struct.unpack_from("<IHHHHHHIIIHHHHHII", raw, at)
            if sign != _CENTRAL:
                raise ValueError("bad central directory entry")
            name, extra = raw[at + 46 : at + 46 + a].decode(), raw[at + 46 + a : at + 46 + a + b]
            while len(extra) >= 4:
                kind, length = struct.unpack_from("<HH", extra)
                if kind == 1:
                    wide = list(struct.unpack_from(f"<{length // 8}Q", extra, 4))
                    size = wide.pop(0) if size == _LIMIT else size
                    packed = wide.pop(0) if packed == _LIMIT else packed
                    header = wide.pop(0) if header == _LIMIT else header
                extra = extra[4 + length :]
            yield Member(name, method, size, header)
            at += 46 + a + b + c

    def read(self, name: str, offset: int = 0, length: int | None = None) -> bytes:
        """Bytes of a stored member, by range."""
        m = self.members[name]
        if m.method:
            raise ValueError(f"{name} is compressed; members must be stored")
        if name not in self._data_at:
            a, b = struct.unpack_from("<HH", self.read_at(m.header_at, 30), 26)
            self._data_at[name] = m.header_at + 30 + a + b
        left = max(0, m.size - offset)
        return self.read_at(self._data_at[name] + offset, left if length is None else min(length, left))


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _line(x: str | None) -> str:
    return (x or "").replace("%", "%25").replace("\r", "%0D").replace("\n", "%0A")


def _unline(x: str) -> str:
    return x.replace("%0A", "\n").replace("%0D", "\r").replace("%25", "%")


def encode_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    """A gzipped WARC record; a revisit has no payload of its own."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    block = http if revisit else http + payload
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <urn:page:{page_id}>",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Target-URI: {_line(url)}",
        f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}",
        f"WARC-Payload-Length: {len(payload)}",
        *([f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"] if revisit else []),
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    return gzip.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n", 1, mtime=0)


def _page(urn: str | None) -> int | None:
    number = (urn or "<urn:page:None>")[10:-1]
    return None if number == "None" else int(number)


def decode_record(raw: bytes) -> dict:
    """Fields of a record; checks the digest of a response's payload."""
    data = gzip.decompress(raw)
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    payload = block.partition(b"\r\n\r\n")[2]
    digest, revisit = fields["WARC-Payload-Digest"].removeprefix("sha1:"), fields["WARC-Type"] == "revisit"
    if not revisit and base32_sha1(payload) != digest:
        raise ValueError(f"payload digest mismatch in {fields['WARC-Record-ID']}")
    return {
        "page_id": _page(fields["WARC-Record-ID"]),
        "payload_bytes": int(fields["WARC-Payload-Length"]) if revisit else len(payload),
        "payload_digest": digest,
        "record_type": fields["WARC-Type"],
        "refers_to": _page(fields.get("WARC-Refers-To")),
        "url": _unline(fields["WARC-Target-URI"]),
        "payload": None if revisit else payload,
    }


class _PackageSink:
    """Cuts records into segments and packages."""

    def __init__(self, store, folder: str, segment_bytes: int, package_bytes: int):
        self.store, self.folder = store, folder
        self.segment_bytes, self.package_bytes = segment_bytes, package_bytes
        self.zip = None
        self.done: list[tuple[str, int]] = []

    def add(self, record: bytes) -> None:
        if self.zip is None:
            self.path = f"{self.folder}/{uuid.uuid4().hex}.zip"
            self.stream = self.store.create(self.path)
            self.zip, self.index, self.segment, self.held, self.n = ZipPackageWriter(self.stream), [], [], 0, 0
        name = f"archive/segment-{len(self.zip.central):05d}.warc.gz"
        self.index.append(json.dumps([name, self.held, len(record)]))
        self.segment.append(record)
        self.held += len(record)
        self.n += 1
        if self.held >= self.segment_bytes:
            self._flush(name)
            if self.zip.at >= self.package_bytes:
                self.close()

    def _flush(self, name: str) -> None:
        self.zip.add(name, b"".join(self.segment))
        self.segment, self.held = [], 0

    def close(self) -> None:
        if self.zip is None:
            return
        if self.segment:
            self._flush(f"archive/segment-{len(self.zip.central):05d}.warc.gz")
        self.zip.add(INDEX, "\n".join(self.index).encode())
        self.zip.close()
        self.stream.close()
        self.done.append((self.path, self.n))
        self.zip = None


def with_revisits(pages: DataFrame, payload: str = "html", min_bytes: int = 0) -> DataFrame:
    """``page_id, url, payload, record_type, refers_to``: who is written in full."""
    body = F.encode(F.coalesce(F.col(payload), F.lit("")), "UTF-8")
    rows = pages.select("page_id", "url", body.alias("payload")).withColumns({"digest": F.sha1("payload"), "n": F.octet_length("payload")})
    firsts = pages.select("page_id", F.sha1(body).alias("digest"), F.octet_length(body).alias("n")).where(F.col("n") >= min_bytes)
    firsts = firsts.groupBy("digest", "n").agg(F.min("page_id").alias("first"))
    joined = rows.join(firsts.hint("shuffle_hash"), ["digest", "n"], "left")
    own = (F.col("n") < min_bytes) | F.col("page_id").eqNullSafe(F.col("first"))
    return joined.select("page_id", "url", "payload", F.when(own, "response").otherwise("revisit").alias("record_type"), F.when(~own, F.col("first")).alias("refers_to"))


def write_packages(pages: DataFrame, payload: str = "html", min_bytes: int = 0, segment_bytes: int = 16 << 20, package_bytes: int = 1 << 30, folder: str | None = None) -> DataFrame:
    """Writes packages below a shared folder; returns the written manifest ``path, n_records``."""
    spark = pages.sparkSession
    ship_package(spark)
    folder = folder or new_shared_path(spark, "warc")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sink = _PackageSink(open_store(folder), folder, segment_bytes, package_bytes)
        for b in batches:
            for page_id, url, body, kind, to in zip(*(b[c].to_pylist() for c in ("page_id", "url", "payload", "record_type", "refers_to")), strict=True):
                sink.add(encode_record(page_id, url, body, to, kind == "revisit"))
        sink.close()
        yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in sink.done], pa.string()), pa.array([n for _, n in sink.done], pa.int64())], ["path", "n_records"])

    return written(with_revisits(pages, payload, min_bytes).mapInArrow(tidy(run), "path string, n_records bigint"), "warc-manifest")


def read_packages(manifest: DataFrame, with_payload: bool = False, group: int = 64) -> DataFrame:
    """Records of the packages, each fetched by its byte range."""
    spark: SparkSession = manifest.sparkSession
    ship_package(spark)
    fields = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", *(["payload"] if with_payload else [])]
    kinds = {"page_id": pa.int64(), "payload_bytes": pa.int64(), "refers_to": pa.int64(), "payload": pa.binary()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path in b["path"].to_pylist():
                with open_store(path).reader(path) as source:
                    package = ZipPackageReader(source.read_at, source.size)
                    lines = package.read(INDEX).decode().split("\n")
                    for i in range(0, len(lines), group):
                        rows = [decode_record(package.read(*json.loads(x))) for x in lines[i : i + group]]
                        yield pa.RecordBatch.from_arrays([pa.array([r[f] for r in rows], kinds.get(f, pa.string())) for f in fields], fields)

    ddl = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, url string" + ", payload binary" * with_payload
    return manifest.select("path").repartition(spread(manifest)).mapInArrow(tidy(run), ddl)


def spread(manifest: DataFrame) -> int:
    """Tasks to read packages with: one for each, up to the session's shuffle partitions."""
    return max(1, min(manifest.count(), int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
