"""Media columns: samples kept in archives, and a Spark data source that reads them by byte ranges.

`store` turns payload bytes into greyscale 8-bit PNG images, 576 samples a row, and appends them to ZIP archives in the shared folder, each task
its own; an archive gets its final name only when whole, and the manifest lists just the archives of the tasks that count. `MemberSource`
plans partitions as byte ranges over those archives: the driver knows names and sizes alone, and the task of a range reads the archive's directory
itself and takes the members whose headers begin in its range. Members next to each other are read in one go; a member that does not
match its checksum is fetched again by its own offset, up to `retries` times, without touching the others.

Cases: a null or empty payload is one row of 255s; payloads are padded with 255 to a positive multiple of 576 bytes; a very long one is one member, held whole
by the task that writes or reads it; ids are integers, and may be null or repeated (a member's name holds the id and its number in the archive); ids of
another type are an error; equal payloads give equal images; an empty table gives no rows; other columns are not stored.
"""

from __future__ import annotations

import hashlib
import math
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from segsieve.llm.common import known_folder, shared_dir

ROW = 576
SIGNATURE = b"\x89PNG\r\n\x1a\n"
#: An archive is closed and the next begun at this size; ranges that a task reads; what is read in one go.
ARCHIVE_BYTES = 64 << 20
RANGE_BYTES = 8 << 20
#: The driver plans so many ranges at most: beyond, ranges grow with the whole.
MOST_RANGES = 200_000
GULP_BYTES = 2 << 20
BATCH_ROWS = 256
#: Bytes of payload in a batch.
BATCH_BYTES = 4 << 20


def padded(raw: bytes) -> bytes:
    return raw + b"\xff" * (max(ROW, -len(raw) // ROW * -ROW) - len(raw))


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_image(payload: bytes) -> bytes:
    """A PNG of 8-bit grey samples; each row has the filter type 0 before it."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, ROW)
    lines = np.zeros((len(rows), ROW + 1), np.uint8)
    lines[:, 1:] = rows
    head = struct.pack(">IIBBBBB", ROW, len(rows), 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), 1)) + _chunk(b"IEND", b"")


def from_image(image: bytes) -> bytes:
    """The samples of an image that to_image made; ValueError for any other."""
    if image[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, body, head = 8, [], None
    while at < len(image):
        size = int.from_bytes(image[at : at + 4], "big")
        kind, data = image[at + 4 : at + 8], image[at + 8 : at + 8 + size]
        if zlib.crc32(kind + data) != int.from_bytes(image[at + 8 + size : at + 12 + size], "big"):
            raise ValueError("a chunk's checksum is wrong")
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", data)
        elif kind == b"IDAT":
            body.append(data)
        at += 12 + size
    if head is None or head[0] != ROW or head[2:] != (8, 0, 0, 0, 0):
        raise ValueError("not an image of 8-bit grey samples in rows of 576")
    lines = np.frombuffer(zlib.decompress(b"".join(body)), np.uint8).reshape(head[1], ROW + 1)
    if lines[:, 0].any():
        raise ValueError("a row is filtered")
    return lines[:, 1:].tobytes()


def features(payload: bytes) -> str:
    """Mean, deviation, entropy in bits and a 64-bit hash of brightness steps between blocks."""
    x = np.frombuffer(payload, np.uint8)
    counts = np.bincount(x, minlength=256)
    share = counts[counts > 0] / len(x)
    values = np.arange(256)
    mean = float(counts @ values) / len(x)
    deviation = math.sqrt(max(0.0, float(counts @ (values * values)) / len(x) - mean * mean))
    blocks = x[: len(x) // 72 * 72].reshape(72, -1).sum(axis=1, dtype=np.int64).reshape(8, 9)
    steps = np.packbits(blocks[:, 1:] > blocks[:, :-1]).tobytes().hex()
    return f"mean={mean:.4f};sd={deviation:.4f};bits={float(-(share * np.log2(share)).sum()):.4f};steps={steps}"


def _filesystem(path: str) -> tuple[pafs.FileSystem, str]:
    """Any store that Arrow knows by its URI; a plain path is local."""
    if path.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + path[5:].lstrip("/")
    return pafs.FileSystem.from_uri(path) if "://" in path else (pafs.LocalFileSystem(), path)


class _Archive:
    """A ZIP file under a temporary name until it is closed."""

    def __init__(self, folder: str) -> None:
        self.fs, root = _filesystem(folder)
        self.fs.create_dir(root, recursive=True)
        self.name = f"{uuid.uuid4().hex}.zip"
        self.part, self.path = f"{root}/.{self.name}.part", f"{root}/{self.name}"
        self.uri = f"{folder}/{self.name}"
        self.out = self.fs.open_output_stream(self.part)
        self.directory, self.at = [], 0

    def add(self, name: str, data: bytes) -> None:
        raw, crc = name.encode(), zlib.crc32(data)
        local = struct.pack("<IHHHHHIIIHH", 0x04034B50, 20, 0x800, 0, 0, 0x21, crc, len(data), len(data), len(raw), 0) + raw
        self.directory.append(struct.pack("<IHHHHHHIIIHHHHHII", 0x02014B50, 20, 20, 0x800, 0, 0, 0x21, crc, len(data), len(data), len(raw), 0, 0, 0, 0, 0, self.at) + raw)
        self.out.write(local + data)
        self.at += len(local) + len(data)

    def close(self) -> tuple[str, int, int]:
        """URI, number of members, size."""
        body, n = b"".join(self.directory), len(self.directory)
        self.out.write(body + struct.pack("<IHHHHIIH", 0x06054B50, 0, 0, n, n, len(body), self.at, 0))
        self.out.close()
        self.fs.move(self.part, self.path)
        return self.uri, n, self.at + len(body) + 22


def store(docs: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> list[tuple[str, int, int]]:
    """Writes (doc_id, payload) rows to archives; the manifest has uri, members and bytes of each archive."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made, archive = [], None
        for batch in batches:
            ids = batch.column(batch.schema.get_field_index("doc_id"))
            for one, raw in zip(ids, batch.column(batch.schema.get_field_index("payload")), strict=True):
                archive = archive or _Archive(folder)
                raw = raw.as_py() or b""
                archive.add(f"{'' if one.as_py() is None else one.as_py()}.{len(archive.directory)}.{len(raw)}.png", to_image(padded(raw)))
                if archive.at >= archive_bytes or len(archive.directory) >= 65_000:
                    made.append(archive.close())
                    archive = None
        if archive:
            made.append(archive.close())
        yield pa.RecordBatch.from_pydict({"uri": [m[0] for m in made], "members": [m[1] for m in made], "bytes": [m[2] for m in made]}, pa.schema([("uri", pa.string()), ("members", pa.int64()), ("bytes", pa.int64())]))

    if not isinstance(docs.schema["doc_id"].dataType, T.IntegralType):
        raise TypeError("doc_id must be an integer")
    rows = docs.select("doc_id", "payload").mapInArrow(run, "uri string, members long, bytes long").collect()
    return [(r.uri, r.members, r.bytes) for r in rows]


@dataclass
class ByteRange:
    uri: str
    size: int
    start: int
    end: int


@dataclass
class Ranges(InputPartition):
    """What one task reads: a range of a large archive, or several small archives."""

    parts: list[ByteRange]


@dataclass
class Member:
    name: str
    at: int
    size: int
    crc: int


def directory(source: pa.NativeFile, size: int) -> list[Member]:
    """The members of an archive, by its directory at the end."""
    tail = source.read_at(min(size, 65_557), max(0, size - 65_557))
    end = tail.rfind(b"PK\x05\x06")
    if end < 0:
        raise ValueError("no archive directory")
    count, length, at = struct.unpack("<HII", tail[end + 10 : end + 20])
    body = source.read_at(length, at)
    out, p = [], 0
    for _ in range(count):
        crc, packed, _, n, extra, comment = struct.unpack("<IIIHHH", body[p + 16 : p + 34])
        (offset,) = struct.unpack("<I", body[p + 42 : p + 46])
        out.append(Member(body[p + 46 : p + 46 + n].decode(), offset, packed, crc))
        p += 46 + n + extra + comment
    return sorted(out, key=lambda m: m.at)


def member_bytes(block: bytes, m: Member, base: int) -> bytes | None:
    """The member's data if the block holds it unharmed."""
    head = block[m.at - base : m.at - base + 30]
    if len(head) < 30 or head[:4] != b"PK\x03\x04":
        return None
    n, extra = struct.unpack("<HH", head[26:30])
    start = m.at - base + 30 + n + extra
    data = block[start : start + m.size]
    return data if len(data) == m.size and zlib.crc32(data) == m.crc else None


def members(source: pa.NativeFile, wanted: list[Member], ends: dict[int, int], retries: int, gulp: int = GULP_BYTES) -> Iterator[tuple[Member, bytes | None, int]]:
    """Each member, its data (None if it never came whole) and how often it was read again."""
    i = 0
    while i < len(wanted):
        j = i + 1
        while j < len(wanted) and ends[wanted[j].at] - wanted[i].at <= gulp:
            j += 1
        base = wanted[i].at
        try:
            block = source.read_at(ends[wanted[j - 1].at] - base, base)
        except OSError:
            block = b""
        for m in wanted[i:j]:
            data, again = member_bytes(block, m, base), 0
            while data is None and again < retries:
                again += 1
                try:
                    data = member_bytes(source.read_at(ends[m.at] - m.at, m.at), m, m.at)
                except OSError:
                    continue
            yield m, data, again
        i = j


ARROW = pa.schema([("archive", pa.string()), ("member", pa.string()), ("at", pa.int64()), ("data", pa.binary()), ("retries", pa.int32())])


class MemberReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.files = [(u, int(s)) for u, _, s in (x.rpartition("|") for x in options["archives"].split("\n") if x)]
        self.range = int(options.get("range_bytes", RANGE_BYTES))
        self.retries = int(options.get("retries", 3))
        self.skip = options.get("on_error", "fail") == "null"

    def partitions(self) -> list[Ranges]:
        step = max(self.range, sum(s for _, s in self.files) // MOST_RANGES)
        cut = [ByteRange(u, s, a, min(a + step, s)) for u, s in self.files for a in range(0, s, step)]
        out, held = [], step
        for part in cut:
            if held >= step:
                out.append(Ranges([]))
                held = 0
            out[-1].parts.append(part)
            held += part.end - part.start
        return out or [Ranges([])]

    def read(self, partition: Ranges) -> Iterator[pa.RecordBatch]:
        for part in partition.parts:
            yield from self.members_of(part)

    def members_of(self, partition: ByteRange) -> Iterator[pa.RecordBatch]:
        fs, path = _filesystem(partition.uri)
        with fs.open_input_file(path) as source:
            every = directory(source, partition.size)
            edge = {m.at: nxt for m, nxt in zip(every, [*[m.at for m in every[1:]], partition.size], strict=True)}
            mine = [m for m in every if partition.start <= m.at < partition.end]
            held: list[tuple] = []
            size = 0
            for m, data, again in members(source, mine, edge, self.retries):
                if data is None and not self.skip:
                    raise OSError(f"{m.name} at {m.at} of {partition.uri} did not come whole in {self.retries + 1} reads")
                held.append((partition.uri, m.name, m.at, data, again))
                size += m.size
                if len(held) >= BATCH_ROWS or size >= BATCH_BYTES:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), ARROW, strict=True)], schema=ARROW)
                    held, size = [], 0
            if held:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), ARROW, strict=True)], schema=ARROW)


class MemberSource(DataSource):
    """Options: archives (lines of `uri|bytes`), range_bytes, retries, on_error (`fail` or `null`)."""

    @classmethod
    def name(cls) -> str:
        return "archive_members"

    def schema(self) -> str:
        return "archive string, member string, at long, data binary, retries int"

    def reader(self, schema) -> MemberReader:
        return MemberReader(self.options)


def read_members(spark: SparkSession, manifest: list[tuple[str, int, int]], **options: str) -> DataFrame:
    spark.dataSource.register(MemberSource)
    return spark.read.format("archive_members").options(archives="\n".join(f"{u}|{s}" for u, _, s in manifest), **options).load()


SHOWN = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])


def describe(rows: DataFrame) -> DataFrame:
    """Digests and features of members as read back."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for name, data in zip(batch.column(0), batch.column(1), strict=True):
                one, _, n, _ = name.as_py().split(".")
                image = data.as_py()
                payload = from_image(image)
                out.append((int(one) if one else None, int(n), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(image), hashlib.sha256(image).hexdigest(), features(payload)))
            columns = list(zip(*out, strict=True)) if out else [[] for _ in SHOWN]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, SHOWN, strict=True)], schema=SHOWN)

    return rows.select("member", "data").mapInArrow(run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def media_report(docs: DataFrame, folder: str | None = None) -> DataFrame:
    spark = docs.sparkSession
    folder = folder or known_folder(f"{shared_dir(spark)}/media-{uuid.uuid4().hex}")
    manifest = store(docs.select("doc_id", F.coalesce("text", F.lit("")).cast("binary").alias("payload")), folder)
    return describe(read_members(spark, manifest))


