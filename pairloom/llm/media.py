"""Media columns: a data source over archive directories, read in byte ranges.

Payloads are stored losslessly as PNG images, 64 eight-bit samples a row, in ZIP archives of bounded size under a folder
that all executors share. The data source plans byte ranges over the archives; a range owns the members whose header
starts inside it. Members stream out in Arrow batches of bounded bytes; a member that fails is retried by itself from
its offset with a fresh handle, and after the last try it is a row with an error and no payload, so that the others get through.

Writing a partition again (a lost executor) puts the same archives at the same names, by rename, so readers see each once.

Cases: a null or empty text is 64 zero bytes; repeated rows are members of their own; an empty table writes no archive
and gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import io
import os
import struct
import uuid
import zipfile
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .common import scratch_path, slices, table

ROW = 64
#: Bytes of one archive beyond which the next is begun.
ARCHIVE_BYTES = 64 << 20
#: Bytes of an archive that one task reads.
RANGE_BYTES = 8 << 20
#: Bytes of payload in one Arrow batch.
BATCH_BYTES = 4 << 20
TRIES = 3

# The PNG format.
SIGNATURE = b"\x89PNG\r\n\x1a\n"


def padded(raw: bytes) -> bytes:
    """raw with zero bytes up to a positive multiple of ROW."""
    return raw + b"\x00" * (-len(raw) % ROW if raw else ROW)


def chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_png(payload: bytes, level: int = 1) -> bytes:
    """An eight-bit grey image, ROW samples wide, unfiltered."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, ROW)
    plain = np.zeros((len(rows), ROW + 1), np.uint8)
    plain[:, 1:] = rows
    header = struct.pack(">IIBBBBB", ROW, len(rows), 8, 0, 0, 0, 0)
    return SIGNATURE + chunk(b"IHDR", header) + chunk(b"IDAT", zlib.compress(plain.tobytes(), level)) + chunk(b"IEND", b"")


def from_png(media: bytes) -> bytes:
    """The samples of an image written by to_png; anything amiss raises ValueError."""
    if media[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, data, shape = 8, [], None
    while at + 12 <= len(media):
        (n,) = struct.unpack_from(">I", media, at)
        kind, body = media[at + 4 : at + 8], media[at + 8 : at + 8 + n]
        (crc,) = struct.unpack_from(">I", media, at + 8 + n)
        if crc != zlib.crc32(kind + body):
            raise ValueError("chunk checksum")
        if kind == b"IHDR":
            shape = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            data.append(body)
        at += 12 + n
    if not shape or shape[0] != ROW or shape[2:] != (8, 0, 0, 0, 0):
        raise ValueError("unsupported image")
    rows = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(shape[1], ROW + 1)
    if rows[:, 0].any():
        raise ValueError("filtered rows")
    return rows[:, 1:].tobytes()


def filesystem(url: str) -> tuple[pafs.FileSystem, str]:
    """A file system that drivers and executors open alike, and the path in it."""
    url = url.replace("s3a://", "s3://", 1)
    return pafs.FileSystem.from_uri(url) if "://" in url or url.startswith("file:") else (pafs.LocalFileSystem(), url)


class ArchiveWriter:
    """ZIP archives of one partition, each put in place by a rename when it is complete."""

    def __init__(self, folder: str, part: int, most: int) -> None:
        self.fs, self.folder = filesystem(folder)
        self.part, self.most, self.count, self.members, self.written_bytes = part, most, 0, 0, 0
        self.zip: zipfile.ZipFile | None = None

    def add(self, name: str, media: bytes) -> None:
        if self.zip is None:
            self.final = f"{self.folder}/part-{self.part:06d}-{self.count:05d}.zip"
            self.temp = f"{self.folder}/_{uuid.uuid4().hex}.tmp"
            self.fs.create_dir(self.folder, recursive=True)
            self.out = self.fs.open_output_stream(self.temp)
            self.zip = zipfile.ZipFile(Unseekable(self.out), "w", zipfile.ZIP_STORED)
            self.size = 0
        info = zipfile.ZipInfo(name, (1980, 1, 1, 0, 0, 0))
        self.zip.writestr(info, media)
        self.size += len(media) + 2 * len(name) + 100
        self.members += 1
        if self.size >= self.most:
            self.close()

    def close(self) -> None:
        if self.zip is not None:
            self.zip.close()
            self.out.close()
            self.fs.move(self.temp, self.final)
            self.count += 1
            self.zip = None


class Unseekable(io.RawIOBase):
    """A write-only stream for zipfile, which then puts sizes behind the members."""

    def __init__(self, out) -> None:
        self.out = out

    def writable(self) -> bool:
        return True

    def seekable(self) -> bool:
        return False

    def write(self, b) -> int:
        data = bytes(b)
        self.out.write(data)
        return len(data)


def store(docs: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> int:
    """Writes every row's padded text into archives under ``folder``; the number of members."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ctx = TaskContext.get()
        out = ArchiveWriter(folder, ctx.partitionId() if ctx else 0, archive_bytes)
        for whole in batches:
            for b in slices(whole, "text"):
                for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                    raw = (text.as_py() or "").encode("utf-8", "surrogatepass")
                    out.add(f"{'' if doc is None else doc}/{len(raw)}/{out.members}.png", to_png(padded(raw)))
        out.close()
        yield pa.RecordBatch.from_arrays([pa.array([out.members], pa.int64())], ["members"])

    done = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "members long")
    return done.agg(F.coalesce(F.sum("members"), F.lit(0))).first()[0]


@dataclass
class ArchiveRange(InputPartition):
    path: str
    start: int
    stop: int


SCHEMA = "archive string, member string, offset long, media binary, payload binary, error string"


class MediaArchiveSource(DataSource):
    """spark.read.format("media_archive").option("path", folder): a row a member."""

    @classmethod
    def name(cls) -> str:
        return "media_archive"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> MediaArchiveReader:
        return MediaArchiveReader(self.options)


class MediaArchiveReader(DataSourceReader):
    def __init__(self, options) -> None:
        self.url = options["path"]
        self.range_bytes = int(options.get("rangeBytes", RANGE_BYTES))
        self.batch_bytes = int(options.get("batchBytes", BATCH_BYTES))
        self.tries = int(options.get("tries", TRIES))

    def partitions(self) -> list[InputPartition]:
        fs, folder = filesystem(self.url)
        found = fs.get_file_info(pafs.FileSelector(folder, allow_not_found=True))
        out: list[InputPartition] = []
        for info in sorted((x for x in found if x.path.endswith(".zip")), key=lambda x: x.path):
            out += [ArchiveRange(info.path, at, min(at + self.range_bytes, info.size)) for at in range(0, info.size, self.range_bytes)]
        return out or [ArchiveRange("", 0, 0)]

    def read(self, part: ArchiveRange) -> Iterator[pa.RecordBatch]:
        if not part.path:
            return
        fs, _ = filesystem(self.url)
        with fs.open_input_file(part.path) as f, zipfile.ZipFile(f) as z:
            members = [(i.filename, i.header_offset, i.file_size) for i in z.infolist() if part.start <= i.header_offset < part.stop]
        yield from self.batches(fs, part.path, members)

    def batches(self, fs: pafs.FileSystem, path: str, members: list[tuple[str, int, int]]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        held = 0
        handle = None
        for name, offset, size in members:
            media = payload = error = None
            for attempt in range(self.tries):
                try:
                    if handle is None:
                        handle = fs.open_input_file(path)
                    media = read_member(handle, offset, size)
                    payload = from_png(media)
                    error = None
                    break
                except (OSError, ValueError, zlib.error, struct.error) as e:
                    error, media, payload = f"{type(e).__name__} after {attempt + 1} tries: {e}", None, None
                    if handle is not None:
                        handle.close()
                    handle = None
            rows.append((os.path.basename(path), name, offset, media, payload, error))
            held += len(payload or b"") + len(media or b"")
            if held >= self.batch_bytes:
                yield as_batch(rows)
                rows, held = [], 0
        if handle is not None:
            handle.close()
        if rows:
            yield as_batch(rows)


def read_member(handle, offset: int, size: int) -> bytes:
    """The stored bytes of the member whose local header is at ``offset``."""
    handle.seek(offset)
    head = handle.read(30)
    if head[:4] != b"PK\x03\x04":
        raise ValueError("no member at this offset")
    name, extra = struct.unpack_from("<HH", head, 26)
    handle.seek(offset + 30 + name + extra)
    data = handle.read(size)
    if len(data) != size:
        raise OSError("short read")
    return data


def as_batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.string(), pa.string(), pa.int64(), pa.binary(), pa.binary(), pa.string()]
    names = ["archive", "member", "offset", "media", "payload", "error"]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)


def feature(payload: bytes) -> str:
    """A digest of the samples: mean, deviation and entropy, and an eight-by-eight brightness hash."""
    x = np.frombuffer(payload, np.uint8)
    counts = np.bincount(x, minlength=256)
    n = len(x)
    values = np.arange(256)
    mean = float((counts * values).sum()) / n
    dev = float(np.sqrt(max(0.0, float((counts * values * values).sum()) / n - mean * mean)))
    p = counts[counts > 0] / n
    ent = float(-(p * np.log2(p)).sum())
    edges = np.linspace(0, n, 65).astype(np.int64)
    sums = np.concatenate([[0], np.cumsum(x, dtype=np.int64)])
    cells = (sums[edges[1:]] - sums[edges[:-1]]) / np.maximum(1, np.diff(edges))
    bits = int.from_bytes(np.packbits(cells > cells.mean()).tobytes(), "big")
    return f"{mean:.4f}:{dev:.4f}:{ent:.4f}:{bits:016x}"


OUT = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def described(members: DataFrame) -> DataFrame:
    """Digests and features of members read back; a member that could not be read raises."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for name, media, payload, error in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                if error:
                    raise OSError(f"{name}: {error}")
                doc, n_bytes, _ = name.split("/")
                rows.append((int(doc) if doc else None, int(n_bytes), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-ROW:]), len(media), hashlib.sha256(media).hexdigest(), feature(payload)))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    return members.select("member", "media", "payload", "error").mapInArrow(run, OUT)


def read_archives(spark: SparkSession, folder: str, **options: str) -> DataFrame:
    spark.dataSource.register(MediaArchiveSource)
    return spark.read.format("media_archive").options(path=folder, **options).load()


def op10_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document stored as an image and read back through the data source."""
    folder = scratch_path(spark, "media")
    store(table(spark, sf_dir, "documents"), folder)
    return described(read_archives(spark, folder))
