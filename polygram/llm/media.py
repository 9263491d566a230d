"""Payloads as image columns: grey PNG members of ZIP archives, read through a Spark data source.

The payload is the text's UTF-8 bytes, padded with bytes 0 to a positive multiple of 64, as an 8-bit grey image 64 samples
wide. Equal texts give equal images. A task packs its images, stored, into ZIP archives of a bounded size. The data source
`payload_archive` plans from the manifest's sizes alone, without opening an archive: it cuts them into byte ranges of
`rangeBytes`, or larger ones where that would be more than PARTITIONS, and a task reads the directory of its archives,
keeps the members that start in its range and yields Arrow batches of a bounded size. A member that
fails is opened anew at its offset, some times, without regard to the others; then the task fails with the member's name.

Defined results: null text is the empty text (64 bytes 0); a null doc_id reads back as null; rows that repeat are members
of their own; an empty table gives no archives and no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.dataset as pads
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .common import filesystem, scratch, table

WIDTH = 64
ARCHIVE_BYTES = 64 << 20
RANGE_BYTES = 8 << 20
BATCH_BYTES = 4 << 20
PARTITIONS = 100_000
ATTEMPTS = 3
PNG_HEAD = b"\x89PNG\r\n\x1a\n"
LOCAL, CENTRAL, END = struct.Struct("<IHHHHHIIIHH"), struct.Struct("<IHHHHHHIIIHHHHHII"), struct.Struct("<IHHHHIIH")
SCHEMA = "doc_id long, n_bytes long, payload binary, media_bytes long, media_sha256 string"


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def pad(raw: bytes) -> bytes:
    return raw + bytes(-len(raw) % WIDTH or (0 if raw else WIDTH))


def to_png(raw: bytes) -> bytes:
    """An 8-bit grey PNG of the padded bytes; the unpadded length is kept in a text chunk."""
    rows = np.frombuffer(pad(raw), "u1").reshape(-1, WIDTH)
    lines = np.zeros((len(rows), WIDTH + 1), "u1")
    lines[:, 1:] = rows
    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return PNG_HEAD + _chunk(b"IHDR", head) + _chunk(b"tEXt", b"bytes\0%d" % len(raw)) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), 1)) + _chunk(b"IEND", b"")


def from_png(png: bytes) -> tuple[bytes, int]:
    """(payload, unpadded length) of an image of `to_png`; raises ValueError where a check sum or a size is wrong."""
    if png[:8] != PNG_HEAD:
        raise ValueError("not a PNG")
    at, found = 8, {}
    while at < len(png):
        (n,) = struct.unpack_from(">I", png, at)
        kind, body = png[at + 4 : at + 8], png[at + 8 : at + 8 + n]
        if struct.unpack_from(">I", png, at + 8 + n)[0] != zlib.crc32(png[at + 4 : at + 8 + n]):
            raise ValueError(f"{kind!r} is damaged")
        found[kind] = found.get(kind, b"") + body
        at += 12 + n
    width, height = struct.unpack_from(">II", found[b"IHDR"])
    lines = np.frombuffer(zlib.decompress(found[b"IDAT"]), "u1").reshape(height, width + 1)
    if lines[:, 0].any():
        raise ValueError("a line is filtered")
    return lines[:, 1:].tobytes(), int(found[b"tEXt"].partition(b"\0")[2])


class ArchiveWriter:
    """Stored ZIP members in files of at most about ARCHIVE_BYTES; `files` are the closed ones."""

    def __init__(self, folder: str):
        self.folder, self.files, self.out = folder, [], None

    def add(self, name: bytes, body: bytes) -> None:
        if self.out is None:
            self.path, self.at, self.directory = f"{self.folder}/media-{uuid.uuid4().hex}.zip", 0, []
            store, plain = filesystem(self.path)
            self.out = store.open_output_stream(plain, compression=None)
        crc = zlib.crc32(body)
        self.directory.append(CENTRAL.pack(0x02014B50, 20, 20, 0, 0, 0, 33, crc, len(body), len(body), len(name), 0, 0, 0, 0, 0, self.at) + name)
        head = LOCAL.pack(0x04034B50, 20, 0, 0, 0, 33, crc, len(body), len(body), len(name), 0) + name
        self.out.write(head + body)
        self.at += len(head) + len(body)
        if self.at >= ARCHIVE_BYTES or len(self.directory) == 0xFFF0:
            self.close()

    def close(self) -> None:
        if self.out is not None:
            directory = b"".join(self.directory)
            n = len(self.directory)
            self.out.write(directory + END.pack(0x06054B50, 0, 0, n, n, len(directory), self.at, 0))
            self.out.close()
            self.files.append((self.path, self.at))
            self.out = None


def write_archives(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> str:
    """Packs every document and returns the manifest of the archives of finished tasks: a Parquet folder of (file, bytes of members)."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    store, folder = filesystem(path)
    store.create_dir(folder, recursive=True)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer, n = ArchiveWriter(path), 0
        for batch in batches:
            keys = batch.column(0)
            for i, text in enumerate(batch.column(1)):
                key = keys[i].as_py()
                writer.add(b"%s-%d.png" % (b"null" if key is None else b"%d" % key, n), to_png(text.as_py() or b""))
                n += 1
        writer.close()
        if writer.files:
            yield pa.RecordBatch.from_pylist([{"file": f, "bytes": b} for f, b in writer.files], schema=pa.schema([("file", pa.string()), ("bytes", pa.int64())]))

    rows.mapInArrow(pack, "file string, bytes long").write.parquet(f"{path}/manifest")
    return f"{path}/manifest"


def read_at(file: str, offset: int, length: int) -> bytes:
    store, path = filesystem(file)
    with store.open_input_file(path) as f:
        return f.read_at(length, offset)


def end_record(file: str) -> tuple[int, int, int]:
    """(members, bytes of the directory, offset of the directory)."""
    store, path = filesystem(file)
    with store.open_input_file(path) as f:
        raw = f.read_at(END.size, f.size() - END.size)
    signature, _, _, _, n, size, at, _ = END.unpack(raw)
    if signature != 0x06054B50:
        raise ValueError(f"{file} has no end record")
    return n, size, at


def members(file: str, low: int, high: int) -> Iterator[tuple[str, int, int]]:
    """(name, offset of its local header, bytes) of the members that start in [low, high)."""
    n, size, at = end_record(file)
    raw, p = read_at(file, at, size), 0
    for _ in range(n):
        _, _, _, _, _, _, _, _, length, _, name, extra, comment, _, _, _, offset = CENTRAL.unpack_from(raw, p)
        if low <= offset < high:
            yield raw[p + CENTRAL.size : p + CENTRAL.size + name].decode(), offset, length
        p += CENTRAL.size + name + extra + comment


def member(file: str, offset: int, length: int) -> bytes:
    """The bytes of one member, read at its offset and checked against its local header."""
    for attempt in range(ATTEMPTS):
        try:
            raw = read_at(file, offset, LOCAL.size + 512 + length)
            signature, *_, crc, _, _, name, extra = LOCAL.unpack_from(raw)
            start = LOCAL.size + name + extra
            if start + length > len(raw):
                raw = read_at(file, offset, start + length)
            body = raw[start : start + length]
            if signature != 0x04034B50 or zlib.crc32(body) != crc:
                raise ValueError("the check sum doesn't fit")
            return body
        except (OSError, ValueError, struct.error) as e:
            if attempt == ATTEMPTS - 1:
                raise OSError(f"{file}, member at {offset}: {e}") from e
    raise AssertionError


class ByteRanges(InputPartition):
    """(archive, first byte, byte behind the last) of the ranges that a task reads."""

    def __init__(self, ranges: list[tuple[str, int, int]]):
        self.ranges = ranges


class PayloadArchives(DataSource):
    """format("payload_archive").option("manifest", folder)[.option("rangeBytes", n)]."""

    @classmethod
    def name(cls) -> str:
        return "payload_archive"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return PayloadReader(self.options["manifest"], int(self.options.get("rangebytes", self.options.get("rangeBytes", RANGE_BYTES))))


def plan_ranges(sizes: list[tuple[str, int]], range_bytes: int, most: int = PARTITIONS) -> list[list[tuple[str, int, int]]]:
    """Ranges of archives (file, bytes), put together to about `range_bytes` each, or to what keeps them at about `most`."""
    target = max(range_bytes, -(-sum(n for _, n in sizes) // most))
    found: list[list[tuple[str, int, int]]] = []
    room = 0
    for file, n in sizes:
        low = 0
        while low < n:
            if room <= 0:
                found.append([])
                room = target
            high = min(n, low + room)
            found[-1].append((file, low, high))
            room -= high - low
            low = high
    return found


class PayloadReader(DataSourceReader):
    def __init__(self, manifest: str, range_bytes: int):
        self.manifest, self.range_bytes = manifest, range_bytes

    def partitions(self) -> list[InputPartition]:
        """From the manifest, a row per archive; an empty list isn't allowed, so no archive gives one partition of none."""
        store, path = filesystem(self.manifest)
        listed = pads.dataset(path, filesystem=store, format="parquet", schema=pa.schema([("file", pa.string()), ("bytes", pa.int64())])).to_table()
        sizes = sorted(zip(listed["file"].to_pylist(), listed["bytes"].to_pylist(), strict=True))
        return [ByteRanges(r) for r in plan_ranges(sizes, self.range_bytes)] or [ByteRanges([])]

    def read(self, partition: ByteRanges) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.string()]
        names = ["doc_id", "n_bytes", "payload", "media_bytes", "media_sha256"]
        rows, held = [], 0
        for file, name, offset, length in ((file, *m) for file, low, high in partition.ranges for m in members(file, low, high)):
            png = member(file, offset, length)
            payload, n_bytes = from_png(png)
            key = name.rpartition("-")[0]
            rows.append((None if key == "null" else int(key), n_bytes, payload, len(png), hashlib.sha256(png).hexdigest()))
            held += len(payload)
            if held >= BATCH_BYTES:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                rows, held = [], 0
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def feature(payload: bytes) -> str:
    """Size, mean, deviation, entropy and 64-bit gradient hash of an image, over all of its samples."""
    pixels = np.frombuffer(payload, "u1").reshape(-1, WIDTH)
    counts = np.bincount(pixels.ravel(), minlength=256)
    p = counts[counts > 0] / pixels.size
    values = np.arange(256)
    mean = float(counts @ values) / pixels.size
    spread = max(0.0, float(counts @ (values * values)) / pixels.size - mean * mean) ** 0.5
    columns = pixels.sum(0, dtype="i8").reshape(8, 8).sum(1)
    rows = np.add.reduceat(pixels.sum(1, dtype="i8"), np.linspace(0, len(pixels), 8, endpoint=False).astype(int))
    bits = np.concatenate([columns[:, None] > rows[None, :] * 1.0]).ravel()
    return f"{WIDTH}x{len(pixels)} mean={mean:.4f} sd={spread:.4f} h={-float((p * np.log2(p)).sum()) + 0.0:.4f} g={int(''.join('01'[b] for b in bits.astype(int)), 2):016x}"


def read_media(spark: SparkSession, manifest: str) -> DataFrame:
    spark.dataSource.register(PayloadArchives)
    return spark.read.format("payload_archive").option("manifest", manifest).load()


FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def media_features(media: DataFrame) -> DataFrame:
    """Digests and features of the payloads that were read back."""

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for payload in batch.column(2):
                raw = payload.as_py()
                out.append((len(raw), hashlib.sha256(raw).hexdigest(), zlib.crc32(raw[-WIDTH:]), feature(raw)))
            sizes, shas, crcs, features = zip(*out, strict=True) if out else ((), (), (), ())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(sizes, pa.int64()), pa.array(shas, pa.string()), pa.array(crcs, pa.int64()), batch.column(3), batch.column(4), pa.array(features, pa.string())],
                names=[x.split()[0] for x in FEATURES.split(", ")],
            )

    return media.select("doc_id", "n_bytes", "payload", "media_bytes", "media_sha256").mapInArrow(of, FEATURES)


def op9_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_features(read_media(spark, write_archives(table(spark, sf_dir, "documents"), scratch(spark, "media"))))
