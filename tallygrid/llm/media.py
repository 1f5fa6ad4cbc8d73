"""Media members in archives: a data source that reads them by byte range.

``MediaArchives`` (format ``media_archives``) writes and reads zip archives of
stored members.  A writing task makes archives under names of their own, each up
to a bound, so that an archive's directory, which its ranges read, stays small;
the commit names them in a manifest, so files of failed attempts are never read.  Reading plans byte ranges over the archives: a task takes the
members whose headers begin in its range, whatever their size, streams their
payloads as Arrow batches of some megabytes, and checks each member's crc.  A
member that fails is read again by its offset, alone, on a newly opened file;
what stays broken raises, or with option ``broken=row`` gives a row with the
error and no payload.

``gray_image`` stores bytes losslessly as 8-bit gray samples, 64 to a line, in
the public PNG format (which deflates them); ``samples`` reads them back.

Defined results: null text counts as empty; a null doc_id stays null; equal
texts give equal images and features; repeated rows are members each; a text of
any length is one member; columns beside doc_id and text are not looked at; an
empty table gives no row.
"""

from __future__ import annotations

import hashlib
import json
import struct
import time
import uuid
import zipfile
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage
from pyspark.sql.types import StructType

from tallygrid.llm.files import store
from tallygrid.llm.shared import fresh_path

WIDTH = 64
SIGNATURE = b"\x89PNG\r\n\x1a\n"
#: A chunk of the image format holds less than 2 GiB.
CHUNK = 1 << 30
LOCAL_HEADER = 30
MANIFEST = "_archives.json"
SCHEMA = "archive string, name string, position long, size long, payload binary, error string"


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(body, zlib.crc32(kind)))


def gray_image(data: bytes, width: int = WIDTH) -> bytes:
    """Bytes, zero-padded to a positive multiple of ``width``, as a gray image that knows their number."""
    lines = max(1, -(-len(data) // width))
    raw = np.zeros((lines, width + 1), np.uint8)  # each line begins with filter type 0
    flat = np.zeros(lines * width, np.uint8)
    flat[: len(data)] = np.frombuffer(data, np.uint8)
    raw[:, 1:] = flat.reshape(lines, width)
    packed = zlib.compress(raw.tobytes(), 1)
    return b"".join(
        [
            SIGNATURE,
            _chunk(b"IHDR", struct.pack(">IIBBBBB", width, lines, 8, 0, 0, 0, 0)),
            _chunk(b"tEXt", b"bytes\0%d" % len(data)),
            *(_chunk(b"IDAT", packed[k : k + CHUNK]) for k in range(0, len(packed), CHUNK)),
            _chunk(b"IEND", b""),
        ]
    )


def samples(image: bytes) -> tuple[np.ndarray, int]:
    """The samples of a gray image, and the number of bytes before padding."""
    if image[:8] != SIGNATURE:
        raise ValueError("not an image")
    at, body, width, lines, length = 8, [], 0, 0, -1
    while at < len(image):
        (size,), kind = struct.unpack_from(">I", image, at), image[at + 4 : at + 8]
        part = image[at + 8 : at + 8 + size]
        if zlib.crc32(part, zlib.crc32(kind)) != struct.unpack_from(">I", image, at + 8 + size)[0]:
            raise ValueError(f"chunk {kind!r}: the crc differs")
        if kind == b"IHDR":
            width, lines = struct.unpack_from(">II", part)
        elif kind == b"tEXt" and part.startswith(b"bytes\0"):
            length = int(part[6:])
        elif kind == b"IDAT":
            body.append(part)
        at += size + 12
    raw = np.frombuffer(zlib.decompress(b"".join(body)), np.uint8).reshape(lines, width + 1)
    if raw[:, 0].any():
        raise ValueError("only unfiltered lines are written")
    return raw[:, 1:].reshape(-1), length


def feature(a: np.ndarray) -> str:
    """Mean, deviation, entropy, share of steps over 32, and an 8-bin histogram of the samples."""
    n, counts = len(a), np.bincount(a, minlength=256)
    level = np.arange(256)
    mean = float(counts @ level) / n
    spread = max(0.0, float(counts @ (level * level)) / n - mean * mean) ** 0.5
    p = counts[counts > 0] / n
    steps = int((np.abs(np.diff(a.astype(np.int16))) > 32).sum())
    bins = ",".join(map(str, counts.reshape(8, 32).sum(axis=1).tolist()))
    return f"mean={mean:.4f};std={spread:.4f};entropy={abs(float(-(p * np.log2(p)).sum())):.4f};steps={steps};hist={bins}"


@dataclass
class ByteRange(InputPartition):
    archive: str
    lo: int
    hi: int


@dataclass
class Archives(WriterCommitMessage):
    names: list[str]


class MediaArchives(DataSource):
    """Options: path; ``rangeBytes`` (bytes a task reads), ``batchBytes``, ``retries``, ``broken`` (raise or row), ``archiveBytes``."""

    @classmethod
    def name(cls) -> str:
        return "media_archives"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema: StructType) -> DataSourceReader:
        return ArchiveReader(self.options)

    def writer(self, schema: StructType, overwrite: bool) -> DataSourceArrowWriter:
        return ArchiveWriter(self.options)


class ArchiveReader(DataSourceReader):
    def __init__(self, options: dict[str, str]) -> None:
        self.folder = options["path"].rstrip("/")
        self.range_bytes = int(options.get("rangebytes", 32 << 20))
        self.batch_bytes = int(options.get("batchbytes", 4 << 20))
        self.retries = int(options.get("retries", 3))
        self.broken = options.get("broken", "raise")

    def partitions(self) -> list[ByteRange]:
        files, folder = store(self.folder)
        with files.open_input_stream(f"{folder}/{MANIFEST}") as f:
            names = json.loads(f.read())
        sizes = {x: files.get_file_info(f"{folder}/{x}").size for x in names}
        return [ByteRange(x, lo, lo + self.range_bytes) for x in names for lo in range(0, sizes[x], self.range_bytes)]

    def _open(self, archive: str):
        files, folder = store(self.folder)
        return files.open_input_file(f"{folder}/{archive}")

    def _member(self, file, member: zipfile.ZipInfo) -> bytes:
        file.seek(member.header_offset)
        head = file.read(LOCAL_HEADER)
        name, extra = struct.unpack_from("<HH", head, 26)
        file.seek(member.header_offset + LOCAL_HEADER + name + extra)
        payload = file.read(member.file_size)
        if len(payload) != member.file_size or zlib.crc32(payload) != member.CRC:
            raise OSError(f"{member.filename}: short or damaged")
        return payload

    def _retried(self, archive: str, member: zipfile.ZipInfo, why: Exception) -> tuple[bytes | None, str | None]:
        for attempt in range(self.retries):
            time.sleep(0.05 * 2**attempt)
            try:
                with self._open(archive) as file:
                    return self._member(file, member), None
            except (OSError, pa.ArrowException, struct.error) as e:
                why = e
        if self.broken == "row":
            return None, str(why)
        raise OSError(f"{archive}, member at byte {member.header_offset}: {why}")

    def read(self, partition: ByteRange | None) -> Iterator[pa.RecordBatch]:
        if partition is None:  # there is no archive
            return
        schema = pa.schema(
            [("archive", pa.string()), ("name", pa.string()), ("position", pa.int64()), ("size", pa.int64()), ("payload", pa.binary()), ("error", pa.string())]
        )
        with self._open(partition.archive) as file:
            with zipfile.ZipFile(file) as z:
                members = [x for x in z.infolist() if partition.lo <= x.header_offset < partition.hi]
            rows, held = [], 0
            for member in sorted(members, key=lambda x: x.header_offset):
                try:
                    payload, error = self._member(file, member), None
                except (OSError, pa.ArrowException, struct.error) as e:
                    payload, error = self._retried(partition.archive, member, e)
                rows.append((partition.archive, member.filename, member.header_offset, member.file_size, payload, error))
                held += member.file_size
                if held >= self.batch_bytes:
                    yield pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(zip(*rows), schema)], schema=schema)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(zip(*rows), schema)], schema=schema)


class ArchiveWriter(DataSourceArrowWriter):
    """Takes columns name and payload; a task that has rows makes an archive, and another once one has ``archive_bytes``."""

    def __init__(self, options: dict[str, str]) -> None:
        self.folder = options["path"].rstrip("/")
        self.archive_bytes = int(options.get("archivebytes", 256 << 20))

    def write(self, iterator: Iterator[pa.RecordBatch]) -> Archives:
        files, folder = store(self.folder)
        files.create_dir(folder, recursive=True)
        names, sink, archive = [], None, None
        for batch in iterator:
            for member, payload in zip(batch.column("name"), batch.column("payload")):
                if archive is None:
                    names.append(f"{uuid.uuid4().hex}.zip")
                    sink = files.open_output_stream(f"{folder}/{names[-1]}", compression=None)
                    archive = zipfile.ZipFile(sink, "w", zipfile.ZIP_STORED)
                archive.writestr(zipfile.ZipInfo(member.as_py()), payload.as_py())
                if sink.tell() >= self.archive_bytes:
                    archive.close()
                    sink.close()
                    archive = None
        if archive is not None:
            archive.close()
            sink.close()
        return Archives(names)

    def commit(self, messages: list[Archives | None]) -> None:
        files, folder = store(self.folder)
        files.create_dir(folder, recursive=True)
        with files.open_output_stream(f"{folder}/{MANIFEST}", compression=None) as f:
            f.write(json.dumps([name for x in messages if x for name in x.names]).encode())

    def abort(self, messages: list[Archives | None]) -> None:
        files, folder = store(self.folder)
        for name in (name for x in messages if x for name in x.names):
            files.delete_file(f"{folder}/{name}")


def store_texts(docs: DataFrame, path: str | None = None) -> str:
    """Write every whole text as an image member named by doc_id and place in the input; the archives' folder."""
    spark = docs.sparkSession
    spark.dataSource.register(MediaArchives)
    path = path or fresh_path(spark, "media")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = [f"{'' if i is None else i}_{k}.png" for i, k in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())]
            for k in range(0, len(names), 500):
                images = [gray_image((x.as_py() or "").encode()) for x in batch.column(2).slice(k, 500)]
                yield pa.RecordBatch.from_arrays([pa.array(names[k : k + 500], pa.string()), pa.array(images, pa.binary())], names=["name", "payload"])

    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("tag"), "text")
    rows.mapInArrow(run, "name string, payload binary").write.format("media_archives").mode("append").save(path)
    return path


def media_features(spark, path: str) -> DataFrame:
    """Per member of the archives: doc_id, sizes, hashes and features of what was read back."""
    spark.dataSource.register(MediaArchives)
    out = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    names = [x.split(" ")[0] for x in out.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for name, image in zip(batch.column(0).to_pylist(), batch.column(1)):
                stored = image.as_py()
                got, length = samples(stored)
                payload = got.tobytes()
                doc_id = name.split("_")[0]
                rows.append(
                    (
                        int(doc_id) if doc_id else None, length, len(payload), hashlib.sha256(payload).hexdigest(),
                        zlib.crc32(payload[-64:]), len(stored), hashlib.sha256(stored).hexdigest(), feature(got),
                    )
                )
            if rows:
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), kinds)], names=names)

    return spark.read.format("media_archives").load(path).select("name", "payload").mapInArrow(run, out)


def text_media(docs: DataFrame) -> DataFrame:
    return media_features(docs.sparkSession, store_texts(docs))
