"""Media columns: payloads in archive directories, read by a data source that plans byte ranges.

An archive is a file of members one after the other, each a complete PNG of 8-bit grey samples, 64 to a row.  Beside it stands an
index file with a row per member: id, offset, stored bytes, CRC-32 of them and bytes before padding.  The data source splits
archives into ranges of ``rangeBytes``; the task of a range reads the members that begin in it, streams them as Arrow batches
of bounded size, and tries a member again by its offset alone, with a freshly opened file, if reading or its checksum fails.

Archives are written by tasks under names of their own attempt.  Only those that the manifest lists count, and it is written
by Spark's own commit, so tasks that were lost or ran twice leave no trace in what is read.

Defined results: null text is the empty payload, which is one row of zeros; equal texts give equal stored bytes; rows are neither
dropped nor merged; ids may be null or repeat; an empty table gives an empty archive directory and no rows.
"""

from __future__ import annotations

import hashlib
import os
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .common import fresh_path

WIDTH, RANGE_BYTES, BATCH_BYTES, TRIES, LEVEL = 64, 8 << 20, 4 << 20, 3, 1
INDEX = pa.schema([("doc_id", pa.int64()), ("offset", pa.int64()), ("size", pa.int64()), ("crc", pa.int64()), ("n_bytes", pa.int64())])
SCHEMA = "doc_id long, archive string, offset long, n_bytes long, media binary"
#: Fixed values of the PNG format.
PNG_HEAD = b"\x89PNG\r\n\x1a\n"


def store(path: str):
    """(file system, path in it) of a shared folder."""
    from pyarrow import fs

    if "://" not in path and not path.startswith("file:"):
        return fs.LocalFileSystem(), path
    if path.startswith("file:"):
        return fs.LocalFileSystem(), "/" + path[5:].lstrip("/")
    return fs.FileSystem.from_uri(path)


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_png(payload: bytes, level: int = LEVEL) -> bytes:
    """A payload whose length is a positive multiple of 64, as an 8-bit grey image 64 samples wide."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    raw = np.zeros((len(rows), WIDTH + 1), np.uint8)  # each row after its filter type 0
    raw[:, 1:] = rows
    return PNG_HEAD + _chunk(b"IHDR", struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)) + _chunk(b"IDAT", zlib.compress(raw.tobytes(), level)) + _chunk(b"IEND", b"")


def from_png(media: bytes) -> bytes:
    """The samples of an image that :func:`to_png` made."""
    if media[:8] != PNG_HEAD:
        raise ValueError("not a PNG")
    at, data, height = 8, [], 0
    while at < len(media):
        (size,) = struct.unpack_from(">I", media, at)
        kind, body = media[at + 4 : at + 8], media[at + 8 : at + 8 + size]
        if struct.unpack_from(">I", media, at + 8 + size)[0] != zlib.crc32(kind + body):
            raise ValueError("damaged chunk")
        if kind == b"IHDR":
            height = struct.unpack_from(">II", body)[1]
        elif kind == b"IDAT":
            data.append(body)
        at += 12 + size
    rows = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(height, WIDTH + 1)
    if rows[:, 0].any():
        raise ValueError("a filter that is not written here")
    return rows[:, 1:].tobytes()


def padded(raw: bytes) -> bytes:
    return raw + bytes(-len(raw) % WIDTH or (0 if raw else WIDTH))


def write_archives(docs: DataFrame, directory: str) -> None:
    """One archive and its index per task, and the manifest of those that count."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, top = store(directory)
        where.create_dir(top, recursive=True)
        ctx = TaskContext.get()
        name = f"{ctx.partitionId():06d}-{ctx.taskAttemptId()}-{uuid.uuid4().hex[:8]}"
        rows: dict[str, list] = {k: [] for k in INDEX.names}
        at = 0
        with where.open_output_stream(f"{top}/{name}.arc") as out, where.open_output_stream(f"{top}/{name}.idx") as beside, pq.ParquetWriter(beside, INDEX) as index:
            for batch in batches:
                for doc_id, text in zip(*batch.columns, strict=True):
                    raw = (text.as_py() or "").encode()
                    media = to_png(padded(raw))
                    out.write(media)
                    for k, v in zip(INDEX.names, (doc_id.as_py(), at, len(media), zlib.crc32(media), len(raw)), strict=True):
                        rows[k].append(v)
                    at += len(media)
                index.write_table(pa.table(rows, schema=INDEX))
                rows = {k: [] for k in INDEX.names}
        yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([at], pa.int64())], names=["name", "bytes"])

    made = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "name string, bytes long")
    made.write.parquet(f"{directory}/manifest")


class Range(InputPartition):
    def __init__(self, name: str, low: int, high: int):
        self.name, self.low, self.high = name, low, high


class ArchiveReader(DataSourceReader):
    def __init__(self, directory: str, range_bytes: int):
        self.directory, self.range_bytes = directory, range_bytes

    def partitions(self):
        where, top = store(self.directory)
        listed = pq.read_table(f"{top}/manifest", filesystem=where).to_pydict()
        found = sorted(zip(listed.get("name", []), listed.get("bytes", []), strict=True))
        return [Range(n, k, min(size, k + self.range_bytes)) for n, size in found for k in range(0, size, self.range_bytes)] or [Range("", 0, 0)]

    def read(self, partition: Range):
        if partition.name:
            yield from members(self.directory, partition.name, partition.low, partition.high)


def members(directory: str, name: str, low: int, high: int, batch_bytes: int = BATCH_BYTES, tries: int = TRIES) -> Iterator[pa.RecordBatch]:
    """The members of one archive that begin in a range of bytes."""
    where, top = store(directory)
    path = f"{top}/{name}.arc"
    index = pq.read_table(f"{top}/{name}.idx", filesystem=where, filters=[("offset", ">=", low), ("offset", "<", high)]).to_pylist()
    schema = pa.schema([("doc_id", pa.int64()), ("archive", pa.string()), ("offset", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])
    file, rows, held = where.open_input_file(path), [], 0
    try:
        for m in index:
            for k in range(tries):
                try:
                    file.seek(m["offset"])
                    media = file.read(m["size"])
                    if len(media) == m["size"] and zlib.crc32(media) == m["crc"]:
                        break
                    raise OSError(f"member at {m['offset']} of {name} is damaged")
                except OSError:
                    if k + 1 == tries:
                        raise
                    file.close()
                    file = where.open_input_file(path)
            rows.append({"doc_id": m["doc_id"], "archive": name, "offset": m["offset"], "n_bytes": m["n_bytes"], "media": media})
            held += len(media)
            if held >= batch_bytes:
                yield pa.RecordBatch.from_pylist(rows, schema)
                rows, held = [], 0
        if rows:
            yield pa.RecordBatch.from_pylist(rows, schema)
    finally:
        file.close()


class ArchiveSource(DataSource):
    """``spark.read.format("hubwalk_archive").option("path", ...)``; option ``rangeBytes``."""

    @classmethod
    def name(cls):
        return "hubwalk_archive"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return ArchiveReader(self.options["path"], int(self.options.get("rangeBytes", RANGE_BYTES)))


def read_archives(spark: SparkSession, directory: str, range_bytes: int = RANGE_BYTES) -> DataFrame:
    spark.dataSource.register(ArchiveSource)
    return spark.read.format("hubwalk_archive").option("path", directory).option("rangeBytes", str(range_bytes)).load()


def feature(samples: bytes) -> str:
    """Rows, mean, deviation and entropy of the samples, and how much neighbours differ."""
    x = np.frombuffer(samples, np.uint8)
    share = np.bincount(x, minlength=256) / len(x)
    some = share[share > 0]
    step = float(np.abs(np.diff(x.astype(np.int16))).mean())
    return f"rows={len(x) // WIDTH};mean={x.mean():.4f};std={x.std():.4f};entropy={float(-(some * np.log2(some)).sum()):.4f};step={step:.4f}"


def with_features(media: DataFrame) -> DataFrame:
    """Decodes each stored form and describes it."""
    out = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    schema = pa.schema([(x.split()[0], {"long": pa.int64(), "string": pa.string()}[x.split()[1]]) for x in out.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, n, stored in zip(*batch.columns, strict=True):
                media = stored.as_py()
                p = from_png(media)
                rows.append((doc_id.as_py(), n.as_py(), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-WIDTH:]), len(media), hashlib.sha256(media).hexdigest(), feature(p)))
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(schema)], schema=schema)

    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, out)


def store_and_describe(docs: DataFrame) -> DataFrame:
    """Writes every text to archives in the shared folder and describes what is read back."""
    directory = os.path.join(fresh_path(docs.sparkSession, "media"))
    write_archives(docs, directory)
    return with_features(read_archives(docs.sparkSession, directory))
