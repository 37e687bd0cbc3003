"""Token files: ids in bit planes, each plane compressed, behind a chunk index.

A shard is one file: magic, chunks, then a footer. A chunk holds ``CHUNK_IDS`` ids (the
last fewer); their binary digits are transposed into planes (or their bytes, with
``planes="byte"``), and every plane is a zstandard frame of its own. Planes of zeros
take no space. The footer, a zstandard frame too, has the chunk index (ids, plane
offsets and sizes) and the document index (doc_id, number of ids), so one chunk or
document can be read alone.

Shards cut the table by ranges of doc_id and hold their documents in ascending order.
Tasks write files named after their attempt and report them; a file that no finished
task reports (a lost executor's, a speculative copy's) is never read.
"""

from __future__ import annotations

import json
import struct
import zlib
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigrules.llm.batches import text_columns
from sigrules.llm.tokens import encoder
from sigrules.plans.storage import fresh_path

MAGIC = b"BPLANE01"
CHUNK_IDS = 1 << 16
END_ID = 1
LEVEL = 3
NO_ID = -(1 << 63)

MANIFEST = "file string, first_doc long, n_docs long, n_ids long, n_bytes long"


def to_planes(ids: np.ndarray, planes: str = "bit") -> list[bytes]:
    """The planes of a block of uint32 ids, lowest first; trailing planes of zeros are left out."""
    top = int(ids.max()).bit_length() if len(ids) else 0
    if planes == "byte":
        rows = ids.astype("<u4").view(np.uint8).reshape(-1, 4).T
        return [rows[k].tobytes() for k in range(-(-top // 8))]
    raw = ids.astype("<u4").view(np.uint8).reshape(-1, 4)[:, : -(-top // 8)]
    bits = np.unpackbits(raw, axis=1, bitorder="little")[:, :top]
    return [np.packbits(row).tobytes() for row in np.ascontiguousarray(bits.T)]


def from_planes(parts: list[bytes], n: int, planes: str = "bit") -> np.ndarray:
    out = np.zeros((n, 4), np.uint8)
    if planes == "byte":
        for k, part in enumerate(parts):
            out[:, k] = np.frombuffer(part, np.uint8)
    elif parts:
        bits = np.array([np.unpackbits(np.frombuffer(p, np.uint8), count=n) for p in parts]).T
        packed = np.packbits(bits, axis=1, bitorder="little")
        out[:, : packed.shape[1]] = packed
    return out.reshape(-1).view("<u4")


class ShardWriter:
    """Writes one shard to a binary stream; holds one chunk of ids at a time."""

    def __init__(self, stream, planes: str = "bit", chunk_ids: int = CHUNK_IDS, level: int = LEVEL):
        self.stream, self.planes, self.chunk_ids = stream, planes, chunk_ids
        self.zstd = zstandard.ZstdCompressor(level=level)
        self.waiting = bytearray()
        self.chunks: list[list] = []
        self.doc_ids: list[int] = []
        self.lengths: list[int] = []
        self.at = stream.write(MAGIC) or len(MAGIC)

    def add(self, doc_id: int | None, ids: bytes) -> None:
        self.doc_ids.append(NO_ID if doc_id is None else doc_id)
        self.lengths.append(len(ids) // 4)
        self.waiting += ids
        size = 4 * self.chunk_ids
        done = len(self.waiting) // size * size
        for lo in range(0, done, size):
            self._chunk(self.waiting[lo : lo + size])
        if done:
            del self.waiting[:done]

    def _chunk(self, raw: bytes) -> None:
        ids = np.frombuffer(bytes(raw), "<u4")
        sizes = []
        for plane in to_planes(ids, self.planes):
            frame = self.zstd.compress(plane) if any(plane) else b""
            self.stream.write(frame)
            sizes.append(len(frame))
        self.chunks.append([len(ids), self.at, sizes])
        self.at += sum(sizes)

    def close(self) -> tuple[int, int, int]:
        """Ends the file; returns documents, ids and bytes."""
        if self.waiting:
            self._chunk(self.waiting)
        index = json.dumps({"planes": self.planes, "chunks": self.chunks, "n_docs": len(self.doc_ids)}).encode()
        docs = np.array([self.doc_ids, self.lengths], "<i8").tobytes()
        footer = self.zstd.compress(struct.pack("<Q", len(index)) + index + docs)
        self.stream.write(footer + struct.pack("<Q", len(footer)) + MAGIC)
        return len(self.doc_ids), sum(self.lengths), self.at + len(footer) + 8 + len(MAGIC)


class ShardReader:
    """Reads a shard from its bytes, by chunk."""

    def __init__(self, data: bytes):
        self.data = memoryview(data)
        if bytes(self.data[:8]) != MAGIC or bytes(self.data[-8:]) != MAGIC:
            raise ValueError("not a whole token file")
        (size,) = struct.unpack("<Q", self.data[-16:-8])
        self.zstd = zstandard.ZstdDecompressor()
        footer = self.zstd.decompress(bytes(self.data[-16 - size : -16]))
        (n,) = struct.unpack("<Q", footer[:8])
        index = json.loads(footer[8 : 8 + n])
        self.planes, self.chunks = index["planes"], index["chunks"]
        self.doc_ids, self.lengths = np.frombuffer(footer, "<i8", offset=8 + n).reshape(2, -1)

    def chunk(self, k: int) -> np.ndarray:
        n, at, sizes = self.chunks[k]
        parts = []
        blank = bytes(n if self.planes == "byte" else -(-n // 8))
        for size in sizes:
            parts.append(self.zstd.decompress(bytes(self.data[at : at + size])) if size else blank)
            at += size
        return from_planes(parts, n, self.planes)

    def documents(self):
        """(doc_id, ids as uint32 bytes) in order, holding a chunk beside the current document."""
        have, k = bytearray(), 0
        for doc_id, length in zip(self.doc_ids.tolist(), self.lengths.tolist(), strict=True):
            while len(have) < 4 * length:
                have += self.chunk(k).tobytes()
                k += 1
            yield (None if doc_id == NO_ID else doc_id), bytes(have[: 4 * length])
            del have[: 4 * length]


def write_tokens(docs: DataFrame, vocabulary: str, path: str | None = None, end_id: int = END_ID, planes: str = "bit", chunk_ids: int = CHUNK_IDS) -> DataFrame:
    """Encode every text, append ``end_id``, and write the shards below ``path``; returns their manifest.

    The manifest (file, first_doc, n_docs, n_ids, n_bytes) is also written, as Parquet, beside them.
    """
    spark = docs.sparkSession
    path = path or fresh_path(spark, "token-files")
    texts = text_columns(docs, F.col("doc_id").cast("long").alias("doc_id"))
    end = np.array([end_id], "<u4").tobytes()
    names = [x.split()[0] for x in MANIFEST.split(", ")]

    def write(batches):
        from pyarrow import fs as pafs

        encode = encoder(vocabulary).encode
        writer = None
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if writer is None:
                    task = TaskContext.get()
                    name = f"shard-{task.partitionId():06d}-{task.taskAttemptId()}.tok"
                    files, where = pafs.FileSystem.from_uri(path if urlparse(path).scheme else f"file://{path}")
                    files.create_dir(where, recursive=True)
                    stream = files.open_output_stream(f"{where}/{name}")
                    writer, first = ShardWriter(stream, planes, chunk_ids), doc_id
                writer.add(doc_id, encode(text.as_py()) + end)
        if writer is not None:
            n_docs, n_ids, n_bytes = writer.close()
            stream.close()
            yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip((name, first, n_docs, n_ids, n_bytes), (pa.string(), *[pa.int64()] * 4), strict=True)], names)

    ordered = texts.repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    ordered.mapInArrow(write, MANIFEST).write.parquet(f"{path}/manifest")
    return spark.read.schema(MANIFEST).parquet(f"{path}/manifest").withColumn("file", F.concat(F.lit(f"{path}/"), "file"))


def read_tokens(spark: SparkSession, manifest: DataFrame, with_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document in the manifest's files (and its ids).

    The manifest has one row per file; its starts are summed on the driver, in order.
    """
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids binary" if with_ids else "")
    names = [x.split()[0] for x in schema.split(", ")]
    starts, total = {}, 0
    files = manifest.orderBy(F.col("first_doc").asc_nulls_first(), "file").collect()
    for row in files:
        starts[row["file"].rsplit("/", 1)[1]] = total
        total += row["n_ids"]
    if not files:
        return spark.createDataFrame([], schema)

    def read(batches):
        for batch in batches:
            for where, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                at = starts[where.rsplit("/", 1)[1]]
                cols: tuple[list, ...] = ([], [], [], [], [])
                for doc_id, ids in ShardReader(data.as_py()).documents():
                    for col, value in zip(cols, (doc_id, at, len(ids) // 4, zlib.crc32(ids), ids if with_ids else None), strict=True):
                        col.append(value)
                    at += len(ids) // 4
                arrays = [pa.array(c, t) for c, t in zip(cols, (*[pa.int64()] * 4, pa.binary()), strict=True)]
                yield pa.RecordBatch.from_arrays(arrays[: len(names)], names)

    blobs = spark.read.format("binaryFile").load([row["file"] for row in files]).select("path", "content")
    return blobs.mapInArrow(read, schema)
