"""Token ids in binary shards: one zstandard frame per document, one shared dictionary.

A store is a folder of shard files and ``dictionary.bin``. A shard holds documents in
ascending order of their identifier:

    magic (8 bytes) | SHA-256 of the dictionary (32) | bytes per id (1)
    one zstandard frame per document: its ids, little-endian, compressed with the dictionary
    index: identifiers (int64), offsets of frames (uint64, one more), numbers of ids (uint64), nulls (uint8)
    offset of the index (uint64) | number of documents (uint64) | magic (8)

so a reader finds one short document by two seeks and decompresses no other. The
dictionary is trained on the whole serialized id arrays of about ``sample_docs`` documents
of at most ``sample_chars`` characters each, a documented bound; every document is written. Shards are dealt by ranges of the
identifier, so they are in order among themselves as well. A shard is written under
another name and then renamed, and its content depends on its rows only, so a lost
executor's shard is written again to the same effect.

Cases: a null text counts as empty and has the end id only; a null identifier sorts
first and is read back as null; repeated rows are stored each; an empty table gives a
store without documents; a table too small to train on uses its samples as the
dictionary; further columns of the input are dropped.
"""

from __future__ import annotations

import hashlib
import io
import struct
import uuid
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearpairs.llm.common import cut, remove_folder, shared_dir, small_batches
from nearpairs.llm.encoding import encoded, encoder

MAGIC = b"NPTOKEN1"
DICTIONARY = "dictionary.bin"
MANIFEST = "file string, n_docs long, n_tokens long, n_bytes long"
ROWS = "file string, doc_id long, start long, n_tokens long, ids_crc32 long"


def open_store(uri: str) -> tuple[fs.FileSystem, str]:
    """The file system of a folder, which may be local (and then shared) or any that pyarrow knows."""
    if uri.startswith("file:"):
        uri = "/" + uri.removeprefix("file:").lstrip("/")
    return (fs.LocalFileSystem(), uri) if uri.startswith("/") else fs.FileSystem.from_uri(uri)


def write_file(uri: str, name: str, content: bytes) -> None:
    system, folder = open_store(uri)
    system.create_dir(folder, recursive=True)
    draft = f"{folder}/.{name}-{uuid.uuid4().hex}"
    with system.open_output_stream(draft) as f:
        f.write(content)
    system.move(draft, f"{folder}/{name}")


def train_dictionary(samples: list[bytes], size: int) -> bytes:
    """A dictionary of at most size bytes; the samples themselves where training refuses so few."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[:size]


def _dictionary(content: bytes) -> zstandard.ZstdCompressionDict | None:
    return zstandard.ZstdCompressionDict(content) if content else None


class ShardWriter:
    """Collects documents of one shard; ``content`` is the file."""

    def __init__(self, dictionary: bytes, width: int, level: int = 3):
        self.compress = zstandard.ZstdCompressor(level=level, dict_data=_dictionary(dictionary)).compress
        self.width, self.out = width, io.BytesIO()
        self.docs: list[int | None] = []
        self.offsets, self.counts = [], []
        self.out.write(MAGIC + hashlib.sha256(dictionary).digest() + bytes([width]))

    def add(self, doc: int | None, ids: bytes) -> None:
        """ids: little-endian uint32."""
        body = ids if self.width == 4 else np.frombuffer(ids, "<u4").astype("<u2").tobytes()
        self.docs.append(doc)
        self.offsets.append(self.out.tell())
        self.counts.append(len(ids) // 4)
        self.out.write(self.compress(body))

    @property
    def size(self) -> int:
        return self.out.tell()

    def content(self) -> bytes:
        at, n = self.out.tell(), len(self.docs)
        self.out.write(np.array([0 if d is None else d for d in self.docs], "<i8").tobytes())
        self.out.write(np.array([*self.offsets, at], "<u8").tobytes() + np.array(self.counts, "<u8").tobytes())
        self.out.write(bytes(d is None for d in self.docs))
        self.out.write(struct.pack("<QQ", at, n) + MAGIC)
        return self.out.getvalue()


class Shard:
    """Reads a shard from a seekable file; documents are decompressed one at a time."""

    def __init__(self, file: io.BufferedIOBase, dictionary: bytes):
        self.file = file
        head = self._at(0, 41)
        if head[:8] != MAGIC or head[8:40] != hashlib.sha256(dictionary).digest():
            raise ValueError("not a shard of this dictionary")
        self.width = head[40]
        self.decompress = zstandard.ZstdDecompressor(dict_data=_dictionary(dictionary)).decompress
        end = file.seek(0, io.SEEK_END)
        at, n = struct.unpack("<QQ", self._at(end - 24, 16))
        index = self._at(at, 25 * n + 8)
        self.docs = np.frombuffer(index, "<i8", n)
        self.offsets = np.frombuffer(index, "<u8", n + 1, 8 * n)
        self.counts = np.frombuffer(index, "<u8", n, 16 * n + 8)
        self.nulls = np.frombuffer(index, np.uint8, n, 24 * n + 8).astype(bool)

    def _at(self, start: int, size: int) -> bytes:
        self.file.seek(start)
        return self.file.read(size)

    def ids(self, k: int) -> np.ndarray:
        start, stop = int(self.offsets[k]), int(self.offsets[k + 1])
        body = self.decompress(self._at(start, stop - start), max_output_size=max(1, int(self.counts[k]) * self.width))
        ids = np.frombuffer(body, f"<u{self.width}").astype("<u4")
        if len(ids) != self.counts[k]:
            raise ValueError("the shard is damaged")
        return ids

    def find(self, doc: int) -> np.ndarray | None:
        """Ids of the first document of this identifier, or None."""
        first = int(self.nulls.sum())
        k = first + int(np.searchsorted(self.docs[first:], doc))
        return self.ids(k) if k < len(self.docs) and self.docs[k] == doc else None


def write_store(docs: DataFrame, uri: str, path: str, end_id: int, key: str = "doc_id", text: str = "text", sample_docs: int = 2_000, sample_chars: int = 200_000, dictionary_bytes: int = 65_536, shard_bytes: int = 8 << 20) -> DataFrame:
    """Write all documents; returns the manifest (file, n_docs, n_tokens, n_bytes), file names in order."""
    spark = docs.sparkSession
    small_batches(spark)
    narrow = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    width = 2 if encoder(path).size <= 1 << 16 and end_id < 1 << 16 else 4
    usable = narrow.where(F.length("text") <= sample_chars)
    share = min(1.0, sample_docs / max(1, usable.count()))
    kind = f"<u{width}"

    def serialized(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [np.frombuffer(i, "<u4").astype(kind).tobytes() for i in encoded(batch.column(0).to_pylist(), path)]
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.binary())], names=["ids"])

    sampled = usable.select("text").sample(share, seed=7).mapInArrow(serialized, "ids binary")
    dictionary = train_dictionary([r["ids"] for r in sampled.collect()], dictionary_bytes)
    write_file(uri, DICTIONARY, dictionary)
    shared = spark.sparkContext.broadcast(dictionary)
    end = np.array([end_id], "<u4").tobytes()

    def write(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, names, open_shard = TaskContext.get().partitionId(), [], None

        def close() -> None:
            name = f"part-{part:06d}-{len(names):05d}.tokens"
            content = open_shard.content()
            write_file(uri, name, content)
            names.append((name, len(open_shard.docs), sum(open_shard.counts), len(content)))

        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                rows = batch.slice(at, 512)
                for doc, ids in zip(rows.column(0).to_pylist(), encoded(rows.column(1).to_pylist(), path), strict=True):
                    open_shard = open_shard or ShardWriter(shared.value, width)
                    open_shard.add(doc, ids + end)
                    if open_shard.size >= shard_bytes:
                        close()
                        open_shard = None
        if open_shard:
            close()
        columns = list(zip(*names, strict=True)) or [[], [], [], []]
        kinds = [pa.string(), pa.int64(), pa.int64(), pa.int64()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["file", "n_docs", "n_tokens", "n_bytes"])

    ordered = narrow.withColumn("_row", F.monotonically_increasing_id()).repartitionByRange("doc_id", "_row").sortWithinPartitions("doc_id", "_row")
    return cut(ordered.select("doc_id", "text").mapInArrow(write, MANIFEST))


def read_store(spark: SparkSession, uri: str, manifest: DataFrame) -> DataFrame:
    """One row per stored document: doc_id, start (ids of all documents before it), n_tokens, ids_crc32."""
    found = spark.read.format("binaryFile").load(f"{uri}/{DICTIONARY}").first()  # an empty file gives no row
    shared = spark.sparkContext.broadcast(bytes(found["content"]) if found else b"")

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, body in zip(batch.column(0), batch.column(1), strict=True):
                shard = Shard(pa.BufferReader(body.as_buffer()), shared.value)
                n = len(shard.docs)
                starts = np.concatenate([[0], np.cumsum(shard.counts)[:-1]]).astype(np.int64) if n else np.zeros(0, np.int64)
                sums = [zlib.crc32(shard.ids(k)) for k in range(n)]
                columns = [pa.array([file.as_py()] * n, pa.string()), pa.array(shard.docs, mask=shard.nulls), pa.array(starts), pa.array(shard.counts.astype(np.int64)), pa.array(sums, pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, names=["file", "doc_id", "start", "n_tokens", "ids_crc32"])

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.tokens").load(uri)
    name = F.element_at(F.split("path", "/"), -1)
    rows = files.select(name.alias("file"), "content").mapInArrow(read, ROWS)
    # File names hold the number of the writing task, then that of the file: ids before a file are
    # those of the tasks before and those of the same task's files before it.
    named = manifest.withColumn("_task", F.substring("file", 1, 11))
    before = Window.partitionBy("_task").orderBy("file").rowsBetween(Window.unboundedPreceding, -1)
    total, starts = 0, []
    for r in sorted(named.groupBy("_task").agg(F.sum("n_tokens").alias("n")).collect()):  # a row per task
        starts.append((r["_task"], total))
        total += r["n"]
    tasks = F.broadcast(spark.createDataFrame(starts, "_task string, _task_first long"))
    inside = F.coalesce(F.sum("n_tokens").over(before), F.lit(0))
    firsts = named.withColumn("_inside", inside).join(tasks, "_task").select("file", (F.col("_task_first") + F.col("_inside")).alias("_first"))
    return rows.join(firsts, "file").select("doc_id", (F.col("start") + F.col("_first")).alias("start"), "n_tokens", "ids_crc32")


def store_and_read(docs: DataFrame, path: str, end_id: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Write documents to a new store in the shared folder, read it back and delete it."""
    spark = docs.sparkSession
    uri = f"{shared_dir(spark)}/tokens-{uuid.uuid4().hex}"
    found = cut(read_store(spark, uri, write_store(docs, uri, path, end_id, key, text)))
    remove_folder(spark, uri)
    return found
