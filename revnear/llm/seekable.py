"""Operator 2: token ids as binary files of independent zstandard frames with a trailing seek table.

A file is, in order: data frames (each a plain zstandard frame that decompresses alone), one skippable frame with the
directory of documents by frame, and one skippable frame with the seek table of zstandard's seekable format (sizes and
the low 32 bits of XXH64 of each frame's content, then the count, the flag byte and the magic number). Any zstandard
reader gets the whole content by decompressing the file; ours seeks to the wanted frames only.

A data frame's content: the number of documents, their ids, their token counts, then all token ids; a null doc_id is
kept by a flag. Files hold ascending ranges of doc_id. Executors write them through pyarrow's file systems (local
paths, HDFS, S3 and so on) under names of their own attempt; only files named in the manifest count, so a task that is
run again leaves no trace.

Edge cases: null and empty texts give the end id alone; rows with equal doc_id stand together, ordered by text; null
doc_id comes first; an empty table gives no rows; very long texts are encoded in parts and may make a frame larger
than `FRAME_BYTES`, since a document is never split over frames. Extra columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revnear.llm.tokens import encoder, groups, in_slices, tokenizer_file
from revnear.plans.shared import load, materialise, new_path

# Fixed values of the seekable zstandard format.
SKIPPABLE_SEEK_TABLE = 0x184D2A5E
SKIPPABLE_DIRECTORY = 0x184D2A50
SEEKABLE_MAGIC = 0x8F92EAB1
CHECKSUM_FLAG = 0x80

FRAME_BYTES = 1 << 18
FILE_BYTES = 1 << 28
LEVEL = 1
#: Encoded pieces that a worker remembers in each of two generations; the writer needs memory beside them.
REMEMBER = 800_000


def file_system(path: str):
    fs, inner = pafs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")
    return fs, inner


class FrameWriter:
    """Writes one file; `add` in order of doc_id, then `close`."""

    def __init__(self, path: str, level: int = LEVEL, frame_bytes: int = FRAME_BYTES):
        fs, inner = file_system(path)
        fs.create_dir(inner.rsplit("/", 1)[0], recursive=True)
        self.out, self.frame_bytes = fs.open_output_stream(inner, compression=None), frame_bytes
        self.packer = zstandard.ZstdCompressor(level=level, write_checksum=True)
        self.seek, self.directory, self.docs, self.size = [], [], [], 0
        self.n_docs = self.n_tokens = self.bytes = 0

    def add(self, doc_id: int | None, ids: bytes) -> None:
        self.docs.append((doc_id, ids))
        self.size += len(ids)
        if self.size >= self.frame_bytes:
            self.flush()

    def flush(self) -> None:
        if not self.docs:
            return
        keys = np.array([0 if k is None else k for k, _ in self.docs], "<i8")
        known = np.array([k is not None for k, _ in self.docs], "u1")
        counts = np.array([len(b) // 4 for _, b in self.docs], "<u4")
        content = b"".join([struct.pack("<I", len(keys)), keys.tobytes(), known.tobytes(), counts.tobytes(), *(b for _, b in self.docs)])
        packed = self.packer.compress(content)
        self.out.write(packed)
        self.seek.append(struct.pack("<III", len(packed), len(content), xxhash.xxh64_intdigest(content) & 0xFFFFFFFF))
        filled = keys[known == 1]
        low, high = (int(filled[0]), int(filled[-1])) if len(filled) else (1, 0)
        self.directory.append(struct.pack("<qqBQ", low, high, int(not known.all()), self.n_tokens))
        self.n_docs += len(keys)
        self.n_tokens += int(counts.sum(dtype=np.int64))
        self.bytes += len(packed)
        self.docs, self.size = [], 0

    def close(self) -> None:
        self.flush()
        listing = b"".join(self.directory)
        self.out.write(struct.pack("<II", SKIPPABLE_DIRECTORY, len(listing)) + listing)
        table = b"".join(self.seek) + struct.pack("<IBI", len(self.seek), CHECKSUM_FLAG, SEEKABLE_MAGIC)
        self.out.write(struct.pack("<II", SKIPPABLE_SEEK_TABLE, len(table)) + table)
        self.out.close()


class FrameReader:
    """Random access to one file: reads its tail once, then only the frames that are asked for."""

    def __init__(self, path: str):
        fs, inner = file_system(path)
        self.path, self.file = path, fs.open_input_file(inner)
        size = self.file.size()
        count, flag, magic = struct.unpack("<IBI", self.file.read_at(9, size - 9))
        if magic != SEEKABLE_MAGIC or not flag & CHECKSUM_FLAG:
            raise ValueError(f"{path}: no seek table with checksums at its end")
        tail = 8 + 12 * count + 9
        table = self.file.read_at(12 * count, size - tail + 8)
        self.frames = np.frombuffer(table, dtype="<u4").reshape(count, 3)
        self.starts = np.concatenate([[0], np.cumsum(self.frames[:, 0], dtype=np.int64)])
        listing = self.file.read_at(25 * count, int(self.starts[-1]) + 8)
        self.directory = [struct.unpack_from("<qqBQ", listing, 25 * i) for i in range(count)]
        self.unpacker = zstandard.ZstdDecompressor()
        self.frames_read = 0

    def frame(self, i: int) -> Iterator[tuple[int | None, int, np.ndarray]]:
        """(doc_id, start in this file, ids) of each document of frame i."""
        packed, size, check = map(int, self.frames[i])
        content = self.unpacker.decompress(self.file.read_at(packed, int(self.starts[i])), max_output_size=size)
        if len(content) != size or xxhash.xxh64_intdigest(content) & 0xFFFFFFFF != check:
            raise ValueError(f"{self.path}: frame {i} does not match its checksum")
        self.frames_read += 1
        (n,) = struct.unpack_from("<I", content)
        keys = np.frombuffer(content, "<i8", n, 4)
        known = np.frombuffer(content, "u1", n, 4 + 8 * n)
        counts = np.frombuffer(content, "<u4", n, 4 + 9 * n)
        ids = np.frombuffer(content, "<u4", -1, 4 + 13 * n)
        start, at = self.directory[i][3], 0
        for k, ok, c in zip(keys.tolist(), known.tolist(), counts.tolist()):
            yield (k if ok else None), start + at, ids[at : at + c]
            at += c

    def documents(self, wanted: set[int] | None = None) -> Iterator[tuple[int | None, int, np.ndarray]]:
        """All documents, or those of the wanted ids, from the frames whose range may hold one."""
        keys = None if wanted is None else np.sort(np.fromiter(wanted, np.int64, len(wanted)))
        for i, (low, high, _, _) in enumerate(self.directory):
            if keys is None:
                yield from self.frame(i)
            elif low <= high and np.searchsorted(keys, low, "left") < np.searchsorted(keys, high, "right"):
                yield from (x for x in self.frame(i) if x[0] in wanted)


MANIFEST = [("file", pa.string()), ("part", pa.int32()), ("piece", pa.int32()), ("n_docs", pa.int64()), ("n_tokens", pa.int64())]


def record_batch(rows: list[tuple], fields: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows)) if rows else [()] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(columns, fields)], [n for n, _ in fields])


def write_tokens(docs: DataFrame, path: str, tokenizer: str | None = None) -> DataFrame:
    """Encode doc_id, text in order of doc_id into files below path; the manifest: file, part, first, n_docs, n_tokens."""
    vocabulary = tokenizer or tokenizer_file()

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, task = encoder(vocabulary, REMEMBER), TaskContext.get()
        stem = f"{path}/part-{task.partitionId():06d}-{task.taskAttemptId():x}"
        writer, made = None, []

        def end():
            writer.close()
            made.append((made_name, task.partitionId(), len(made), writer.n_docs, writer.n_tokens))

        for batch in in_slices(batches):
            keys, texts = batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()
            for a, b in groups(texts):
                for k, ids in zip(keys[a:b], encode(texts[a:b])):
                    if writer is None:
                        made_name = f"{stem}-{len(made):04d}.zst"
                        writer = FrameWriter(made_name)
                    writer.add(k, ids)
                if writer is not None and writer.bytes >= FILE_BYTES:
                    end()
                    writer = None
        if writer is not None:
            end()
        yield record_batch(made, MANIFEST)

    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ordered = ordered.repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    files = ordered.mapInArrow(write, "file string, part int, piece int, n_docs long, n_tokens long")
    files = materialise(files, "token-files")
    before = Window.orderBy("part", "piece").rowsBetween(Window.unboundedPreceding, -1)  # a row for each file
    return files.withColumn("first", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)))


def read_tokens(manifest: DataFrame, wanted: set[int] | None = None, raw: bool = False) -> DataFrame:
    """The documents of the manifest's files: doc_id, start (tokens before it), n_tokens, ids_crc32, and with raw, ids."""

    fields = [("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())]
    fields += [("ids", pa.list_(pa.int64()))] if raw else []

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, first in zip(batch.column("file").to_pylist(), batch.column("first").to_pylist()):
                rows, size = [], 0
                for k, start, ids in FrameReader(name).documents(wanted):
                    rows.append((k, first + start, len(ids), zlib.crc32(ids), *([ids.tolist()] if raw else [])))
                    size += len(ids)
                    if size > 1 << 22:
                        yield record_batch(rows, fields)
                        rows, size = [], 0
                yield record_batch(rows, fields)

    kind = "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids array<long>" if raw else "")
    files = manifest.select("file", "first")
    # a task for each file: a stated number of partitions is not put together again, however small the manifest is
    return files.repartition(max(1, files.count())).mapInArrow(read, kind)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    return read_tokens(write_tokens(docs, new_path(spark, "tokens")))
