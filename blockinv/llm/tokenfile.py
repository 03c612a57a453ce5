"""Token ids in Arrow files of fixed-size lists: equal-length sequences with masks, read without copies.

A shard is two Arrow IPC files. ``shard-N.arrow`` holds record batches with the columns ``ids``
(fixed-size list of ``LENGTH`` unsigned integers: 16 bits where the vocabulary fits, else 32) and
``mask`` (fixed-size list of booleans, false in the padding). ``shard-N.index.arrow`` holds
doc_id, start (ids before the document within the shard) and n_tokens. A memory-mapped shard
gives row ``i`` of any batch as a NumPy view.

Shards follow each other in ascending doc_id order (a range partitioning), so the global start of
a document is the ids of earlier shards plus its start within its own. A task writes under a name
of its own attempt and renames at the end: a retried or speculative task replaces the same file
with equal content.

Defined results: null text counts as empty and gives the end id alone; repeated rows are written
one for one, ordered by (doc_id, text); null doc_id sorts first; an empty table gives an empty
result; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.llm import common, tokens

LENGTH = 2048
BATCH = 128  # sequences in a record batch


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    """File system and path of a folder URI; local files are memory-mapped."""
    if uri.startswith("/") or uri.startswith("file:"):
        return pafs.LocalFileSystem(use_mmap=True), "/" + uri.removeprefix("file:").lstrip("/")
    return pafs.FileSystem.from_uri(uri)


class SequenceWriter:
    """Cuts a stream of documents into padded sequences of equal length."""

    def __init__(self, fs: pafs.FileSystem, path: str, length: int, dtype: np.dtype):
        self.length, self.dtype = length, np.dtype(dtype)
        kind = pa.from_numpy_dtype(self.dtype)
        self.schema = pa.schema([("ids", pa.list_(kind, length)), ("mask", pa.list_(pa.bool_(), length))])
        self.sink = fs.open_output_stream(path)
        self.out = pa.ipc.new_file(self.sink, self.schema)
        self.buffer: list[np.ndarray] = []
        self.held = 0

    def _emit(self, ids: np.ndarray, valid: int) -> None:
        mask = np.arange(len(ids)) < valid
        lists = [pa.FixedSizeListArray.from_arrays(pa.array(x), self.length) for x in (ids.astype(self.dtype), mask)]
        self.out.write_batch(pa.RecordBatch.from_arrays(lists, schema=self.schema))

    def add(self, ids: np.ndarray) -> None:
        self.buffer.append(ids)
        self.held += len(ids)
        block = self.length * BATCH
        if self.held >= block:
            flat = np.concatenate(self.buffer)
            whole = len(flat) // block * block
            for k in range(0, whole, block):
                self._emit(flat[k : k + block], block)
            self.buffer, self.held = [flat[whole:]], len(flat) - whole

    def close(self) -> None:
        if self.held:
            flat = np.concatenate(self.buffer)
            pad = -len(flat) % self.length
            self._emit(np.concatenate([flat, np.zeros(pad, flat.dtype)]), len(flat))
        self.out.close()
        self.sink.close()


class SequenceReader:
    """Random access to the sequences of one shard."""

    def __init__(self, fs: pafs.FileSystem, path: str):
        self.file = pa.ipc.open_file(fs.open_input_file(path))
        self.length = self.file.schema.field("ids").type.list_size
        self.batches = self.file.num_record_batches

    def batch(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids, mask) of record batch ``k`` as matrices; ids is a view of the mapped file."""
        b = self.file.get_batch(k)
        ids = b.column(0).flatten().to_numpy().reshape(-1, self.length)
        return ids, b.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, self.length)

    def sequence(self, i: int) -> np.ndarray:
        return self.batch(i // BATCH)[0][i % BATCH]

    def stream(self) -> Iterator[np.ndarray]:
        """The ids that are not padding, a record batch at a time."""
        for k in range(self.batches):
            ids, mask = self.batch(k)
            flat = ids.reshape(-1)
            yield flat if mask[-1, -1] else flat[: int(mask.sum())]


def write_shards(docs: DataFrame, folder: str, tokenizer: str, length: int = LENGTH) -> list[tuple[int, str, int]]:
    """Write all documents; (shard, path without suffix, ids) per shard, a row per task."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        shard, fs_path = context.partitionId(), open_fs(folder)
        fs, base = fs_path
        fs.create_dir(base, recursive=True)
        enc = tokens.encoder(tokenizer)
        small = enc.size <= 1 << 16
        own = f"{base}/shard-{shard:06d}"
        temp = f"{own}.attempt-{context.taskAttemptId()}"
        out = SequenceWriter(fs, temp + ".arrow", length, np.uint16 if small else np.uint32)
        index = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64())])
        total = 0
        with fs.open_output_stream(temp + ".index.arrow") as sink, pa.ipc.new_file(sink, index) as rows:
            for batch in batches:
                texts = batch.column("text").to_pylist()
                for a, b in tokens.pieces(texts):
                    ids = enc.encode(texts[a:b])
                    sizes = np.array([len(x) for x in ids], np.int64)
                    for x in ids:
                        out.add(x)
                    starts = total + np.cumsum(sizes) - sizes
                    rows.write_batch(pa.RecordBatch.from_arrays([batch.column("doc_id").slice(a, b - a), pa.array(starts), pa.array(sizes)], schema=index))
                    total += int(sizes.sum())
        out.close()
        pa.default_memory_pool().release_unused()
        for suffix in (".arrow", ".index.arrow"):
            fs.move(temp + suffix, own + suffix)
        yield pa.RecordBatch.from_pydict({"shard": pa.array([shard], pa.int32()), "path": [own], "n_ids": pa.array([total], pa.int64())})

    shards = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    dealt = rows.repartitionByRange(shards, "doc_id").sortWithinPartitions("doc_id", "text")
    done = dealt.mapInArrow(write, "shard int, path string, n_ids long").collect()
    return sorted((r.shard, r.path, r.n_ids) for r in done)


def read_documents(spark: SparkSession, folder: str, shards: list[tuple[int, str, int]]) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, from the files alone."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = open_fs(folder)
        for batch in batches:
            for path, base in zip(batch.column("path").to_pylist(), batch.column("base").to_pylist()):
                stream = SequenceReader(fs, path + ".arrow").stream()
                have = np.zeros(0, np.uint16)
                at = 0
                index = pa.ipc.open_file(fs.open_input_file(path + ".index.arrow"))
                for k in range(index.num_record_batches):
                    rows = index.get_batch(k)
                    crcs = []
                    for n in rows.column("n_tokens").to_pylist():
                        while len(have) - at < n:
                            have, at = np.concatenate([have[at:], next(stream)]), 0
                        crcs.append(zlib.crc32(have[at : at + n].astype("<u4").tobytes()))
                        at += n
                    start = pa.array(rows.column("start").to_numpy() + base)
                    yield pa.RecordBatch.from_arrays([rows.column("doc_id"), start, rows.column("n_tokens"), pa.array(crcs, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    bases, total = [], 0
    for _, path, n in shards:
        bases.append((path, total))
        total += n
    out = "doc_id long, start long, n_tokens long, ids_crc32 long"
    if not bases:
        return spark.createDataFrame([], out)
    return spark.createDataFrame(bases, "path string, base long").repartition(len(bases)).mapInArrow(read, out)


def op4_token_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = common.scratch(spark, "token-file")
    shards = write_shards(common.table(spark, sf_dir, "documents"), folder, tokens.default_path())
    return read_documents(spark, folder, shards)


ORACLE_SQL: dict[str, str] = {}
