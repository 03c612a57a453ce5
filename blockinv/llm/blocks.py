"""Documents packed into blocks, and the exchange that tells blocks which hashes they share.

A block is one row: the documents of one task, a few megabytes of text at a time. The block table
is bucketed by block number, so later joins on the block move only the small side, and a block's
text is never shuffled. A hash occurs in at most one entry per block (blocks reduce their own
first), so no hash is hot; hashes are dealt to tasks by value.
"""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SIZE = 4 << 20


def pack(spark: SparkSession, docs: DataFrame, size: int = SIZE) -> DataFrame:
    """Block table (block, ids, sizes, text, rest): ids int64 and sizes int64 as bytes, rest an Arrow stream
    of the other columns in order.

    A null doc_id is written as the largest long, so that it never counts as smaller.
    """
    columns = [c for c in docs.columns if c != "text"]
    others = [f"c{k}" for k in range(len(columns))]  # names of the table never meet ours
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit((1 << 63) - 1)).alias("_id"), F.col("text").cast("string").alias("_text"), *(F.col(c).alias(o) for c, o in zip(columns, others)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 32
        parts: list[tuple[pa.RecordBatch, list[bytes]]] = []
        held = 0

        def close() -> pa.RecordBatch:
            nonlocal number
            text = [t for _, ts in parts for t in ts]
            rest = pa.Table.from_batches([b.select(others) for b, _ in parts]) if others else None
            sink = pa.BufferOutputStream()
            if rest is not None:
                with pa.ipc.new_stream(sink, rest.schema) as out:
                    out.write_table(rest)
            ids = np.concatenate([b.column("_id").to_numpy() for b, _ in parts]).astype("<i8")
            row = [number, ids.tobytes(), np.array([len(t) for t in text], "<i8").tobytes(), b"".join(text), sink.getvalue().to_pybytes()]
            number += 1
            kinds = [pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array([x], k) for x, k in zip(row, kinds)], ["block", "ids", "sizes", "text", "rest"])

        for batch in batches:
            texts = [x or b"" for x in batch.column("_text").cast(pa.binary()).to_pylist()]
            start = 0
            for k, t in enumerate(texts):
                held += len(t) + 64
                if held >= size or k + 1 == len(texts):
                    parts.append((batch.slice(start, k + 1 - start), texts[start : k + 1]))
                    start = k + 1
                if held >= size:
                    yield close()
                    parts, held = [], 0
        if parts:
            yield close()

    name = f"blocks_{uuid.uuid4().hex}"
    made = rows.mapInArrow(run, "block long, ids binary, sizes binary, text binary, rest binary")
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    made.write.option("compression", "zstd").bucketBy(buckets, "block").saveAsTable(name)

    def gone() -> None:
        try:
            spark.sql(f"DROP TABLE IF EXISTS {name}")
        except Exception:  # the session may already be gone
            pass

    atexit.register(gone)
    return spark.table(name)


def with_blocks(table: DataFrame, other: DataFrame, how: str = "left") -> DataFrame:
    """Join on the block; only ``other`` is dealt."""
    return table.join(other.hint("shuffle_hash"), "block", how)


def narrow(hashes: np.ndarray) -> bytes:
    """The low 48 bits of each hash, byte by byte of all hashes (equal ones only look shared, which verification settles)."""
    return hashes.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].T.tobytes()


def widened(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(data, np.uint8).reshape(6, -1).T
    return out.reshape(-1).view("<u8")


def by_bucket(block: int, hashes: np.ndarray, buckets: int, *more: np.ndarray) -> Iterator[tuple]:
    """(bucket, block, 6 bytes a hash, bytes of more...) rows of one block, dealt by value."""
    bucket = (hashes >> np.uint64(33)) % np.uint64(buckets)
    order = np.argsort(bucket.astype(np.uint16) if buckets <= 1 << 16 else bucket, kind="stable")
    found, edges = np.unique(bucket[order], return_index=True)
    for b, s, e in zip(found.tolist(), edges, [*edges[1:], len(order)]):
        at = order[s:e]
        yield (b, block, narrow(hashes[at]), *(m[at].tobytes() for m in more))


def rows_of(rows: list[tuple], names: list[str], kinds: list[pa.DataType]) -> pa.RecordBatch:
    cols = list(zip(*rows)) if rows else [[] for _ in names]
    return pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(cols, kinds)], names)


def grouped(batches: Iterator[pa.RecordBatch], key: str = "bucket") -> Iterator[pa.Table]:
    """Tables of the runs of equal ``key`` in a sorted stream."""
    held: list[pa.RecordBatch] = []
    current = None
    for batch in batches:
        keys = batch.column(key).to_numpy(zero_copy_only=False)
        edges = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)] if len(keys) else []
        for a, b in zip(edges, edges[1:]):
            if held and keys[a] != current:
                yield pa.Table.from_batches(held)
                held = []
            current = keys[a]
            held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)


HOT = 256  # rows


def buckets_for(spark: SparkSession, table: DataFrame, share: int) -> int:
    """Buckets of an exchange: a bucket for ``share`` blocks, two a task at least."""
    return max(2 * int(spark.conf.get("spark.sql.shuffle.partitions")), -(-table.select("block").count() // share))


def dealt(spark: SparkSession, rows: DataFrame, buckets: int) -> DataFrame:
    """Rows in tasks by bucket, sorted; a task gets a few buckets however many there are."""
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), buckets // 4)
    return rows.repartition(tasks, "bucket").sortWithinPartitions("bucket")


def counted(counts: np.ndarray) -> np.ndarray:
    """A byte for each count; more than 255 is written as 255."""
    return np.minimum(counts, 255).astype(np.uint8)


def shared(spark: SparkSession, hashes: DataFrame, buckets: int, most: int = HOT) -> DataFrame:
    """From (bucket, block, hashes, several) rows: (block, parts, hot) with the hashes that occur in
    another block or are flagged; ``hot`` has those with ``most`` or more rows in all blocks.

    ``several`` holds a byte per hash: 0 if the block has it in one document only (one row), else its rows there.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in grouped(batches):
            own = [widened(x) for x in table.column("hashes").to_pylist()]
            flag = np.concatenate([np.frombuffer(x, np.uint8) for x in table.column("several").to_pylist()])
            every = np.concatenate(own)
            order = np.argsort(every)
            first = common_start(every[order])
            size = np.diff(np.append(np.flatnonzero(first), len(order)))
            rows_there = np.add.reduceat(np.maximum(flag[order], 1).astype(np.int64), np.flatnonzero(first))
            many = np.repeat((size > 1) | (np.maximum.reduceat(flag[order], np.flatnonzero(first)) > 0), size)
            hit, hot = np.zeros(len(every), bool), np.zeros(len(every), bool)
            hit[order] = many
            hot[order] = np.repeat(rows_there >= most, size)
            edges = np.cumsum([0, *map(len, own)])
            rows = [(b, narrow(h[hit[s:e]]), narrow(h[hot[s:e]])) for b, h, s, e in zip(table.column("block").to_pylist(), own, edges, edges[1:]) if hit[s:e].any()]
            yield rows_of(rows, ["block", "part", "hot"], [pa.int64(), pa.binary(), pa.binary()])

    found = dealt(spark, hashes, buckets).mapInArrow(run, "block long, part binary, hot binary")
    return found.groupBy("block").agg(F.collect_list("part").alias("parts"), F.collect_list("hot").alias("hot"))


def common_start(values: np.ndarray) -> np.ndarray:
    first = np.ones(len(values), bool)
    first[1:] = values[1:] != values[:-1]
    return first


def joined_parts(parts: list[bytes] | None) -> np.ndarray:
    """Sorted hashes from the parts that ``shared`` sent to a block."""
    return np.sort(np.concatenate([np.zeros(0, np.uint64), *map(widened, parts or [])]))


def member(values: np.ndarray, pool: np.ndarray) -> np.ndarray:
    """True where the low 48 bits of a value are in the sorted ``pool``."""
    if not len(pool):
        return np.zeros(len(values), bool)
    values = values & np.uint64((1 << 48) - 1)
    return pool[np.minimum(np.searchsorted(pool, values), len(pool) - 1)] == values
