"""Helpers that several corpus operators share.

Everything here is bounded per task: batches are streamed, links are reduced to spanning
forests before they leave a task, and the component search runs as DataFrame joins.
"""

from __future__ import annotations

import atexit
import math
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_DIR: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``; a temporary one where that is unset (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _OWN_DIR:
        _OWN_DIR[app] = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(_OWN_DIR[app])
    return _OWN_DIR[app]


def remove_at_exit(spark: SparkSession, path: str) -> None:
    """Delete ``path`` (any Hadoop file system) when the driver ends."""

    def gone() -> None:
        try:
            jvm = spark.sparkContext._jvm
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the session may already be gone; leftovers are only temporary files
            pass

    atexit.register(gone)


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder name below the shared folder, removed when the driver ends."""
    shared_dir(spark)
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    remove_at_exit(spark, path)
    return path


def stash(spark: SparkSession, df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and survives lost executors."""
    path = scratch(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def keep(spark: SparkSession, df: DataFrame) -> DataFrame:
    """Eager reliable checkpoint, for small tables."""
    shared_dir(spark)
    return df.checkpoint(True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(name: str, columns: list[str]) -> str:
    """``name``, with underscores added until no column has it."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def texts_of(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    """UTF-8 bytes of a text column, null as empty."""
    col = batch.column(column)
    if not pa.types.is_large_binary(col.type) and not pa.types.is_binary(col.type):
        col = col.cast(pa.binary())
    return [x or b"" for x in col.to_pylist()]


def same_start(keys: list[np.ndarray]) -> np.ndarray:
    """True where a row of lexicographically sorted ``keys`` differs from the one before it."""
    first = np.ones(len(keys[0]), bool)
    if len(first) > 1:
        first[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
    return first


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links (u, v) reduced to (node, smallest node of its component), without the roots themselves."""
    if not len(u):
        return u, v
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        while not np.array_equal(new, step := new[new]):
            new = step
        if np.array_equal(new, root):
            break
        root = new
    moved = root != np.arange(len(nodes))
    return nodes[moved], nodes[root[moved]]


def forest_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """mapInArrow body over (u long, v long): keeps a spanning forest of what the task has seen."""
    u = v = np.zeros(0, np.int64)
    for batch in batches:
        u = np.concatenate([u, batch.column(0).to_numpy(zero_copy_only=False)])
        v = np.concatenate([v, batch.column(1).to_numpy(zero_copy_only=False)])
        if len(u) > 1_000_000:
            u, v = forest(u, v)
            if len(u) > 500_000:  # nodes of one task without bound: hand them on
                yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])
                u = v = np.zeros(0, np.int64)
    u, v = forest(u, v)
    yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])


def components(spark: SparkSession, links: DataFrame) -> DataFrame:
    """Connected components of ``links`` (u long, v long): (node, component), component = smallest node.

    Alternating star contraction. Per node only a minimum is aggregated (combined before the
    shuffle), the rewiring is an inner join that adaptive execution may split where a hub is hot.
    Nodes without links do not appear. Self links are ignored. Rounds go on until nothing changes; every
    round that changes anything lowers some node's target, so they come to an end.
    """
    star = keep(spark, links.where("u <> v").mapInArrow(forest_batches, "u long, v long").distinct())
    mark = None
    while True:
        both = star.select("u", "v").unionByName(star.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
        down = large.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
        least = down.groupBy("u").agg(F.min("v").alias("m"))
        small = down.join(least, "u")
        star = small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v")))
        star = keep(spark, star.where("u <> v").distinct())
        new = star.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(new) == mark:
            break
        mark = tuple(new)
    return star.select(F.col("u").alias("node"), F.col("v").alias("component"))


def blocks_for(rows: int, per_block: int, least: int = 1) -> int:
    return max(least, math.ceil(rows / per_block))


def finite_vector(column: str) -> Column:
    """True for vectors that are not null and hold only finite numbers (an empty one does)."""
    inf = F.lit(float("inf"))
    fine = F.forall(column, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < inf))
    return F.col(column).isNotNull() & F.coalesce(fine, F.lit(False))


def padded(column: pa.Array, width: int, dtype=np.float64) -> np.ndarray:
    """A list column as a matrix of ``width`` columns; shorter lists are filled with zeros."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    sizes = np.diff(column.offsets.to_numpy(zero_copy_only=False).astype(np.int64))
    if n and (sizes == width).all():
        return flat.reshape(n, width).astype(dtype)
    out = np.zeros((n, width), dtype)
    row = np.repeat(np.arange(n), sizes)
    out[row, np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = flat
    return out
