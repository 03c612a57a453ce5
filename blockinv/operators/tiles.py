"""Matrices as DataFrames of float64 tiles, and the conversions and small operators around them.

A tile row is (bi, bj, nr, nc, layout, data): block coordinates, logical shape, N for row-major
data, T where the transposed block is stored row-major. Absent tiles are zero. ``cells`` is the
relational face: (i, j, v).
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TILE = "bi int, bj int, nr int, nc int, layout string, data binary"
NAMES = ["bi", "bj", "nr", "nc", "layout", "data"]
ARROW = pa.schema([("bi", pa.int32()), ("bj", pa.int32()), ("nr", pa.int32()), ("nc", pa.int32()), ("layout", pa.string()), ("data", pa.binary())])


def block(nr: int, nc: int, layout: str, data: bytes) -> np.ndarray:
    """Logical block of a tile row, as a view."""
    flat = np.frombuffer(data, "<f8")
    return flat.reshape(nr, nc) if layout == "N" else flat.reshape(nc, nr).T


def row(bi: int, bj: int, a: np.ndarray, layout: str = "N") -> tuple:
    stored = a if layout == "N" else a.T
    return (bi, bj, a.shape[0], a.shape[1], layout, np.ascontiguousarray(stored, "<f8").tobytes())


def to_table(rows: list[tuple], extra: list[tuple[str, pa.DataType]] = ()) -> pa.Table:
    schema = pa.schema([*extra, *ARROW])
    cols = list(zip(*rows)) if rows else [[] for _ in schema]
    return pa.Table.from_arrays([pa.array(list(c), f.type) for c, f in zip(cols, schema)], schema=schema)


def blocks_of(table: pa.Table) -> Iterator[tuple[int, int, np.ndarray]]:
    cols = [table.column(c).to_pylist() for c in NAMES]
    for bi, bj, nr, nc, layout, data in zip(*cols):
        yield bi, bj, block(nr, nc, layout, data)


@dataclass(frozen=True)
class TileMatrix:
    df: DataFrame
    n_rows: int
    n_cols: int
    tile: int

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    @property
    def grid_rows(self) -> int:
        return math.ceil(self.n_rows / self.tile)

    @property
    def grid_cols(self) -> int:
        return math.ceil(self.n_cols / self.tile)

    def with_df(self, df: DataFrame) -> TileMatrix:
        return TileMatrix(df, self.n_rows, self.n_cols, self.tile)


@dataclass(frozen=True)
class GroupedMatrix(TileMatrix):
    """A matrix whose tiles ``make`` gives for groups of rows: a step can use them in the task that makes them."""

    rows: DataFrame
    keys: tuple[str, ...]
    make: Callable[[pa.Table], pa.Table]


def map_blocks(df: DataFrame, f: Callable[[int, int, np.ndarray], tuple | None]) -> DataFrame:
    """Narrow per-tile map; ``f`` gives a tile row or None."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [r for bi, bj, a in blocks_of(pa.Table.from_batches([batch])) if (r := f(bi, bj, a)) is not None]
            yield from to_table(rows).to_batches() or [pa.RecordBatch.from_pylist([], ARROW)]

    return df.select(*NAMES).mapInArrow(run, TILE)


# --- conversions -------------------------------------------------------------------------------
def from_cells(cells: DataFrame, n_rows: int, tile: int, n_cols: int | None = None) -> TileMatrix:
    """Pack (i, j, v) cells; missing cells are zero, null, NaN or repeated cells raise."""
    n_cols = n_cols or n_rows

    def pack(table: pa.Table) -> pa.Table:
        bi, bj = table.column("bi")[0].as_py(), table.column("bj")[0].as_py()
        a = np.zeros((min(tile, n_rows - bi * tile), min(tile, n_cols - bj * tile)))
        i, j = (table.column(c).to_numpy() for c in ("i", "j"))
        v = table.column("v").to_numpy()
        at = (i - bi * tile) * a.shape[1] + (j - bj * tile)
        if len(np.unique(at)) != len(at):
            raise ValueError("a cell occurs twice")
        if not np.isfinite(v).all():
            raise ValueError("null, NaN or infinite cell")
        a.reshape(-1)[at] = v
        return to_table([row(bi, bj, a)])

    keyed = cells.select(F.col("i").cast("long"), F.col("j").cast("long"), F.col("v").cast("double"))
    keyed = keyed.withColumn("bi", (F.col("i") / tile).cast("int")).withColumn("bj", (F.col("j") / tile).cast("int"))
    return TileMatrix(keyed.groupBy("bi", "bj").applyInArrow(pack, TILE), n_rows, n_cols, tile)


def to_cells(m: TileMatrix, drop_zero: bool = False) -> DataFrame:
    """(i long, j long, v double) of every stored tile."""
    tile = m.tile

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for bi, bj, a in blocks_of(pa.Table.from_batches([batch])):
                i, j = np.indices(a.shape)
                v = np.asarray(a).reshape(-1)
                at = np.flatnonzero(v) if drop_zero else np.arange(len(v))
                yield pa.RecordBatch.from_arrays([pa.array(i.reshape(-1)[at] + bi * tile), pa.array(j.reshape(-1)[at] + bj * tile), pa.array(v[at])], ["i", "j", "v"])

    return m.df.select(*NAMES).mapInArrow(run, "i long, j long, v double")


def from_rows(rows: DataFrame, n_rows: int, n_cols: int, tile: int) -> TileMatrix:
    """Pack (i long, vals array<double>) rows: grouped by block row, cut into tiles there."""

    def pack(table: pa.Table) -> pa.Table:
        bi = table.column("bi")[0].as_py()
        order = np.argsort(table.column("i").to_numpy(), kind="stable")
        a = np.stack([np.asarray(x, float) for x in table.column("vals").to_numpy()])[order]
        return to_table([row(bi, c // tile, a[:, c : c + tile]) for c in range(0, n_cols, tile)])

    keyed = rows.select(F.col("i").cast("long"), F.col("vals").cast("array<double>")).withColumn("bi", (F.col("i") / tile).cast("int"))
    return TileMatrix(keyed.groupBy("bi").applyInArrow(pack, TILE), n_rows, n_cols, tile)


def to_rows(m: TileMatrix) -> DataFrame:
    """(i long, vals array<double>), one row per matrix row."""
    tile, width = m.tile, m.n_cols

    def cut(table: pa.Table) -> pa.Table:
        parts = {bj: (bi, a) for bi, bj, a in blocks_of(table)}
        bi, first = next(iter(parts.values()))
        full = np.zeros((first.shape[0], width))
        for bj, (_, a) in parts.items():
            full[:, bj * tile : bj * tile + a.shape[1]] = a
        return pa.table({"i": pa.array(np.arange(len(full)) + bi * tile), "vals": pa.array(list(full), pa.list_(pa.float64()))})

    return m.df.groupBy("bi").applyInArrow(cut, "i long, vals array<double>")


DRIVER_BYTES = 256 << 20


def collect(m: TileMatrix, most: int = DRIVER_BYTES) -> np.ndarray:
    """Dense array on the driver, of ``most`` bytes at most."""
    if m.n_rows * m.n_cols * 8 > most:
        raise ValueError("matrix too large for the driver")
    out = np.zeros((m.n_rows, m.n_cols))
    for bi, bj, a in blocks_of(m.df.select(*NAMES).toArrow()):
        out[bi * m.tile : bi * m.tile + a.shape[0], bj * m.tile : bj * m.tile + a.shape[1]] = a
    return out


def from_array(spark: SparkSession, a: np.ndarray, tile: int) -> TileMatrix:
    rows = [row(i // tile, j // tile, a[i : i + tile, j : j + tile]) for i in range(0, a.shape[0], tile) for j in range(0, a.shape[1], tile)]
    return TileMatrix(spark.createDataFrame(rows, TILE), a.shape[0], a.shape[1], tile)


# --- operators ---------------------------------------------------------------------------------
def transpose(m: TileMatrix) -> TileMatrix:
    """Swaps coordinates and flips the layout flag; no data moves."""
    df = m.df.select(
        F.col("bj").alias("bi"), F.col("bi").alias("bj"), F.col("nc").alias("nr"), F.col("nr").alias("nc"),
        F.when(F.col("layout") == "N", "T").otherwise("N").alias("layout"), "data",
    )
    return TileMatrix(df, m.n_cols, m.n_rows, m.tile)


def view(m: TileMatrix, row0: int, row1: int, col0: int, col1: int) -> TileMatrix:
    """Block of tile ranges, start included and end not; only a filter on stored coordinates."""
    df = m.df.where((F.col("bi") >= row0) & (F.col("bi") < row1) & (F.col("bj") >= col0) & (F.col("bj") < col1))
    df = df.select((F.col("bi") - row0).alias("bi"), (F.col("bj") - col0).alias("bj"), *NAMES[2:])
    return TileMatrix(df, min(row1 * m.tile, m.n_rows) - row0 * m.tile, min(col1 * m.tile, m.n_cols) - col0 * m.tile, m.tile)


def _combine(f: Callable[[list[tuple[float, np.ndarray]]], np.ndarray]):
    def run(table: pa.Table) -> pa.Table:
        weights = table.column("weight").to_pylist()
        found = list(blocks_of(table))
        return to_table([row(found[0][0], found[0][1], f([(w, a) for w, (_, _, a) in zip(weights, found)]))])

    return run


def axpy(parts: list[tuple[float, TileMatrix]]) -> TileMatrix:
    """Weighted sum of matrices of one shape: tiles that exist on one side only pass through."""
    df = None
    for weight, m in parts:
        one = m.df.select(*NAMES, F.lit(float(weight)).alias("weight"))
        df = one if df is None else df.unionByName(one)
    added = df.groupBy("bi", "bj").applyInArrow(_combine(lambda xs: sum(w * a for w, a in xs)), TILE)
    return parts[0][1].with_df(added)


def add(x: TileMatrix, y: TileMatrix) -> TileMatrix:
    return axpy([(1, x), (1, y)])


def subtract(x: TileMatrix, y: TileMatrix) -> TileMatrix:
    return axpy([(1, x), (-1, y)])


def scale(m: TileMatrix, by: float) -> TileMatrix:
    return m.with_df(map_blocks(m.df, lambda bi, bj, a: row(bi, bj, a * by)))


def identity(spark: SparkSession, n: int, tile: int) -> TileMatrix:
    """Diagonal tiles of the identity, generated where they are needed."""
    ids = spark.range(math.ceil(n / tile)).select(F.col("id").cast("int").alias("b"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from to_table([row(b, b, np.eye(min(tile, n - b * tile))) for b in batch.column(0).to_pylist()]).to_batches() or [pa.RecordBatch.from_pylist([], ARROW)]

    return TileMatrix(ids.mapInArrow(run, TILE), n, n, tile)


def shift_diag(m: TileMatrix, by: float) -> TileMatrix:
    """m + by * I."""
    return axpy([(1, m), (by, identity(m.spark, m.n_rows, m.tile))])


def hstack(x: TileMatrix, y: TileMatrix) -> TileMatrix:
    """[x | y]; x must end at a tile edge."""
    if x.n_cols % x.tile or x.n_rows != y.n_rows or x.tile != y.tile:
        raise ValueError("shapes do not fit")
    moved = y.df.withColumn("bj", F.col("bj") + x.grid_cols)
    return TileMatrix(x.df.select(*NAMES).unionByName(moved.select(*NAMES)), x.n_rows, x.n_cols + y.n_cols, x.tile)


def vstack(x: TileMatrix, y: TileMatrix) -> TileMatrix:
    return transpose(hstack(transpose(x), transpose(y)))


def permute_columns(m: TileMatrix, target: np.ndarray) -> TileMatrix:
    """Column j of ``m`` becomes column target[j]; rows of tiles are rebuilt on their own."""
    tile, width = m.tile, m.n_cols

    def run(table: pa.Table) -> pa.Table:
        found = list(blocks_of(table))
        bi, height = found[0][0], found[0][2].shape[0]
        full = np.zeros((height, width))
        for _, bj, a in found:
            full[:, target[bj * tile : bj * tile + a.shape[1]]] = a
        return to_table([row(bi, c // tile, full[:, c : c + tile]) for c in range(0, width, tile)])

    return m.with_df(m.df.groupBy("bi").applyInArrow(run, TILE))


def permute_rows(m: TileMatrix, target: np.ndarray) -> TileMatrix:
    return transpose(permute_columns(transpose(m), target))


def diag_reciprocal(m: TileMatrix) -> TileMatrix:
    """Inverse of a diagonal matrix: O(n)."""

    def f(bi: int, bj: int, a: np.ndarray):
        return row(bi, bj, np.diag(1 / np.diag(a))) if bi == bj else None

    return m.with_df(map_blocks(m.df, f))


def matvec(m: TileMatrix, vec: DataFrame) -> DataFrame:
    """(i long, v double): m times vec(i, v); products are summed per tile before the shuffle."""
    tile = m.tile
    parts = vec.groupBy((F.col("i") / tile).cast("int").alias("bj")).agg(F.array_sort(F.collect_list(F.struct("i", "v"))).alias("x"))
    joined = m.df.join(parts.select("bj", F.col("x.v").alias("x"), F.col("x.i").alias("at")), "bj")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            t = pa.Table.from_batches([batch])
            for (bi, bj, a), x, at in zip(blocks_of(t), t.column("x").to_pylist(), t.column("at").to_pylist()):
                v = np.zeros(a.shape[1])
                v[np.array(at, int) - bj * tile] = x
                y = a @ v
                total[bi] = total[bi] + y if bi in total else y
        for bi, y in total.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(y)) + bi * tile), pa.array(y)], ["i", "v"])
        if not total:
            yield pa.RecordBatch.from_arrays([pa.array([], pa.int64()), pa.array([], pa.float64())], ["i", "v"])

    out = joined.select(*NAMES, "x", "at").mapInArrow(run, "i long, v double")
    return out.groupBy("i").agg(F.sum("v").alias("v"))


def zeros(spark: SparkSession, n: int, tile: int) -> TileMatrix:
    """n x n zero tiles."""
    return scale(identity(spark, n, tile), 0.0)


def diagonal(spark: SparkSession, values: np.ndarray, tile: int) -> TileMatrix:
    """Diagonal matrix of ``values``; only diagonal tiles are stored."""
    rows = [row(k // tile, k // tile, np.diag(values[k : k + tile])) for k in range(0, len(values), tile)]
    return TileMatrix(spark.createDataFrame(rows, TILE), len(values), len(values), tile)


def block_times(m: TileMatrix, x: np.ndarray) -> np.ndarray:
    """m @ x for a few columns that fit the driver; they are sent to the executors, products are summed per task."""
    tile, n, width = m.tile, m.n_rows, x.shape[1]
    if max(n, m.n_cols) * width * 8 > DRIVER_BYTES:
        raise ValueError("too many vectors for the driver")
    sent = m.spark.sparkContext.broadcast(x)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for bi, bj, a in blocks_of(pa.Table.from_batches([batch])):
                y = a @ sent.value[bj * tile : bj * tile + a.shape[1]]
                total[bi] = total[bi] + y if bi in total else y
        yield from to_table([row(bi, 0, y) for bi, y in total.items()]).to_batches() or [pa.RecordBatch.from_pylist([], ARROW)]

    out = np.zeros((n, width))
    for r in m.df.select(*NAMES).mapInArrow(run, TILE).toLocalIterator():
        out[r.bi * tile : r.bi * tile + r.nr] += block(r.nr, r.nc, r.layout, bytes(r.data))
    sent.unpersist()
    return out


def validate_square(cells: DataFrame, n: int | None = None) -> int:
    """Order of a square cell table; raises for empty, rectangular, null, NaN or repeated cells and missing diagonal."""
    facts = cells.agg(
        F.max("i").alias("i"), F.max("j").alias("j"), F.count("*").alias("n"), F.count_distinct("i", "j").alias("d"), F.count_distinct(F.when(F.col("i") == F.col("j"), F.col("i"))).alias("diagonal"),
        F.sum(F.when(F.col("v").isNull() | F.isnan("v"), 1).otherwise(0)).alias("bad"), F.least(F.min("i"), F.min("j")).alias("low"),
    ).first()
    if not facts.n:
        raise ValueError("empty matrix")
    order = n or max(facts.i, facts.j) + 1
    if facts.low < 0 or max(facts.i, facts.j) >= order or (n is None and facts.i != facts.j):
        raise ValueError("matrix is not square")
    if facts.d != facts.n:
        raise ValueError("a cell occurs twice")
    if facts.bad:
        raise ValueError("null or NaN cell")
    if facts.diagonal < 1:
        raise ValueError("no diagonal cell")
    return order
