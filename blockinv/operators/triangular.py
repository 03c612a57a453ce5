"""Inverses of the triangular factors; the upper one is inverted as its transpose, a lower triangle."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from blockinv.functions import kernels
from blockinv.operators import lu, multiply, tiles
from blockinv.operators.tiles import NAMES, TILE, TileMatrix
from blockinv.plans.store import Store

NODE = "node string, " + TILE


def _union(low: TileMatrix, up_t: TileMatrix):
    return low.df.select(F.lit("L").alias("tri"), *NAMES).unionByName(up_t.df.select(F.lit("U").alias("tri"), *NAMES))


def _split(df, m: TileMatrix) -> tuple[TileMatrix, TileMatrix]:
    """(L^-1, U^-1) from inverses tagged by triangle; U^-1 is the transpose of what was inverted."""
    own = m.with_df(df.where("tri = 'L'").select(*NAMES))
    return own, tiles.transpose(m.with_df(df.where("tri = 'U'").select(*NAMES)))


def columns(low: TileMatrix, up_t: TileMatrix, m0: int, r0: int, r1: int) -> tuple[TileMatrix, TileMatrix]:
    """Columns of both inverses dealt cyclically, half the workers on each; a worker gets the whole triangle."""
    tile, n = low.tile, low.n_rows
    half = max(1, min(m0 // 2, r1 - r0))
    df = _union(low, up_t).withColumn("worker", multiply.copies(half))

    def run(table: pa.Table) -> pa.Table:
        tri, worker = table.column("tri")[0].as_py(), table.column("worker")[0].as_py()
        parts = {(bi, bj): a for bi, bj, a in tiles.blocks_of(table)}
        full = lu.assemble(parts, r0, r1, r0, r1, tile, n)
        mine = np.arange(worker, len(full), half)
        got = kernels.lower_inverse_columns(full, mine, unit=tri == "L")
        rows = []
        for b in range(r0, r1):  # the worker's columns of one tile column, to be put between the others'
            at = (mine // tile) == b - r0
            if at.any():
                narrow = np.ascontiguousarray(got[:, at])
                rows += [(tri, worker, bi, b, *tiles.row(bi, b, narrow[(bi - r0) * tile : (bi - r0 + 1) * tile])[2:]) for bi in range(b, r1)]
        return tiles.to_table(rows, [("tri", pa.string()), ("worker", pa.int32())])

    def merge(table: pa.Table) -> pa.Table:
        found = list(zip(table.column("worker").to_pylist(), tiles.blocks_of(table)))
        _, (bi, bj, a) = found[0]
        whole = np.zeros((a.shape[0], min(tile, n - bj * tile)))
        for worker, (_, _, a) in found:
            whole[:, (worker - (bj - r0) * tile) % half :: half] = a
        return tiles.to_table([(table.column("tri")[0].as_py(), *tiles.row(bi, bj, whole))], [("tri", pa.string())])

    parts = df.groupBy("tri", "worker").applyInArrow(run, "tri string, worker int, " + TILE)
    return _split(parts.groupBy("tri", "bi", "bj").applyInArrow(merge, "tri string, " + TILE), low)


def recursive(low: TileMatrix, up_t: TileMatrix, r0: int, r1: int, grid=None, store: Store | None = None, name: str = "triangles") -> tuple[TileMatrix, TileMatrix]:
    """Both inverses from the diagonal outwards: at each level all pairs of neighbours are joined by
    two block-wrap products, -Z C X, so no task holds more than strips of one pair. Every level is
    stored, as the next one reads it three times."""
    store = store or Store(low.spark)
    both = _union(low, up_t)

    def invert_tile(table: pa.Table) -> pa.Table:
        tri = table.column("tri")[0].as_py()
        rows = []
        for bi, bj, a in tiles.blocks_of(table):
            rows.append((tri, *tiles.row(bi, bj, kernels.solve_lower(np.asarray(a), np.eye(len(a)), unit=tri == "L"))))
        return tiles.to_table(rows, [("tri", pa.string())])

    inv = both.where("bi = bj").groupBy("tri", "bi").applyInArrow(invert_tile, "tri string, " + TILE)
    inv = store.put(f"{name}/diagonal", inv)
    size = 1
    while size < r1 - r0:
        own, other = F.floor((F.col("bi") - r0) / size), F.floor((F.col("bj") - r0) / size)
        pair = F.concat_ws("-", "tri", F.floor((F.col("bi") - r0) / (2 * size)).cast("string")).alias("node")
        c = both.where((own % 2 == 1) & (other == own - 1)).select(pair, *NAMES)
        x = inv.where((own % 2 == 0) & (other == own)).select(pair, *NAMES)
        z = inv.where((own % 2 == 1) & (other == own)).select(pair, *NAMES)
        cx = multiply.block_wrap(low.with_df(c), low.with_df(x), grid, "cyclic", node=True)
        zcx = multiply.block_wrap(low.with_df(z), cx, grid, "cyclic", sign=-1.0, node=True)
        new = store.put(f"{name}/level-{size}", zcx.df.select(F.substring_index("node", "-", 1).alias("tri"), *NAMES))
        inv = inv.unionByName(new)
        size *= 2
    return _split(inv, low)


def invert_pair(f: lu.Factors, method: str = "columns", m0: int | None = None, rows: tuple[int, int] | None = None, grid=None, store: Store | None = None, name: str = "triangles") -> tuple[TileMatrix, TileMatrix]:
    """(L^-1, U^-1) of the factors of tiles [rows)."""
    low, up_t = lu.lower(f), tiles.transpose(lu.upper(f))
    r0, r1 = rows or (0, low.grid_rows)
    if method == "recursive":
        return recursive(low, up_t, r0, r1, grid, store, name)
    return columns(low, up_t, m0 or low.spark.sparkContext.defaultParallelism, r0, r1)
