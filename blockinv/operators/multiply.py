"""Products of tile matrices, by how operands travel.

wrap: workers form an f1 x f2 grid; a cell gets 1/f1 of the rows of X and 1/f2 of the columns of Y,
so (f1 + f2) n^2 elements are read. strip: each worker gets a strip of X and all of Y, (m0 + 1) n^2.
broadcast: Y is sent once to every executor, only below a checked size. k_sliced: a wrap whose
contraction is cut as well, so that a cell's operands fit memory. contraction: join on the inner
index, a baseline that shuffles every partial product.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockinv.functions import kernels
from blockinv.operators import tiles
from blockinv.operators.tiles import NAMES, TILE, TileMatrix
from blockinv.plans import planner

BROADCAST_BYTES = 256 << 20


def dealt(block: str, parts: int, count: int, deal: str) -> Column:
    """Worker coordinate of a block index."""
    if deal == "cyclic":
        return F.pmod(F.col(block), F.lit(parts)).cast("int")
    return F.floor(F.col(block) * parts / count).cast("int")


def copies(parts: int) -> Column:
    return F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))


def cell_product(xs: dict, ys: dict, minus: dict | None, sign: float, layout: str) -> list[tuple]:
    """Tiles of sign * X Y, or of minus - X Y, for the blocks of one cell."""
    by_k: dict[int, list] = defaultdict(list)
    for (k, bj), b in ys.items():
        by_k[k].append((bj, b))
    total: dict[tuple[int, int], np.ndarray] = {}
    for (bi, k), a in xs.items():
        for bj, b in by_k.get(k, ()):
            part = kernels.gemm(a, b.T)
            at = (bi, bj)
            if at in total:
                total[at] += part
            else:
                total[at] = part
    if minus is not None:
        for at, a in minus.items():
            total[at] = a - total[at] if at in total else np.array(a)
        return [tiles.row(*at, a, layout) for at, a in total.items()]
    return [tiles.row(*at, sign * a, layout) for at, a in total.items()]


def _cell(sign: float, layout: str, keep_node: bool):
    def run(table: pa.Table) -> pa.Table:
        side: dict[str, dict] = {"X": {}, "Y": {}, "C": {}}
        for role, (bi, bj, a) in zip(table.column("side").to_pylist(), tiles.blocks_of(table)):
            side[role][bi, bj] = a
        rows = cell_product(side["X"], side["Y"], side["C"] or None, sign, layout)
        if keep_node:
            node = table.column("node")[0].as_py()
            return tiles.to_table([(node, *r) for r in rows], [("node", pa.string())])
        return tiles.to_table(rows)

    return run


def replicated(x: TileMatrix, y: TileMatrix, grid: tuple[int, int], deal: str, minus: TileMatrix | None = None, node: bool = False) -> DataFrame:
    """Both operands (and the minuend) with the coordinates of the cells that read them."""
    f1, f2 = grid
    extra = ["node"] if node else []
    left = x.df.select(*NAMES, *extra, F.lit("X").alias("side"), dealt("bi", f1, x.grid_rows, deal).alias("g1"), copies(f2).alias("g2"))
    right = y.df.select(*NAMES, *extra, F.lit("Y").alias("side"), dealt("bj", f2, y.grid_cols, deal).alias("g2"), copies(f1).alias("g1"))
    df = left.unionByName(right)
    if minus is not None:
        own = minus.df.select(*NAMES, *extra, F.lit("C").alias("side"), dealt("bi", f1, x.grid_rows, deal).alias("g1"), dealt("bj", f2, y.grid_cols, deal).alias("g2"))
        df = df.unionByName(own)
    return df


def default_grid(m: TileMatrix) -> tuple[int, int]:
    """Grid for the session's parallelism, no finer than the tiles."""
    f1, f2 = planner.grid(max(1, m.spark.sparkContext.defaultParallelism))
    return max(1, min(f1, m.grid_rows)), max(1, min(f2, m.grid_cols))


def block_wrap(x: TileMatrix, y: TileMatrix, grid: tuple[int, int] | None = None, deal: str = "contiguous", minus: TileMatrix | None = None, sign: float = 1.0, layout: str = "N", node: bool = False) -> TileMatrix:
    """X Y, or ``minus`` - X Y; with ``node`` both carry a node column and blocks of equal node meet."""
    df = replicated(x, y, grid or default_grid(x), deal, minus, node)
    keys = ["node", "g1", "g2"] if node else ["g1", "g2"]
    out = df.groupBy(*keys).applyInArrow(_cell(sign, layout, node), ("node string, " if node else "") + TILE)
    return TileMatrix(out, x.n_rows, y.n_cols, x.tile)


def updated(pair: DataFrame, rest: TileMatrix, grid: tuple[int, int], deal: str) -> DataFrame:
    """Operands of rest - L2' U2 with the cells that read them. ``pair`` has rows of roles L and U; it is not
    filtered, so that a plan that also writes it shuffles it once."""
    f1, f2 = grid
    low = F.col("role") == "L"
    own = F.when(low, dealt("bi", f1, rest.grid_rows, deal)).otherwise(dealt("bj", f2, rest.grid_cols, deal))
    df = pair.select(*NAMES, F.when(low, "X").otherwise("Y").alias("side"), own.alias("own"), F.explode(F.sequence(F.lit(0), F.when(low, f2 - 1).otherwise(f1 - 1))).alias("other"))
    first = F.col("side") == "X"
    df = df.select(*NAMES, "side", F.when(first, F.col("own")).otherwise(F.col("other")).alias("g1"), F.when(first, F.col("other")).otherwise(F.col("own")).alias("g2"))
    return df.unionByName(rest.df.select(*NAMES, F.lit("C").alias("side"), dealt("bi", f1, rest.grid_rows, deal).alias("g1"), dealt("bj", f2, rest.grid_cols, deal).alias("g2")))


def naive_strip(x: TileMatrix, y: TileMatrix, m0: int | None = None, minus: TileMatrix | None = None, sign: float = 1.0, layout: str = "N") -> TileMatrix:
    m0 = min(m0 or x.spark.sparkContext.defaultParallelism, x.grid_rows)
    return block_wrap(x, y, (m0, 1), "contiguous", minus, sign, layout)


def k_sliced(x: TileMatrix, y: TileMatrix, f1: int, f2: int, s: int) -> TileMatrix:
    """Wrap with the contraction in ``s`` slices; partial tiles are added up afterwards."""
    slice_x = F.floor(F.col("bj") * s / x.grid_cols).cast("string").alias("node")
    slice_y = F.floor(F.col("bi") * s / y.grid_rows).cast("string").alias("node")
    parts = block_wrap(x.with_df(x.df.select(*NAMES, slice_x)), y.with_df(y.df.select(*NAMES, slice_y)), (f1, f2), node=True)
    return summed(parts)


def summed(parts: TileMatrix) -> TileMatrix:
    """Tiles of equal coordinates added up."""

    def run(table: pa.Table) -> pa.Table:
        found = list(tiles.blocks_of(table))
        return tiles.to_table([tiles.row(found[0][0], found[0][1], sum(a for *_, a in found))])

    return parts.with_df(parts.df.groupBy("bi", "bj").applyInArrow(run, TILE))


def contraction(x: TileMatrix, y: TileMatrix) -> TileMatrix:
    """Join on the inner block index, multiply pairs, add up; shuffles all partial products."""
    left = x.df.select(F.col("bi"), F.col("bj").alias("k"), *[F.col(c).alias(f"x_{c}") for c in NAMES[2:]])
    right = y.df.select(F.col("bi").alias("k"), "bj", *[F.col(c).alias(f"y_{c}") for c in NAMES[2:]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = {c: batch.column(c).to_pylist() for c in batch.schema.names}
            rows = []
            for k in range(batch.num_rows):
                a, b = (tiles.block(*(cols[f"{s}_{c}"][k] for c in NAMES[2:])) for s in "xy")
                rows.append(tiles.row(cols["bi"][k], cols["bj"][k], a @ b))
            yield from tiles.to_table(rows).to_batches() or [pa.RecordBatch.from_pylist([], tiles.ARROW)]

    parts = left.join(right, "k").mapInArrow(run, TILE)
    return summed(TileMatrix(parts, x.n_rows, y.n_cols, x.tile))


def broadcast(x: TileMatrix, y: TileMatrix, most: int = BROADCAST_BYTES) -> TileMatrix:
    """Y sent to every executor; falls back to the wrap where it is larger than ``most`` bytes."""
    if y.n_rows * y.n_cols * 8 > most:
        return block_wrap(x, y)
    shared = x.spark.sparkContext.broadcast([tuple(r) for r in y.df.select(*NAMES).collect()])
    held = {}

    def run(table: pa.Table) -> pa.Table:
        if not held:
            held.update({(r[0], r[1]): tiles.block(*r[2:]) for r in shared.value})
        xs = {(bi, bj): a for bi, bj, a in tiles.blocks_of(table)}
        return tiles.to_table(cell_product(xs, held, None, 1.0, "N"))

    return TileMatrix(x.df.groupBy("bi").applyInArrow(run, TILE), x.n_rows, y.n_cols, x.tile)


def product(x: TileMatrix, y: TileMatrix, method: str = "wrap", **options) -> TileMatrix:
    """Product by name: wrap, strip, broadcast, contraction, or k_sliced on a 2 x 2 x 2 grid."""
    if method == "k_sliced":
        return k_sliced(x, y, 2, 2, 2)
    return {"wrap": block_wrap, "strip": naive_strip, "broadcast": broadcast, "contraction": contraction}[method](x, y, **options)


def reads_measured(x: TileMatrix, y: TileMatrix, m0: int, method: str) -> float:
    """Elements that the cells of a product really read, counted on the replicated operands."""
    grid = planner.grid(m0) if method == "wrap" else (m0, 1)
    return float(replicated(x, y, grid, "contiguous").agg(F.sum(F.col("nr") * F.col("nc"))).first()[0])
