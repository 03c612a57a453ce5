"""Matrices kept as one file a tile in the shared folder, and the inversion and residual that read them there.

A cell of a product reads the tiles it needs from the files, one step of the contraction at a time, so operands are
neither replicated in a shuffle nor held whole: the disk holds results only. Files go as soon as no later step reads
them, at most two matrices of the order being there at once. A lost executor costs its tasks, as the folder is shared
(``spark.checkpoint.dir``, a store that pyarrow reaches); a stopped run begins anew.

The steps are those of ``lu`` and ``triangular`` with solves by inverted triangles. The lower triangle's inverse is kept
times the permutation, G = L^-1 P, which is block diagonal like the leaves: G1 A2 is U2, and U^-1 G is the inverse.
"""

from __future__ import annotations

import math
import time
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession

from blockinv.functions import kernels
from blockinv.operators import tiles
from blockinv.operators.tiles import NAMES, TILE, TileMatrix
from blockinv.plans import planner
from blockinv.plans.store import Store

TASKS_PER_SLOT = 4


def opened(uri: str) -> tuple[pafs.FileSystem, str]:
    if uri.startswith("/") or uri.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + uri.removeprefix("file:").lstrip("/")
    return pafs.FileSystem.from_uri(uri)


@dataclass(frozen=True)
class Folder:
    """Square matrices of one order and tile by name; a file is a tile's row-major data, its place gives its shape."""

    uri: str
    n: int
    tile: int

    @property
    def grid(self) -> int:
        return math.ceil(self.n / self.tile)

    def side(self, b: int) -> int:
        return min(self.tile, self.n - b * self.tile)

    def make(self, *names: str) -> None:
        fs, base = opened(self.uri)
        for name in names:
            fs.create_dir(f"{base}/{name}", recursive=True)

    def read(self, name: str, bi: int, bj: int) -> np.ndarray:
        fs, base = opened(self.uri)
        with fs.open_input_file(f"{base}/{name}/{bi}-{bj}") as f:
            return np.frombuffer(f.read_buffer(), "<f8").reshape(self.side(bi), self.side(bj))

    def write(self, name: str, bi: int, bj: int, a: np.ndarray) -> None:
        """Under a name of its own first: a repeated task replaces a file by an equal one."""
        if a.shape != (self.side(bi), self.side(bj)):
            raise ValueError(f"tile {bi}, {bj} has the shape {a.shape}")
        fs, base = opened(self.uri)
        path = f"{base}/{name}/{bi}-{bj}"
        temp = f"{path}.{uuid.uuid4().hex}"
        with fs.open_output_stream(temp) as sink:
            sink.write(pa.py_buffer(np.ascontiguousarray(a, "<f8")))
        fs.move(temp, path)

    def drop(self, name: str, rows: tuple[int, int], cols: tuple[int, int]) -> None:
        fs, base = opened(self.uri)
        for bi in range(*rows):
            for bj in range(*cols):
                fs.delete_file(f"{base}/{name}/{bi}-{bj}")

    def drop_all(self, *names: str) -> None:
        fs, base = opened(self.uri)
        for name in names:
            fs.delete_dir(f"{base}/{name}")


@dataclass(frozen=True)
class FiledMatrix(TileMatrix):
    """A matrix whose tiles lie in a folder; ``df`` reads them."""

    folder: Folder
    name: str


@dataclass(frozen=True)
class Product:
    """out = X Y, or ``minus`` - X Y, or - X Y, over ranges of tiles. A lower or upper operand has files on its side only."""

    out: str
    x: str
    y: str
    rows: tuple[int, int]
    cols: tuple[int, int]
    inner: tuple[int, int]
    x_kind: str = "full"
    y_kind: str = "full"
    minus: str | None = None
    sign: float = 1.0


def present(kind: str, bi: int, bj: int) -> bool:
    return kind == "full" or (bj <= bi if kind == "lower" else bj >= bi)


def cell(folder: Folder, p: Product, rows: range, cols: range) -> Iterator[tuple[int, int, np.ndarray]]:
    """Tiles of one cell; held are its results and one step of the contraction."""
    total = {(i, j): np.zeros((folder.side(i), folder.side(j))) for i in rows for j in cols}
    for k in range(*p.inner):
        across = [(j, folder.read(p.y, k, j)) for j in cols if present(p.y_kind, k, j)]
        for i in rows if across else ():
            if present(p.x_kind, i, k):
                a = folder.read(p.x, i, k)
                for j, b in across:
                    total[i, j] += kernels.gemm(a, b.T)
    while total:
        (i, j), a = total.popitem()
        yield i, j, folder.read(p.minus, i, j) - a if p.minus else p.sign * a


def cells_of(folder: Folder, products: list[Product], side: tuple[int, int], slots: int) -> list[tuple[int, range, range]]:
    """Cells of ``side`` tiles at most, smaller where there would be few of them; those with most products first."""
    c1, c2 = side

    def count() -> int:
        return sum(math.ceil((p.rows[1] - p.rows[0]) / c1) * math.ceil((p.cols[1] - p.cols[0]) / c2) for p in products)

    while max(c1, c2) > 1 and count() < TASKS_PER_SLOT * slots:
        c1, c2 = (c1 - 1, c2) if c1 >= c2 else (c1, c2 - 1)
    out = []
    for at, p in enumerate(products):
        for i in range(*p.rows, c1):
            for j in range(*p.cols, c2):
                out.append((at, range(i, min(i + c1, p.rows[1])), range(j, min(j + c2, p.cols[1]))))

    def work(one: tuple[int, range, range]) -> int:
        p, (at, rows, cols) = products[one[0]], one
        first = max([p.inner[0], *([rows[0]] if p.x_kind == "upper" else []), *([cols[0]] if p.y_kind == "lower" else [])])
        last = min([p.inner[1], *([rows[-1] + 1] if p.x_kind == "lower" else []), *([cols[-1] + 1] if p.y_kind == "upper" else [])])
        return -(last - first) * len(rows) * len(cols)

    return sorted(out, key=work)


def tasks(spark: SparkSession, count: int, work: Callable[[int], list[tuple[float, ...]]], names: list[str]) -> DataFrame:
    """Rows of doubles that ``work`` gives for each number below ``count``, a task each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [r for k in batch.column(0).to_pylist() for r in work(k)]
            yield pa.RecordBatch.from_arrays([pa.array([float(r[c]) for r in rows], pa.float64()) for c in range(len(names))], names)

    return spark.range(0, count, 1, count).mapInArrow(run, ", ".join(f"{x} double" for x in names))


def multiply_all(spark: SparkSession, folder: Folder, products: list[Product], side: tuple[int, int]) -> None:
    """The products, written, in one job without a shuffle."""
    folder.make(*{p.out for p in products})
    cells = cells_of(folder, products, side, spark.sparkContext.defaultParallelism)

    def work(k: int) -> list:
        at, rows, cols = cells[k]
        for i, j, a in cell(folder, products[at], rows, cols):
            folder.write(products[at].out, i, j, a)
        return []

    tasks(spark, len(cells), work, ["none"]).write.format("noop").mode("overwrite").save()


def put(m: TileMatrix, folder: Folder, name: str) -> None:
    """Write a matrix's tiles, where they are made if they come from groups of rows; absent ones are zero."""
    folder.make(name)

    def keep(table: pa.Table) -> pa.Table:
        at = []
        for k in range(table.num_rows):
            for bi, bj, a in tiles.blocks_of(table.slice(k, 1)):
                folder.write(name, bi, bj, a)
                at.append((bi, bj))
        return pa.table({c: pa.array([x[k] for x in at], pa.int32()) for k, c in enumerate(("bi", "bj"))})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from keep(pa.Table.from_batches([batch])).to_batches()

    if isinstance(m, tiles.GroupedMatrix):
        make = m.make
        places = m.rows.groupBy(*m.keys).applyInArrow(lambda table: keep(make(table)), "bi int, bj int")
    else:
        places = m.df.select(*NAMES).mapInArrow(run, "bi int, bj int")
    found = [tuple(r) for r in places.collect()]
    if len(set(found)) < len(found):
        raise ValueError("a tile occurs twice")
    absent = sorted({(i, j) for i in range(folder.grid) for j in range(folder.grid)} - set(found))

    def zero(k: int) -> list:
        folder.write(name, *absent[k], np.zeros([folder.side(b) for b in absent[k]]))
        return []

    if absent:
        tasks(m.spark, len(absent), zero, ["none"]).write.format("noop").mode("overwrite").save()


def get(spark: SparkSession, folder: Folder, name: str) -> FiledMatrix:
    g = folder.grid

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in batch.column(0).to_pylist():
                yield from tiles.to_table([tiles.row(k // g, k % g, folder.read(name, k // g, k % g))]).to_batches()

    ids = spark.range(0, g * g, 1, min(g * g, TASKS_PER_SLOT * spark.sparkContext.defaultParallelism))
    return FiledMatrix(ids.mapInArrow(run, TILE), folder.n, folder.n, folder.tile, folder, name)


def cell_side(grid: tuple[int, int], count: int) -> tuple[int, int]:
    return -(-count // min(grid[0], count)), -(-count // min(grid[1], count))


def invert(a: TileMatrix, store: Store, grid: tuple[int, int], pivot: bool = True, tol: float = 0.0) -> FiledMatrix:
    """A^-1 = U^-1 (L^-1 P), leaves of one tile, in the planned order: left half, both solves, rest, right half, and then
    the far blocks of both inverses from two products each."""
    spark, n, tile = a.spark, a.n_rows, a.tile
    folder = Folder(f"{store.dir}/tiles", n, tile)
    side = cell_side(grid, folder.grid)

    def step(name: str, kind: str, run: Callable[[], None]) -> None:
        began = time.time()
        run()
        store.manifest.append({"step": name, "path": folder.uri, "kind": kind, "done": True, "ran": True, "seconds": time.time() - began})

    def leaf(b: int, src: str) -> None:
        def work(_: int) -> list:
            packed, perm, worst = kernels.lu_leaf(folder.read(src, b, b), pivot, tol=tol)
            if worst > tol:
                low, up = kernels.unpack(packed)
                g = np.empty_like(low)
                g[:, perm] = kernels.solve_lower(low, np.eye(len(low)), unit=True)
                folder.write("G", b, b, g)
                folder.write("V", b, b, kernels.solve_lower(up.T, np.eye(len(up))).T)
            return [(worst,)]

        worst = tasks(spark, 1, work, ["pivot"]).first()[0]
        if worst <= tol:
            raise kernels.SingularBlockError(f"{b}-{b + 1}", worst)
        folder.drop(src, (b, b + 1), (b, b + 1))

    def go(node: planner.Tree, src: str) -> None:
        if node.left is None:
            step(f"lu/{node.lo}-{node.hi}/leaf", "leaf", lambda: leaf(node.lo, src))
            return
        first, second, name = (node.lo, node.mid), (node.mid, node.hi), f"{node.lo}-{node.hi}"
        up, low, rest, far_up, far_low = (f"{x}-{name}" for x in ("U2", "L2", "rest", "UV", "LG"))
        go(node.left, src)
        solves = [Product(up, "G", src, first, second, first, x_kind="lower"), Product(low, src, "V", second, first, first, y_kind="upper")]
        step(f"lu/{name}/solves", "solves", lambda: multiply_all(spark, folder, solves, side))
        folder.drop(src, first, second)
        folder.drop(src, second, first)
        step(f"lu/{name}/update", "update", lambda: multiply_all(spark, folder, [Product(rest, low, up, second, second, first, minus=src)], side))
        folder.drop(src, second, second)
        go(node.right, rest)
        near = [Product(far_low, low, "G", second, first, first, y_kind="lower"), Product(far_up, up, "V", first, second, second, y_kind="upper")]
        step(f"inverse/{name}/near", "triangles", lambda: multiply_all(spark, folder, near, side))
        folder.drop_all(low, up, rest)
        far = [Product("G", "G", far_low, second, first, second, x_kind="lower", sign=-1.0), Product("V", "V", far_up, first, second, first, x_kind="upper", sign=-1.0)]
        step(f"inverse/{name}/far", "triangles", lambda: multiply_all(spark, folder, far, side))
        folder.drop_all(far_low, far_up)

    step("input", "partition", lambda: put(a, folder, "A"))
    folder.make("G", "V")
    whole = (0, folder.grid)
    go(planner.build(n, tile, tile), "A")
    folder.drop_all("A")
    step("inverse/product", "inverse", lambda: multiply_all(spark, folder, [Product("X", "V", "G", whole, whole, whole, x_kind="upper", y_kind="lower")], side))
    folder.drop_all("G", "V")
    return get(spark, folder, "X")


def product_norms(a: TileMatrix, x: FiledMatrix, grid: tuple[int, int], norm: Callable[[int, int, np.ndarray], tuple]) -> DataFrame:
    """(max_abs, squares, trace) of the tiles of A X, which are not kept. A's files go with this call."""
    spark, folder, name = a.spark, x.folder, f"left-{uuid.uuid4().hex[:8]}"
    put(a, folder, name)
    whole = (0, folder.grid)
    products = [Product("none", name, x.name, whole, whole, whole)]
    cells = cells_of(folder, products, cell_side(grid, folder.grid), spark.sparkContext.defaultParallelism)

    def work(k: int) -> list:
        return [norm(*one) for one in cell(folder, products[0], *cells[k][1:])]

    names = ["max_abs", "squares", "trace"]
    rows = [tuple(r) for r in tasks(spark, len(cells), work, names).collect()]
    folder.drop_all(name)
    return spark.createDataFrame(rows, ", ".join(f"{c} double" for c in names))
