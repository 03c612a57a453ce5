"""What an inverse or the factors are used for."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockinv.operators import inverse, lu, multiply, tiles
from blockinv.operators.tiles import TileMatrix
from blockinv.plans import planner
from blockinv.plans.store import Store


@dataclass
class Eigen:
    value: float
    vector: np.ndarray
    iterations: int
    residual: float


def matrix(cells: DataFrame, n: int, nb: int, tile: int | None = None, n_cols: int | None = None) -> TileMatrix:
    return tiles.from_cells(cells, n, tile or planner.default_tile(n, nb), n_cols)


def invert_cells(cells: DataFrame, n: int, nb: int, tile: int | None = None, **options) -> DataFrame:
    """Cells of the inverse of a cell table."""
    return tiles.to_cells(inverse.invert(matrix(cells, n, nb, tile), nb, **options))


def rounded(cells: DataFrame, digits: int = 6) -> DataFrame:
    """Stable output: rounded, without negative zero."""
    return cells.select("i", "j", (F.round("v", digits) + 0.0).alias("v"))


def substitute(m: TileMatrix, rhs: TileMatrix, lower: bool, leaf: int, store: Store, name: str) -> TileMatrix:
    """X with m X = rhs for a triangle: halves are solved one after the other, the far block times the first
    half is taken off the second by a product; a task holds the triangle of ``leaf`` tiles at most."""
    tile, n, width, across = m.tile, m.n_rows, rhs.n_cols, rhs.grid_cols

    def at_leaf(lo: int, hi: int, b: DataFrame) -> DataFrame:
        inside = m.df.where((F.col("bi") >= lo) & (F.col("bi") < hi) & (F.col("bj") >= lo) & (F.col("bj") < hi))
        both = inside.select(F.lit("T").alias("side"), *tiles.NAMES).unionByName(b.select(F.lit("B").alias("side"), *tiles.NAMES))

        def run(table):
            from blockinv.functions import kernels

            parts: dict[str, dict] = {"T": {}, "B": {}}
            for side, (bi, bj, x) in zip(table.column("side").to_pylist(), tiles.blocks_of(table)):
                parts[side][bi, bj] = x
            t = lu.assemble(parts["T"], lo, hi, lo, hi, tile, n)
            right = lu.assemble(parts["B"], lo, hi, 0, across, tile, n)[:, :width]
            x = kernels.solve_lower(t, right) if lower else kernels.solve_upper(t, right)
            return tiles.to_table([tiles.row(bi, bj, z) for bi, bj, z in lu.cut(x, lo, 0, tile)])

        return both.groupBy(F.lit(lo).alias("leaf")).applyInArrow(run, tiles.TILE)

    def go(lo: int, hi: int, b: DataFrame) -> DataFrame:
        if hi - lo <= leaf:
            return store.put(f"{name}/{lo}-{hi}", at_leaf(lo, hi, b))
        mid = planner.split(lo, hi)
        first, second = ((lo, mid), (mid, hi)) if lower else ((mid, hi), (lo, mid))
        part = lambda d, r: d.where((F.col("bi") >= r[0]) & (F.col("bi") < r[1]))
        x = go(*first, part(b, first))
        far = m.with_df(part(m.df, second).where((F.col("bj") >= first[0]) & (F.col("bj") < first[1])))
        left = multiply.block_wrap(far, rhs.with_df(x), minus=rhs.with_df(part(b, second)))
        return x.unionByName(go(*second, store.put(f"{name}/{lo}-{hi}/rest", left.df)))

    return rhs.with_df(go(0, m.grid_rows, rhs.df.select(*tiles.NAMES)))


def solve(a: TileMatrix, b: DataFrame, nb: int, via: str = "inverse") -> DataFrame:
    """(i, v) with A x = b, by the inverse, or by the factors without forming it (forward, then backward substitution)."""
    if via == "inverse":
        return tiles.matvec(inverse.invert(a, nb), b)
    store = Store(a.spark)
    a = a.with_df(store.put("input", a.df.select(*tiles.NAMES), "partition"))
    f = lu.block_lu(a, nb, store=store)
    rhs = tiles.from_cells(b.select("i", F.lit(0).cast("long").alias("j"), "v"), a.n_rows, a.tile, 1)
    leaf = max(1, nb // a.tile)
    y = substitute(lu.lower(f), lu.permute_leaf_rows(rhs, f.perms), True, leaf, store, "forward")
    x = substitute(lu.upper(f), y, False, leaf, store, "backward")
    return tiles.to_cells(x).select("i", "v")


def inverse_iteration(a: TileMatrix, mu: float, nb: int, tol: float = 1e-8, most: int = 100) -> Eigen:
    """Eigenpair nearest ``mu``: one inversion, then products with a vector that fits the driver."""
    spark = a.spark
    inv = inverse.invert(tiles.shift_diag(a, -mu), nb)
    inv = inv.with_df(inv.df.persist())
    v = np.ones(a.n_rows) / np.sqrt(a.n_rows)
    value, rounds = mu, 0

    def times(m: TileMatrix, x: np.ndarray) -> np.ndarray:
        rows = spark.createDataFrame([(k, float(z)) for k, z in enumerate(x)], "i long, v double")
        out = np.zeros(len(x))
        for r in tiles.matvec(m, rows).collect():
            out[r.i] = r.v
        return out

    for rounds in range(1, most + 1):
        w = times(inv, v)
        quotient = float(v @ w)
        w /= np.linalg.norm(w)
        v = w if w @ v >= 0 else -w
        new = mu + 1 / quotient
        if abs(new - value) <= tol * max(1.0, abs(new)):
            break
        value = new
    av = times(a, v)
    value = float(v @ av)
    return Eigen(value, v, rounds, float(np.linalg.norm(av - value * v)))


def power_bound(a: TileMatrix) -> float:
    """Upper bound of the spectral radius: the largest column sum of magnitudes."""
    return float(tiles.to_cells(a).groupBy("j").agg(F.sum(F.abs("v")).alias("s")).agg(F.max("s")).first()[0])


def reconstruct(m: TileMatrix, t: TileMatrix, nb: int) -> TileMatrix:
    """S = M^-1 T."""
    return multiply.block_wrap(inverse.invert(m, nb), t)


def partial_correlation(precision: DataFrame) -> DataFrame:
    """-p_ij / sqrt(p_ii p_jj) of precision cells."""
    d = precision.where("i = j").select(F.col("i").alias("k"), F.col("v").alias("d"))
    a, b = d.select(F.col("k").alias("i"), F.col("d").alias("di")), d.select(F.col("k").alias("j"), F.col("d").alias("dj"))
    return precision.join(F.broadcast(a), "i").join(F.broadcast(b), "j").select("i", "j", F.when(F.col("i") == F.col("j"), 1.0).otherwise(-F.col("v") / F.sqrt(F.col("di") * F.col("dj"))).alias("v"))


def logdet(f: lu.Factors) -> tuple[float, int]:
    """(log |det|, sign) from the diagonal of U and the parity of S."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            rows = [(float(np.log(np.abs(np.diag(x))).sum()), int((np.diag(x) < 0).sum())) for bi, bj, x in tiles.blocks_of(pa.Table.from_batches([batch])) if bi == bj]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.float64()), pa.array([r[1] for r in rows], pa.int64())], ["log", "negative"])

    diag = lu.upper(f).df.where("bi = bj").mapInArrow(run, "log double, negative long").agg(F.sum("log"), F.sum("negative")).first()
    swaps = 0
    for p in f.perms.values():
        seen = np.zeros(len(p), bool)
        for k in range(len(p)):
            length = 0
            while not seen[k]:
                seen[k] = True
                k = int(p[k])
                length += 1
            swaps += max(0, length - 1)
    return float(diag[0]), -1 if (diag[1] + swaps) % 2 else 1


def pca(cov: TileMatrix, k: int, tol: float = 1e-8, most: int = 200) -> tuple[np.ndarray, np.ndarray]:
    """Leading eigenvalues and vectors of a covariance from a growing basis: each round is one product of the tiles
    with a block of new directions, the residuals of the best vectors in the basis so far. An order of a few blocks
    is spanned, hence exact, after as many rounds. The driver holds n x (basis) numbers twice; a basis that gets too
    large starts again from its best vectors. Ends when residuals are below ``tol`` times the largest value."""
    n, width = cov.n_rows, min(cov.n_rows, 4 * k + 24)
    if n * width * 8 > tiles.DRIVER_BYTES:
        raise ValueError("too many vectors for the driver")
    room = max(2 * width, tiles.DRIVER_BYTES // (16 * n))
    fresh = np.linalg.qr(np.random.default_rng(3).normal(size=(n, width)))[0]
    basis, images = np.zeros((n, 0)), np.zeros((n, 0))
    for _ in range(most):
        basis, images = np.hstack([basis, fresh]), np.hstack([images, tiles.block_times(cov, fresh)])
        small = basis.T @ images
        values, turn = np.linalg.eigh((small + small.T) / 2)
        values, turn = values[::-1][:width], turn[:, ::-1][:, :width]
        vectors, image = basis @ turn, images @ turn
        rest = image - vectors * values
        size = max(1e-300, np.abs(values).max())
        if np.linalg.norm(rest[:, :k], axis=0).max() <= tol * size or basis.shape[1] >= n:
            break
        if basis.shape[1] + width > room:
            basis, images = vectors, image
        rest -= basis @ (basis.T @ rest)
        left, weight, _ = np.linalg.svd(rest, full_matrices=False)
        fresh = left[:, weight > 1e-13 * size][:, : n - basis.shape[1]]
        if not fresh.shape[1]:
            break
        fresh = np.linalg.qr(fresh - basis @ (basis.T @ fresh))[0]
    return values[:k], vectors[:, :k]


def kernel(rows: DataFrame, key: str, array: str, n: int, gamma: float, ridge: float, tile: int) -> TileMatrix:
    """exp(-gamma |x - y|^2) + ridge I: a grid of tile pairs, each from two strips of rows."""
    parts = rows.select(F.col(key).cast("long").alias("i"), array, (F.col(key) / tile).cast("int").alias("b"))
    count = -(-n // tile)
    left = parts.withColumn("g1", F.col("b")).withColumn("g2", multiply.copies(count)).withColumn("side", F.lit("X"))
    right = parts.withColumn("g2", F.col("b")).withColumn("g1", multiply.copies(count)).withColumn("side", F.lit("Y"))

    def run(table):
        side = np.array(table.column("side").to_pylist())
        i = table.column("i").to_numpy()
        x = np.stack(table.column(array).to_numpy()).astype(float)
        own = {}
        for s in "XY":
            at = np.flatnonzero(side == s)
            own[s] = x[at[np.argsort(i[at])]]
        g1, g2 = table.column("g1")[0].as_py(), table.column("g2")[0].as_py()
        d = (own["X"] ** 2).sum(axis=1)[:, None] + (own["Y"] ** 2).sum(axis=1)[None] - 2 * own["X"] @ own["Y"].T
        k = np.exp(-gamma * np.maximum(d, 0))
        if g1 == g2:
            k[np.diag_indices(len(k))] = 1 + ridge
        return tiles.to_table([tiles.row(g1, g2, k)])

    both, keys = left.unionByName(right), ("g1", "g2")
    return tiles.GroupedMatrix(both.groupBy(*keys).applyInArrow(run, tiles.TILE), n, n, tile, both, keys, run)


def rank(m: TileMatrix, tol: float = 1e-9) -> int:
    """Numeric rank of an order that fits the driver: singular values above tol times the largest."""
    s = np.linalg.svd(tiles.collect(m), compute_uv=False)
    return int((s > tol * s.max(initial=0)).sum())


def is_invertible(m: TileMatrix, tol: float = 1e-9) -> bool:
    return m.n_rows == m.n_cols == rank(m, tol)


def kernel_weights(rows: DataFrame, key: str, array: str, target: DataFrame, n: int, gamma: float, ridge: float, tile: int) -> DataFrame:
    """(i, v): weights of kernel ridge regression on ``target`` (i, v)."""
    return solve(kernel(rows, key, array, n, gamma, ridge, tile), target, tile, "factors")
