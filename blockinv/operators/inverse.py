"""The inversion pipeline: partition, block LU, triangular inverses, product, column permutation."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from blockinv.functions import kernels
from blockinv.operators import filed, lu, multiply, tiles, triangular
from blockinv.operators.tiles import NAMES, TILE, TileMatrix
from blockinv.plans import planner
from blockinv.plans.store import Store

ONE_TASK_BYTES = 2 << 30


def unpermute(w: TileMatrix, f: lu.Factors) -> TileMatrix:
    """W P: column r of W becomes column S[r]. The permutation stays inside a leaf, so groups are one
    leaf's tiles of one tile row; with one tile a leaf nothing is shuffled."""
    tile, perms = w.tile, f.perms
    ends = {lo: lo + -(-len(p) // tile) for lo, p in perms.items()}
    if all(end == lo + 1 for lo, end in ends.items()):

        def narrow(bi: int, bj: int, a: np.ndarray):
            out = np.empty_like(a)
            out[:, perms[bj]] = a
            return tiles.row(bi, bj, out)

        return w.with_df(tiles.map_blocks(w.df, narrow))
    leaf_of = F.lit(-1)
    for lo, end in ends.items():
        leaf_of = F.when((F.col("bj") >= lo) & (F.col("bj") < end), lo).otherwise(leaf_of)

    def run(table: pa.Table) -> pa.Table:
        lo = table.column("leaf")[0].as_py()
        found = list(tiles.blocks_of(table))
        bi, height = found[0][0], found[0][2].shape[0]
        full = np.zeros((height, len(perms[lo])))
        for _, bj, a in found:
            full[:, (bj - lo) * tile : (bj - lo) * tile + a.shape[1]] = a
        out = np.empty_like(full)
        out[:, perms[lo]] = full
        return tiles.to_table([tiles.row(bi, lo + c // tile, out[:, c : c + tile]) for c in range(0, out.shape[1], tile)])

    return w.with_df(w.df.select(*NAMES, leaf_of.cast("int").alias("leaf")).groupBy("bi", "leaf").applyInArrow(run, TILE))


def from_factors(f: lu.Factors, tri: str = "columns", mult: str = "wrap", grid=None, m0: int | None = None, store: Store | None = None) -> TileMatrix:
    """A^-1 = U^-1 L^-1 P."""
    low_inv, up_inv = triangular.invert_pair(f, tri, m0, grid=grid, store=store, name="inverse/levels")
    if store is not None:
        both = low_inv.df.select(F.lit("L").alias("role"), *NAMES).unionByName(up_inv.df.select(F.lit("U").alias("role"), *NAMES))
        both = store.put("inverse/triangles", both, "inverse")
        low_inv, up_inv = (low_inv.with_df(both.where(F.col("role") == r).select(*NAMES)) for r in "LU")
    w = multiply.naive_strip(up_inv, low_inv, m0) if mult == "strip" else multiply.block_wrap(up_inv, low_inv, grid, "cyclic")
    return unpermute(w, f)


def one_block(a: TileMatrix, pivot: bool = True, tol: float = 0.0) -> TileMatrix:
    """Orders within the leaf bound: factor, invert and multiply in one task, no distribution at all."""
    n, tile, size = a.n_rows, a.tile, a.grid_rows

    def run(table: pa.Table) -> pa.Table:
        block = lu.assemble({(bi, bj): x for bi, bj, x in tiles.blocks_of(table)}, 0, size, 0, size, tile, n)
        packed, perm, worst = kernels.lu_leaf(block, pivot, tol=tol)
        if worst <= tol:
            raise kernels.SingularBlockError("0", worst)
        low, up = kernels.unpack(packed)
        out = np.empty((n, n))
        out[:, perm] = kernels.solve_upper(up, kernels.solve_lower(low, np.eye(n), unit=True))
        return tiles.to_table([tiles.row(bi, bj, x) for bi, bj, x in lu.cut(out, 0, 0, tile)])

    return a.with_df(a.df.withColumn("one", F.lit(0)).groupBy("one").applyInArrow(run, TILE))


def fingerprint(a: TileMatrix, **options) -> str:
    """What a run is about: order, tile, options and a sum over the tiles' hashes."""
    total = a.df.agg(F.sum(F.xxhash64("bi", "bj", "data").cast("decimal(38,0)"))).first()[0]
    return f"{a.n_rows} {a.tile} {sorted(options.items())} {total}"


def invert(
    a: TileMatrix,
    nb: int | None = None,
    *,
    pivot: str = "leaf",
    upper: str = "T",
    mult: str = "wrap",
    solve: str | None = None,
    tri: str | None = None,
    store: str = "separate",
    grid: tuple[int, int] | None = None,
    m0: int | None = None,
    tol: float = 0.0,
    where: str = "executor",
    work_dir: str | None = None,
    resume: bool = False,
    keep_store: list | None = None,
    fail_at: str | None = None,
) -> TileMatrix:
    """A^-1. The input is read once and stored as tiles; all later steps read stored tiles.

    ``nb``: the leaf bound; calibrated against the cluster's launch time if not given. ``solve`` and ``tri``
    are chosen by order if not given. ``pivot``: leaf (search inside leaves), none, column (over the whole
    column: one leaf, so the order must fit a task), gram ((A'A)^-1 A', leading blocks never break), shuffle
    (random row order first), or retry:<mode> (leaf, and on a block without pivot that mode).
    A finished run directory can be resumed step by step, by the same matrix and options only. ``store="files"`` keeps a
    file a tile and no more than later steps read (see ``filed``): leaves of one tile, inverted triangles, no resuming."""
    if a.n_rows != a.n_cols:
        raise ValueError("only square matrices have an inverse")
    if store == "files":
        if pivot not in ("leaf", "none") or mult != "wrap" or solve == "substitution" or tri == "columns" or work_dir or resume or fail_at:
            raise ValueError("option not for store files")
        keeper = Store(a.spark)
        if keep_store is not None:
            keep_store.append(keeper)
        return filed.invert(a, keeper, grid or multiply.default_grid(a), pivot != "none", tol)
    nb = nb or planner.calibrate_nb(a.spark)
    picked = choose(a.n_rows, nb)
    solve, tri = solve or picked.get("solve", "substitution"), tri or picked.get("tri", "columns")
    options = {"upper": upper, "mult": mult, "solve": solve, "tri": tri, "store": store, "grid": grid, "m0": m0, "tol": tol, "where": where}
    if pivot.startswith("retry:"):
        try:
            return invert(a, nb, work_dir=work_dir, resume=resume, keep_store=keep_store, **options)
        except kernels.SingularBlockError:
            return invert(a, nb, pivot=pivot.removeprefix("retry:"), **options)
    if pivot == "gram":
        keeper = Store(a.spark, store)
        a = a.with_df(keeper.put("input", a.df.select(*NAMES), "partition"))
        at = tiles.transpose(a)
        square = a.with_df(keeper.put("gram", multiply.block_wrap(at, a, grid).df))
        return multiply.block_wrap(invert(square, nb, **options), at, grid)
    if pivot == "shuffle":
        place = np.random.default_rng(17).permutation(a.n_rows)
        back = np.argsort(place)
        return tiles.permute_columns(invert(tiles.permute_rows(a, place), nb, **options), back)
    if pivot == "column":
        if a.n_rows**2 * 8 > ONE_TASK_BYTES:
            raise ValueError("matrix too large for one task; use pivot gram or shuffle")
        return one_block(a, tol=tol)
    keeper = Store(a.spark, store, work_dir, resume, fail_at=fail_at)
    if keep_store is not None:
        keep_store.append(keeper)
    if work_dir is not None:
        keeper.check(fingerprint(a, nb=nb, pivot=pivot, **options))
    a = a.with_df(keeper.put("input", a.df.select(*NAMES).repartitionByRange("bi", "bj").sortWithinPartitions("bi", "bj"), "partition"))
    f = lu.block_lu(a, nb, pivot=pivot != "none", upper=upper, mult=mult, solve=solve, grid=grid, store=keeper, tol=tol, where=where)
    return from_factors(f, tri, mult, grid, m0, keeper)


def choose(n: int, nb: int, positive_definite: bool = False, memory_elements: int = 1 << 30) -> dict:
    """Options fit for an order: one task if it fits a leaf, substitution while a triangle fits a
    task, products with inverted triangles beyond."""
    if n <= nb:
        return {"method": "one_block"}
    big = n * n / 8 > memory_elements
    return {"method": "block_lu", "pivot": "none" if positive_definite else "leaf", "solve": "inverse" if big else "substitution", "tri": "recursive" if big else "columns"}


def polish(a: TileMatrix, x: TileMatrix, steps: int = 1) -> TileMatrix:
    """Newton-Schulz refinement X <- X (2 I - A X)."""
    for _ in range(steps):
        ax = multiply.block_wrap(a, x)
        x = multiply.block_wrap(x, tiles.axpy([(2.0, tiles.identity(a.spark, a.n_rows, a.tile)), (-1.0, ax)]))
    return x
