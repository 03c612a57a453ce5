"""Block LU: leaves on one task, off-diagonal solves and the update of the rest spread over a grid.

Factors are rows of FACTOR: role L (unit lower tiles), U (upper tiles, transposed when
``upper='T'``), S (a leaf's row permutation), E (the leaf's smallest pivot). Pivot search stays
inside a leaf's rows, so the permutation is block diagonal: no row ever leaves its leaf, the lower
strips are stored as solved, and their rows are permuted when they are read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockinv.functions import kernels
from blockinv.operators import multiply, tiles
from blockinv.operators.tiles import NAMES, TILE, TileMatrix
from blockinv.plans import planner
from blockinv.plans.measures import Ledger
from blockinv.plans.store import Store

FACTOR = "role string, " + TILE


@dataclass
class Factors:
    """Factor tiles, their shape, and each leaf's permutation by its first tile."""

    df: DataFrame
    n: int
    tile: int
    tree: planner.Tree
    perms: dict[int, np.ndarray] = field(default_factory=dict)
    pivots: dict[int, float] = field(default_factory=dict)

    def permutation(self) -> np.ndarray:
        """S with (P A)[r] = A[S[r]]: the leaf permutations one after another."""
        out = np.arange(self.n)
        for lo, p in self.perms.items():
            out[lo * self.tile : lo * self.tile + len(p)] = lo * self.tile + p
        return out


def _rows(table: pa.Table):
    for role, (bi, bj, a) in zip(table.column("role").to_pylist(), tiles.blocks_of(table)):
        yield role, bi, bj, a


def role_table(rows: list[tuple]) -> pa.Table:
    return tiles.to_table(rows, [("role", pa.string())])


def assemble(parts: dict[tuple[int, int], np.ndarray], r0: int, r1: int, c0: int, c1: int, tile: int, n: int) -> np.ndarray:
    """Dense block of tile ranges from global tiles; absent ones are zero."""
    out = np.zeros((min(r1 * tile, n) - r0 * tile, min(c1 * tile, n) - c0 * tile))
    for (bi, bj), a in parts.items():
        if r0 <= bi < r1 and c0 <= bj < c1:
            out[(bi - r0) * tile : (bi - r0) * tile + a.shape[0], (bj - c0) * tile : (bj - c0) * tile + a.shape[1]] = a
    return out


def cut(a: np.ndarray, r0: int, c0: int, tile: int) -> list[tuple[int, int, np.ndarray]]:
    return [(r0 + i // tile, c0 + j // tile, a[i : i + tile, j : j + tile]) for i in range(0, a.shape[0], tile) for j in range(0, a.shape[1], tile)]


def permuted(lower: np.ndarray, r0: int, tile: int, perms: dict[int, np.ndarray]) -> np.ndarray:
    """Apply leaf permutations to the part of each leaf's rows that lies left of the leaf."""
    out = lower.copy()
    for lo, p in perms.items():
        s = (lo - r0) * tile
        if 0 <= s < len(lower):
            out[s : s + len(p), :s] = lower[s : s + len(p), :s][p]
    return out


# --- leaf --------------------------------------------------------------------------------------
def leaf(a: TileMatrix, lo: int, hi: int, n: int, pivot: bool, upper: str, tol: float, where: str = "executor") -> DataFrame:
    """Factor rows of the diagonal block of tiles [lo, hi); one group, on an executor or the driver."""
    tile = a.tile

    def run(table: pa.Table) -> pa.Table:
        block = assemble({(bi, bj): x for bi, bj, x in tiles.blocks_of(table)}, lo, hi, lo, hi, tile, n)
        packed, perm, worst = kernels.lu_leaf(block, pivot, tol=tol)
        low, up = kernels.unpack(packed)
        rows = [("L", *tiles.row(bi, bj, x)) for bi, bj, x in cut(low, lo, lo, tile) if bj <= bi]
        rows += [("U", *tiles.row(bi, bj, x, upper)) for bi, bj, x in cut(up, lo, lo, tile) if bi <= bj]
        rows += [("S", lo, lo, 1, len(perm), "N", perm.astype("<f8").tobytes()), ("E", lo, lo, 1, 1, "N", np.array([worst], "<f8").tobytes())]
        return role_table(rows)

    if where == "driver":
        order = min(hi * tile, n) - lo * tile
        if order * order * 8 > 128 << 20:
            raise ValueError("leaf too large for the driver")
        got = run(a.df.select(*NAMES).toArrow())
        return a.spark.createDataFrame([tuple(r.values()) for r in got.to_pylist()], FACTOR)
    return a.df.withColumn("one", F.lit(0)).groupBy("one").applyInArrow(run, FACTOR)


# --- off-diagonal solves -----------------------------------------------------------------------
def solve_operands(factors: DataFrame, rest: TileMatrix, lo: int, mid: int, hi: int, strips: int) -> DataFrame:
    """Strips of A2 and A3, and the triangle for each of them, by half and strip."""
    strips = max(1, min(strips, hi - mid))
    a2 = rest.df.where((F.col("bi") < mid) & (F.col("bj") >= mid)).select(F.lit("A2").alias("role"), *NAMES, F.lit("U").alias("half"), F.pmod("bj", F.lit(strips)).cast("int").alias("strip"))
    a3 = rest.df.where((F.col("bi") >= mid) & (F.col("bj") < mid)).select(F.lit("A3").alias("role"), *NAMES, F.lit("L").alias("half"), F.pmod("bi", F.lit(strips)).cast("int").alias("strip"))
    triangle = factors.where(F.col("role").isin("L", "U")).where((F.col("bi") >= lo) & (F.col("bi") < mid) & (F.col("bj") >= lo) & (F.col("bj") < mid))
    triangle = triangle.select("role", *NAMES, F.when(F.col("role") == "L", "U").otherwise("L").alias("half"), multiply.copies(strips).alias("strip"))
    return a2.unionByName(a3).unionByName(triangle)


def solve_pair(factors: DataFrame, rest: TileMatrix, lo: int, mid: int, hi: int, n: int, perms: dict, upper: str, strips: int) -> DataFrame:
    """U2 = L1^-1 P1 A2 by column strips and L2' = A3 U1^-1 by row strips, side by side in one job.

    Every strip gets the triangle it needs; the rows of L2' solve against the transposed upper
    triangle, so both halves run the same forward substitution.
    """
    tile = rest.tile
    own = {k: p for k, p in perms.items() if lo <= k < mid}
    def run(table: pa.Table) -> pa.Table:
        half = table.column("half")[0].as_py()
        tri, strip = {}, {}
        for role, bi, bj, a in _rows(table):
            (tri if role in ("L", "U") else strip)[bi, bj] = a
        if not strip:
            return role_table([])
        t = assemble(tri, lo, mid, lo, mid, tile, n)
        rows = []
        if half == "U":
            low = permuted(t, lo, tile, own)
            for bj in sorted({j for _, j in strip}):
                b = assemble({k: v for k, v in strip.items() if k[1] == bj}, lo, mid, bj, bj + 1, tile, n)
                for first, p in own.items():
                    s = (first - lo) * tile
                    b[s : s + len(p)] = b[s : s + len(p)][p]
                rows += [("U", *tiles.row(bi, j, x, upper)) for bi, j, x in cut(kernels.solve_lower(low, b, unit=True), lo, bj, tile)]
        else:
            for bi in sorted({i for i, _ in strip}):
                b = assemble({k: v for k, v in strip.items() if k[0] == bi}, bi, bi + 1, lo, mid, tile, n)
                rows += [("L", *tiles.row(i, bj, x)) for i, bj, x in cut(kernels.solve_lower(t.T, b.T).T, bi, lo, tile)]
        return role_table(rows)

    return solve_operands(factors, rest, lo, mid, hi, strips).groupBy("half", "strip").applyInArrow(run, FACTOR)


def solve_by_inverse(factors: Factors, rest: TileMatrix, lo: int, mid: int, hi: int, upper: str, options: dict, store: Store) -> DataFrame:
    """The same two solves as products with the inverted triangles: no task holds a whole triangle."""
    from blockinv.operators import triangular

    sub = Factors(factors.df.where((F.col("bi") >= lo) & (F.col("bi") < mid) & (F.col("bj") >= lo) & (F.col("bj") < mid)), factors.n, factors.tile, factors.tree, {k: p for k, p in factors.perms.items() if lo <= k < mid})
    low_inv, up_inv = triangular.invert_pair(sub, method="recursive", rows=(lo, mid), store=store, name=f"lu/{lo}-{hi}/triangles")
    a2 = rest.with_df(rest.df.where((F.col("bi") < mid) & (F.col("bj") >= mid)))
    a3 = rest.with_df(rest.df.where((F.col("bi") >= mid) & (F.col("bj") < mid)))
    moved = permute_leaf_rows(a2, sub.perms)
    u2 = multiply.block_wrap(low_inv, moved, layout=upper, **options)
    l2 = multiply.block_wrap(a3, up_inv, **options)
    return u2.df.select(F.lit("U").alias("role"), *NAMES).unionByName(l2.df.select(F.lit("L").alias("role"), *NAMES))


def permute_leaf_rows(m: TileMatrix, perms: dict[int, np.ndarray]) -> TileMatrix:
    """P A for the rows of the given leaves; each group is the part of one leaf in one tile column."""
    tile = m.tile
    firsts = sorted(perms)
    ends = {lo: lo + -(-len(p) // tile) for lo, p in perms.items()}
    leaf_of = F.lit(-1)
    for lo in firsts:
        leaf_of = F.when((F.col("bi") >= lo) & (F.col("bi") < ends[lo]), lo).otherwise(leaf_of)

    def run(table: pa.Table) -> pa.Table:
        lo = table.column("leaf")[0].as_py()
        parts = {(bi, bj): a for bi, bj, a in tiles.blocks_of(table)}
        if lo < 0:
            return tiles.to_table([tiles.row(*k, a) for k, a in parts.items()])
        bj = next(iter(parts))[1]
        width = next(iter(parts.values())).shape[1]
        full = np.zeros((len(perms[lo]), width))
        for (bi, _), a in parts.items():
            full[(bi - lo) * tile : (bi - lo) * tile + a.shape[0]] = a
        full = full[perms[lo]]
        return tiles.to_table([tiles.row(lo + i // tile, bj, full[i : i + tile]) for i in range(0, len(full), tile)])

    return m.with_df(m.df.select(*NAMES, leaf_of.cast("int").alias("leaf")).groupBy("leaf", "bj").applyInArrow(run, TILE))


def schur(rest: TileMatrix, factors: DataFrame, lo: int, mid: int, hi: int, mult: str, grid) -> TileMatrix:
    """B = A4 - L2' U2 in one job: every cell takes its strips and its part of A4."""
    inside = lambda d, r, c: d.where(r & c)
    low, high = F.col("bi") >= mid, F.col("bj") >= mid
    below, left = F.col("bi") < mid, F.col("bj") < mid
    l2 = rest.with_df(inside(factors.where((F.col("role") == "L") & (F.col("bi") < hi) & (F.col("bj") >= lo)), low, left))
    u2 = rest.with_df(inside(factors.where((F.col("role") == "U") & (F.col("bj") < hi) & (F.col("bi") >= lo)), below, high))
    a4 = rest.with_df(inside(rest.df, low, high))
    if mult == "strip":
        return multiply.naive_strip(l2, u2, minus=a4)
    return multiply.block_wrap(l2, u2, grid, minus=a4, deal="cyclic")


def update_step(pair: DataFrame, block: TileMatrix, mid: int, mult: str, grid: tuple[int, int] | None) -> tuple[DataFrame, DataFrame]:
    """(both results of an update node in one plan, the operands of its cells): rows of ``part`` factor
    (U2 and L2') and ``part`` rest (A4 - L2' U2). The solved strips are shuffled once and used twice."""
    rest = block.with_df(block.df.where((F.col("bi") >= mid) & (F.col("bj") >= mid)))
    pair = pair.repartition("bi", "bj")
    if mult == "strip":
        cells = multiply.updated(pair, rest, (max(1, min(block.spark.sparkContext.defaultParallelism, block.grid_rows)), 1), "contiguous")
    else:
        cells = multiply.updated(pair, rest, grid or multiply.default_grid(rest), "cyclic")
    new = cells.groupBy("g1", "g2").applyInArrow(multiply._cell(1.0, "N", False), TILE)
    both = pair.withColumn("part", F.lit("factor")).unionByName(new.select(F.lit("R").alias("role"), *NAMES, F.lit("rest").alias("part")))
    return both, cells


# --- the whole factorisation -------------------------------------------------------------------
def block_lu(a: TileMatrix, nb: int, *, pivot: bool = True, upper: str = "T", mult: str = "wrap", solve: str = "substitution", grid: tuple[int, int] | None = None, store: Store | None = None, tol: float = 0.0, where: str = "executor", ledger: Ledger | None = None, strips: int | None = None) -> Factors:
    """P A = L U. The steps follow the planned order; each ends in durable files (or memory): one for a
    leaf, one for an update (both solves and the rest). ``a`` should be stored, as every step reads its block.
    A ``ledger`` counts the elements that steps write and send to their workers."""
    n, tile = a.n_rows, a.tile
    store = store or Store(a.spark)
    tree = planner.build(n, nb, tile)
    out = Factors(a.df, n, tile, tree)
    strips = strips or max(1, a.spark.sparkContext.defaultParallelism // 2)

    def run_leaf(node: planner.Tree, block: TileMatrix) -> None:
        done = store.put(f"lu/{node.lo}-{node.hi}/leaf", leaf(block, node.lo, node.hi, n, pivot, upper, tol, where), "leaf")
        for r in done.where(F.col("role").isin("S", "E")).collect():
            got = np.frombuffer(r.data, "<f8")
            if r.role == "S":
                out.perms[node.lo] = got.astype(int)
            else:
                out.pivots[node.lo] = float(got[0])
        if out.pivots[node.lo] <= tol:
            raise kernels.SingularBlockError(f"{node.lo}-{node.hi}", out.pivots[node.lo])
        own = done.where(F.col("role").isin("L", "U"))
        if ledger:
            ledger.count(f"{node.lo}-{node.hi}", "factors written", own)
        store.add_factors(f"lu/{node.lo}-{node.hi}/leaf", own, node.lo, node.hi)

    def go(node: planner.Tree, block: TileMatrix) -> None:
        if node.left is None:
            run_leaf(node, block.with_df(block.df.where((F.col("bi") < node.hi) & (F.col("bj") < node.hi))))
            return
        lo, mid, hi = node.lo, node.mid, node.hi
        block = block.with_df(block.df.where((F.col("bi") < hi) & (F.col("bj") < hi)))
        go(node.left, block)
        name, own = f"lu/{lo}-{hi}", store.factors(lo, mid)
        if solve == "inverse":
            pair = solve_by_inverse(Factors(own, n, tile, tree, out.perms), block, lo, mid, hi, upper, {"grid": grid}, store)
        else:
            pair = solve_pair(own, block, lo, mid, hi, n, out.perms, upper, strips)
            if ledger:
                ledger.count(f"{lo}-{hi}", "sent", solve_operands(own, block, lo, mid, hi, strips))
        both, cells = update_step(pair, block, mid, mult, grid)
        done = store.put(f"{name}/update", both, "update")
        pair = done.where("part = 'factor'").drop("part")
        rest = done.where("part = 'rest'").select(*NAMES)
        store.add_factors(f"{name}/update", pair, lo, hi)
        if ledger:
            ledger.count(f"{lo}-{hi}", "sent", cells)
            ledger.count(f"{lo}-{hi}", "factors written", pair)
            ledger.count(f"{lo}-{hi}", "rest written", rest)
        go(node.right, block.with_df(rest))

    go(tree, a)
    out.df = store.factors(0, a.grid_rows)
    return out


def lower(f: Factors) -> TileMatrix:
    """L with the leaf permutations applied: only strips left of a leaf move, within the leaf."""
    m = TileMatrix(f.df.where(F.col("role") == "L").select(*NAMES), f.n, f.n, f.tile)
    ends = {lo: lo + -(-len(p) // f.tile) for lo, p in f.perms.items()}
    inside = F.lit(False)
    for lo, end in ends.items():
        inside = inside | ((F.col("bi") >= lo) & (F.col("bi") < end) & (F.col("bj") >= lo))
    below = permute_leaf_rows(m.with_df(m.df.where(~inside)), f.perms)
    return m.with_df(m.df.where(inside).unionByName(below.df))


def upper(f: Factors) -> TileMatrix:
    return TileMatrix(f.df.where(F.col("role") == "U").select(*NAMES), f.n, f.n, f.tile)
