"""The methods the block inversion is compared with.

Row-at-a-time methods take n dependent jobs on a cluster; here a step is one narrow or one-shuffle
stage over rows, and they are meant for small orders only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from blockinv.functions import kernels
from blockinv.operators import lu, tiles
from blockinv.operators.tiles import TILE, TileMatrix
from blockinv.plans.store import Store, shared_dir

CUT = 8  # steps between checkpoints of a row loop


def _checkpoint(df: DataFrame) -> DataFrame:
    shared_dir(df.sparkSession)
    return df.checkpoint(True)


def _tableau(cells: DataFrame, n: int) -> DataFrame:
    """(i, x): row i of [A | I] as an array."""
    rows = cells.groupBy("i").agg(F.array_sort(F.collect_list(F.struct("j", "v"))).alias("r"))
    unit = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda k: F.when(k == F.col("i"), 1.0).otherwise(0.0))
    return rows.select("i", F.concat(F.col("r.v"), unit).alias("x"))


def gauss_jordan(cells: DataFrame, n: int, by: str = "rows") -> DataFrame:
    """Cells of the inverse by eliminating [A | I], one step per column: the pivot row is picked and
    joined to all rows. ``by='columns'`` eliminates columns, which is the row form on the transpose."""
    if by == "columns":
        return gauss_jordan(cells.select(F.col("j").alias("i"), F.col("i").alias("j"), "v"), n).select(F.col("j").alias("i"), F.col("i").alias("j"), "v")
    t = _checkpoint(_tableau(cells, n).withColumn("used", F.lit(-1)))
    for k in range(n):
        # the pivot: largest magnitude in column k among unused rows; one row, scaled
        best = t.where("used < 0").agg(F.max_by(F.struct("i", "x"), F.abs(F.col("x")[k])).alias("b")).select(F.col("b.i").alias("p"), F.transform("b.x", lambda v: v / F.col("b.x")[k]).alias("px"))
        joined = t.join(F.broadcast(best), F.lit(True))
        x = F.when(F.col("i") == F.col("p"), F.col("px")).otherwise(F.zip_with("x", "px", lambda a, b: a - F.col("x")[k] * b))
        t = joined.select("i", x.alias("x"), F.when(F.col("i") == F.col("p"), F.lit(k)).otherwise(F.col("used")).alias("used"))
        if k % CUT == CUT - 1:
            t = _checkpoint(t)
    out = t.select(F.col("used").cast("long").alias("i"), F.posexplode(F.slice("x", n + 1, n)).alias("j", "v"))
    return out.select("i", F.col("j").cast("long").alias("j"), "v")


def lu_unblocked(cells: DataFrame, n: int) -> tuple[DataFrame, list[int]]:
    """(packed LU rows (pos, x), permutation): one pivot and one update of all rows per column."""
    rows = cells.groupBy("i").agg(F.array_sort(F.collect_list(F.struct("j", "v"))).alias("r")).select("i", F.col("r.v").alias("x"), F.lit(-1).alias("used"))
    t = _checkpoint(rows)
    for k in range(n):
        best = t.where("used < 0").agg(F.max_by(F.struct("i", "x"), F.abs(F.col("x")[k])).alias("b")).select(F.col("b.i").alias("p"), F.col("b.x").alias("px"))
        joined = t.join(F.broadcast(best), F.lit(True))
        ratio = F.col("x")[k] / F.col("px")[k]
        cut = F.transform(F.arrays_zip("x", "px"), lambda z, c: F.when(c < k, z["x"]).when(c == k, ratio).otherwise(z["x"] - ratio * z["px"]))
        x = F.when((F.col("used") >= 0) | (F.col("i") == F.col("p")), F.col("x")).otherwise(cut)
        t = joined.select("i", x.alias("x"), F.when(F.col("i") == F.col("p"), F.lit(k)).otherwise(F.col("used")).alias("used"))
        if k % CUT == CUT - 1:
            t = _checkpoint(t)
    perm = [r.i for r in t.select("used", "i").orderBy("used").collect()]
    return t.select(F.col("used").alias("pos"), "x"), perm


def lu_unblocked_inverse(cells: DataFrame, n: int) -> DataFrame:
    import numpy as np

    rows, perm = lu_unblocked(cells, n)
    packed = np.array([r.x for r in rows.orderBy("pos").collect()])
    low, up = kernels.unpack(packed)
    out = np.empty((n, n))
    out[:, perm] = kernels.solve_upper(up, kernels.solve_lower(low, np.eye(n), unit=True))
    return tiles.to_cells(tiles.from_array(cells.sparkSession, out, n))


def one_task(m: TileMatrix, f) -> TileMatrix:
    """Apply a dense NumPy function to the whole matrix inside one group."""
    n, tile, size = m.n_rows, m.tile, m.grid_rows

    def run(table):
        a = lu.assemble({(bi, bj): x for bi, bj, x in tiles.blocks_of(table)}, 0, size, 0, size, tile, n)
        return tiles.to_table([tiles.row(bi, bj, x) for bi, bj, x in lu.cut(f(a), 0, 0, tile)])

    return m.with_df(m.df.withColumn("one", F.lit(0)).groupBy("one").applyInArrow(run, TILE))


def qr_inverse(m: TileMatrix, modified: bool = True) -> TileMatrix:
    """R^-1 Q' from Gram-Schmidt: n dependent vectors."""

    def f(a):
        q, r = kernels.gram_schmidt(a, modified)
        return kernels.solve_upper(r, q.T)

    return one_task(m, f)


def svd_inverse(m: TileMatrix, tol: float = 0.0) -> TileMatrix:
    """V W^-1 U'; the diagonal inverts in O(n)."""
    return one_task(m, lambda a: kernels.svd_inverse(a, tol))


def local_inverse(m: TileMatrix) -> TileMatrix:
    import numpy as np

    return one_task(m, np.linalg.inv)


def tile_lu(a: TileMatrix, pivot: bool = True, cyclic: tuple[int, int] | None = None) -> lu.Factors:
    """Right-looking LU, one tile column at a time: leaf, two panels, update of the rest.

    With ``cyclic`` = (f1, f2) the update is dealt block-cyclically over that grid and tiles stay
    persisted between steps: the stand-in for the distributed-memory library."""
    from blockinv.plans import planner

    n, tile, size = a.n_rows, a.tile, a.grid_rows
    store = Store(a.spark, "memory")
    out = lu.Factors(a.df, n, tile, planner.build(n, tile, tile))
    rest, done = a, None
    for k in range(size):
        own = store.put(f"tile/{k}/leaf", lu.leaf(rest.with_df(rest.df.where((F.col("bi") == k) & (F.col("bj") == k))), k, k + 1, n, pivot, "T", 0.0))
        import numpy as np

        for r in own.where(F.col("role").isin("S", "E")).collect():
            got = np.frombuffer(r.data, "<f8")
            if r.role == "S":
                out.perms[k] = got.astype(int)
            else:
                out.pivots[k] = float(got[0])
        if out.pivots[k] <= 0:
            raise kernels.SingularBlockError(str(k), out.pivots[k])
        own = own.where(F.col("role").isin("L", "U"))
        done = own if done is None else done.unionByName(own)
        if k + 1 == size:
            break
        pair = store.put(f"tile/{k}/panels", lu.solve_pair(own, rest, k, k + 1, size, n, out.perms, "T", max(1, size - k - 1)))
        done = done.unionByName(pair)
        rest = rest.with_df(store.put(f"tile/{k}/rest", lu.schur(rest, pair, k, k + 1, size, "wrap", cyclic).df))
    out.df = done
    return out


def tile_lu_inverse(a: TileMatrix, cyclic: tuple[int, int] | None = None) -> TileMatrix:
    from blockinv.operators import inverse

    return inverse.from_factors(tile_lu(a, cyclic=cyclic), "columns", grid=cyclic)


def block_cyclic_inverse(a: TileMatrix, grid: tuple[int, int] = (2, 2)) -> TileMatrix:
    """Emulation of the distributed-memory library: tiles cyclic on a grid, intermediates in memory."""
    return tile_lu_inverse(a, grid)


def gauss_jordan_sql(spark: SparkSession, cells: DataFrame, n: int) -> DataFrame:
    """Gauss-Jordan on (i, j, v) cells in SQL alone: two joins per step. No row exchange: the pivot
    row of each step is remembered instead."""
    wide = cells.unionByName(spark.range(n).select(F.col("id").alias("i"), (F.col("id") + n).alias("j"), F.lit(1.0).alias("v")))
    t = _checkpoint(wide.withColumn("used", F.lit(-1)))
    for k in range(n):
        t.createOrReplaceTempView("gj_t")
        t = spark.sql(f"""
            WITH p AS (SELECT max_by(i, abs(v)) AS p FROM gj_t WHERE j = {k} AND used < 0),
            pr AS (SELECT t.j, t.v / d.v AS v FROM gj_t t JOIN p ON t.i = p.p JOIN gj_t d ON d.i = p.p AND d.j = {k}),
            f AS (SELECT i, v AS f FROM gj_t WHERE j = {k}),
            e AS (SELECT f.i, pr.j, f.f * pr.v AS v FROM f JOIN pr ON true JOIN p ON f.i <> p.p)
            SELECT i, j, sum(v) AS v, max(used) AS used FROM (
              SELECT t.i, t.j, t.v, t.used FROM gj_t t JOIN p ON t.i <> p.p
              UNION ALL SELECT e.i, e.j, -e.v, -1 FROM e
              UNION ALL SELECT p.p, pr.j, pr.v, {k} FROM pr JOIN p ON true) GROUP BY i, j""")
        # a row's mark must be on all its cells, also on those that fill in
        mark = F.max("used").over(Window.partitionBy("i"))
        t = t.withColumn("used", mark)
        if k % 2:
            t = _checkpoint(t)
    return t.where(f"j >= {n}").select(F.col("used").cast("long").alias("i"), (F.col("j") - n).cast("long").alias("j"), "v")


def sql_product(x: DataFrame, y: DataFrame) -> DataFrame:
    """Product of cell tables: join on the inner index and sum, whole-stage code only."""
    right = y.select(F.col("i").alias("k"), F.col("j").alias("j2"), F.col("v").alias("w"))
    return x.join(right, x.j == F.col("k")).groupBy("i", F.col("j2").alias("j")).agg(F.sum(F.col("v") * F.col("w")).alias("v"))


def sql_add(x: DataFrame, y: DataFrame) -> DataFrame:
    right = y.select("i", "j", F.col("v").alias("w"))
    return x.join(right, ["i", "j"], "full").select("i", "j", (F.coalesce("v", F.lit(0.0)) + F.coalesce("w", F.lit(0.0))).alias("v"))


def sql_transpose(x: DataFrame) -> DataFrame:
    return x.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")


def row_swap(x: DataFrame, a: int, b: int) -> DataFrame:
    return x.withColumn("i", F.when(F.col("i") == a, b).when(F.col("i") == b, a).otherwise(F.col("i")).cast("long"))


def row_scale(x: DataFrame, a: int, by: float) -> DataFrame:
    return x.withColumn("v", F.when(F.col("i") == a, F.col("v") * by).otherwise(F.col("v")))


def row_axpy(x: DataFrame, source: int, target: int, by: float) -> DataFrame:
    """Row ``target`` plus ``by`` times row ``source``."""
    extra = x.where(F.col("i") == source).select(F.lit(target).cast("long").alias("i"), "j", (F.col("v") * by).alias("v"))
    return x.unionByName(extra).groupBy("i", "j").agg(F.sum("v").alias("v"))


def ablation_combined(a: TileMatrix, nb: int, mode: str) -> tuple[float, int]:
    """(seconds, factor files) of an LU with separate or combined files."""
    import time

    began = time.time()
    store = Store(a.spark, mode)
    f = lu.block_lu(a, nb, store=store)
    files = len(f.df.inputFiles())
    return time.time() - began, files


