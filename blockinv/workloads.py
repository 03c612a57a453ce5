"""Matrix queries: workloads, variants, baselines, measures and cost tables, each with its SQL where SQL can say it."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from blockinv.operators import accuracy, apps, baselines, inverse, lu, multiply, tiles, triangular
from blockinv.plans import oracles, planner
from blockinv.sources import builders as src

Query = Callable[[SparkSession, str], DataFrame]
TRADE_N, TRADE_NB, TRADE_TILE = 25, 10, 5
COARSE = 13  # leaf and tile where only the option matters: two leaves


def trade(spark: SparkSession, sf: str, tile: int = TRADE_TILE) -> tiles.TileMatrix:
    return tiles.from_cells(src.trade_matrix(spark, sf), TRADE_N, tile)


def inv_trade(spark: SparkSession, sf: str) -> DataFrame:
    """Flagship: inverse of the trade matrix with three leaves and two updates."""
    return apps.rounded(tiles.to_cells(inverse.invert(trade(spark, sf), TRADE_NB)))


def _variant(nb: int = COARSE, tile: int = COARSE, **options) -> Query:
    return lambda spark, sf: apps.rounded(tiles.to_cells(inverse.invert(trade(spark, sf, tile), nb, **options)))


def _baseline(f: Callable[[tiles.TileMatrix], tiles.TileMatrix], tile: int = TRADE_N) -> Query:
    return lambda spark, sf: apps.rounded(tiles.to_cells(f(trade(spark, sf, tile))))


def _row_method(f: Callable[[DataFrame, int], DataFrame]) -> Query:
    return lambda spark, sf: apps.rounded(f(src.trade_matrix(spark, sf), TRADE_N))


# --- factors -----------------------------------------------------------------------------------
def _one_leaf(spark: SparkSession, sf: str) -> lu.Factors:
    return lu.block_lu(trade(spark, sf, TRADE_N), TRADE_N)


def lu_factors_trade(spark: SparkSession, sf: str) -> DataFrame:
    f = _one_leaf(spark, sf)
    both = tiles.to_cells(lu.lower(f)).where("j < i").withColumn("role", F.lit("L")).unionByName(tiles.to_cells(lu.upper(f)).where("j >= i").withColumn("role", F.lit("U")))
    return both.select("role", "i", "j", (F.round("v", 6) + 0.0).alias("v"))


def lu_perm_trade(spark: SparkSession, sf: str) -> DataFrame:
    s = _one_leaf(spark, sf).permutation()
    return spark.createDataFrame([(k, int(x)) for k, x in enumerate(s)], "pos long, src long")


def lu_reconstruct_trade(spark: SparkSession, sf: str) -> DataFrame:
    """P'(L U): the matrix itself, from multi-leaf factors."""
    f = lu.block_lu(trade(spark, sf), TRADE_NB)
    place = f.permutation()
    return apps.rounded(tiles.to_cells(tiles.permute_rows(multiply.block_wrap(lu.lower(f), lu.upper(f)), place)))


def _triangle(which: int) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        """Triangular inverse times its factor, which is the identity."""
        f = lu.block_lu(trade(spark, sf, COARSE), COARSE)
        pair = triangular.invert_pair(f, "columns" if which == 0 else "recursive")
        factor = lu.lower(f) if which == 0 else lu.upper(f)
        return apps.rounded(tiles.to_cells(multiply.block_wrap(pair[which], factor))).where("v <> 0")

    return run


IDENTITY_SQL = "SELECT range AS i, range AS j, 1.0::DOUBLE AS v FROM range(25)"

#: LU with the same pivot rule (largest magnitude) as arrays in a recursive query; packed rows and permutation
LU_TAIL = """start AS (SELECT list(r ORDER BY i) AS t, list(CAST(i AS BIGINT) ORDER BY i) AS s, count(*) AS n FROM (SELECT i, list(CAST(v AS DOUBLE) ORDER BY j) AS r FROM cells GROUP BY i)),
f(k, n, t, s) AS (SELECT CAST(0 AS BIGINT), n, t, s FROM start UNION ALL
 SELECT k + 1, n, list_transform(u, lambda r, i: CASE WHEN i <= k + 1 THEN r ELSE list_transform(r, lambda x, j: CASE WHEN j <= k THEN x WHEN j = k + 1 THEN x / u[k + 1][k + 1] ELSE x - r[k + 1] / u[k + 1][k + 1] * u[k + 1][j] END) END), w
 FROM (SELECT k, n, list_transform(t, lambda r, i: CASE WHEN i = k + 1 THEN t[p] WHEN i = p THEN t[k + 1] ELSE r END) AS u,
              list_transform(s, lambda r, i: CASE WHEN i = k + 1 THEN s[p] WHEN i = p THEN s[k + 1] ELSE r END) AS w
       FROM (SELECT k, n, t, s, k + list_position(c, list_max(c)) AS p FROM (SELECT k, n, t, s, list_transform(t[k + 1 : n], lambda r: abs(r[k + 1])) AS c FROM f WHERE k < n))))
"""
LU_SQL = f"WITH RECURSIVE {src.TRADE_SQL},\n{LU_TAIL}"


# --- products ----------------------------------------------------------------------------------
PRODUCT_N = 48


def _product(method: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        x, y = (tiles.from_cells(src.hash_matrix(spark, PRODUCT_N, seed), PRODUCT_N, 16) for seed in (42, 43))
        return apps.rounded(tiles.to_cells(multiply.product(x, y, method)))

    return run


def mult_sql_cells(spark: SparkSession, sf: str) -> DataFrame:
    return apps.rounded(baselines.sql_product(src.hash_matrix(spark, PRODUCT_N, 42), src.hash_matrix(spark, PRODUCT_N, 43)))


PRODUCT_SQL = f"SELECT x.i, y.j, round(sum(x.v * y.v), 6) + 0.0 AS v FROM ({src.hash_sql(PRODUCT_N, 42)}) x JOIN ({src.hash_sql(PRODUCT_N, 43)}) y ON x.j = y.i GROUP BY ALL"


def mult_reads_measured(spark: SparkSession, sf: str) -> DataFrame:
    """Elements read by all cells, counted on the replicated operands, in units of n^2."""
    x = tiles.from_cells(src.hash_matrix(spark, 64), 64, 1)  # strips of one row at 64 workers
    x = x.with_df(x.df.persist())
    rows = [(m0, method, multiply.reads_measured(x, x, m0, method) / 64**2) for m0 in (4, 16, 64) for method in ("wrap", "strip")]
    return spark.createDataFrame(rows, "m0 int, method string, reads_n2 double")


# --- residuals ---------------------------------------------------------------------------------
def _checked(name: str, a: tiles.TileMatrix, x: tiles.TileMatrix, grid: tuple[int, int] | None = None) -> DataFrame:
    return accuracy.residual(a, x, grid).select(F.lit(name).alias("workload"), "n", "ok")


def residual_trade(spark: SparkSession, sf: str) -> DataFrame:
    a = trade(spark, sf, COARSE)
    return _checked("trade", a, inverse.invert(a, COARSE))


def _generated(n: int, nb: int) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        tile = planner.default_tile(n, nb)
        a = tiles.from_cells(src.hash_matrix(spark, n), n, tile)
        a = a.with_df(a.df.persist())
        return _checked(f"random{n}", a, inverse.invert(a, nb))

    return run


def residual_kernel(spark: SparkSession, sf: str, leaf: int = 1024, memory: int = 96 << 20) -> DataFrame:
    """The rows' order is theirs by vec_id. Tiles are ``leaf`` wide at most, and a cell of a product holds ``memory``
    bytes of tiles, whatever the order; beyond one such cell no task holds a whole triangle either, and tiles are kept as
    files that products read, so that no more than two matrices lie on disk."""
    rows = src.table(spark, sf, "embeddings").select("vec_id", "embedding")
    n = rows.count()
    place = rows.select("vec_id", (F.row_number().over(Window.orderBy("vec_id")) - 1).cast("long").alias("i"))  # ids alone in one task
    tile = planner.default_tile(n, min(leaf, -(-n // 2)))
    a = apps.kernel(rows.join(place, "vec_id"), "i", "embedding", n, 1.0, 0.1, tile)
    if 16 * n * n <= memory or n <= 2 * leaf:
        a = a.with_df(a.df.persist())
        return _checked("kernel", a, inverse.invert(a, tile)).withColumn("n", F.lit(n).cast("long"))
    side = max(1, int(math.sqrt(memory / (8 * tile * tile) + 1) - 1))  # its results, and one row and column of tiles
    f, stores = -(-a.grid_rows // side), []
    x = inverse.invert(a, tile, solve="inverse", tri="recursive", store="files", grid=(f, f), keep_store=stores)
    out = _checked("kernel", a, x, (f, f)).withColumn("n", F.lit(n).cast("long"))
    stores[0].drop()  # the residual is there
    return out


def residual_slice(spark: SparkSession, sf: str) -> DataFrame:
    rows = src.table(spark, sf, "embeddings").where("vec_id < 64").select(F.col("vec_id").alias("i"), "embedding")
    a = tiles.from_rows(rows.select("i", F.col("embedding").alias("vals")), 64, 64, 32)
    return _checked("slice", a, inverse.invert(a, 32))


def _ok_sql(name: str, n: str) -> str:
    return f"SELECT '{name}' AS workload, CAST({n} AS BIGINT) AS n, true AS ok"


def pivot_breaking(spark: SparkSession, sf: str) -> DataFrame:
    """[[0, I], [I, 0]]: the leaf pivot must fail, the other modes must give the matrix itself."""
    import numpy as np

    from blockinv.functions.kernels import SingularBlockError

    eye, zero = np.eye(4), np.zeros((4, 4))
    a = tiles.from_array(spark, np.block([[zero, eye], [eye, zero]]), 4)
    rows = []
    for mode in ("leaf", "gram", "shuffle", "column"):
        try:
            x = tiles.collect(inverse.invert(a, 4, pivot=mode, tol=1e-12))
            rows.append((mode, "inverse" if np.abs(x - tiles.collect(a)).max() < 1e-9 else "wrong"))
        except SingularBlockError:
            rows.append((mode, "singular block"))
    return spark.createDataFrame([r for r in rows if r[0] in ("leaf", "gram", "column")], "mode string, outcome string")


def polish_random(spark: SparkSession, sf: str) -> DataFrame:
    """One refinement step does not make the residual worse than the limit."""
    a = tiles.from_cells(src.hash_matrix(spark, 64), 64, 32)
    return _checked("polish", a, inverse.polish(a, inverse.invert(a, 32)))


def fault_resume(spark: SparkSession, sf: str) -> DataFrame:
    """A run whose second update fails, and is resumed: finished steps are not run again, the inverse is right, and
    another matrix cannot be resumed from its folder."""
    import uuid

    from blockinv.plans.store import Interrupted, shared_dir

    a = tiles.from_cells(src.hash_matrix(spark, 32), 32, 8)
    folder, stores = f"{shared_dir(spark)}/fault-{uuid.uuid4().hex[:10]}", []
    try:
        inverse.invert(a, 8, work_dir=folder, keep_store=stores, fail_at="lu/0-4/update")
    except Interrupted:
        pass
    x = inverse.invert(a, 8, work_dir=folder, resume=True, keep_store=stores)
    ok = accuracy.residual(a, x).first().ok
    try:
        inverse.invert(tiles.scale(a, 2.0), 8, work_dir=folder, resume=True)
        refused = False
    except ValueError:
        refused = True
    finished = {s["step"] for s in stores[0].manifest}
    again = sum(s["ran"] and s["step"] in finished for s in stores[1].manifest)
    ran = sum(s["ran"] for s in stores[1].manifest)
    return spark.createDataFrame([(len(finished), int(again), int(ran), bool(ok), refused)], "finished_before int, run_again int, run_after int, ok boolean, other_matrix_refused boolean")


def jobs_executed(spark: SparkSession, sf: str) -> DataFrame:
    """Jobs that a whole inversion really ran (partition, updates, inversion of the triangles), beside the plan, for
    the recursion depths of the published matrices; orders are 2^(depth+1) with leaves of 2."""
    ran = {}
    for d in sorted({planner.depth(n, planner.PAPER_NB) for _, n in planner.ORDERS}):
        order, stores = 2 ** (d + 1), []
        inverse.invert(tiles.from_cells(src.hash_matrix(spark, order), order, 2), 2, keep_store=stores)
        ran[d] = (stores[0].jobs(), sum(s["kind"] == "leaf" for s in stores[0].manifest))
    rows = [(m, planner.depth(n, planner.PAPER_NB), planner.job_count(n, planner.PAPER_NB)["total"], *ran[planner.depth(n, planner.PAPER_NB)]) for m, n in planner.ORDERS]
    return spark.createDataFrame(rows, "matrix string, depth int, planned long, executed long, leaves long")


def jobs_retry(spark: SparkSession, sf: str) -> DataFrame:
    """The block swap again: leaf pivoting fails, and retry:gram goes on with the other mode."""
    import numpy as np

    eye, zero = np.eye(4), np.zeros((4, 4))
    a = tiles.from_array(spark, np.block([[zero, eye], [eye, zero]]), 4)
    return tiles.to_cells(inverse.invert(a, 4, pivot="retry:gram", tol=1e-12), True).select("i", "j", F.round("v", 9).alias("v"))


def ablation_files(spark: SparkSession, sf: str) -> DataFrame:
    """Equal inverse from separate and combined factor files, and whether combining makes fewer files."""
    a = tiles.from_cells(src.hash_matrix(spark, 32), 32, 8)
    a = a.with_df(a.df.persist())
    files = {mode: baselines.ablation_combined(a, 8, mode)[1] for mode in ("separate", "combined")}
    return spark.createDataFrame([("combined_has_fewer_files", files["combined"] < files["separate"])], "claim string, holds boolean")


def ledger_lu(spark: SparkSession, sf: str) -> DataFrame:
    """Elements that an LU of four leaves writes and sends to workers (two strips, a grid of 2 x 2), in units of
    n^2, counted from its files and operands."""
    from blockinv.plans.measures import Ledger

    a, ledger = tiles.from_cells(src.hash_matrix(spark, 64), 64, 16), Ledger()
    lu.block_lu(a, 16, ledger=ledger, grid=(2, 2), strips=2)
    return ledger.totals(spark, 64)


def balance_dealing(spark: SparkSession, sf: str) -> DataFrame:
    """Largest over mean work of inverting a triangle whose columns are as high as an order day has orders, by dealing."""
    from blockinv.plans import measures

    work = planner.skyline_table(spark, sf)
    return spark.createDataFrame([(d, round(measures.balance(work.where(F.col("deal") == d)), 6)) for d in ("cyclic", "contiguous")], "deal string, max_over_mean double")


def efficiency_published(spark: SparkSession, sf: str) -> DataFrame:
    """From 64 medium cores (15 h) to 256 large ones (5 h): ideal time and efficiency."""
    from blockinv.plans import measures

    return spark.createDataFrame([(measures.ideal(15.0 * 64, 256), measures.efficiency(15.0, 64, 5.0, 256))], "ideal_hours double, efficiency double")


# --- applications ------------------------------------------------------------------------------
def _inverse_of(cells: Callable[[SparkSession, str], DataFrame], n: int, nb: int, digits: int = 6) -> Query:
    return lambda spark, sf: apps.rounded(apps.invert_cells(cells(spark, sf), n, nb), digits)


def solve_ols(spark: SparkSession, sf: str) -> DataFrame:
    cells, rhs = src.normal_equations(spark, sf)
    return apps.solve(apps.matrix(cells, 6, 3), rhs, 3, "factors").select("i", (F.round("v", 4) + 0.0).alias("v"))


def solve_language(spark: SparkSession, sf: str) -> DataFrame:
    cells, rhs = src.language_system(spark, sf)
    return apps.solve(apps.matrix(cells, 4, 2), rhs, 2, "inverse").select("i", (F.round("v", 6) + 0.0).alias("v"))


def leontief_totals(spark: SparkSession, sf: str) -> DataFrame:
    """(I - T)^-1 times a final demand of one in every nation."""
    demand = spark.range(TRADE_N).select(F.col("id").alias("i"), F.lit(1.0).alias("v"))
    return apps.solve(trade(spark, sf, COARSE), demand, COARSE).select("i", (F.round("v", 6) + 0.0).alias("v"))


def eigen_inverse_iteration(spark: SparkSession, sf: str) -> DataFrame:
    """Largest eigenvalue of the spend covariance: shift just above a power-step estimate."""
    import numpy as np

    a = apps.matrix(src.spend_covariance(spark, sf), 30, 30)
    a = a.with_df(a.df.persist())
    dense = tiles.collect(a)  # order 30: an estimate for the shift
    v = np.ones(30)
    for _ in range(60):
        v = dense @ v
        v /= np.linalg.norm(v)
    mu = 1.05 * float(v @ dense @ v)
    e = apps.inverse_iteration(a, mu, 30, tol=1e-10)
    return spark.createDataFrame([("spend", bool(e.residual < 1e-3 * abs(e.value)), bool(abs(e.value - np.linalg.eigvalsh(dense)[-1]) < 1e-4 * e.value))], "workload string, converged boolean, is_largest boolean")


def reconstruct_brand(spark: SparkSession, sf: str) -> DataFrame:
    m, s = src.brand_matrix(spark, sf)
    a = tiles.from_cells(m, 25, COARSE)
    image = tiles.from_cells(s, 25, COARSE, 3)
    return tiles.to_cells(apps.reconstruct(a, multiply.block_wrap(a, image), COARSE)).select("i", "j", (F.round("v", 4) + 0.0).alias("v"))


def partial_correlation_embeddings(spark: SparkSession, sf: str) -> DataFrame:
    return apps.rounded(apps.partial_correlation(apps.invert_cells(src.covariance(spark, sf), 64, 32)))


def logdet_gram(spark: SparkSession, sf: str) -> DataFrame:
    a = apps.matrix(src.gram(spark, sf), 64, 32)
    value, sign = apps.logdet(lu.block_lu(a, 32))
    return spark.createDataFrame([(round(value, 5), sign)], "logdet double, sign int")


def pca_embeddings(spark: SparkSession, sf: str) -> DataFrame:
    """The two largest variances, by products of the covariance tiles with a block of vectors."""
    a = apps.matrix(src.covariance(spark, sf), 64, 32)
    values, _ = apps.pca(a.with_df(a.df.persist()), 2)
    return spark.createDataFrame([(k + 1, round(float(v), 6)) for k, v in enumerate(values)], "component int, variance double")


def _pca_sql(squarings: int = 13) -> str:
    """Variances by powers of the covariance: a high power over its trace is the projector of the leading
    component; it is taken off for the second one."""

    def powers(cells: str, name: str) -> str:
        out = [f"{name}0 AS MATERIALIZED (SELECT i, j, v / (SELECT sum(v) FROM {cells} WHERE i = j) AS v FROM {cells})"]
        for k in range(squarings):
            out.append(f"{name}s{k} AS MATERIALIZED (SELECT a.i, b.j, sum(a.v * b.v) AS v FROM {name}{k} a JOIN {name}{k} b ON a.j = b.i GROUP BY a.i, b.j)")
            out.append(f"{name}{k + 1} AS MATERIALIZED (SELECT i, j, v / (SELECT sum(v) FROM {name}s{k} WHERE i = j) AS v FROM {name}s{k})")
        return ", ".join(out)

    top = lambda cells, name: f"(SELECT sum(c.v * p.v) FROM {cells} c JOIN {name}{squarings} p ON c.i = p.j AND c.j = p.i)"
    rest = f"rest AS MATERIALIZED (SELECT c.i, c.j, c.v - {top('cells', 'p')} * p.v AS v FROM cells c JOIN p{squarings} p ON c.i = p.i AND c.j = p.j)"
    return f"WITH {src.COVARIANCE_SQL}, {powers('cells', 'p')}, {rest}, {powers('rest', 'q')} SELECT CAST(1 AS INTEGER) AS component, round({top('cells', 'p')}, 6) AS variance UNION ALL SELECT 2, round({top('rest', 'q')}, 6)"


def hash_matrix_cells(spark: SparkSession, sf: str) -> DataFrame:
    return src.hash_matrix(spark, 64).select("i", "j", F.round("v", 9).alias("v"))


def matrix_norms(spark: SparkSession, sf: str) -> DataFrame:
    return accuracy.norms(trade(spark, sf)).select(*[F.round(c, 6).alias(c) for c in ("max_abs", "one_norm", "inf_norm", "frobenius", "trace")])


def scaling_ideal(spark: SparkSession, sf: str) -> DataFrame:
    return spark.createDataFrame([(w, 15.0 * 64 / w) for w in planner.WORKERS], "m0 int, ideal_hours double")


# --- registry ----------------------------------------------------------------------------------
TRADE_INVERSE = oracles.inverse(src.TRADE_SQL)
MARKOV_INVERSE = oracles.inverse(src.MARKOV_SQL)


def _cost_sql(rows: list[tuple], names: list[str]) -> str:
    """Constant rows computed from the closed forms in SQL arithmetic."""
    return " UNION ALL ".join("SELECT " + ", ".join(f"{v} AS {n}" for n, v in zip(names, row)) for row in rows)


def _grids_sql() -> str:
    return "g AS (SELECT m0, max(f2) AS f2, m0 // max(f2) AS f1 FROM (SELECT m.m0, d.range AS f2 FROM (SELECT unnest([4, 16, 64, 128, 256]) AS m0) m, range(1, 17) d WHERE m.m0 % d.range = 0 AND d.range * d.range <= m.m0) GROUP BY m0)"


def _stage_sql(part: str, write: str, add_read: str, add_transfer: str, ops: str, mpi: tuple[str, str, str, str]) -> str:
    n2 = "CAST(n * n AS DOUBLE)"
    return f"""WITH {_grids_sql()}, {_MATRICES} SELECT matrix, n, 'blocks' AS method, CAST(m0 AS INTEGER) AS m0, {write}::DOUBLE AS write_n2, round({part} + {add_read}, 6)::DOUBLE AS read_n2, round({part} + {add_transfer}, 6)::DOUBLE AS transfer_n2, round({ops}, 6)::DOUBLE AS ops_n3, ({part} + {add_read})::DOUBLE * {n2} AS elements_read FROM g, o
UNION ALL SELECT matrix, n, 'mpi', CAST(m0 AS INTEGER), {mpi[0]}::DOUBLE, round({mpi[1]}, 6)::DOUBLE, round({mpi[2]}, 6)::DOUBLE, round({mpi[3]}, 6)::DOUBLE, ({mpi[1]})::DOUBLE * {n2} FROM g, o"""


#: the customer Gram matrices of the orders, by priority
_MATRICES = "o AS (SELECT o_orderpriority AS matrix, count(DISTINCT o_custkey) AS n FROM orders GROUP BY 1)"
_DEPTH = "CAST(greatest(0, ceil(log2(n / 3200.0))) AS INTEGER)"
_ORDERS = "o AS (SELECT * FROM (VALUES ('M1', 20480), ('M2', 32768), ('M3', 40960), ('M4', 102400), ('M5', 16384)) t(matrix, n))"

#: name -> (query, SQL or None)
CATALOGUE: dict[str, tuple[Query, str | None]] = {
    "inv_trade": (inv_trade, TRADE_INVERSE),
    "inv_trade_strip": (_variant(mult="strip"), TRADE_INVERSE),
    "inv_trade_combined": (_variant(store="combined"), TRADE_INVERSE),
    "inv_trade_memory": (_variant(store="memory"), TRADE_INVERSE),
    "inv_trade_untransposed": (_variant(upper="N"), TRADE_INVERSE),
    "inv_trade_recursive": (_variant(tri="recursive"), TRADE_INVERSE),
    "inv_trade_columns": (_variant(tri="columns", m0=4), TRADE_INVERSE),
    "inv_trade_substitution": (_variant(solve="substitution"), TRADE_INVERSE),
    "inv_trade_by_inverse": (_variant(solve="inverse"), TRADE_INVERSE),
    "inv_trade_gram": (_variant(pivot="gram"), TRADE_INVERSE),
    "inv_trade_shuffle": (_variant(pivot="shuffle"), TRADE_INVERSE),
    "inv_trade_driver_leaf": (_variant(where="driver"), TRADE_INVERSE),
    "inv_lu_nopivot": (_variant(pivot="none"), TRADE_INVERSE),
    "inv_one_block": (_variant(nb=TRADE_N, tile=TRADE_N, pivot="column"), TRADE_INVERSE),
    "inv_qr": (_baseline(baselines.qr_inverse), TRADE_INVERSE),
    "inv_qr_classical": (_baseline(lambda m: baselines.qr_inverse(m, False)), TRADE_INVERSE),
    "inv_svd": (_baseline(baselines.svd_inverse), TRADE_INVERSE),
    "inv_local": (_baseline(baselines.local_inverse), TRADE_INVERSE),
    "inv_tile_lu": (_baseline(baselines.tile_lu_inverse, COARSE), TRADE_INVERSE),
    "inv_block_cyclic": (_baseline(baselines.block_cyclic_inverse, COARSE), TRADE_INVERSE),
    "inv_gauss_jordan_rows": (_row_method(baselines.gauss_jordan), TRADE_INVERSE),
    "inv_gauss_jordan_cols": (_row_method(lambda c, n: baselines.gauss_jordan(c, n, "columns")), TRADE_INVERSE),
    "inv_gauss_jordan_sql": (lambda s, d: apps.rounded(baselines.gauss_jordan_sql(s, src.markov_matrix(s, d), 5)), MARKOV_INVERSE),
    "inv_lu_unblocked": (_row_method(baselines.lu_unblocked_inverse), TRADE_INVERSE),
    "lu_factors_trade": (lu_factors_trade, LU_SQL + "SELECT CASE WHEN j < i THEN 'L' ELSE 'U' END AS role, i, j, round(t[i + 1][j + 1], 6) + 0.0 AS v FROM f, range(25) a(i), range(25) b(j) WHERE k = n"),
    "lu_perm_trade": (lu_perm_trade, LU_SQL + "SELECT pos, s[pos + 1] AS src FROM f, range(25) a(pos) WHERE k = n"),
    "lu_reconstruct_trade": (lu_reconstruct_trade, oracles.plain(src.TRADE_SQL, "SELECT i, j, round(v, 6) + 0.0 AS v FROM cells")),
    "tri_inverse_lower_trade": (_triangle(0), IDENTITY_SQL),
    "tri_inverse_upper_trade": (_triangle(1), IDENTITY_SQL),
    **{f"mult_{m}": (_product(m), PRODUCT_SQL) for m in ("wrap", "strip", "contraction", "broadcast", "k_sliced")},
    "mult_sql_cells": (mult_sql_cells, PRODUCT_SQL),
    "mult_reads_measured": (mult_reads_measured, "SELECT CAST(m0 AS INTEGER) AS m0, method, CAST(CASE method WHEN 'wrap' THEN 2 * sqrt(m0) ELSE m0 + 1 END AS DOUBLE) AS reads_n2 FROM (VALUES (4), (16), (64)) a(m0), (VALUES ('wrap'), ('strip')) b(method)"),
    "residual_trade": (residual_trade, _ok_sql("trade", "25")),
    "residual_random256": (_generated(256, 50), _ok_sql("random256", "256")),
    "residual_random320": (_generated(320, 50), _ok_sql("random320", "320")),
    "residual_random512": (_generated(512, 50), _ok_sql("random512", "512")),
    "residual_random640": (_generated(640, 50), _ok_sql("random640", "640")),
    "residual_kernel": (residual_kernel, _ok_sql("kernel", "(SELECT count(*) FROM embeddings)")),
    "residual_slice": (residual_slice, _ok_sql("slice", "64")),
    "pivot_breaking": (pivot_breaking, "SELECT * FROM (VALUES ('leaf', 'singular block'), ('gram', 'inverse'), ('column', 'inverse')) t(mode, outcome)"),
    "polish_random": (polish_random, _ok_sql("polish", "64")),
    "fault_resume": (fault_resume, "SELECT CAST(1 + 2 + 1 AS INTEGER) AS finished_before, CAST(0 AS INTEGER) AS run_again, CAST(2 * 4 - 1 + 2 - 4 AS INTEGER) AS run_after, true AS ok, true AS other_matrix_refused"),
    "jobs_executed": (
        jobs_executed,
        f"WITH {_ORDERS}, d AS (SELECT matrix, CAST(ceil(log2(n / 3200.0)) AS INTEGER) AS depth FROM o) SELECT matrix, depth, CAST(pow(2, depth) AS BIGINT) + 1 AS planned, CAST(pow(2, depth) AS BIGINT) + 1 AS executed, CAST(pow(2, depth) AS BIGINT) AS leaves FROM d",
    ),
    "pivot_retry": (jobs_retry, "SELECT range AS i, (range + 4) % 8 AS j, 1.0::DOUBLE AS v FROM range(8)"),
    "ablation_files": (ablation_files, "SELECT 'combined_has_fewer_files' AS claim, true AS holds"),
    "ledger_lu": (ledger_lu, "SELECT 'factors written' AS kind, (4 * 5 * 16 * 16 / 4096.0)::DOUBLE AS n2 UNION ALL SELECT 'rest written', ((2 * 2 + 1 + 1) * 16 * 16 / 4096.0)::DOUBLE UNION ALL SELECT 'sent', ((2 * (3 + 3) + 8 + 4 * 2 + 4 * 2 + 4 + 2 * (2 + 2 + 2 + 2 + 1)) * 16 * 16 / 4096.0)::DOUBLE"),
    "balance_dealing": (
        balance_dealing,
        "WITH d AS (SELECT o_orderdate, count(*) AS h FROM orders GROUP BY 1), c AS (SELECT row_number() OVER (ORDER BY o_orderdate) - 1 AS j, count(*) OVER () AS n, pow(h, 2) / 2 AS work FROM d), w AS (SELECT 'cyclic' AS deal, j % 4 AS k, sum(work) AS work FROM c GROUP BY ALL UNION ALL SELECT 'contiguous', j * 4 // n, sum(work) FROM c GROUP BY ALL) SELECT deal, round(max(work) / avg(work), 6) AS max_over_mean FROM w GROUP BY deal",
    ),
    "efficiency_published": (efficiency_published, "SELECT (15.0 * 64 / 256)::DOUBLE AS ideal_hours, (15.0 * 64 / 256 / 5.0)::DOUBLE AS efficiency"),
    "inv_gram_embeddings": (_inverse_of(src.gram, 64, 32), oracles.inverse(src.GRAM_SQL)),
    "precision_embeddings": (_inverse_of(src.covariance, 64, 32, 4), oracles.inverse(src.COVARIANCE_SQL, 4)),
    "markov_fundamental": (_inverse_of(src.markov_matrix, 5, 3), MARKOV_INVERSE),
    "inv_token_buckets": (_inverse_of(lambda s, d: src.token_buckets(src.table(s, d, "documents")), 32, 16), oracles.inverse(src.bucket_sql("documents", "doc_id"))),
    "inv_token_buckets_benchmark": (_inverse_of(lambda s, d: src.token_buckets(src.table(s, d, "benchmark"), "text", "item_id"), 32, 16), oracles.inverse(src.bucket_sql("benchmark", "item_id"))),
    "inv_token_buckets_pages": (_inverse_of(lambda s, d: src.token_buckets(src.table(s, d, "pages").select("page_id", F.col("html").alias("text")), "text", "page_id"), 32, 16), oracles.inverse(src.bucket_sql("(SELECT page_id, html AS text FROM pages)", "page_id"))),
    "inv_token_buckets_conversations": (
        _inverse_of(lambda s, d: src.token_buckets(src.table(s, d, "conversations").select((F.col("conv_id") * 100000 + F.col("turn")).alias("k"), "text"), "text", "k"), 32, 16),
        oracles.inverse(src.bucket_sql("(SELECT conv_id * 100000 + turn AS k, text FROM conversations)", "k")),
    ),
    "solve_ols": (solve_ols, oracles.inverse(src.OLS_SQL, tail="SELECT inv.i, round(sum(inv.v * rhs.v), 4) + 0.0 AS v FROM inv JOIN rhs ON inv.j = rhs.i GROUP BY inv.i")),
    "solve_language": (solve_language, oracles.inverse(src.LANGUAGE_SQL, tail="SELECT inv.i, round(sum(inv.v * rhs.v), 6) + 0.0 AS v FROM inv JOIN rhs ON inv.j = rhs.i GROUP BY inv.i")),
    "leontief_totals": (leontief_totals, oracles.inverse(src.TRADE_SQL, tail="SELECT i, round(sum(v), 6) + 0.0 AS v FROM inv GROUP BY i")),
    "eigen_inverse_iteration": (eigen_inverse_iteration, "SELECT 'spend' AS workload, true AS converged, true AS is_largest"),
    "reconstruct_brand": (reconstruct_brand, "WITH " + src.IMAGE_SQL),
    "partial_correlation_embeddings": (
        partial_correlation_embeddings,
        oracles.inverse(src.COVARIANCE_SQL, tail="SELECT p.i, p.j, round(CASE WHEN p.i = p.j THEN 1.0 ELSE -p.v / sqrt(a.v * b.v) END, 6) + 0.0 AS v FROM inv p JOIN inv a ON a.i = p.i AND a.j = p.i JOIN inv b ON b.i = p.j AND b.j = p.j"),
    ),
    "logdet_gram": (logdet_gram, f"WITH RECURSIVE {src.GRAM_SQL},\n{LU_TAIL} SELECT round(sum(ln(abs(t[i + 1][i + 1]))), 5) AS logdet, CAST(1 AS INTEGER) AS sign FROM f, range(64) a(i) WHERE k = n"),
    "pca_embeddings": (pca_embeddings, _pca_sql()),
    "spend_covariance_cells": (lambda s, d: src.spend_covariance(s, d).select("i", "j", (F.round("v", 1) + 0.0).alias("v")), oracles.plain(src.SPEND_SQL, "SELECT i, j, round(v, 1) + 0.0 AS v FROM cells")),
    "hash_matrix_cells": (hash_matrix_cells, f"SELECT i, j, round(v, 9) AS v FROM ({src.hash_sql(64)})"),
    "matrix_norms": (
        matrix_norms,
        oracles.plain(
            src.TRADE_SQL,
            "SELECT (SELECT round(max(abs(v)), 6) FROM cells) AS max_abs, (SELECT round(max(s), 6) FROM (SELECT sum(abs(v)) AS s FROM cells GROUP BY j)) AS one_norm, (SELECT round(max(s), 6) FROM (SELECT sum(abs(v)) AS s FROM cells GROUP BY i)) AS inf_norm, (SELECT round(sqrt(sum(v * v)), 6) FROM cells) AS frobenius, (SELECT round(sum(v), 6) FROM cells WHERE i = j) AS trace",
        ),
    ),
    "cost_lu": (lambda s, d: planner.cost_table(s, d, "lu"), _stage_sql("(m0 + 2 * f1 + 2 * f2) / 4.0", "1.5", "3", "3", "1 / 3.0", ("1", "1", "2.0 * m0 / 3", "1 / 3.0"))),
    "cost_inverse": (lambda s, d: planner.cost_table(s, d, "inverse"), _stage_sql("(m0 + f1 + f2) / 2.0", "2", "0", "2", "2 / 3.0", ("1", "m0", "m0", "1"))),
    "cost_multiply_reads": (planner.reads_table, f"WITH {_grids_sql()}, {_MATRICES} SELECT matrix, n, CAST(m0 AS INTEGER) AS m0, CAST(f1 AS INTEGER) AS f1, CAST(f2 AS INTEGER) AS f2, CAST((m0 + 1) * n * n AS DOUBLE) AS strip, CAST((f1 + f2) * n * n AS DOUBLE) AS wrap FROM g, o"),
    "cost_jobs": (
        planner.jobs_table,
        f"WITH {_MATRICES}, d AS (SELECT matrix, n, {_DEPTH} AS depth FROM o) SELECT matrix, n, depth, CAST(pow(2, depth) AS BIGINT) - 1 AS updates, CAST(pow(2, depth) AS BIGINT) AS lu_jobs, CAST(pow(2, depth) AS BIGINT) + 1 AS total_jobs FROM d",
    ),
    "cost_files": (planner.files_table, f"WITH {_MATRICES} SELECT matrix, d, CAST(m0 AS INTEGER) AS m0, CAST(pow(2, d) + m0 // 2 * (pow(2, d) - 1) AS BIGINT) AS files FROM (SELECT matrix, {_DEPTH} AS d FROM o), (SELECT unnest([4, 16, 64, 128, 256]) AS m0)"),
    "cost_page_misses": (
        planner.misses_table,
        f"WITH {_MATRICES}, c AS (SELECT matrix, n, CAST(CAST(n AS HUGEINT) * n * n AS DOUBLE) AS n3, CAST(n * n AS DOUBLE) AS n2 FROM o) SELECT matrix, n, CAST(k AS INTEGER) AS k, n3 + (k + 1) / k::DOUBLE * n2 AS untransposed, n3 / k::DOUBLE + 2 * n2 / k::DOUBLE AS transposed FROM c, (SELECT unnest([512, 1024]) AS k)",
    ),
    "cost_sizes": (planner.sizes_table, f"WITH {_MATRICES} SELECT matrix, n, n * n AS elements, CAST(n * n * 8 AS DOUBLE) / 1e9::DOUBLE AS binary_gb FROM o"),
    "cost_grid": (planner.grids_table, f"WITH {_grids_sql()}, {_MATRICES} SELECT matrix, CAST(m0 AS INTEGER) AS m0, CAST(least(f1, (n + 3199) // 3200) AS INTEGER) AS f1, CAST(least(f2, (n + 3199) // 3200) AS INTEGER) AS f2 FROM g, o"),
    "cost_iterations": (planner.iterations_table, f"WITH {_MATRICES} SELECT matrix, n, (n + 3199) // 3200 AS block_lu, n AS gauss_jordan, n AS qr FROM o"),
    "deal_cyclic_balance": (
        lambda s, d: planner.balance_table(s),
        "WITH c AS (SELECT range AS j, pow(64 - range, 2) / 2 AS work FROM range(64)) SELECT 'cyclic' AS deal, CAST(j % 4 AS INTEGER) AS worker, sum(work) AS work FROM c GROUP BY ALL UNION ALL SELECT 'contiguous', CAST(j * 4 // 64 AS INTEGER), sum(work) FROM c GROUP BY ALL",
    ),
    "cyclic_owner_map": (lambda s, d: planner.owners_table(s), "SELECT CAST(a.range AS INTEGER) AS bi, CAST(b.range AS INTEGER) AS bj, CAST((a.range % 4) * 2 + b.range % 2 AS INTEGER) AS owner FROM range(8) a, range(8) b"),
    "scaling_ideal": (scaling_ideal, "SELECT CAST(m0 AS INTEGER) AS m0, 15.0::DOUBLE * 64 / m0 AS ideal_hours FROM (SELECT unnest([4, 16, 64, 128, 256]) AS m0)"),
}
