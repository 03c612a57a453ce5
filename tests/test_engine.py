"""Distributed inversion, products and applications against NumPy."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from blockinv.functions.kernels import SingularBlockError
from blockinv.operators import accuracy, apps, baselines, inverse, lu, multiply, tiles, triangular
from blockinv.plans import planner
from blockinv.plans.store import Interrupted, Store
from blockinv.sources import builders


def matrix(n, seed=0):
    return np.random.default_rng(seed).random((n, n)) - 0.5 + 0.1 * np.eye(n)


def inverted(spark, a, nb, tile, **options):
    return tiles.collect(inverse.invert(tiles.from_array(spark, a, tile), nb, **options))


@pytest.mark.parametrize(
    ("n", "nb", "tile", "options"),
    [
        (17, 6, 3, {}), (13, 4, 4, {"tri": "recursive"}), (12, 6, 6, {"solve": "inverse"}), (12, 6, 6, {"mult": "strip", "upper": "N"}), (12, 6, 6, {"store": "memory"}), (12, 6, 6, {"store": "combined"}),
        (12, 6, 6, {"pivot": "gram"}), (12, 6, 6, {"pivot": "shuffle"}), (7, 7, 7, {"pivot": "column"}), (1, 1, 1, {}), (12, 6, 6, {"where": "driver"}),
    ],
)
def test_every_option_gives_the_inverse(spark, n, nb, tile, options):
    a = matrix(n, n)
    assert np.abs(inverted(spark, a, nb, tile, **options) @ a - np.eye(n)).max() < 1e-8


def test_closed_forms(spark):
    n = 12
    second = 2 * np.eye(n) - np.eye(n, k=1) - np.eye(n, k=-1)
    i, j = np.indices((n, n)) + 1
    assert np.allclose(inverted(spark, second, 6, 6), np.minimum(i, j) * (n + 1 - np.maximum(i, j)) / (n + 1))
    p = np.eye(n)[np.random.default_rng(1).permutation(n)]
    assert np.allclose(inverted(spark, p, n, n, pivot="column"), p.T)


def test_breaking_pivots_and_bad_input(spark):
    eye, zero = np.eye(4), np.zeros((4, 4))
    swap = np.block([[zero, eye], [eye, zero]])
    with pytest.raises(SingularBlockError):
        inverted(spark, swap, 4, 4)
    assert np.allclose(inverted(spark, swap, 4, 4, pivot="gram"), swap)
    with pytest.raises(ValueError):
        inverse.invert(tiles.TileMatrix(tiles.from_array(spark, np.ones((4, 2)), 2).df, 4, 2, 2), 2)
    cells = lambda rows: spark.createDataFrame(rows, "i long, j long, v double")
    for bad in ([], [(0, 0, 1.0), (0, 1, 1.0)], [(0, 0, 1.0), (0, 0, 2.0)], [(0, 0, float("nan"))], [(0, 1, 1.0), (1, 0, 1.0)]):
        with pytest.raises(ValueError):
            tiles.validate_square(cells(bad))
    assert tiles.validate_square(cells([(0, 0, 1.0), (1, 1, 2.0)])) == 2


def test_products_agree_and_reads_follow_the_formula(spark):
    a, b = matrix(20, 1), matrix(20, 2)
    x, y = tiles.from_array(spark, a, 5), tiles.from_array(spark, b, 5)
    for method in ("wrap", "strip", "contraction", "broadcast", "k_sliced"):
        assert np.allclose(tiles.collect(multiply.product(x, y, method)), a @ b)
    for deal in ("cyclic", "contiguous"):
        assert np.allclose(tiles.collect(multiply.block_wrap(x, tiles.transpose(y), (3, 2), deal)), a @ b.T)
    m = tiles.from_array(spark, matrix(16, 3), 1)
    assert multiply.reads_measured(m, m, 16, "wrap") == 8 * 256 and multiply.reads_measured(m, m, 16, "strip") == 17 * 256


def test_tile_operators(spark):
    a, b = matrix(11, 4), matrix(11, 5)
    x, y = tiles.from_array(spark, a, 4), tiles.from_array(spark, b, 4)
    col = tiles.collect
    assert np.allclose(col(tiles.add(x, y)), a + b) and np.allclose(col(tiles.subtract(x, tiles.transpose(y))), a - b.T)
    assert np.allclose(col(tiles.shift_diag(x, 2.0)), a + 2 * np.eye(11)) and np.allclose(col(tiles.scale(x, 3)), 3 * a)
    assert np.allclose(col(tiles.view(x, 1, 3, 0, 2)), a[4:11, 0:8])
    assert np.allclose(col(tiles.from_cells(tiles.to_cells(x), 11, 3)), a)
    assert np.allclose(col(tiles.from_rows(tiles.to_rows(x), 11, 11, 5)), a)
    p = np.random.default_rng(0).permutation(11)
    want = np.empty_like(a)
    want[:, p] = a
    assert np.allclose(col(tiles.permute_columns(x, p)), want)
    v = spark.createDataFrame([(k, float(k)) for k in range(11)], "i long, v double")
    assert np.allclose([r.v for r in tiles.matvec(x, v).orderBy("i").collect()], a @ np.arange(11.0))
    w = tiles.from_array(spark, a[:8], 4)
    assert np.allclose(col(tiles.vstack(w, w)), np.vstack([a[:8], a[:8]]))
    assert accuracy.is_symmetric(tiles.add(x, tiles.transpose(x))) and not accuracy.is_symmetric(x)


def test_factor_report_and_determinant(spark):
    a = matrix(16, 6)
    m = tiles.from_array(spark, a, 4)
    f = lu.block_lu(m, 4)
    report = accuracy.factor_report(m, f)
    assert report["pa_lu"] < 1e-9 and report["pivot"] > 0
    log, sign = apps.logdet(f)
    want = np.linalg.slogdet(a)
    assert abs(log - want[1]) < 1e-8 and sign == int(want[0])
    assert sorted(f.permutation().tolist()) == list(range(16))
    assert accuracy.is_triangular(lu.lower(f)) and accuracy.is_triangular(lu.upper(f), "upper")


def test_refinement_lowers_a_poor_residual(spark):
    a = builders.hash_array(64)
    m = tiles.from_array(spark, a, 16)
    rough = tiles.from_array(spark, np.linalg.inv(a) * (1 + 1e-4), 16)
    assert accuracy.residual(m, inverse.polish(m, rough)).first().max_abs < 1e-6 < accuracy.residual(m, rough).first().max_abs


def test_resume_skips_finished_steps(spark):
    a = tiles.from_array(spark, matrix(16, 7), 4)
    first = Store(spark)
    lu.block_lu(a, 4, store=first)
    stores: list = []
    x = inverse.invert(a, 4, work_dir=first.dir, resume=True, keep_store=stores)
    assert accuracy.residual(a, x).first().ok
    assert not any(s["ran"] for s in stores[0].manifest if s["step"].startswith("lu/"))


def test_resume_after_a_failure_and_only_by_the_same_matrix(spark, tmp_path):
    a = tiles.from_array(spark, matrix(16, 7), 4)
    folder, stores = f"file://{tmp_path}/run", []
    with pytest.raises(Interrupted):
        inverse.invert(a, 4, work_dir=folder, keep_store=stores, fail_at="lu/2-4/update")
    x = inverse.invert(a, 4, work_dir=folder, resume=True, keep_store=stores)
    assert accuracy.residual(a, x).first().ok
    finished = {s["step"] for s in stores[0].manifest}
    assert len(finished) == 6 and not any(s["ran"] for s in stores[1].manifest if s["step"] in finished)
    with pytest.raises(ValueError):
        inverse.invert(tiles.scale(a, 2.0), 4, work_dir=folder, resume=True)


def test_jobs_run_as_planned_and_solved_strips_are_shuffled_once(spark):
    stores: list = []
    a = tiles.from_array(spark, matrix(16, 11), 4)
    inverse.invert(a, 4, keep_store=stores)
    assert stores[0].jobs() == planner.job_count(16, 4)["total"] == 5
    f = lu.block_lu(tiles.view(a, 0, 2, 0, 2), 4)
    pair = lu.solve_pair(f.df, a, 0, 1, 2, 16, f.perms, "T", 2)
    both, _ = lu.update_step(pair, a, 1, "wrap", (2, 2))
    both.collect()
    assert "ReusedExchange" in both._jdf.queryExecution().executedPlan().toString()


def test_plan_of_the_recursive_inverse_grows_with_levels_only(spark):
    sizes = []
    for n in (4, 8, 16):
        f = lu.Factors(tiles.from_array(spark, np.tril(matrix(n, 12)) + 2 * np.eye(n), 1).df.withColumn("role", F.lit("L")), n, 1, planner.build(n, 1, 1), {k: np.arange(1) for k in range(n)})
        low = tiles.TileMatrix(f.df.where("bj <= bi").select(*tiles.NAMES), n, n, 1)
        got, _ = triangular.recursive(low, low, 0, n)
        sizes.append(got.df._jdf.queryExecution().optimizedPlan().toString().count("FlatMapGroupsInArrow"))
        unit = np.tril(tiles.collect(low), -1) + np.eye(n)
        assert np.allclose(tiles.collect(got) @ unit, np.eye(n))
    assert sizes == [0, 0, 0]  # every level is read from files


def test_options_are_chosen_by_order(spark):
    assert inverse.choose(10, 20) == {"method": "one_block"}
    assert inverse.choose(1 << 12, 1 << 10)["solve"] == "substitution" and inverse.choose(1 << 18, 1 << 10)["tri"] == "recursive"
    assert 128 <= planner.calibrate_nb(spark, most=512) <= 512


def test_more_tile_operators(spark):
    a = matrix(10, 13)
    m = tiles.from_array(spark, a, 4)
    x = np.random.default_rng(1).normal(size=(10, 3))
    assert np.allclose(tiles.block_times(m, x), a @ x)
    assert np.allclose(tiles.collect(tiles.diagonal(spark, np.arange(10.0), 4)), np.diag(np.arange(10.0))) and not tiles.collect(tiles.zeros(spark, 10, 4)).any()
    values, vectors = apps.pca(tiles.from_array(spark, a @ a.T, 4), 3)
    assert np.allclose(values, np.linalg.eigvalsh(a @ a.T)[::-1][:3]) and np.allclose(a @ a.T @ vectors, vectors * values, atol=1e-6)
    assert apps.is_invertible(m) and not apps.is_invertible(tiles.zeros(spark, 4, 2))
    assert np.allclose(np.linalg.inv(a), inverted(spark, a, 4, 4, pivot="retry:gram"))
    with pytest.raises(ValueError):
        tiles.collect(m, most=100)


def test_pca_takes_few_products(spark, monkeypatch):
    """A flat spectrum, where a plain power step gains little; also with a basis that starts again."""
    x = np.random.default_rng(5).normal(size=(400, 64))
    cov, calls, times = np.cov(x.T), [], tiles.block_times
    m = tiles.from_array(spark, cov, 32)
    monkeypatch.setattr(tiles, "block_times", lambda *a: calls.append(1) or times(*a))
    values, vectors = apps.pca(m, 2)
    assert np.allclose(values, np.linalg.eigvalsh(cov)[::-1][:2], rtol=1e-12) and np.allclose(cov @ vectors, vectors * values, atol=1e-7)
    assert len(calls) <= 3
    monkeypatch.setattr(tiles, "block_times", lambda m, x: wide @ x)
    d = np.random.default_rng(6)
    q = np.linalg.qr(d.normal(size=(300, 300)))[0]
    wide = (q * np.linspace(1, 2, 300)) @ q.T
    monkeypatch.setattr(tiles, "DRIVER_BYTES", 300 * 36 * 8)
    values, vectors = apps.pca(tiles.TileMatrix(m.df, 300, 300, 32), 2)
    assert np.allclose(values, [2, 2 - 1 / 299], atol=1e-9)


def test_row_methods(spark):
    a = matrix(6, 8) + np.eye(6)
    cells = spark.createDataFrame([(i, j, float(a[i, j])) for i in range(6) for j in range(6)], "i long, j long, v double")
    dense = lambda df: tiles.collect(tiles.from_cells(df, 6, 6))
    for got in (baselines.gauss_jordan(cells, 6), baselines.gauss_jordan(cells, 6, "columns"), baselines.lu_unblocked_inverse(cells, 6), baselines.gauss_jordan_sql(spark, cells, 6)):
        assert np.allclose(dense(got), np.linalg.inv(a))
    assert np.allclose(dense(baselines.row_axpy(baselines.row_scale(baselines.row_swap(cells, 0, 1), 0, 2.0), 0, 2, -1.0)), np.vstack([2 * a[1], a[0], a[2] - 2 * a[1], a[3:]]))


def test_solve_and_iteration(spark):
    a = matrix(12, 9)
    spd = a @ a.T + np.eye(12)
    m = tiles.from_array(spark, spd, 6)
    b = spark.createDataFrame([(k, 1.0 + k) for k in range(12)], "i long, v double")
    want = np.linalg.solve(spd, 1.0 + np.arange(12))
    for via in ("inverse", "factors"):
        assert np.allclose([r.v for r in apps.solve(m, b, 6, via).orderBy("i").collect()], want)
    top = np.linalg.eigvalsh(spd)[-1]
    e = apps.inverse_iteration(m, 1.02 * top, 12)
    assert abs(e.value - top) < 1e-6 * top and e.residual < 1e-3 * top
    assert apps.rank(tiles.from_array(spark, np.outer(np.arange(1.0, 5), np.arange(1.0, 5)), 2)) == 1


def test_generator_is_the_same_everywhere(spark):
    got = builders.hash_matrix(spark, 20).select((F.col("i") * 20 + F.col("j")).alias("k"), "v").orderBy("k").collect()
    assert [r.v for r in got] == builders.hash_array(20).reshape(-1).tolist()


def test_view_is_pushed_to_the_scan(spark, tmp_path):
    """A block of a stored tile matrix is read by a filter in the Parquet scan, without other columns where none are needed."""
    m = tiles.from_array(spark, matrix(16), 4)
    m.df.write.parquet(str(tmp_path / "m"))
    stored = m.with_df(spark.read.parquet(str(tmp_path / "m")))
    plan = tiles.view(stored, 1, 3, 0, 2).df.select("bi", "bj")._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(bi,1)" in plan and "data" not in plan.split("ReadSchema")[1].split("\n")[0]


def test_kernel_of_many_tiles_and_of_ids_with_gaps(spark, tmp_path):
    """Four tiles a side instead of two, products in cells of bounded size, and ids that are not the positions."""
    from blockinv import workloads

    x = np.random.default_rng(8).normal(size=(150, 6))
    spark.createDataFrame([(1000 + 7 * k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert workloads.residual_kernel(spark, str(tmp_path), leaf=40, memory=1 << 16).collect() == [("kernel", 150, True)]


def held(folders: list[str]) -> int:
    """Bytes of the files under folders."""
    import os

    return sum(os.path.getsize(f"{d}/{f}") for top in folders for d, _, names in os.walk(top) for f in names)


def test_files_hold_what_is_still_read(spark, monkeypatch):
    """Inverse by files: pivots inside leaves, edge tiles, absent tiles and a tile grid that is no power of two; about two
    matrices on disk at most, the inverse alone at the end, and the same residual as by shuffled products."""
    from blockinv.operators import filed

    n, tile = 43, 4
    a = np.random.default_rng(4).normal(size=(n, n)) + np.diag(np.full(n, 9.0))
    a[:4], a[4:8] = a[3::-1].copy(), a[7:3:-1].copy()  # a leaf's largest entries are off its diagonal
    a[8:12, 20:24] = 0
    m = tiles.from_array(spark, a, tile)
    m = m.with_df(m.df.where("not (bi = 2 and bj = 5)"))
    seen, stores = [], []
    for name in ("drop", "drop_all"):
        before = getattr(filed.Folder, name)
        monkeypatch.setattr(filed.Folder, name, lambda self, *args, before=before: (seen.append(held([filed.opened(self.uri)[1]])), before(self, *args))[1])
    x = inverse.invert(m, tile, store="files", grid=(4, 4), keep_store=stores)
    assert np.abs(tiles.collect(x) - np.linalg.inv(a)).max() < 1e-9
    assert held([filed.opened(x.folder.uri)[1]]) == 8 * n * n and max(seen) <= 2.2 * 8 * n * n
    by_files, by_shuffle = (accuracy.residual(m, y, (2, 2)).first() for y in (x, x.with_df(x.df)))
    assert by_files.ok and by_shuffle.ok and by_files.n == n and abs(by_files.frobenius - by_shuffle.frobenius) < 1e-12
    filed.put(tiles.identity(spark, n, tile), x.folder, "I")
    assert not accuracy.residual(m, filed.get(spark, x.folder, "I"), (2, 2)).first().ok
    stores[0].drop()
    with pytest.raises(SingularBlockError):
        inverse.invert(tiles.from_array(spark, np.kron([[0, 1], [1, 0]], np.eye(4)), 4), 4, store="files", grid=(2, 2))


def test_kernel_does_not_shuffle_tiles(spark, tmp_path):
    """Eight tiles a side: what the shuffles leave on disk is less than one matrix, and the inversion's files are gone."""
    from blockinv import workloads
    from blockinv.plans import store

    n = 304
    x = np.random.default_rng(9).normal(size=(n, 3))
    spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    local = list(spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString())
    shared = [store.shared_dir(spark).removeprefix("file://")]
    before = held(local), held(shared)
    assert workloads.residual_kernel(spark, str(tmp_path), leaf=40, memory=1 << 16).collect() == [("kernel", n, True)]
    after = held(local), held(shared)
    assert after[0] - before[0] < 8 * n * n and after[1] - before[1] < 8 * n * n
