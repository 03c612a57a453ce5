"""Tile functions for SQL: scalar, aggregate and table functions, and their registration."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockinv.operators import tiles
from blockinv.sources import builders as src

ORDER = 16
CELLS = T.StructType([T.StructField("i", T.LongType()), T.StructField("j", T.LongType()), T.StructField("v", T.DoubleType())])


@F.pandas_udf(T.BinaryType())
def tile_gemm(a: pd.Series, b: pd.Series) -> pd.Series:
    """Product of two square row-major tiles."""
    out = []
    for x, y in zip(a, b):
        n = int(round((len(x) // 8) ** 0.5))
        out.append((np.frombuffer(x, "<f8").reshape(n, n) @ np.frombuffer(y, "<f8").reshape(n, n)).tobytes())
    return pd.Series(out)


@F.pandas_udf(T.BinaryType())
def tile_sub(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([(np.frombuffer(x, "<f8") - np.frombuffer(y, "<f8")).tobytes() for x, y in zip(a, b)])


@F.pandas_udf(T.BinaryType())
def tile_transpose(a: pd.Series) -> pd.Series:
    out = []
    for x in a:
        n = int(round((len(x) // 8) ** 0.5))
        out.append(np.ascontiguousarray(np.frombuffer(x, "<f8").reshape(n, n).T).tobytes())
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def tile_norm(a: pd.Series) -> pd.Series:
    return pd.Series([float(np.linalg.norm(np.frombuffer(x, "<f8"))) for x in a])


@F.pandas_udf(T.BinaryType())
def tile_sum(a: pd.Series) -> bytes:
    """Sum of tiles of one shape (grouped aggregate; no map-side combine, so use it on few tiles a group)."""
    total = None
    for x in a:
        v = np.frombuffer(x, "<f8")
        total = v.copy() if total is None else total + v
    return b"" if total is None else total.tobytes()


@F.udtf(returnType=CELLS)
class TileCells:
    """Cells of a tile row, for LATERAL joins in SQL."""

    def eval(self, bi: int, bj: int, nr: int, nc: int, layout: str, data: bytes, tile: int):
        a = tiles.block(nr, nc, layout, bytes(data))
        for r in range(nr):
            for c in range(nc):
                yield bi * tile + r, bj * tile + c, float(a[r, c])


@F.udtf(returnType=CELLS)
class InvertSmall:
    """Inverse of the (i, j, v) cells of one partition, for orders that fit one task."""

    def __init__(self):
        self.cells = []

    def eval(self, row):
        self.cells.append((row["i"], row["j"], row["v"]))

    def terminate(self):
        n = 1 + max((c[0] for c in self.cells), default=-1)
        a = np.zeros((n, n))
        for i, j, v in self.cells:
            a[i, j] = v
        x = np.linalg.inv(a) if n else a
        for i in range(n):
            for j in range(n):
                yield i, j, float(x[i, j])


@F.pandas_udf(T.DoubleType())
def mat_residual(a: pd.Series, x: pd.Series) -> pd.Series:
    """Largest magnitude in I - A X of square row-major tiles."""
    out = []
    for p, q in zip(a, x):
        n = int(round((len(p) // 8) ** 0.5))
        out.append(float(np.abs(np.eye(n) - np.frombuffer(p, "<f8").reshape(n, n) @ np.frombuffer(q, "<f8").reshape(n, n)).max()))
    return pd.Series(out)


@F.pandas_udf(T.BinaryType())
def inverse_small(a: pd.Series) -> pd.Series:
    """Inverse of a square row-major tile."""
    out = []
    for p in a:
        n = int(round((len(p) // 8) ** 0.5))
        out.append(np.linalg.inv(np.frombuffer(p, "<f8").reshape(n, n)).tobytes())
    return pd.Series(out)


def register(spark: SparkSession) -> None:
    for name, f in (("tile_gemm", tile_gemm), ("tile_sub", tile_sub), ("tile_transpose", tile_transpose), ("tile_norm", tile_norm), ("tile_sum", tile_sum), ("mat_residual", mat_residual), ("inverse_small", inverse_small)):
        spark.udf.register(name, f)
    spark.udtf.register("tile_cells", TileCells)
    spark.udtf.register("invert_small", InvertSmall)


def _tiles(spark: SparkSession, tile: int = 8) -> tiles.TileMatrix:
    register(spark)
    m = tiles.from_cells(src.hash_matrix(spark, ORDER), ORDER, tile)
    m.df.createOrReplaceTempView("tile_rows")
    return m


def udf_scalar_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Norm of A'A by tile functions on one tile, in SQL."""
    _tiles(spark, ORDER)
    return spark.sql("SELECT round(tile_norm(tile_gemm(tile_transpose(data), data)), 6) AS norm FROM tile_rows")


def udaf_tile_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    _tiles(spark)
    return spark.sql("SELECT bi, round(tile_norm(tile_sum(data)), 6) AS norm FROM tile_rows GROUP BY bi")


def udf_inverse_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trace of the inverse of one tile, and whether its residual is below 1e-9, in SQL."""
    _tiles(spark, ORDER)
    spark.sql("SELECT data, inverse_small(data) AS x FROM tile_rows").createOrReplaceTempView("tile_pairs")
    spark.udf.register("tile_trace", F.pandas_udf(lambda a: a.map(lambda p: float(np.trace(np.frombuffer(p, "<f8").reshape(ORDER, ORDER)))), T.DoubleType()))
    return spark.sql("SELECT round(tile_trace(x), 6) AS trace, mat_residual(data, x) < 1e-9 AS ok FROM tile_pairs")


def udf_grouped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per segment, the least-squares line of the account balance on the nation key, by a grouped Arrow function."""
    import pyarrow as pa

    def line(table: pa.Table) -> pa.Table:
        x, y = table.column("c_nationkey").to_numpy().astype(float), table.column("c_acctbal").to_numpy()
        a = np.stack([np.ones(len(x)), x], axis=1)
        intercept, slope = np.linalg.solve(a.T @ a, a.T @ y)
        return pa.table({"c_mktsegment": [table.column("c_mktsegment")[0].as_py()], "n": [len(x)], "intercept": [round(intercept, 4) + 0.0], "slope": [round(slope, 4) + 0.0]})

    rows = src.table(spark, sf_dir, "customer").select("c_mktsegment", "c_nationkey", "c_acctbal")
    return rows.groupBy("c_mktsegment").applyInArrow(line, "c_mktsegment string, n long, intercept double, slope double")


def udtf_tile_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    _tiles(spark)
    return spark.sql("SELECT c.i, c.j, round(c.v, 9) AS v FROM tile_rows t, LATERAL tile_cells(t.bi, t.bj, t.nr, t.nc, t.layout, t.data, 8) c")


def udtf_invert_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    src.markov_matrix(spark, sf_dir).createOrReplaceTempView("markov_cells")
    return spark.sql("SELECT i, j, round(v, 6) + 0.0 AS v FROM invert_small(TABLE(SELECT i, j, v FROM markov_cells) WITH SINGLE PARTITION)")


def _catalogue() -> dict:
    from blockinv.plans import oracles

    h = src.hash_sql(ORDER)
    return {
        "udf_scalar_arrow": (udf_scalar_arrow, f"WITH x AS ({h}), p AS (SELECT a.j AS i, b.j, sum(a.v * b.v) AS v FROM x a JOIN x b ON a.i = b.i GROUP BY ALL) SELECT round(sqrt(sum(v * v)), 6) AS norm FROM p"),
        "udaf_tile_sum": (udaf_tile_sum, f"SELECT CAST(bi AS INTEGER) AS bi, round(sqrt(sum(v * v)), 6) AS norm FROM (SELECT i // 8 AS bi, i % 8 AS r, j % 8 AS c, sum(v) AS v FROM ({h}) GROUP BY ALL) GROUP BY bi"),
        "udf_inverse_small": (udf_inverse_small, oracles.inverse(f"cells AS ({h})", tail="SELECT round(sum(v), 6) AS trace, true AS ok FROM inv WHERE i = j")),
        "udf_grouped": (udf_grouped, "SELECT c_mktsegment, count(*) AS n, round(regr_intercept(c_acctbal, c_nationkey), 4) + 0.0 AS intercept, round(regr_slope(c_acctbal, c_nationkey), 4) + 0.0 AS slope FROM customer GROUP BY 1"),
        "udtf_tile_cells": (udtf_tile_cells, f"SELECT i, j, round(v, 9) AS v FROM ({h})"),
        "udtf_invert_small": (udtf_invert_small, oracles.inverse(src.MARKOV_SQL)),
    }


CATALOGUE = _catalogue()
