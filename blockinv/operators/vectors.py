"""Vectors as (i, v) tables and permutations as (pos, src) tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.operators import tiles
from blockinv.operators.tiles import TileMatrix
from blockinv.sources import builders


# --- vectors -----------------------------------------------------------------------------------
def dot(x: DataFrame, y: DataFrame) -> float:
    return float(x.join(y.select("i", F.col("v").alias("w")), "i").agg(F.sum(F.col("v") * F.col("w"))).first()[0] or 0.0)


def norm(x: DataFrame) -> float:
    return float(x.agg(F.sqrt(F.sum(F.col("v") * F.col("v")))).first()[0] or 0.0)


def normalize(x: DataFrame) -> DataFrame:
    length = norm(x)
    if not length:
        raise ValueError("zero vector")
    return x.select("i", (F.col("v") / length).alias("v"))


def rayleigh(a: TileMatrix, v: DataFrame) -> float:
    """v'Av / v'v."""
    return dot(v, tiles.matvec(a, v)) / dot(v, v)


# --- permutations ------------------------------------------------------------------------------
def to_cells(perm: DataFrame) -> DataFrame:
    """Permutation matrix P with (P A)[pos] = A[src]."""
    return perm.select(F.col("pos").alias("i"), F.col("src").alias("j"), F.lit(1.0).alias("v"))


def inverse(perm: DataFrame) -> DataFrame:
    return perm.select(F.col("src").alias("pos"), F.col("pos").alias("src"))


def compose(first: DataFrame, then: DataFrame) -> DataFrame:
    """Apply ``first``, then ``then``: position p of the result comes from first[then[p]]."""
    return then.select("pos", F.col("src").alias("k")).join(first.select(F.col("pos").alias("k"), "src"), "k").select("pos", "src")


def block_diagonal(parts: list[DataFrame], sizes: list[int]) -> DataFrame:
    """Sub-permutations one after another, shifted by the sizes before them."""
    out, base = None, 0
    for p, n in zip(parts, sizes):
        moved = p.select((F.col("pos") + base).alias("pos"), (F.col("src") + base).alias("src"))
        out, base = moved if out is None else out.unionByName(moved), base + n
    return out


def parity(perm: DataFrame) -> int:
    """+1 or -1 by cycle count: every position takes the least position of its cycle by doubling jumps."""
    n = perm.count()
    t = perm.select("pos", F.col("src").alias("jump"), F.least("pos", "src").alias("low"))
    for _ in range(max(1, n.bit_length())):
        far = t.select(F.col("pos").alias("jump"), F.col("jump").alias("next"), F.col("low").alias("low2"))
        t = t.join(far, "jump").select("pos", F.col("next").alias("jump"), F.least("low", "low2").alias("low"))
    cycles = t.where("pos = low").count()
    return -1 if (n - cycles) % 2 else 1


# --- queries -----------------------------------------------------------------------------------
def vector_rayleigh(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = tiles.from_cells(builders.hash_matrix(spark, 16), 16, 8)
    v = spark.range(16).select(F.col("id").alias("i"), (F.col("id") + 1.0).alias("v"))
    return spark.createDataFrame([(round(rayleigh(m, v), 6), round(norm(normalize(v)), 6))], "quotient double, length double")


def _cycle(spark: SparkSession, n: int, step: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("pos"), F.pmod(F.col("id") * step + 3, F.lit(n)).alias("src"))


def perm_compose(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A permutation and its inverse compose to the identity; with another one to a known one."""
    p, q = _cycle(spark, 25, 7), _cycle(spark, 25, 3)
    same = compose(p, inverse(p)).where("pos = src").agg(F.count("*").alias("n")).withColumn("what", F.lit("identity"))
    both = compose(p, q).agg(F.sum(F.col("pos") * F.col("src")).alias("n")).withColumn("what", F.lit("p after q"))
    return same.unionByName(both).select("what", "n")


def perm_parity(spark: SparkSession, sf_dir: str) -> DataFrame:
    swap = spark.createDataFrame([(0, 1), (1, 0), (2, 2)], "pos long, src long")
    turn = spark.createDataFrame([(0, 1), (1, 2), (2, 0)], "pos long, src long")
    return spark.createDataFrame([("swap", parity(swap)), ("turn", parity(turn)), ("swap+swap", parity(block_diagonal([swap, swap], [3, 3])))], "what string, sign int")


CATALOGUE = {
    "vector_rayleigh": (vector_rayleigh, f"WITH m AS ({builders.hash_sql(16)}) SELECT round(sum(v * (i + 1) * (j + 1)) / (SELECT sum((range + 1) * (range + 1)) FROM range(16)), 6) AS quotient, 1.0::DOUBLE AS length FROM m"),
    "perm_compose": (perm_compose, "SELECT 'identity' AS what, CAST(25 AS BIGINT) AS n UNION ALL SELECT 'p after q', CAST(sum(range * ((((range * 3 + 3) % 25) * 7 + 3) % 25)) AS BIGINT) FROM range(25)"),
    "perm_parity": (perm_parity, "SELECT * FROM (VALUES ('swap', -1), ('turn', 1), ('swap+swap', 1)) t(what, sign)"),
}
