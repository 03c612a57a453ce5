"""Measures of runs: scaling, ratios, balance, and counters of what steps read and write."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def ideal(t1: float, workers: int) -> float:
    """Time on ``workers`` if work divided without loss."""
    return t1 / workers


def ratio(slow: float, fast: float) -> float:
    return slow / fast


def efficiency(seconds_few: float, cores_few: int, seconds_many: float, cores_many: int) -> float:
    """Ideal over observed time when going from few to many cores."""
    return seconds_few * cores_few / cores_many / seconds_many


def balance(work: DataFrame, by: str = "work") -> float:
    """Largest over mean work of the groups."""
    top, mean = work.agg(F.max(by), F.avg(by)).first()
    return top / mean


def scaling(spark: SparkSession, rows: list[tuple[str, int, float]]) -> DataFrame:
    """(matrix, workers, seconds) runs with the ideal curve from each matrix's smallest run."""
    first: dict[str, tuple[int, float]] = {}
    for name, w, s in sorted(rows, key=lambda r: r[1]):
        first.setdefault(name, (w, s))
    out = [(n, w, s, first[n][1] * first[n][0] / w, first[n][1] * first[n][0] / w / s) for n, w, s in rows]
    return spark.createDataFrame(out, "matrix string, workers int, seconds double, ideal double, efficiency double")


class Ledger:
    """Elements written and sent per step, counted on the tile tables themselves."""

    def __init__(self):
        self.rows: list[tuple[str, str, int]] = []

    def count(self, step: str, kind: str, df: DataFrame) -> None:
        self.rows.append((step, kind, int(df.agg(F.sum(F.col("nr").cast("long") * F.col("nc"))).first()[0] or 0)))

    def totals(self, spark: SparkSession, n: int) -> DataFrame:
        """(kind, n2): elements in units of n^2."""
        df = spark.createDataFrame(self.rows, "step string, kind string, elements long")
        return df.groupBy("kind").agg((F.sum("elements") / F.lit(n * n)).alias("n2"))
