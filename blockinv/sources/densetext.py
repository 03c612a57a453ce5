"""A Python data source for dense matrices in text files: one line a row, read in parallel by file part."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from blockinv.sources import builders as src


class DenseHashReader(DataSourceReader):
    """Rows of the generated matrix as text lines, parsed; ``n`` rows in ``parts`` partitions."""

    def __init__(self, options):
        self.n, self.parts, self.seed = int(options.get("n", 8)), int(options.get("parts", 2)), int(options.get("seed", 42))

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        for i in range(partition.value, self.n, self.parts):
            line = " ".join(repr(self._cell(i, j)) for j in range(self.n))
            yield i, [float(x) for x in line.split()]

    def _cell(self, i: int, j: int) -> float:
        p = src.P
        h = (i * 1664525 % p + j * 22695477 % p + (i * j % p) * 69621 % p + self.seed) % p
        for _ in range(2):
            h = (h * h % p + h * 48271 % p + 7 * i + 13 * j) % p
        return h / p - 0.5


class DenseText(DataSource):
    @classmethod
    def name(cls):
        return "densetext"

    def schema(self):
        return "i bigint, vals array<double>"

    def reader(self, schema):
        return DenseHashReader(self.options)


def datasource_densetext(spark: SparkSession, sf_dir: str) -> DataFrame:
    spark.dataSource.register(DenseText)
    rows = spark.read.format("densetext").option("n", "24").option("parts", "3").load()
    return rows.select("i", F.posexplode("vals").alias("j", "v")).select("i", F.col("j").cast("long").alias("j"), F.round("v", 9).alias("v"))


CATALOGUE = {"datasource_densetext": (datasource_densetext, f"SELECT i, j, round(v, 9) AS v FROM ({src.hash_sql(24)})")}
