"""The first materialisation: a matrix is read once and written as one sorted tile table.

Files are sorted by (bi, bj), so every block that the recursion later asks for is a filter that row
groups are skipped by; no nested copies per level are needed, and a view of a Schur complement is
only a pair of tile ranges.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.operators import tiles
from blockinv.operators.tiles import NAMES, TILE, TileMatrix
from blockinv.sources import builders


@dataclass(frozen=True)
class BlockRef:
    """Tile ranges of a stored matrix, start included and end not."""

    path: str
    row0: int
    row1: int
    col0: int
    col1: int


def ingest(m: TileMatrix, path: str, files: int | None = None) -> TileMatrix:
    """Write the tiles in range order of (bi, bj), one writer a file, and read them back."""
    spark = m.spark
    parts = files or max(1, min(m.grid_rows, spark.sparkContext.defaultParallelism))
    m.df.repartitionByRange(parts, "bi", "bj").sortWithinPartitions("bi", "bj").write.mode("overwrite").option("compression", "lz4").parquet(path)
    return m.with_df(spark.read.schema(TILE).parquet(path))


def ingest_cells(cells: DataFrame, n: int, tile: int, path: str) -> TileMatrix:
    return ingest(tiles.from_cells(cells, n, tile), path)


def ingest_text(spark: SparkSession, source: str, n: int, tile: int, path: str) -> TileMatrix:
    """From text lines (row number, tab, numbers): a block row is put together in one group."""
    return ingest(tiles.from_rows(builders.read_text_matrix(spark, source), n, n, tile), path)


def view(spark: SparkSession, ref: BlockRef, tile: int) -> TileMatrix:
    """A block of a stored matrix; nothing is read before it is used."""
    df = spark.read.schema(TILE).parquet(ref.path)
    df = df.where((F.col("bi") >= ref.row0) & (F.col("bi") < ref.row1) & (F.col("bj") >= ref.col0) & (F.col("bj") < ref.col1))
    df = df.select((F.col("bi") - ref.row0).alias("bi"), (F.col("bj") - ref.col0).alias("bj"), *NAMES[2:])
    return TileMatrix(df, (ref.row1 - ref.row0) * tile, (ref.col1 - ref.col0) * tile, tile)


def quarters(ref: BlockRef, mid: int) -> dict[str, BlockRef]:
    """The four blocks of a square one, as views."""
    p, a, b = ref.path, ref.row0, ref.row1
    return {"A1": BlockRef(p, a, mid, a, mid), "A2": BlockRef(p, a, mid, mid, b), "A3": BlockRef(p, mid, b, a, mid), "A4": BlockRef(p, mid, b, mid, b)}


# --- queries -----------------------------------------------------------------------------------
def partition_quarters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums of the four quarters of a stored matrix, each through its view."""
    import uuid

    from blockinv.plans.store import shared_dir

    path = f"{shared_dir(spark)}/ingest-{uuid.uuid4().hex[:10]}"
    ingest_cells(builders.hash_matrix(spark, 32), 32, 8, path)
    out = None
    for name, ref in quarters(BlockRef(path, 0, 4, 0, 4), 2).items():
        one = tiles.to_cells(view(spark, ref, 8)).agg((F.round(F.sum("v"), 6) + 0.0).alias("total"), F.count("*").alias("n")).withColumn("block", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.select("block", "n", "total")


CATALOGUE = {
    "partition_quarters": (
        partition_quarters,
        f"SELECT CASE WHEN i < 16 AND j < 16 THEN 'A1' WHEN i < 16 THEN 'A2' WHEN j < 16 THEN 'A3' ELSE 'A4' END AS block, count(*) AS n, round(sum(v), 6) + 0.0 AS total FROM ({builders.hash_sql(32)}) GROUP BY 1",
    )
}
