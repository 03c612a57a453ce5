"""Queries against all rows in blocks: a grid of (candidate shard, query block) cells.

Both sides are dealt by a hash of the id into blocks of bounded size; a cell meets one block of
each side in a cogroup. Traffic is (query blocks) x candidates + (shards) x queries, the block-wrap
volume, and a task never holds more than one block of either side.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from blockinv.llm import common

SHARD = 1 << 14
BLOCK = 1 << 15
RESULT = "query_id long, vec_id long, score {kind}"


def search(vectors: DataFrame, queries: DataFrame, cell: Callable[[pa.Table, pa.Table], pa.Table], k: int, kind: str) -> DataFrame:
    """``cell`` gives the best rows of each query in a cell; their merge gives (query_id, rank, vec_id, score)."""
    n, q = vectors.count(), queries.count()
    shards = common.blocks_for(n, SHARD)  # by the data alone, so that an approximate cell answers alike on any cluster
    blocks = common.blocks_for(q, BLOCK)
    every = lambda m: F.explode(F.sequence(F.lit(0), F.lit(m - 1)))
    left = vectors.withColumn("s", F.pmod(F.xxhash64("vec_id"), F.lit(shards)).cast("int")).withColumn("b", every(blocks))
    right = queries.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")).withColumn("s", every(shards))
    found = left.groupBy("s", "b").cogroup(right.groupBy("s", "b")).applyInArrow(cell, RESULT.format(kind=kind))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    best = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return best.select("query_id", "rank", "vec_id", "score")
