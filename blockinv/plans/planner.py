"""The run planned ahead: recursion tree, steps, grids, dealing, and the analytic costs.

All of it is plain arithmetic on the driver; the ``*_table`` functions give the same numbers as
DataFrames. Unit of volume is a matrix element (8 bytes).
"""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


@dataclass(frozen=True)
class Step:
    """``kind`` is leaf or update; tile range [lo, hi), ``mid`` where an update splits it."""

    kind: str
    lo: int
    hi: int
    mid: int = -1
    depth: int = 0


@dataclass
class Tree:
    lo: int
    hi: int
    depth: int = 0
    left: Tree | None = None
    right: Tree | None = None
    mid: int = -1
    leaves: list = field(default_factory=list)


# --- recursion ---------------------------------------------------------------------------------
def depth(n: int, nb: int) -> int:
    """Levels of halving until a block has order ``nb`` or less."""
    return max(0, math.ceil(math.log2(n / nb))) if n > nb else 0


def default_tile(n: int, nb: int) -> int:
    """Tile = leaf, all leaves at one depth."""
    return max(1, math.ceil(n / 2 ** depth(n, nb)))


def split(lo: int, hi: int) -> int:
    """Tile at which a range is halved; the first half is the larger."""
    return lo + (hi - lo + 1) // 2


def build(n: int, nb: int, tile: int | None = None) -> Tree:
    """Recursion tree over tiles; a leaf has order ``nb`` or less, or is a single tile."""
    if n < 1 or nb < 1:
        raise ValueError("order and leaf bound must be positive")
    tile = tile or default_tile(n, nb)
    if tile > n:
        raise ValueError("tile larger than the matrix")

    def grow(lo: int, hi: int, d: int) -> Tree:
        order = min(hi * tile, n) - lo * tile
        node = Tree(lo, hi, d)
        if order > nb and hi - lo > 1:
            node.mid = split(lo, hi)
            node.left, node.right = grow(lo, node.mid, d + 1), grow(node.mid, hi, d + 1)
        return node

    return grow(0, math.ceil(n / tile), 0)


def flatten(node: Tree) -> list[Step]:
    """The tree as the fixed order in which it runs: left, update, right."""
    if node.left is None:
        return [Step("leaf", node.lo, node.hi, depth=node.depth)]
    return [*flatten(node.left), Step("update", node.lo, node.hi, node.mid, node.depth), *flatten(node.right)]


# --- counts ------------------------------------------------------------------------------------
def job_count(n: int, nb: int) -> dict[str, int]:
    """Jobs: updates alone, with the partition job, and with the final inversion job."""
    d = depth(n, nb)
    return {"updates": 2**d - 1, "lu": 2**d, "total": 2**d + 1}


def jobs_gauss_jordan(n: int) -> int:
    return n


def iterations(n: int, nb: int, method: str) -> int:
    """Dependent rounds of a method on order n."""
    return math.ceil(n / nb) if method == "block_lu" else n


def file_count(d: int, m0: int) -> int:
    """Factor files when nothing is combined: leaves, and half the workers' strips per update."""
    return 2**d + m0 // 2 * (2**d - 1)


def files_per_role(m0: int) -> dict[str, int]:
    """Files of each quarter so that no two workers share one."""
    f1, f2 = grid(m0)
    return {"A1": 1, "A2": m0 // 2, "A3": m0 // 2, "A4": f1 * f2}


def grid(m0: int) -> tuple[int, int]:
    """m0 = f1 * f2 with f2 <= f1 as close together as possible."""
    f2 = math.isqrt(m0)
    while m0 % f2:
        f2 -= 1
    return m0 // f2, f2


def grid3(n: int, memory_elements: int) -> tuple[int, int, int]:
    """(f1, f2, s): cells whose operands and result fit a task's memory, the contraction cut in s slices."""
    side = max(1, math.isqrt(memory_elements // 3))
    f = math.ceil(n / side)
    return f, f, f


def worker_roles(m0: int) -> list[tuple[int, str]]:
    """Even halves: the first solves for the lower strips, the second for the upper ones."""
    return [(j, "L2" if j < m0 // 2 else "U2") for j in range(m0)]


def deal_cyclic(n: int, m0: int) -> list[int]:
    return [j % m0 for j in range(n)]


def deal_contiguous(n: int, m0: int) -> list[int]:
    return [j * m0 // n for j in range(n)]


def cyclic_owner(bi: int, bj: int, f1: int, f2: int) -> int:
    """Worker that owns a tile in a block-cyclic layout."""
    return (bi % f1) * f2 + bj % f2


# --- analytic costs ----------------------------------------------------------------------------
def lu_cost(n: int, m0: int) -> dict[str, float]:
    f1, f2 = grid(m0)
    part = (m0 + 2 * f1 + 2 * f2) / 4
    return {"write": 1.5 * n**2, "read": (part + 3) * n**2, "transfer": (part + 3) * n**2, "mults": n**3 / 3, "adds": n**3 / 3}


def mpi_lu_cost(n: int, m0: int) -> dict[str, float]:
    return {"write": float(n**2), "read": float(n**2), "transfer": 2 / 3 * m0 * n**2, "mults": n**3 / 3, "adds": n**3 / 3}


def inv_cost(n: int, m0: int) -> dict[str, float]:
    f1, f2 = grid(m0)
    part = (m0 + f1 + f2) / 2
    return {"write": 2.0 * n**2, "read": part * n**2, "transfer": (part + 2) * n**2, "mults": 2 / 3 * n**3, "adds": 2 / 3 * n**3}


def mpi_inv_cost(n: int, m0: int) -> dict[str, float]:
    """Operation counts are printed as 3/3 n^3; 2/3 n^3 is the class of the algorithm. The printed value is kept."""
    return {"write": float(n**2), "read": float(m0 * n**2), "transfer": float(m0 * n**2), "mults": float(n**3), "adds": float(n**3)}


def multiply_reads(n: int, m0: int, method: str) -> float:
    """Elements that all workers read for one n x n product."""
    f1, f2 = grid(m0)
    return float((m0 + 1) * n**2) if method == "strip" else float((f1 + f2) * n**2)


def page_misses(n: int, k: int, layout: str) -> float:
    """Bound on page misses of an n x n product with k items a page."""
    return n**3 / k + 2 * n**2 / k if layout == "T" else float(n**3) + (k + 1) / k * n**2


def sizes(n: int) -> dict[str, float]:
    """Elements, binary GB, and text GB at 20 characters a number."""
    return {"elements": float(n * n), "binary_gb": n * n * 8 / 1e9, "text_gb": n * n * 20 / 1e9}


def calibrate_nb(spark: SparkSession, start: int = 128, most: int = 4096) -> int:
    """Largest doubling order whose leaf takes no longer than an empty shuffle job."""
    import numpy as np

    from blockinv.functions import kernels

    def launch() -> float:
        t = time.perf_counter()
        spark.range(64).groupBy((F.col("id") % 4).alias("g")).count().collect()
        return time.perf_counter() - t

    launch()
    budget = launch()
    n = start
    while n < most:
        a = np.random.default_rng(0).random((2 * n, 2 * n)) - 0.5
        t = time.perf_counter()
        kernels.lu_leaf(a)
        if time.perf_counter() - t > budget:
            break
        n *= 2
    return n


# --- the same as tables ------------------------------------------------------------------------
#: fixed values: the orders and leaf bound of the published experiments
ORDERS = (("M1", 20480), ("M2", 32768), ("M3", 40960), ("M4", 102400), ("M5", 16384))
PAPER_NB = 3200
WORKERS = (4, 16, 64, 128, 256)


def table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def matrices(spark: SparkSession, sf_dir: str) -> list[tuple[str, int]]:
    """(name, order) of the customer Gram matrices of the orders, one per priority (five rows)."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").groupBy(F.col("o_orderpriority").alias("matrix"))
    return [tuple(r) for r in orders.agg(F.count_distinct("o_custkey").alias("n")).orderBy("matrix").collect()]


def cost_table(spark: SparkSession, sf_dir: str, stage: str) -> DataFrame:
    """Costs in units of n^2 (volumes) and n^3 (operations), by matrix, method and workers, and the elements read."""
    ours, other = (lu_cost, mpi_lu_cost) if stage == "lu" else (inv_cost, mpi_inv_cost)
    rows = []
    for matrix, n in matrices(spark, sf_dir):
        for m0 in WORKERS:
            for name, f in (("blocks", ours), ("mpi", other)):
                c = f(1, m0)
                rows.append((matrix, n, name, m0, *(round(c[k], 6) for k in ("write", "read", "transfer", "mults")), f(n, m0)["read"]))
    return table(spark, rows, "matrix string, n long, method string, m0 int, write_n2 double, read_n2 double, transfer_n2 double, ops_n3 double, elements_read double")


def jobs_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(m, n, depth(n, PAPER_NB), *job_count(n, PAPER_NB).values()) for m, n in matrices(spark, sf_dir)]
    return table(spark, rows, "matrix string, n long, depth int, updates long, lu_jobs long, total_jobs long")


def files_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(m, depth(n, PAPER_NB), m0, file_count(depth(n, PAPER_NB), m0)) for m, n in matrices(spark, sf_dir) for m0 in WORKERS]
    return table(spark, rows, "matrix string, d int, m0 int, files long")


def reads_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(m, n, m0, *grid(m0), multiply_reads(n, m0, "strip"), multiply_reads(n, m0, "wrap")) for m, n in matrices(spark, sf_dir) for m0 in WORKERS]
    return table(spark, rows, "matrix string, n long, m0 int, f1 int, f2 int, strip double, wrap double")


def grids_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Grids for the workers, no finer than the matrix's leaves."""
    rows = [(m, m0, *(min(f, math.ceil(n / PAPER_NB)) for f in grid(m0))) for m, n in matrices(spark, sf_dir) for m0 in WORKERS]
    return table(spark, rows, "matrix string, m0 int, f1 int, f2 int")


def misses_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(m, n, k, page_misses(n, k, "N"), page_misses(n, k, "T")) for m, n in matrices(spark, sf_dir) for k in (512, 1024)]
    return table(spark, rows, "matrix string, n long, k int, untransposed double, transposed double")


def sizes_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, [(m, n, n * n, n * n * 8 / 1e9) for m, n in matrices(spark, sf_dir)], "matrix string, n long, elements long, binary_gb double")


def iterations_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(m, n, *(iterations(n, PAPER_NB, method) for method in ("block_lu", "gauss_jordan", "qr"))) for m, n in matrices(spark, sf_dir)]
    return table(spark, rows, "matrix string, n long, block_lu long, gauss_jordan long, qr long")


def skyline_table(spark: SparkSession, sf_dir: str, m0: int = 4) -> DataFrame:
    """Work per worker of inverting a triangle of one column an order day, as high as the day has orders: a column of
    height h costs h^2 / 2."""
    days = spark.read.parquet(f"{sf_dir}/orders.parquet").groupBy("o_orderdate").agg(F.count("*").alias("h"))
    cols = days.select((F.row_number().over(Window.orderBy("o_orderdate")) - 1).alias("j"), F.count("*").over(Window.partitionBy()).alias("n"), (F.col("h") * F.col("h") / 2).alias("work"))
    dealt = [cols.select(F.lit(name).alias("deal"), w.cast("int").alias("worker"), "work") for name, w in (("cyclic", F.pmod("j", F.lit(m0))), ("contiguous", F.floor(F.col("j") * m0 / F.col("n"))))]
    return dealt[0].unionByName(dealt[1]).groupBy("deal", "worker").agg(F.sum("work").alias("work"))


def owners_table(spark: SparkSession, tiles: int = 8, f1: int = 4, f2: int = 2) -> DataFrame:
    rows = spark.range(tiles).select(F.col("id").cast("int").alias("bi")).withColumn("bj", F.explode(F.sequence(F.lit(0), F.lit(tiles - 1))))
    return rows.withColumn("owner", (F.pmod("bi", F.lit(f1)) * f2 + F.pmod("bj", F.lit(f2))).cast("int"))


def balance_table(spark: SparkSession, n: int = 64, m0: int = 4) -> DataFrame:
    """Work of inverting a lower triangle per worker: column j costs (n - j)^2 / 2."""
    cols = spark.range(n).select(F.col("id").alias("j"), (F.pow(F.lit(n) - F.col("id"), F.lit(2)) / 2).alias("work"))
    dealt = [cols.select(F.lit(name).alias("deal"), w.cast("int").alias("worker"), "work") for name, w in (("cyclic", F.pmod("j", F.lit(m0))), ("contiguous", F.floor(F.col("j") * m0 / n)))]
    return dealt[0].unionByName(dealt[1]).groupBy("deal", "worker").agg(F.sum("work").alias("work"))
