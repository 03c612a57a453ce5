"""Matrices from the given tables and from a generator, as (i, j, v) cells or rows."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

P = 2147483647


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# --- generator ---------------------------------------------------------------------------------
def hash_value(i: Column, j: Column, seed: int = 42) -> Column:
    """Pseudo-random number in [-0.5, 0.5) of an index pair, in 64-bit integer steps only."""
    p = F.lit(P).cast("long")
    m = lambda x: F.pmod(x, p)
    i, j = i.cast("long"), j.cast("long")
    h = m(m(i * 1664525) + m(j * 22695477) + m(i * j) * 69621 % p + seed)
    for _ in range(2):
        h = m(m(h * h) + m(h * 48271) + i * 7 + j * 13)
    return h.cast("double") / F.lit(float(P)) - 0.5


def hash_array(n: int, seed: int = 42) -> np.ndarray:
    i, j = (x.astype(np.int64) for x in np.indices((n, n)))
    h = (i * 1664525 % P + j * 22695477 % P + (i * j % P) * 69621 % P + seed) % P
    for _ in range(2):
        h = (h * h % P + h * 48271 % P + 7 * i + 13 * j) % P
    return h / P - 0.5


def hash_matrix(spark: SparkSession, n: int, seed: int = 42, m: int | None = None) -> DataFrame:
    """Cells of the generated n x m matrix: one range, exploded by column."""
    rows = spark.range(n).select(F.col("id").alias("i")).withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.lit((m or n) - 1).cast("long"))))
    return rows.withColumn("v", hash_value(F.col("i"), F.col("j"), seed))


HASH_SQL = """SELECT i, j, CAST(h2 AS DOUBLE) / CAST({p} AS DOUBLE) - 0.5 AS v FROM (
 SELECT i, j, ((h1 * h1) % {p} + (h1 * 48271) % {p} + 7 * i + 13 * j) % {p} AS h2 FROM (
  SELECT i, j, ((h0 * h0) % {p} + (h0 * 48271) % {p} + 7 * i + 13 * j) % {p} AS h1 FROM (
   SELECT i, j, ((i * 1664525) % {p} + (j * 22695477) % {p} + ((i * j) % {p}) * 69621 % {p} + {seed}) % {p} AS h0
   FROM (SELECT unnest(range({n})) AS i), (SELECT unnest(range({m})) AS j))))"""


def hash_sql(n: int, seed: int = 42, m: int | None = None) -> str:
    return HASH_SQL.format(p=P, seed=seed, n=n, m=m or n)


# --- tables to matrices ------------------------------------------------------------------------
def index_grid(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("i")).withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))))


def trade_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Revenue by supplier nation i and customer nation j; only pairs that occur."""
    t = lambda name: table(spark, sf_dir, name)
    line = t("lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice")
    return (
        line.join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
        .groupBy(F.col("s_nationkey").cast("long").alias("i"), F.col("c_nationkey").cast("long").alias("j"))
        .agg(F.sum("l_extendedprice").alias("v"))
    )


def trade_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """I - T of the trade flows, each column scaled to sum 0.8; order 25, all cells present."""
    flow = trade_flow(spark, sf_dir)
    share = flow.withColumn("v", F.col("v") / (1.25 * F.sum("v").over(Window.partitionBy("j"))))
    n = 25
    full = index_grid(spark, n).join(F.broadcast(share), ["i", "j"], "left")
    return full.select("i", "j", (F.when(F.col("i") == F.col("j"), 1.0).otherwise(0.0) - F.coalesce("v", F.lit(0.0))).alias("v"))


TRADE_SQL = """flow AS (SELECT CAST(s_nationkey AS BIGINT) AS i, CAST(c_nationkey AS BIGINT) AS j, sum(l_extendedprice) AS v
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL),
share AS (SELECT i, j, v / (1.25 * sum(v) OVER (PARTITION BY j)) AS v FROM flow),
cells AS (SELECT g.i, g.j, CASE WHEN g.i = g.j THEN 1.0 ELSE 0.0 END - coalesce(s.v, 0.0) AS v
  FROM (SELECT a.range AS i, b.range AS j FROM range(25) a, range(25) b) g LEFT JOIN share s ON g.i = s.i AND g.j = s.j)"""


def gram_partials(df: DataFrame, array_col: str, width: int, centred: bool = False) -> DataFrame:
    """X'X (or the covariance) as cells. Each task adds up one width x width block; only blocks are
    shuffled, so traffic follows the number of tasks and not of rows."""
    import pyarrow as pa

    def run(batches):
        total, mean, n = np.zeros((width, width)), np.zeros(width), 0
        for batch in batches:
            x = np.stack(batch.column(0).to_numpy(zero_copy_only=False)).astype(float) if batch.num_rows else np.zeros((0, width))
            total += x.T @ x
            mean += x.sum(axis=0)
            n += len(x)
        i, j = np.indices((width, width))
        cols = [pa.array(a.reshape(-1)) for a in (i, j, total)]
        s = pa.array(np.repeat(mean, width)), pa.array(np.tile(mean, width)), pa.array(np.full(width * width, n))
        yield pa.RecordBatch.from_arrays([*cols, *s], ["i", "j", "v", "si", "sj", "n"])

    parts = df.select(array_col).mapInArrow(run, "i long, j long, v double, si double, sj double, n long")
    sums = parts.groupBy("i", "j").agg(*[F.sum(c).alias(c) for c in ("v", "si", "sj", "n")])
    if centred:
        return sums.select("i", "j", ((F.col("v") - F.col("si") * F.col("sj") / F.col("n")) / (F.col("n") - 1)).alias("v"))
    return sums.select("i", "j", "v")


def gram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gram_partials(table(spark, sf_dir, "embeddings"), "embedding", 64)


def covariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gram_partials(table(spark, sf_dir, "embeddings"), "embedding", 64, True)


EMBED_SQL = "e AS (SELECT vec_id, generate_subscripts(embedding, 1) - 1 AS k, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings)"
GRAM_SQL = EMBED_SQL + ", cells AS (SELECT a.k AS i, b.k AS j, sum(a.x * b.x) AS v FROM e a JOIN e b USING (vec_id) GROUP BY ALL)"
COVARIANCE_SQL = EMBED_SQL + ", cells AS (SELECT a.k AS i, b.k AS j, covar_samp(a.x, b.x) AS v FROM e a JOIN e b USING (vec_id) GROUP BY ALL)"


def markov_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """I - 0.85 P of the event-type transitions of users."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    events = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type")
    step = events.withColumn("after", F.lead("event_type").over(order)).where("after is not null").groupBy("event_type", "after").count()
    name = events.select("event_type").distinct().withColumn("k", (F.row_number().over(Window.orderBy("event_type")) - 1).cast("long"))  # five rows
    p = step.withColumn("v", F.col("count") / F.sum("count").over(Window.partitionBy("event_type")))
    a, b = name.select(F.col("event_type"), F.col("k").alias("i")), name.select(F.col("event_type").alias("after"), F.col("k").alias("j"))
    n = name.count()
    cells = p.join(a, "event_type").join(b, "after").select("i", "j", "v")
    full = index_grid(spark, n).join(cells, ["i", "j"], "left")
    return full.select("i", "j", (F.when(F.col("i") == F.col("j"), 1.0).otherwise(0.0) - 0.85 * F.coalesce("v", F.lit(0.0))).alias("v"))


MARKOV_SQL = """step AS (SELECT event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS after FROM events),
name AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS k FROM (SELECT DISTINCT event_type FROM events)),
c AS (SELECT a.k AS i, b.k AS j, count(*) AS n FROM step s JOIN name a ON s.event_type = a.event_type JOIN name b ON s.after = b.event_type GROUP BY ALL),
p AS (SELECT i, j, n / sum(n) OVER (PARTITION BY i) AS v FROM c),
cells AS (SELECT a.k AS i, b.k AS j, CASE WHEN a.k = b.k THEN 1.0 ELSE 0.0 END - 0.85 * coalesce(p.v, 0.0) AS v FROM name a CROSS JOIN name b LEFT JOIN p ON p.i = a.k AND p.j = b.k)"""


def features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(x array<double>, y double) of the line items for the least-squares workload."""
    line = table(spark, sf_dir, "lineitem")
    x = F.array(F.lit(1.0), "l_quantity", "l_discount", "l_tax", F.col("l_linenumber").cast("double"), F.col("l_extendedprice") / 1000)
    return line.select(x.alias("x"), (F.col("l_extendedprice") * (1 - F.col("l_discount")) / 1000).alias("y"))


def normal_equations(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(X'X cells, X'y vector) from one pass: the target rides along as a seventh column."""
    both = gram_partials(features(spark, sf_dir).select(F.concat("x", F.array("y")).alias("z")), "z", 7)
    return both.where("i < 6 and j < 6"), both.where("i < 6 and j = 6").select("i", "v")


OLS_SQL = """f AS (SELECT [1.0, l_quantity, l_discount, l_tax, CAST(l_linenumber AS DOUBLE), l_extendedprice / 1000] AS x, l_extendedprice * (1 - l_discount) / 1000 AS y, row_number() OVER () AS r FROM lineitem),
u AS (SELECT r, generate_subscripts(x, 1) - 1 AS k, unnest(x) AS x, y FROM f),
cells AS (SELECT a.k AS i, b.k AS j, sum(a.x * b.x) AS v FROM u a JOIN u b USING (r) GROUP BY ALL),
rhs AS (SELECT k AS i, sum(x * y) AS v FROM u GROUP BY k)"""


def brand_matrix(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(projection M: brand x size class, image S: brand x return flag); both as cells."""
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_size")
    line = table(spark, sf_dir, "lineitem").select("l_partkey", "l_quantity", "l_returnflag")
    rank = lambda c: (F.dense_rank().over(Window.orderBy(c)) - 1).cast("long")
    brand = part.select("p_brand").distinct().withColumn("b", rank("p_brand"))  # 25 rows
    flag = line.select("l_returnflag").distinct().withColumn("f", rank("l_returnflag"))  # 3 rows
    joined = line.join(part, F.col("l_partkey") == F.col("p_partkey")).join(F.broadcast(brand), "p_brand")
    raw = joined.groupBy(F.col("b").alias("i"), F.pmod("p_size", F.lit(25)).cast("long").alias("j")).agg(F.sum("l_quantity").alias("v"))
    n = 25
    mean = raw.agg((F.sum("v") / n).alias("mean"))
    full = index_grid(spark, n).join(raw, ["i", "j"], "left").join(F.broadcast(mean), F.lit(True))  # mean: one row
    m = full.select("i", "j", (F.coalesce("v", F.lit(0.0)) + F.when(F.col("i") == F.col("j"), F.col("mean")).otherwise(0.0)).alias("v"))
    s = joined.join(F.broadcast(flag), "l_returnflag").groupBy(F.col("b").alias("i"), F.col("f").alias("j")).agg(F.sum("l_quantity").alias("v"))
    return m, s


IMAGE_SQL = """brand AS (SELECT p_brand, row_number() OVER (ORDER BY p_brand) - 1 AS b FROM (SELECT DISTINCT p_brand FROM part)),
flag AS (SELECT l_returnflag, row_number() OVER (ORDER BY l_returnflag) - 1 AS f FROM (SELECT DISTINCT l_returnflag FROM lineitem))
SELECT b AS i, f AS j, round(sum(l_quantity), 4) + 0.0 AS v FROM lineitem JOIN part ON l_partkey = p_partkey JOIN brand USING (p_brand) JOIN flag USING (l_returnflag) GROUP BY ALL"""


def spend_covariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Day x day covariance of user spend (30 days) plus a tenth of its mean diagonal."""
    ev = table(spark, sf_dir, "events").select("user_id", F.datediff("ts", F.lit("2024-01-01")).alias("d"), "value")
    day = ev.where("d between 0 and 29").groupBy("user_id", "d").agg(F.sum("value").alias("v"))
    rows = day.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("d", "v"))).alias("m"))
    users = rows.select(F.transform(F.sequence(F.lit(0), F.lit(29)), lambda d: F.coalesce(F.element_at("m", d), F.lit(0.0))).alias("x"))
    cov = gram_partials(users, "x", 30, True)
    trace = cov.where("i = j").agg((F.sum("v") / 30 * 0.1).alias("ridge"))
    return cov.join(F.broadcast(trace), F.lit(True)).select("i", "j", (F.col("v") + F.when(F.col("i") == F.col("j"), F.col("ridge")).otherwise(0.0)).alias("v"))  # ridge: one row


SPEND_SQL = """day AS (SELECT user_id, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS d, sum(value) AS v FROM events GROUP BY ALL),
grid AS (SELECT u.user_id, d.range AS d, coalesce(x.v, 0.0) AS v FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN range(30) d LEFT JOIN day x ON x.user_id = u.user_id AND x.d = d.range),
cov AS (SELECT a.d AS i, b.d AS j, covar_samp(a.v, b.v) AS v FROM grid a JOIN grid b USING (user_id) GROUP BY ALL),
cells AS (SELECT i, j, v + CASE WHEN i = j THEN (SELECT sum(v) / 30 * 0.1 FROM cov WHERE i = j) ELSE 0.0 END AS v FROM cov)"""


def token_buckets(texts: DataFrame, column: str = "text", key: str = "doc_id", buckets: int = 32) -> DataFrame:
    """R'R + I of row-normalised letter-hash token counts per document."""
    words = texts.select(key, F.explode(F.split(F.lower(column), " ")).alias("w")).where("length(w) > 0")
    b = words.select(key, F.pmod(F.ascii("w") * 31 + F.length("w") * 7, F.lit(buckets)).cast("long").alias("b"))
    count = b.groupBy(key, "b").agg(F.count("*").cast("double").alias("n"))
    total = count.withColumn("r", F.col("n") / F.sum("n").over(Window.partitionBy(key)))
    slots = total.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("b", "r"))).alias("m"))
    rows = slots.select(F.transform(F.sequence(F.lit(0), F.lit(buckets - 1)), lambda k: F.coalesce(F.element_at("m", k.cast("long")), F.lit(0.0))).alias("x"))
    return gram_partials(rows, "x", buckets).select("i", "j", (F.col("v") + F.when(F.col("i") == F.col("j"), 1.0).otherwise(0.0)).alias("v"))


def bucket_sql(name: str, key: str) -> str:
    return f"""w AS (SELECT {key} AS d, unnest(string_split(lower(text), ' ')) AS w FROM {name}),
b AS (SELECT d, (ascii(w) * 31 + length(w) * 7) % 32 AS b, CAST(count(*) AS DOUBLE) AS n FROM w WHERE length(w) > 0 GROUP BY ALL),
r AS (SELECT d, b, n / sum(n) OVER (PARTITION BY d) AS r FROM b),
g AS (SELECT x.b AS i, y.b AS j, sum(x.r * y.r) AS v FROM r x JOIN r y USING (d) GROUP BY ALL),
cells AS (SELECT a.range AS i, c.range AS j, coalesce(g.v, 0.0) + CASE WHEN a.range = c.range THEN 1.0 ELSE 0.0 END AS v FROM range(32) a CROSS JOIN range(32) c LEFT JOIN g ON g.i = a.range AND g.j = c.range)"""


def language_system(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(ZZ' + I of language x source counts, mean quality label per language)."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source")
    rank = lambda c: (F.dense_rank().over(Window.orderBy(c)) - 1).cast("long")
    lang = docs.select("lang").distinct().withColumn("k", rank("lang"))  # four rows
    z = docs.groupBy("lang", "source").agg(F.count("*").cast("double").alias("n")).join(F.broadcast(lang), "lang").select("k", "source", "n")
    y = z.select(F.col("k").alias("k2"), "source", F.col("n").alias("n2"))
    cells = z.join(y, "source").groupBy(F.col("k").alias("i"), F.col("k2").alias("j")).agg(F.sum(F.col("n") * F.col("n2")).alias("v"))
    cells = cells.select("i", "j", (F.col("v") + F.when(F.col("i") == F.col("j"), 1.0).otherwise(0.0)).alias("v"))
    mean = docs.join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id").groupBy("lang").agg(F.avg("quality").alias("v"))
    return cells, mean.join(F.broadcast(lang), "lang").select(F.col("k").alias("i"), "v")


LANGUAGE_SQL = """lang AS (SELECT lang, row_number() OVER (ORDER BY lang) - 1 AS k FROM (SELECT DISTINCT lang FROM documents)),
z AS (SELECT k, source, CAST(count(*) AS DOUBLE) AS n FROM documents JOIN lang USING (lang) GROUP BY ALL),
cells AS (SELECT a.k AS i, b.k AS j, sum(a.n * b.n) + CASE WHEN a.k = b.k THEN 1.0 ELSE 0.0 END AS v FROM z a JOIN z b USING (source) GROUP BY a.k, b.k),
rhs AS (SELECT k AS i, avg(quality) AS v FROM documents JOIN labels USING (doc_id) JOIN lang USING (lang) GROUP BY k)"""


# --- text files --------------------------------------------------------------------------------
def write_text_matrix(rows: DataFrame, path: str) -> None:
    """(i, vals) rows as lines: row number, tab, numbers separated by spaces."""
    rows.select(F.concat_ws("\t", F.col("i").cast("string"), F.concat_ws(" ", F.transform("vals", lambda v: v.cast("string"))))).write.mode("overwrite").text(path)


def read_text_matrix(spark: SparkSession, path: str) -> DataFrame:
    line = spark.read.text(path).select(F.split("value", "\t").alias("p"))
    return line.select(F.col("p")[0].cast("long").alias("i"), F.transform(F.split(F.col("p")[1], " "), lambda v: v.cast("double")).alias("vals"))
