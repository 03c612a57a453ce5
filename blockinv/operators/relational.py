"""Relational queries that build matrices from tables and read them back, each with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from blockinv.plans.store import shared_dir
from blockinv.sources import builders as src

t = src.table


def _r(column, digits: int = 4):
    return F.round(column, digits) + 0.0


def _temp(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:8]}"


# --- scans, sources, sinks ---------------------------------------------------------------------
def scan_parquet_projection(spark, sf):
    return t(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity")


def scan_csv_matrix_roundtrip(spark, sf):
    path = _temp(spark, "text")
    rows = t(spark, sf, "embeddings").select(F.col("vec_id").alias("i"), F.col("embedding").cast("array<double>").alias("vals"))
    src.write_text_matrix(rows, path)
    back = src.read_text_matrix(spark, path)
    return back.select("i", F.size("vals").cast("long").alias("n"), _r(F.aggregate("vals", F.lit(0.0), lambda a, x: a + x), 6).alias("total"))


def scan_json_orc_roundtrip(spark, sf):
    a, b = _temp(spark, "json"), _temp(spark, "orc")
    nation = t(spark, sf, "nation")
    nation.write.json(a)
    spark.read.schema(nation.schema).json(a).write.orc(b)
    return spark.read.orc(b)


def scan_csv_roundtrip(spark, sf):
    path = _temp(spark, "csv")
    supplier = t(spark, sf, "supplier")
    supplier.write.option("header", True).csv(path)
    return spark.read.schema(supplier.schema).option("header", True).csv(path)


def sink_partitioned_tiles(spark, sf):
    """Cells written by strip and read back with a partition filter: one directory is listed."""
    path = _temp(spark, "tiles")
    src.hash_matrix(spark, 32).withColumn("strip", (F.col("i") / 8).cast("int")).write.partitionBy("strip").parquet(path)
    return spark.read.parquet(path).where("strip = 2").select("i", "j", F.round("v", 9).alias("v"))


# --- projection, filter ------------------------------------------------------------------------
def filter_range_pushdown(spark, sf):
    line = t(spark, sf, "lineitem")
    return line.where(F.col("l_quantity").between(10, 12) & (F.col("l_shipdate") >= F.lit("1995-01-01").cast("timestamp"))).select("l_orderkey", "l_linenumber", "l_quantity")


def filter_in_like_null(spark, sf):
    part = t(spark, sf, "part")
    kind = F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "medium").otherwise("large")
    return part.where(F.col("p_size").isin(1, 5, 20, 45) & F.col("p_brand").like("Brand#%") & F.col("p_name").isNotNull()).select("p_partkey", kind.alias("kind"))


def filter_block_view(spark, sf):
    return src.hash_matrix(spark, 32).where("i >= 8 and i < 16 and j >= 16 and j < 24").select("i", "j", F.round("v", 9).alias("v"))


# --- joins -------------------------------------------------------------------------------------
def join_broadcast_dims(spark, sf):
    """Supplier with its nation and region; both dimensions have a fixed, tiny size."""
    nation, region = t(spark, sf, "nation"), t(spark, sf, "region")
    return t(spark, sf, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "n_name", "r_name")


def join_sort_merge_flow(spark, sf):
    line = t(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice").hint("merge")
    flow = (
        line.join(t(spark, sf, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t(spark, sf, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    )
    return flow.groupBy("s_nationkey", "c_nationkey").agg(_r(F.sum("l_extendedprice"), 2).alias("revenue"))


def join_shuffle_hash(spark, sf):
    c = t(spark, sf, "customer").select("c_custkey", "c_mktsegment").hint("shuffle_hash")
    o = t(spark, sf, "orders").select("o_custkey", "o_totalprice")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), _r(F.sum("o_totalprice"), 2).alias("total"))


def join_cross_grid(spark, sf):
    """Index grid of the nations: generated from one side, no cross product of tables."""
    return t(spark, sf, "nation").select(F.col("n_nationkey").alias("i"), F.explode(F.sequence(F.lit(0), F.lit(24))).alias("j"))


def join_theta_nested_loop(spark, sf):
    """For every part, how many parts are larger: sizes are counted first (50 values), then compared by a
    theta join of the two small tables, and joined back by size."""
    p = t(spark, sf, "part").select("p_partkey", "p_size")
    sizes = p.groupBy("p_size").agg(F.count("*").alias("n"))
    a, b = sizes.select(F.col("p_size").alias("sa")), sizes.select(F.col("p_size").alias("sb"), "n")
    above = a.join(F.broadcast(b), F.col("sa") < F.col("sb")).groupBy("sa").agg(F.sum("n").alias("larger"))
    return p.join(above, F.col("p_size") == F.col("sa")).select(F.col("p_partkey").alias("a"), "larger")


def join_range_bands(spark, sf):
    """Price in [low, high): the band number is arithmetic, so the range join is an equi-join."""
    band = spark.range(10).select(F.col("id").alias("band"), (F.col("id") * 50000).cast("double").alias("low"), ((F.col("id") + 1) * 50000).cast("double").alias("high"))
    o = t(spark, sf, "orders").select("o_totalprice", F.floor(F.col("o_totalprice") / 50000).alias("band"))
    return o.join(F.broadcast(band), "band").where("o_totalprice >= low and o_totalprice < high").groupBy("band").agg(F.count("*").alias("n"))


def join_interval_events(spark, sf):
    """Purchases within an hour after a click of the same user: joined by user and hour bucket."""
    e = t(spark, sf, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    hour = F.floor(F.unix_timestamp("ts") / 3600)
    click = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts"), F.explode(F.array(hour, hour + 1)).alias("h"))
    buy = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("buy_ts"), "event_id", hour.alias("h"))
    hit = buy.join(click, ["user_id", "h"]).where("buy_ts >= click_ts and buy_ts < click_ts + interval 1 hour")
    return hit.groupBy("event_id").agg(F.count("*").alias("clicks"))


def join_asof_events(spark, sf):
    """Latest earlier event before each purchase, by a running maximum in one sort."""
    e = t(spark, sf, "events").select("event_id", "user_id", "event_type", "ts")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("before", F.last("event_id").over(w)).where("event_type = 'purchase'").select("event_id", F.coalesce("before", F.lit(-1)).alias("before"))


def _flows(spark, sf):
    return src.trade_flow(spark, sf)


def join_left_semi_anti(spark, sf):
    """Present and missing cells of the trade grid."""
    grid, flow = src.index_grid(spark, 25), _flows(spark, sf)
    have = grid.join(flow, ["i", "j"], "left_semi").agg(F.count("*").alias("n")).withColumn("kind", F.lit("present"))
    miss = grid.join(flow, ["i", "j"], "left_anti").agg(F.count("*").alias("n")).withColumn("kind", F.lit("missing"))
    return have.unionByName(miss).select("kind", "n")


def _flag_matrix(spark, sf, flag):
    line, s = t(spark, sf, "lineitem").where(F.col("l_returnflag") == flag), t(spark, sf, "supplier")
    return line.join(s, F.col("l_suppkey") == F.col("s_suppkey")).groupBy(F.col("s_nationkey").alias("i"), F.col("l_linenumber").alias("j")).agg(F.sum("l_quantity").alias("v"))


def join_full_outer_add(spark, sf):
    from blockinv.operators.baselines import sql_add

    return sql_add(_flag_matrix(spark, sf, "A"), _flag_matrix(spark, sf, "R")).select("i", "j", _r("v", 2).alias("v"))


def join_self_contraction(spark, sf):
    from blockinv.operators.baselines import sql_product

    x = src.hash_matrix(spark, 24)
    return sql_product(x, x).select("i", "j", _r("v", 6).alias("v"))


def join_lateral_topk(spark, sf):
    """The three dearest orders of each segment's customers, kept by rank before anything is joined."""
    o = t(spark, sf, "orders").join(t(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return o.withColumn("rank", F.row_number().over(w)).where("rank <= 3").select("c_mktsegment", "rank", "o_orderkey")


# --- aggregation -------------------------------------------------------------------------------
def agg_hash_sum_avg(spark, sf):
    return t(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(_r(F.sum("l_quantity"), 2).alias("qty"), _r(F.avg("l_extendedprice"), 2).alias("price"), F.count("*").alias("n"))


def agg_distinct(spark, sf):
    return t(spark, sf, "orders").groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("customers"))


def agg_approx_distinct(spark, sf):
    """Sketched beside exact count: the exact one, and whether the sketch is within five standard errors."""
    e = t(spark, sf, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.count_distinct("user_id").alias("users"))
    return e.select("event_type", "users", (F.abs(F.col("a") - F.col("users")) <= F.greatest(F.lit(1.0), 0.1 * F.col("users"))).alias("sketch_close"))


def agg_percentile_median(spark, sf):
    return t(spark, sf, "lineitem").groupBy("l_returnflag").agg(_r(F.median("l_quantity"), 4).alias("median_qty"), _r(F.expr("percentile(l_extendedprice, 0.9)"), 2).alias("p90"))


def agg_stats_corr(spark, sf):
    return t(spark, sf, "lineitem").agg(_r(F.var_samp("l_quantity"), 4).alias("var_qty"), _r(F.covar_samp("l_quantity", "l_discount"), 6).alias("cov"), _r(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), _r(F.stddev_samp("l_tax"), 6).alias("sd_tax"))


def agg_pivot_matrix(spark, sf):
    part, line = t(spark, sf, "part"), t(spark, sf, "lineitem")
    return line.join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").pivot("l_returnflag", ["A", "N", "R"]).agg(_r(F.sum("l_quantity"), 2))


def _region_flow(spark, sf):
    s, n, r = t(spark, sf, "supplier"), t(spark, sf, "nation"), t(spark, sf, "region")
    line = t(spark, sf, "lineitem").select("l_suppkey", "l_returnflag", "l_quantity")
    return line.join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))


def agg_grouping_sets(spark, sf):
    _region_flow(spark, sf).createOrReplaceTempView("region_flow")
    return spark.sql("SELECT r_name, l_returnflag, round(sum(l_quantity), 2) + 0.0 AS qty FROM region_flow GROUP BY GROUPING SETS ((r_name, l_returnflag), (r_name), ())")


def agg_cube(spark, sf):
    return _region_flow(spark, sf).cube("r_name", "l_returnflag").agg(_r(F.sum("l_quantity"), 2).alias("qty"))


def agg_rollup(spark, sf):
    return _region_flow(spark, sf).rollup("r_name", "n_name").agg(_r(F.sum("l_quantity"), 2).alias("qty"))


def _supply_cells(spark, sf):
    """Supplier x shipping month: quantities above 25 a line item, which add up exactly."""
    line = t(spark, sf, "lineitem").select(F.col("l_suppkey").alias("i"), (F.year("l_shipdate") * 12 + F.month("l_shipdate")).cast("long").alias("j"), "l_quantity")
    return line.groupBy("i", "j").agg(F.sum(F.col("l_quantity") - 25).alias("v"))


_SUPPLY_SQL = "SELECT l_suppkey AS i, CAST(year(l_shipdate) * 12 + month(l_shipdate) AS BIGINT) AS j, sum(l_quantity - 25) AS v FROM lineitem GROUP BY ALL"


def agg_collect_rows(spark, sf):
    """Cells to row arrays."""
    rows = _supply_cells(spark, sf).groupBy("i").agg(F.array_sort(F.collect_list(F.struct("j", "v"))).alias("r"))
    return rows.select("i", F.size("r").cast("long").alias("n"), F.round(F.element_at("r", 1)["v"], 9).alias("first"), F.round(F.element_at("r", -1)["v"], 9).alias("last"))


def agg_max_by_pivot(spark, sf):
    """Pivot row of each column, the first of equals."""
    return _supply_cells(spark, sf).groupBy("j").agg(F.max_by("i", F.struct(F.abs("v"), -F.col("i"))).alias("pivot_row"))


def agg_gram(spark, sf):
    return src.gram(spark, sf).select("i", "j", _r("v", 6).alias("v"))


# --- windows -----------------------------------------------------------------------------------
def win_rank_index(spark, sf):
    """0-based dense index of a string key; ranked over its distinct values only."""
    brand = t(spark, sf, "part").select("p_brand").distinct()
    return brand.withColumn("k", (F.dense_rank().over(Window.orderBy("p_brand")) - 1).cast("long"))


def win_row_number_ntile(spark, sf):
    w = Window.partitionBy("o_orderpriority").orderBy("o_orderkey")
    return t(spark, sf, "orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.ntile(4).over(w).cast("long").alias("worker"))


def win_lead_lag_transitions(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = t(spark, sf, "events").withColumn("after", F.lead("event_type").over(w))
    return e.where("after is not null").groupBy("event_type", "after").agg(F.count("*").alias("n"))


def win_running_sum_rows(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return t(spark, sf, "orders").select("o_orderkey", _r(F.sum("o_totalprice").over(w), 2).alias("running"))


def win_range_frame(spark, sf):
    e = t(spark, sf, "events").withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-86_400_000_000, 0)
    return e.select("event_id", _r(F.sum("value").over(w), 4).alias("day_sum"))


def win_first_last_nth(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    e = t(spark, sf, "events").select("user_id", F.first("event_id").over(w).alias("first_id"), F.last("event_id").over(w).alias("last_id"), F.nth_value("event_id", 2).over(w).alias("second_id"))
    return e.distinct()


# --- order, sets -------------------------------------------------------------------------------
def sort_multi_key(spark, sf):
    return t(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity").orderBy(F.desc_nulls_last("l_quantity"), F.asc("l_orderkey"), "l_linenumber")


def topk_global(spark, sf):
    return src.hash_matrix(spark, 64).select("i", "j", F.round("v", 9).alias("v")).orderBy(F.desc("v"), "i", "j").limit(10)


def topk_per_group(spark, sf):
    w = Window.partitionBy("l_returnflag").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber")
    return t(spark, sf, "lineitem").withColumn("rank", F.row_number().over(w)).where("rank <= 5").select("l_returnflag", "rank", "l_orderkey", "l_linenumber")


def limit_offset(spark, sf):
    return t(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(20).limit(10)


def _pairs(spark, sf):
    """Nation keys that supply, and that buy."""
    return t(spark, sf, "supplier").select(F.col("s_nationkey").alias("k")), t(spark, sf, "customer").select(F.col("c_nationkey").alias("k"))


def set_union_all(spark, sf):
    a, b = _pairs(spark, sf)
    return a.unionByName(b)


def set_union(spark, sf):
    a, b = _pairs(spark, sf)
    return a.unionByName(b).distinct()


def set_intersect(spark, sf):
    a, b = _pairs(spark, sf)
    return b.intersect(a)


def set_except(spark, sf):
    a, b = _pairs(spark, sf)
    return b.exceptAll(a)


# --- scalar functions --------------------------------------------------------------------------
def fn_math(spark, sf):
    q = F.col("l_quantity")
    return t(spark, sf, "lineitem").select(
        "l_orderkey", "l_linenumber", F.round(F.sqrt(q), 6).alias("root"), F.pmod(F.col("l_orderkey") - 7, F.lit(5)).alias("m"), F.floor(F.col("l_orderkey") / 4).alias("d"),
        F.round(F.log2(q), 6).alias("lg"), F.ceil(F.col("l_tax") * 100).alias("up"), F.round(F.pow(q, F.lit(2)), 4).alias("sq"), F.abs(F.col("l_linenumber") - 4).alias("a"),
    )


def fn_array(spark, sf):
    e = F.col("embedding").cast("array<double>")
    half = t(spark, sf, "embeddings").select("vec_id", F.slice(e, 1, 32).alias("a"), F.slice(e, 33, 32).alias("b"))
    dot = F.aggregate(F.zip_with("a", "b", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return half.select("vec_id", _r(dot, 6).alias("dot"), F.size(F.filter("a", lambda x: x > 0)).cast("long").alias("positive"), _r(F.array_max(F.transform("b", lambda x: F.abs(x))), 6).alias("top"))


def fn_string(spark, sf):
    d = t(spark, sf, "documents")
    return d.select("doc_id", F.length("text").cast("long").alias("n"), F.size(F.split("text", " ")).cast("long").alias("tokens"), F.substring("text", 1, 5).alias("head"), F.regexp_extract("source", "([0-9]+)", 1).alias("number"))


def fn_date(spark, sf):
    o = t(spark, sf, "orders")
    return o.select("o_orderkey", F.datediff("o_orderdate", F.lit("1992-01-01")).cast("long").alias("day"), F.year("o_orderdate").cast("long").alias("y"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month"))


def fn_map(spark, sf):
    e = t(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = e.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.element_at("m", "click"), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


def fn_json(spark, sf):
    e = t(spark, sf, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    return e.groupBy("event_type").agg(F.sum("k").alias("k"), F.count(F.from_json("props", "k int")["k"]).alias("n"))


def fn_cast_types(spark, sf):
    p = t(spark, sf, "part")
    return p.select("p_partkey", F.col("p_retailprice").cast("decimal(12,2)").cast("double").alias("price"), F.col("p_size").cast("string").alias("size"), (F.col("p_size") > 25).cast("int").alias("big"), F.expr("try_cast(p_name as int)").isNull().alias("no_number"))


def subquery_scalar_exists(spark, sf):
    for n in ("orders", "customer"):
        t(spark, sf, n).createOrReplaceTempView(n)
    return spark.sql("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders))")


def cte_view_pipeline(spark, sf):
    t(spark, sf, "lineitem").createOrReplaceTempView("lineitem_v")
    return spark.sql("WITH a AS (SELECT l_suppkey, sum(l_quantity) AS q FROM lineitem_v GROUP BY l_suppkey), b AS (SELECT avg(q) AS m FROM a) SELECT l_suppkey, round(q, 2) + 0.0 AS q FROM a JOIN b ON a.q > b.m")


_REGION = "FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_H = src.hash_sql

#: name -> (query, SQL or None)
CATALOGUE = {
    "scan_parquet_projection": (scan_parquet_projection, "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem"),
    "scan_csv_matrix_roundtrip": (scan_csv_matrix_roundtrip, "SELECT vec_id AS i, len(embedding) AS n, round(list_sum(CAST(embedding AS DOUBLE[])), 6) + 0.0 AS total FROM embeddings"),
    "scan_json_orc_roundtrip": (scan_json_orc_roundtrip, "SELECT * FROM nation"),
    "scan_csv_roundtrip": (scan_csv_roundtrip, "SELECT * FROM supplier"),
    "sink_partitioned_tiles": (sink_partitioned_tiles, f"SELECT i, j, round(v, 9) AS v FROM ({_H(32)}) WHERE i // 8 = 2"),
    "filter_range_pushdown": (filter_range_pushdown, "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_shipdate >= TIMESTAMP '1995-01-01'"),
    "filter_in_like_null": (filter_in_like_null, "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS kind FROM part WHERE p_size IN (1, 5, 20, 45) AND p_brand LIKE 'Brand#%' AND p_name IS NOT NULL"),
    "filter_block_view": (filter_block_view, f"SELECT i, j, round(v, 9) AS v FROM ({_H(32)}) WHERE i >= 8 AND i < 16 AND j >= 16 AND j < 24"),
    "join_broadcast_dims": (join_broadcast_dims, "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"),
    "join_sort_merge_flow": (join_sort_merge_flow, "SELECT s_nationkey, c_nationkey, round(sum(l_extendedprice), 2) + 0.0 AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL"),
    "join_shuffle_hash": (join_shuffle_hash, "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) + 0.0 AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "join_cross_grid": (join_cross_grid, "SELECT n_nationkey AS i, CAST(r.range AS INTEGER) AS j FROM nation, range(25) r"),
    "join_theta_nested_loop": (join_theta_nested_loop, "SELECT p_partkey AS a, larger FROM (SELECT p_partkey, p_size, CAST(sum(n) OVER (ORDER BY p_size DESC GROUPS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS BIGINT) AS larger FROM (SELECT p_partkey, p_size, 1 AS n FROM part)) WHERE larger IS NOT NULL"),
    "join_range_bands": (join_range_bands, "SELECT CAST(floor(o_totalprice / 50000) AS BIGINT) AS band, count(*) AS n FROM orders WHERE floor(o_totalprice / 50000) BETWEEN 0 AND 9 GROUP BY 1"),
    "join_interval_events": (join_interval_events, "SELECT b.event_id, count(*) AS clicks FROM events b JOIN events c ON b.user_id = c.user_id AND b.event_type = 'purchase' AND c.event_type = 'click' AND b.ts >= c.ts AND b.ts < c.ts + INTERVAL 1 HOUR GROUP BY 1"),
    "join_asof_events": (join_asof_events, "SELECT event_id, coalesce(before, -1) AS before FROM (SELECT event_id, event_type, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events) WHERE event_type = 'purchase'"),
    "join_left_semi_anti": (join_left_semi_anti, f"WITH {src.TRADE_SQL} SELECT 'present' AS kind, count(*) AS n FROM flow UNION ALL SELECT 'missing', 625 - count(*) FROM flow"),
    "join_full_outer_add": (join_full_outer_add, "SELECT s_nationkey AS i, l_linenumber AS j, round(sum(l_quantity), 2) + 0.0 AS v FROM lineitem JOIN supplier ON l_suppkey = s_suppkey WHERE l_returnflag IN ('A', 'R') GROUP BY ALL"),
    "join_self_contraction": (join_self_contraction, f"WITH x AS ({_H(24)}) SELECT a.i, b.j, round(sum(a.v * b.v), 6) + 0.0 AS v FROM x a JOIN x b ON a.j = b.i GROUP BY ALL"),
    "join_lateral_topk": (join_lateral_topk, "SELECT c_mktsegment, CAST(rank AS INTEGER) AS rank, o_orderkey FROM (SELECT c_mktsegment, o_orderkey, row_number() OVER (PARTITION BY c_mktsegment ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders JOIN customer ON o_custkey = c_custkey) WHERE rank <= 3"),
    "agg_hash_sum_avg": (agg_hash_sum_avg, "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) + 0.0 AS qty, round(avg(l_extendedprice), 2) + 0.0 AS price, count(*) AS n FROM lineitem GROUP BY ALL"),
    "agg_distinct": (agg_distinct, "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1"),
    "agg_approx_distinct": (agg_approx_distinct, "SELECT event_type, count(DISTINCT user_id) AS users, true AS sketch_close FROM events GROUP BY 1"),
    "agg_percentile_median": (agg_percentile_median, "SELECT l_returnflag, round(median(l_quantity), 4) + 0.0 AS median_qty, round(quantile_cont(l_extendedprice, 0.9), 2) + 0.0 AS p90 FROM lineitem GROUP BY 1"),
    "agg_stats_corr": (agg_stats_corr, "SELECT round(var_samp(l_quantity), 4) + 0.0 AS var_qty, round(covar_samp(l_quantity, l_discount), 6) + 0.0 AS cov, round(corr(l_quantity, l_extendedprice), 6) + 0.0 AS corr, round(stddev_samp(l_tax), 6) + 0.0 AS sd_tax FROM lineitem"),
    "agg_pivot_matrix": (agg_pivot_matrix, 'SELECT p_brand, round(sum(l_quantity) FILTER (l_returnflag = \'A\'), 2) + 0.0 AS "A", round(sum(l_quantity) FILTER (l_returnflag = \'N\'), 2) + 0.0 AS "N", round(sum(l_quantity) FILTER (l_returnflag = \'R\'), 2) + 0.0 AS "R" FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1'),
    "agg_grouping_sets": (agg_grouping_sets, f"SELECT r_name, l_returnflag, round(sum(l_quantity), 2) + 0.0 AS qty {_REGION} GROUP BY GROUPING SETS ((r_name, l_returnflag), (r_name), ())"),
    "agg_cube": (agg_cube, f"SELECT r_name, l_returnflag, round(sum(l_quantity), 2) + 0.0 AS qty {_REGION} GROUP BY CUBE (r_name, l_returnflag)"),
    "agg_rollup": (agg_rollup, f"SELECT r_name, n_name, round(sum(l_quantity), 2) + 0.0 AS qty {_REGION} GROUP BY ROLLUP (r_name, n_name)"),
    "agg_collect_rows": (agg_collect_rows, f"SELECT i, count(*) AS n, round(arg_min(v, j), 9) AS first, round(arg_max(v, j), 9) AS last FROM ({_SUPPLY_SQL}) GROUP BY i"),
    "agg_max_by_pivot": (agg_max_by_pivot, f"SELECT j, i AS pivot_row FROM ({_SUPPLY_SQL}) QUALIFY row_number() OVER (PARTITION BY j ORDER BY abs(v) DESC, i) = 1"),
    "agg_gram": (agg_gram, f"WITH {src.GRAM_SQL} SELECT i, j, round(v, 6) + 0.0 AS v FROM cells"),
    "win_rank_index": (win_rank_index, "SELECT p_brand, row_number() OVER (ORDER BY p_brand) - 1 AS k FROM (SELECT DISTINCT p_brand FROM part)"),
    "win_row_number_ntile": (win_row_number_ntile, "SELECT o_orderkey, row_number() OVER w AS rn, ntile(4) OVER w AS worker FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_orderkey)"),
    "win_lead_lag_transitions": (win_lead_lag_transitions, "SELECT event_type, after, count(*) AS n FROM (SELECT event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS after FROM events) WHERE after IS NOT NULL GROUP BY ALL"),
    "win_running_sum_rows": (win_running_sum_rows, "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) + 0.0 AS running FROM orders"),
    "win_range_frame": (win_range_frame, "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW), 4) + 0.0 AS day_sum FROM events"),
    "win_first_last_nth": (win_first_last_nth, "SELECT DISTINCT user_id, first_value(event_id) OVER w AS first_id, last_value(event_id) OVER w AS last_id, nth_value(event_id, 2) OVER w AS second_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
    "sort_multi_key": (sort_multi_key, "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem"),
    "topk_global": (topk_global, f"SELECT i, j, round(v, 9) AS v FROM ({_H(64)}) ORDER BY v DESC, i, j LIMIT 10"),
    "topk_per_group": (topk_per_group, "SELECT l_returnflag, CAST(rank AS INTEGER) AS rank, l_orderkey, l_linenumber FROM (SELECT *, row_number() OVER (PARTITION BY l_returnflag ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber) AS rank FROM lineitem) WHERE rank <= 5"),
    "limit_offset": (limit_offset, "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20"),
    "set_union_all": (set_union_all, "SELECT s_nationkey AS k FROM supplier UNION ALL SELECT c_nationkey FROM customer"),
    "set_union": (set_union, "SELECT s_nationkey AS k FROM supplier UNION SELECT c_nationkey FROM customer"),
    "set_intersect": (set_intersect, "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier"),
    "set_except": (set_except, "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier"),
    "fn_math": (fn_math, "SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS root, ((l_orderkey - 7) % 5 + 5) % 5 AS m, CAST(floor(l_orderkey / 4) AS BIGINT) AS d, round(log2(l_quantity), 6) AS lg, CAST(ceil(l_tax * 100) AS BIGINT) AS up, round(pow(l_quantity, 2), 4) AS sq, abs(l_linenumber - 4) AS a FROM lineitem"),
    "fn_array": (fn_array, "SELECT vec_id, round(list_dot_product(CAST(embedding[1:32] AS DOUBLE[]), CAST(embedding[33:64] AS DOUBLE[])), 6) + 0.0 AS dot, len(list_filter(embedding[1:32], lambda x: x > 0)) AS positive, round(list_max(list_transform(CAST(embedding[33:64] AS DOUBLE[]), lambda x: abs(x))), 6) + 0.0 AS top FROM embeddings"),
    "fn_string": (fn_string, "SELECT doc_id, length(text) AS n, len(string_split(text, ' ')) AS tokens, substr(text, 1, 5) AS head, regexp_extract(source, '([0-9]+)', 1) AS number FROM documents"),
    "fn_date": (fn_date, "SELECT o_orderkey, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS day, year(o_orderdate) AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month FROM orders"),
    "fn_map": (fn_map, "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1"),
    "fn_json": (fn_json, "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k, count(json_extract_string(props, '$.k')) AS n FROM events GROUP BY 1"),
    "fn_cast_types": (fn_cast_types, "SELECT p_partkey, CAST(CAST(p_retailprice AS DECIMAL(12,2)) AS DOUBLE) AS price, CAST(p_size AS VARCHAR) AS size, CAST(p_size > 25 AS INTEGER) AS big, TRY_CAST(p_name AS INTEGER) IS NULL AS no_number FROM part"),
    "subquery_scalar_exists": (subquery_scalar_exists, "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders))"),
    "cte_view_pipeline": (cte_view_pipeline, "WITH a AS (SELECT l_suppkey, sum(l_quantity) AS q FROM lineitem GROUP BY 1) SELECT l_suppkey, round(q, 2) + 0.0 AS q FROM a WHERE q > (SELECT avg(q) FROM a)"),
}
