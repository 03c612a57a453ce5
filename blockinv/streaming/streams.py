"""Streams over ``events``: windowed counts, deduplication, joins, keyed state, and an inverse kept up to date.

Inversion is batch work; this is the surface by which a small matrix follows a stream. Every query
reads the table as a file stream, runs once over what is there and writes through ``foreachBatch``
to the shared folder, so its result can be compared with the batch SQL.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from blockinv.plans.store import shared_dir
from blockinv.sources import builders as src


def events(spark: SparkSession, sf_dir: str, late: str = "2 days") -> DataFrame:
    """The events table as a stream with a watermark on ts."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def run(df: DataFrame, mode: str, each: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Run a stream over the data at hand and read back what it wrote. ``complete`` replaces; ``append`` adds a
    batch under its number, so that a batch that is tried again replaces its own."""
    spark = df.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex[:10]}"
    shape = {}

    def write(batch: DataFrame, number: int) -> None:
        out = each(batch) if each else batch
        shape["schema"] = out.schema
        out.write.mode("overwrite").parquet(f"{base}/out" if mode == "complete" else f"{base}/out/batch={number}")

    query = df.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    return spark.read.schema(shape["schema"]).parquet(f"{base}/out").select(shape["schema"].names)  # without the folders' number


def _flat(df: DataFrame, *columns: str) -> DataFrame:
    return df.select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), *columns)


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _flat(run(events(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n")), "complete"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _flat(run(events(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n")), "complete"), "n")


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user with gaps under six hours: how many there are, and their events."""
    s = run(events(spark, sf_dir).groupBy(F.session_window("ts", "6 hours").alias("window"), "user_id").agg(F.count("*").alias("n")), "complete")
    return s.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


def late_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First event of each id within the watermark; ids are unique, so all stay."""
    return run(events(spark, sf_dir).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), "append")


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily counts in update mode over three files: the first half of the month, the second, and the first days
    again. The watermark has passed those by then, so they are dropped and the counts stay as they were."""
    base = f"{shared_dir(spark)}/late-{uuid.uuid4().hex[:10]}"
    table = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    day = F.dayofmonth("ts")
    parts = (table.where(day <= 15), table.where(day > 15), table.where(day <= 3))
    done: dict = {}

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    for k, part in enumerate(parts):  # one run of the query a file, so that the watermark moves in between
        part.coalesce(1).write.parquet(f"{base}/in/{k}")
        stream = spark.readStream.schema(table.schema).parquet(f"{base}/in/*").withWatermark("ts", "2 days")
        counted = stream.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")).select("window.start", "n")
        query = counted.writeStream.outputMode("update").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(write).start()
        query.awaitTermination()
        done[k] = query.lastProgress
    last = spark.read.schema("start timestamp, n long, batch long").parquet(f"{base}/out").groupBy("start").agg(F.max_by("n", "batch").alias("n"))
    return last.select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "n")


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customer = src.table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    joined = events(spark, sf_dir).join(customer, F.col("user_id") == F.col("c_custkey"))
    return run(joined.groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within an hour after a click of the same user, both sides streams."""
    click = events(spark, sf_dir).where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("ts").alias("ct"))
    buy = events(spark, sf_dir).where("event_type = 'purchase'").select("event_id", "user_id", F.col("ts").alias("bt"))
    near = (F.col("user_id") == F.col("cu")) & (F.col("bt") >= F.col("ct")) & (F.col("bt") < F.col("ct") + F.expr("interval 1 hour"))
    return run(buy.join(click, near).select("event_id"), "append").groupBy("event_id").agg(F.count("*").alias("clicks"))


def _step(key, frames, state):
    """Spark hands over a user in several frames, in no order, where Arrow batches end inside it: they are sorted as one."""
    last = state.get[0] if state.exists else None
    rows = []
    for kind in pd.concat(list(frames)).sort_values(["ts", "event_id"])["event_type"]:
        if last is not None:
            rows.append((last, kind))
        last = kind
    if last is not None:
        state.update((last,))
    yield pd.DataFrame(rows, columns=["event_type", "after"])


def state_transitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transitions between event types of a user, with the last type kept as state."""
    keyed = events(spark, sf_dir).select("user_id", "ts", "event_id", "event_type").groupBy("user_id")
    steps = keyed.applyInPandasWithState(_step, "event_type string, after string", "last string", "append", GroupStateTimeout.NoTimeout)
    return run(steps, "append").groupBy("event_type", "after").agg(F.count("*").alias("n"))


def foreach_invert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """After every micro-batch: the fundamental matrix of the transitions counted so far. A batch's counts and the
    inverse after it are written under the batch's number, so that a batch that is tried again replaces its own."""
    import uuid

    from blockinv.operators import apps
    from blockinv.plans.store import shared_dir

    here = f"{shared_dir(spark)}/transitions-{uuid.uuid4().hex[:12]}"
    done: list[int] = []

    def after(batch: DataFrame, number: int) -> None:
        own = batch.groupBy("event_type", "after").agg(F.count("*").alias("n"))
        own.write.mode("overwrite").parquet(f"{here}/counts/batch={number}")
        so_far = spark.read.parquet(f"{here}/counts")
        if not so_far.isEmpty():
            invert(so_far).write.mode("overwrite").parquet(f"{here}/inverse/{number}")
            done.append(number)

    def invert(counts: DataFrame) -> DataFrame:
        total = counts.groupBy("event_type", "after").agg(F.sum("n").alias("n")).toPandas()  # at most 25 rows
        names = sorted(set(total["event_type"]) | set(total["after"]))
        n = len(names)
        counts = total.pivot(index="event_type", columns="after", values="n").reindex(index=names, columns=names).fillna(0.0).to_numpy()
        p = counts / counts.sum(axis=1, keepdims=True)
        cells = [(i, j, float((i == j) - 0.85 * p[i, j])) for i in range(n) for j in range(n)]
        return apps.rounded(apps.invert_cells(spark.createDataFrame(cells, "i long, j long, v double"), n, n))

    keyed = events(spark, sf_dir).select("user_id", "ts", "event_id", "event_type").groupBy("user_id")
    steps = keyed.applyInPandasWithState(_step, "event_type string, after string", "last string", "append", GroupStateTimeout.NoTimeout)
    query = steps.writeStream.foreachBatch(after).outputMode("append").option("checkpointLocation", f"{here}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{here}/inverse/{max(done)}")


_DAY = "strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M')"

CATALOGUE = {
    "stream_tumbling": (tumbling, f"SELECT {_DAY} AS start, event_type, count(*) AS n FROM events GROUP BY ALL"),
    "stream_sliding": (sliding, f"SELECT strftime(date_trunc('day', ts) - o.range * INTERVAL 1 DAY, '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM events, range(2) o GROUP BY ALL"),
    "stream_session": (session, "SELECT user_id, CAST(sum(new) AS BIGINT) AS sessions, count(*) AS events FROM (SELECT user_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events) GROUP BY 1"),
    "stream_late_dedup": (late_dedup, "SELECT event_id, event_type FROM events"),
    "stream_late_rows": (late_rows, f"SELECT {_DAY} AS start, count(*) AS n FROM events GROUP BY ALL"),
    "stream_static_join": (static_join, "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1"),
    "stream_interval_join": (interval_join, "SELECT b.event_id, count(*) AS clicks FROM events b JOIN events c ON b.user_id = c.user_id AND b.event_type = 'purchase' AND c.event_type = 'click' AND b.ts >= c.ts AND b.ts < c.ts + INTERVAL 1 HOUR GROUP BY 1"),
    "stream_state_transitions": (state_transitions, "SELECT event_type, after, count(*) AS n FROM (SELECT event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS after FROM events) WHERE after IS NOT NULL GROUP BY ALL"),
}


def _with_oracle() -> None:
    from blockinv.plans import oracles

    CATALOGUE["stream_foreach_invert"] = (foreach_invert, oracles.inverse(src.MARKOV_SQL))


_with_oracle()
