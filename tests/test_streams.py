"""Streams where a key's rows come in several frames, and what a run reads back."""

import pandas as pd

from blockinv.streaming import streams


class State:
    exists, value = False, None

    @property
    def get(self):
        return self.value

    def update(self, value):
        self.value, self.exists = value, True


def test_frames_of_one_user_are_sorted_as_one():
    frame = lambda *rows: pd.DataFrame(rows, columns=["ts", "event_id", "event_type"])
    state = State()
    out = pd.concat(streams._step(("u",), iter([frame((3, 1, "c"), (1, 2, "a")), frame((4, 3, "d"), (2, 4, "b"))]), state))
    assert list(zip(out["event_type"], out["after"])) == [("a", "b"), ("b", "c"), ("c", "d")]
    assert state.get == ("d",)


def test_users_cut_by_arrow_batches_keep_their_order(spark, tmp_path):
    spark.range(400).selectExpr("id AS event_id", "timestamp_seconds(1704067200 + (id * 7919) % 401 * 60) AS ts", "id % 3 AS user_id", "concat('e', (id * 31) % 5) AS event_type").coalesce(1).write.parquet(str(tmp_path / "one"))
    next((tmp_path / "one").glob("part-*.parquet")).rename(tmp_path / "events.parquet")
    old = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 50)
    try:
        got = streams.state_transitions(spark, str(tmp_path)).collect()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", old)
    import duckdb

    events = str(tmp_path / "events.parquet")
    want = duckdb.sql(streams.CATALOGUE["stream_state_transitions"][1].replace("FROM events", f"FROM '{events}'")).fetchall()
    assert sorted(map(tuple, got)) == sorted(want)
