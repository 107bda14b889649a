"""Streams over files that arrive late: nothing is lost, whatever the lateness."""

from __future__ import annotations

from collections import Counter

import duckdb
from pyspark.sql import functions as F

from ordtree import methods
from ordtree.functions.shipping import ship
from ordtree.llm.scratch import fresh_path
from ordtree.streaming.log_stream import EVENTS, append_events, read_events, read_log


def test_log_keeps_events_of_any_lateness(spark):
    place, root = fresh_path(spark, "late"), fresh_path(spark, "late-log")
    batches = [[(1, "2024-01-01", 1)], [(2, "2024-09-01", 1)], [(3, "2024-02-01", 1), (1, "2024-01-01", 1)], [(4, "2023-01-01", 2), (None, "2024-09-02", 2)]]
    for rows in batches:
        df = spark.createDataFrame([(i, t, u, "a", 1.0, "p") for i, t, u in rows], EVENTS.replace("timestamp", "string"))
        df.withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(place)
    append_events(read_events(spark, place), root, fresh_path(spark, "late-checkpoint")).awaitTermination()
    assert sorted((r.event_id or 0) for r in read_log(spark, root).collect()) == [0, 1, 2, 3, 4]


def test_sessions_equal_their_sql(spark, tmp_path):
    """Gaps of just 6 hours, a user with one event, equal times, and a session open at the end, beside the held-back events."""
    hours = [0.0, 6.0, 12.01, 18.01, 18.01, 300.0, 900.0, 905.5, 2500.0]
    rows = [(i, "2024-01-01 00:00:00", i % 3, h) for i, h in enumerate(h for h in hours for _ in range(3))]
    df = spark.createDataFrame([(i, t, u, "a", 1.0, "p", h) for i, t, u, h in rows], EVENTS.replace("timestamp", "string") + ", h double")
    df = df.withColumn("ts", F.timestamp_seconds(F.unix_timestamp(F.to_timestamp("ts")) + F.floor(F.col("h") * 3600))).drop("h")
    df.coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    for folder in (f"file://{tmp_path}", "/root/testdata/sf0.001"):
        files = f"{folder.removeprefix('file://')}/events.parquet"
        with duckdb.connect() as db:
            db.sql("SET TimeZone = 'UTC'")
            db.sql(f"CREATE VIEW events AS SELECT * REPLACE (CAST(ts AS TIMESTAMP) AS ts) FROM read_parquet('{files}{'/*.parquet' if folder.startswith('file') else ''}')")
            want = Counter(db.sql(methods.SESSIONS_SQL).fetchall())
        got = Counter(tuple(r) for r in methods.stream_sessions(ship(spark), folder).collect())
        assert got == want
