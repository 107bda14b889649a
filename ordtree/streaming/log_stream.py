"""Streaming ingest of the event log as an ordered tree, with late events and windowed counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str) -> DataFrame:
    """A stream over Parquet files that arrive in a folder, in the order of their times."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(folder)


def append_events(stream: DataFrame, root: str, checkpoint: str):
    """Append each micro-batch as one version of the log, however late its events are; ``read_log`` drops repeated ids.

    A batch is written under its own number, so a batch that runs again after a failure
    overwrites itself. Order lies in the values (user, day, time, id): a late event takes
    its place among its siblings without any other row being rewritten.
    """

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("day", F.to_date("ts")).write.mode("overwrite").parquet(f"{root}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_log(spark: SparkSession, root: str) -> DataFrame:
    """All events that have arrived, each id once, as it arrived first; events without an id all stay."""
    rows = spark.read.schema(f"{EVENTS}, batch long").option("basePath", root).parquet(f"{root}/batch=*")
    names = [c.split()[0] for c in EVENTS.split(", ")]
    first = rows.where("event_id IS NOT NULL").groupBy("event_id").agg(F.min(F.struct("batch", *names[1:])).alias("e")).select("event_id", "e.*")
    return first.unionByName(rows.where("event_id IS NULL")).select(names)


def insert_counts(stream: DataFrame, kind: str = "tumbling") -> DataFrame:
    """Events per window: tumbling and sliding by the clock, session by user with a gap.

    For complete output, which keeps every window. Sessions take no watermark: it would drop late events
    that can join two sessions, and hold back the sessions still open at the end.
    """
    marked = stream if kind == "session" else stream.withWatermark("ts", "1 day")
    window = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "1 day", "12 hours"), "session": F.session_window("ts", "6 hours")}[kind]
    keys = [window.alias("w"), *(["user_id"] if kind == "session" else [])]
    return marked.groupBy(*keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *(["user_id"] if kind == "session" else []), "n")


def last_positions(stream: DataFrame):
    """Per user, how many events came in order and how many late (before an event already seen): state is one time and two counts."""
    import numpy as np
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def update(key, frames, state):
        last, ahead, late = state.get if state.exists else (pd.Timestamp.min.value // 1000 + 1, 0, 0)
        for pdf in frames:
            us = pdf["ts"].sort_index().to_numpy().astype("datetime64[us]").astype("int64")
            top = np.maximum.accumulate(np.append(last, us))  # the latest time before each event
            behind = int((us < top[:-1]).sum())
            late, ahead, last = late + behind, ahead + len(us) - behind, int(top[-1])
        state.update((int(last), int(ahead), int(late)))
        yield pd.DataFrame({"user_id": [key[0]], "in_order": [int(ahead)], "late": [int(late)]})

    return stream.groupBy("user_id").applyInPandasWithState(update, "user_id long, in_order long, late long", "last long, ahead long, late long", "update", GroupStateTimeout.NoTimeout)
