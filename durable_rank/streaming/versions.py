"""Versions from a stream of events: an object's open version closes when its next one begins."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
CLOSED = "keyword string, object_id bigint, version_id bigint, t_begin bigint, t_end bigint, score bigint, late boolean"
OPEN = "t bigint, event_id bigint, score bigint"


def replay(spark: SparkSession, folder: str, pattern: str = "events*.parquet", files: int = 1) -> DataFrame:
    """The events table as a stream, with a stated schema."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", files).parquet(folder)


def keyed(events: DataFrame) -> DataFrame:
    hour = F.expr("floor(timestampdiff(SECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', cast(ts as timestamp_ntz)) / 3600)").cast("bigint")  # whatever the session's time zone
    return events.where("user_id is not null and event_type is not null").select(F.col("event_type").alias("keyword"), F.col("user_id").alias("object_id"), hour.alias("t"), "event_id", F.round(F.col("value") * 100).cast("bigint").alias("score"))


def close_versions(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Closed versions in order; an event before the open version comes out marked late instead of splitting history.

    Of several events of an object in one unit of time the one with the greatest id is its version; the others are no versions and come out nowhere.
    """
    keyword, obj = key
    now = state.get if state.exists else None
    out = []
    rows = pd.concat(list(batches)).sort_values(["t", "event_id"])
    for t, event, score in zip(rows.t.tolist(), rows.event_id.tolist(), rows.score.tolist(), strict=True):
        if now is None or t == now[0] and event > now[1]:
            now = (t, event, score)
        elif t > now[0]:
            out.append((keyword, obj, now[1], now[0], t, now[2], False))
            now = (t, event, score)
        elif t < now[0]:
            out.append((keyword, obj, event, t, t + 1, score, True))
    state.update(now)
    yield pd.DataFrame(out, columns=["keyword", "object_id", "version_id", "t_begin", "t_end", "score", "late"])


def closed_versions(events: DataFrame) -> DataFrame:
    """Postings of closed versions as they close; state is one open version for each keyword and object."""
    return keyed(events).groupBy("keyword", "object_id").applyInPandasWithState(close_versions, CLOSED, OPEN, "append", GroupStateTimeout.NoTimeout)


def closed_versions_batch(events: DataFrame) -> DataFrame:
    """The same from a table: what the stream has closed by the end."""
    last = keyed(events).groupBy("keyword", "object_id", "t").agg(F.max_by("score", "event_id").alias("score"), F.max("event_id").alias("version_id"))
    from pyspark.sql import Window

    ended = last.withColumn("t_end", F.lead("t").over(Window.partitionBy("keyword", "object_id").orderBy("t"))).where("t_end is not null")
    return ended.select("keyword", "object_id", "version_id", F.col("t").alias("t_begin"), "t_end", "score", F.lit(False).alias("late"))


def windowed_activity(events: DataFrame, size: str = "6 hours", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Events and value of each object in tumbling or sliding windows; events later than the watermark are left out."""
    w = F.window(F.col("time"), size, slide) if slide else F.window(F.col("time"), size)
    timed = events.withColumn("time", F.col("ts").cast("timestamp")).withWatermark("time", delay)
    return timed.groupBy(w.alias("w"), F.col("user_id").alias("object_id")).agg(F.count("*").alias("events"), F.sum("value").alias("value")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "object_id", "events", "value")


def sessions(events: DataFrame, gap: str = "3 hours", delay: str = "1 hour") -> DataFrame:
    """Stretches of an object's activity without a longer gap."""
    timed = events.withColumn("time", F.col("ts").cast("timestamp")).withWatermark("time", delay)
    return timed.groupBy(F.session_window("time", gap).alias("w"), F.col("user_id").alias("object_id")).agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "object_id", "events")


def run_into(stream: DataFrame, out: str, checkpoint: str, late: str | None = None) -> None:
    """Runs a finite replay: every micro-batch appends closed versions, and late ones to a table of their own."""

    def save(rows: DataFrame, _: int) -> None:
        rows.where("not late").write.mode("append").parquet(out)
        if late:
            rows.where("late").write.mode("append").parquet(late)

    stream.writeStream.foreachBatch(save).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()
