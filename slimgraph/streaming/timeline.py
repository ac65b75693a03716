"""Timeline edges from a stream of events: windows, sessions, duplicates, late rows, state per user."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans.runtime import shared_dir
from ..sources.build import level

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(folder)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that a bounded stream gives, through a Parquet sink (append) or the last full table (complete)."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/slimgraph/stream-{uuid.uuid4().hex}"
    out, done = f"{base}/out", f"{base}/checkpoint"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", done).trigger(availableNow=True).start()
    else:
        def keep(batch: DataFrame, _: int) -> None:
            batch.write.mode("overwrite").parquet(out)

        q = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", done).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def windowed_counts(events: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """(user, start, event_type, n): tumbling or sliding time nodes with the events of each class."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", "1 day").groupBy("user_id", w, "event_type").agg(F.count("*").alias("n")).select("user_id", F.col("window.start").alias("start"), "event_type", "n")


def twig_edges(counts: DataFrame) -> DataFrame:
    """(gid, bucket start, twig label): what timeline graphs are made of."""
    return counts.select(F.col("user_id").alias("gid"), "start", F.concat("event_type", level(F.col("n"))).alias("label"))


def sessions(events: DataFrame, gap: str = "1 day") -> DataFrame:
    """(user, start, end, n) of runs of events without a longer gap."""
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", "1 day").groupBy("user_id", w).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def without_duplicates(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])


def with_labels(events: DataFrame, labels: DataFrame) -> DataFrame:
    """Stream-static join with a label table (event_type, code)."""
    return events.join(F.broadcast(labels), "event_type")


def followed(clicks: DataFrame, purchases: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: a purchase of the same user within so long after a click is an edge."""
    c = clicks.select(F.col("user_id").alias("u"), F.col("ts").alias("ct"), F.col("event_id").alias("src")).withWatermark("ct", "1 day")
    p = purchases.select("user_id", F.col("ts").alias("pt"), F.col("event_id").alias("dst")).withWatermark("pt", "1 day")
    return c.join(p, F.expr(f"u = user_id and pt >= ct and pt <= ct + interval {within}")).select(F.col("u").alias("gid"), "src", "dst")


def last_bucket(days: int = 7) -> Callable:
    """State function: per user the classes' counts and the newest bucket so far."""

    def run(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        newest, n = state.get if state.exists else (-1, 0)
        for f in frames:
            n += len(f)
            newest = max(newest, int(((f["ts"] - pd.Timestamp("2024-01-01")).dt.days // days).max()))
        state.update((newest, n))
        yield pd.DataFrame({"user_id": [key[0]], "newest": [newest], "events": [n]})

    return run


def per_user(events: DataFrame, days: int = 7) -> DataFrame:
    """(user, newest bucket, events so far) after each batch."""
    return events.select("user_id", "ts").groupBy("user_id").applyInPandasWithState(last_bucket(days), "user_id long, newest long, events long", "newest long, events long", "update", GroupStateTimeout.NoTimeout)


def late_rows(events: DataFrame, watermark: str = "1 day") -> DataFrame:
    """How many rows lie behind the newest by more than the watermark; a batch reading of what a stream would drop."""
    return events.agg(F.max("ts").alias("m")).crossJoin(events.select("ts")).agg(F.sum((F.col("ts") < F.col("m") - F.expr(f"interval {watermark}")).cast("long")).alias("late"), F.count("*").alias("rows"))


def refresh_edges(events: DataFrame, sink: Callable[[DataFrame, int], None], done: str):
    """foreachBatch: hand every batch's twig edges to `sink`, which re-mines the graphs touched."""

    def batch(df: DataFrame, n: int) -> None:
        counts = df.groupBy("user_id", F.window("ts", "7 days").alias("w"), "event_type").agg(F.count("*").alias("n"))
        sink(twig_edges(counts.select("user_id", F.col("w.start").alias("start"), "event_type", "n")), n)

    return events.writeStream.foreachBatch(batch).option("checkpointLocation", done).trigger(availableNow=True).start()
