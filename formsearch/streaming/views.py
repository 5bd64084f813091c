"""Streams: windowed counts, deduplication, enrichment, standing keyword queries, view maintenance.

Event times are cast to TIMESTAMP (streams don't take timestamps without zone) in a session set to UTC. Results
are appended to Parquet by run_once, windowed counts written whole by run_complete; production sinks use the same functions with a longer trigger.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.shared import fresh_path


def event_stream(spark: SparkSession, sf_dir: str, *, files_per_batch: int = 100) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(f"{sf_dir}/events*.parquet")
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def run_once(df: DataFrame, folder: str | None = None, mode: str = "append") -> DataFrame:
    """Everything that is there now, then stop. The folder holds the output and the checkpoint."""
    spark = df.sparkSession
    folder = f"{folder.rstrip('/')}/stream-{pd.Timestamp.now().value}" if folder else fresh_path(spark, "stream")
    query = df.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{folder}/out")


def run_complete(df: DataFrame) -> DataFrame:
    """Counts of everything that is there now, also of windows that are still open: each batch writes the whole
    result anew and the last one is read. Without appended rows the watermark drops nothing, so late rows count too."""
    spark = df.sparkSession
    folder = fresh_path(spark, "stream")
    done: list[str] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/v{number}")
        done.append(f"{folder}/out/v{number}")

    df.writeStream.foreachBatch(write).option("checkpointLocation", f"{folder}/state").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(done[-1]) if done else spark.createDataFrame([], df.schema)


def tumbling(events: DataFrame, width: str = "1 day", delay: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "1 day", slide: str = "12 hours", delay: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours", delay: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "user_id", "n")


def deduplicated(events: DataFrame, delay: str = "2 hours") -> DataFrame:
    """One row an event_id, as long as copies are no later than the delay."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream-static join: the user's name and segment."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_name", "c_mktsegment"), "user_id", "left")


def purchases_after_clicks(events: DataFrame, within: str = "1 hour", delay: str = "2 hours") -> DataFrame:
    """Stream-stream join: each purchase with the same user's clicks at most so long before it. Both sides keep rows
    only as long as the watermark and the time bound say that a partner may still come."""
    clicks = events.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click_id"), F.col("ts").alias("clicked")).withWatermark("clicked", delay)
    bought = events.where("event_type = 'purchase'").select("user_id", "event_id", "ts").withWatermark("ts", delay)
    return bought.join(clicks, F.expr(f"user_id = u AND clicked <= ts AND clicked >= ts - INTERVAL {within}")).select("event_id", "click_id")


def late_report(spark: SparkSession, events: DataFrame, delay: str = "2 hours") -> DataFrame:
    """day and number of events where rows come late, in three batches: all events but two of fifty, one of these two, and
    the other. The first batch moves the watermark to its latest time less the delay. Spark drops by the watermark that the
    batch before went by, so the second still counts whole, and of the third rows of days that ended before it are dropped."""
    folder = fresh_path(spark, "late")
    rows = events.select(F.col("ts").cast("timestamp").alias("ts"), "event_id")
    for n, part in enumerate(("event_id % 50 > 1", "event_id % 50 = 1", "event_id % 50 = 0")):
        rows.where(part).coalesce(1).write.parquet(f"{folder}/in/v{n}")
    stream = spark.readStream.schema("ts timestamp, event_id long").option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(f"{folder}/in/*")
    counts = stream.withWatermark("ts", delay).groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("day"), "n")

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/v{number:06d}")

    query = counts.writeStream.foreachBatch(write).option("checkpointLocation", f"{folder}/state").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination()
    found = spark.read.parquet(f"{folder}/out/*")  # a day comes again when its count changes
    return found.groupBy("day").agg(F.max("n").alias("n")).select(F.col("day").cast("timestamp_ntz").alias("day"), "n")


def standing_query(events: DataFrame, words: list[str]) -> DataFrame:
    """user_id, event_id: the event at which a user's events first show all words, kept as bits in state."""
    full = (1 << len(words)) - 1
    lowered = [w.lower() for w in words]

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        bits = state.get[0] if state.exists else 0
        if bits != full:
            rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
            for text, event in zip(rows["event_type"].str.lower(), rows["event_id"], strict=True):
                bits |= sum(1 << i for i, w in enumerate(lowered) if w == text)
                if bits == full:
                    yield pd.DataFrame({"user_id": [key[0]], "event_id": [event]})
                    break
            state.update((bits,))

    return events.select("user_id", "event_id", "event_type", "ts").groupBy("user_id").applyInPandasWithState(step, "user_id long, event_id long", "bits long", "append", GroupStateTimeout.NoTimeout)


def maintain_view(deltas: DataFrame, folder: str, change) -> None:
    """Applies each batch of a stream of changed rows to a stored view. change(view or None, batch) gives the new view;
    versions are written by batch number, so a repeated batch overwrites itself."""
    spark = deltas.sparkSession

    def step(batch: DataFrame, number: int) -> None:
        old = spark.read.parquet(f"{folder}/v{number - 1}") if number else None
        change(old, batch).write.mode("overwrite").parquet(f"{folder}/v{number}")

    query = deltas.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
