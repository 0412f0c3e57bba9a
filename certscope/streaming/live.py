"""Streaming twins: watermarked windows, deduplication, live maps, per-user state.

Event times without a zone are cast to timestamps first, because watermarks
need them; results of append mode hold the windows that the watermark has
closed."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def event_stream(spark: SparkSession, folder: str, name: str = "events.parquet", files: int = 1) -> DataFrame:
    """A stream over the parquet files of a folder, with a usable event time."""
    schema = spark.read.parquet(f"{folder}/{name}").schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", name).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, length: str = "1 day", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", length), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def sliding(events: DataFrame, length: str = "1 day", slide: str = "6 hours", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", length, slide), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def above_expert_bounds(events: DataFrame, bounds: DataFrame) -> DataFrame:
    """Events beyond the static bounds (event_type, upper_fence) of experts."""
    return events.join(F.broadcast(bounds), "event_type").filter(F.col("value") > F.col("upper_fence"))


STATE = "n long, mean double, squares double"
RUNNING = "user_id long, n long, mean double, sd double"


def _running(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    n, mean, squares = state.get if state.exists else (0, 0.0, 0.0)
    for frame in frames:
        for value in frame["value"].dropna():
            n += 1
            step = value - mean
            mean += step / n
            squares += step * (value - mean)
    state.update((n, mean, squares))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n], "mean": [mean], "sd": [(squares / (n - 1)) ** 0.5 if n > 1 else None]})


def running_by_user(events: DataFrame) -> DataFrame:
    """Mean and deviation of each user's values so far (three numbers of state)."""
    return events.groupBy("user_id").applyInPandasWithState(_running, RUNNING, STATE, "update", GroupStateTimeout.NoTimeout)


def to_memory(stream: DataFrame, name: str, mode: str = "append") -> StreamingQuery:
    """Run what there is to a table in memory (tests, small results)."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def live_choropleth(events: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Keep a table of area sums current: each batch merges into the last one
    under a new version, so a repeated batch replaces its own version only."""

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        new = batch.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
        if number:
            old = spark.read.parquet(f"{path}/version={number - 1}")
            new = old.select("event_type", "n", "total").unionByName(new).groupBy("event_type").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
        new.write.mode("overwrite").parquet(f"{path}/version={number}")

    query = events.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query
