"""Fusion over streams: windows with watermarks, and the latest report of each object as running state."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState
from pyspark.sql.types import StructType

from fusekit.session import scratch_path


def read_events(spark: SparkSession, path: str, schema: StructType, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def with_event_time(events: DataFrame, column: str = "ts", delay: str = "1 hour") -> DataFrame:
    """Watermarks need a timestamp with a time zone; the session's (UTC) is taken."""
    return events.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


def windowed_fusion(events: DataFrame, by: list[str], window: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Each object's reports of a window as one row: latest value, mean, extremes and number. Repeats of an
    event within the watermark count once; later ones are dropped."""
    timed = with_event_time(events, delay=delay).dropDuplicatesWithinWatermark(["event_id"])
    frame = F.window("ts", window, slide) if slide else F.window("ts", window)
    latest = F.min_by("value", F.struct(-F.unix_micros("ts"), F.col("event_id").cast("string")))
    out = timed.groupBy(frame.alias("w"), *by).agg(latest.alias("latest"), F.round(F.avg("value"), 7).alias("mean"), F.max("value").alias("highest"), F.count("*").alias("reports"))
    return out.select(F.col("w.start").alias("window_start"), *by, "latest", "mean", "highest", "reports")


def sessions(events: DataFrame, by: list[str], gap: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    timed = with_event_time(events, delay=delay)
    out = timed.groupBy(F.session_window("ts", gap).alias("w"), *by).agg(F.count("*").alias("reports"), F.max("value").alias("highest"))
    return out.select(F.col("w.start").alias("session_start"), F.col("w.end").alias("session_end"), *by, "reports", "highest")


def _latest(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """State of one object: its latest report (time, tie-break, value) and the number of reports so far."""
    best = state.get if state.exists else None
    for batch in batches:
        for t, i, v in zip(batch["ts"].astype("datetime64[us]").astype("int64"), batch["event_id"], batch["value"]):
            n = (best[3] if best else 0) + 1
            best = (int(t), str(i), float(v), n) if best is None or (-int(t), str(i)) < (-best[0], best[1]) else (*best[:3], n)
    state.update(best)
    yield pd.DataFrame([(*key, best[2], best[3])], columns=["user_id", "event_type", "latest", "reports"])


def latest_reports(events: DataFrame) -> DataFrame:
    """Update mode: an object's row again whenever reports of it arrive; a few numbers of state for each object."""
    out, state = "user_id long, event_type string, latest double, reports long", "ts long, tie string, value double, reports long"
    return events.groupBy("user_id", "event_type").applyInPandasWithState(_latest, out, state, "update", "NoTimeout")


def run_to_end(spark: SparkSession, stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All available input through the stream, to a table in the shared folder; returns what it holds then."""
    path, state = scratch_path(spark, f"{name}-out"), scratch_path(spark, f"{name}-state")
    writer = stream.writeStream.option("checkpointLocation", state).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", path).outputMode("append").start().awaitTermination()
    else:
        # each batch's rows under its number: a batch that is run again overwrites itself
        writer.outputMode(mode).foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{path}/batch={n}")).start().awaitTermination()
    return spark.read.parquet(path)


def replay(spark: SparkSession, sf_dir: str, by: list[str]) -> DataFrame:
    """The events table as a stream, fused per day; a last late event moves the watermark past all windows."""
    source = spark.read.parquet(f"{sf_dir}/events.parquet")
    stream = read_events(spark, f"{sf_dir}/event[s].parquet", source.schema)  # a pattern may name a file or a folder
    timed = windowed_fusion(stream, by)
    path, state = scratch_path(spark, "stream-out"), scratch_path(spark, "stream-state")
    query = timed.writeStream.option("checkpointLocation", state).trigger(availableNow=True).outputMode("update").foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{path}/batch={n}")).start()
    query.awaitTermination()
    rows = spark.read.parquet(path)
    latest = rows.groupBy("window_start", *by).agg(F.max_by(F.struct("latest", "mean", "highest", "reports"), "batch").alias("r"))
    return latest.select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), *by, "r.*")
