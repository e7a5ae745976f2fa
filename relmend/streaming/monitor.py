"""Sensors as streams: windows, sessions, one report an epoch, and repair by frozen models."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from relmend.functions.pdf import Z99

EVENTS = "event_id long, user_id long, ts timestamp_ntz, value double"


def read_events(spark: SparkSession, folder: str, schema, files: int = 1) -> DataFrame:
    """New files of a folder as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def meter_windows(events: DataFrame, width: str = "1 day", late: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, n, total) by tumbling or sliding window; rows later than the watermark do not count."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    timed = timed.withWatermark("at", late) if events.isStreaming else timed
    w = F.window("at", width, slide) if slide else F.window("at", width)
    return timed.groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.sum(F.col("value").cast("double")).alias("total")).select(F.col("w.start").alias("start"), "n", "total")


def sessions(events: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    """(user_id, start, n) by session window."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    timed = timed.withWatermark("at", late) if events.isStreaming else timed
    return timed.groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def one_report(events: DataFrame, late: str = "1 hour", keys: tuple[str, ...] = ("user_id", "epoch"), seconds: int = 31) -> DataFrame:
    """The first report of each sensor and epoch."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp")).withColumn("epoch", F.floor(F.unix_timestamp("at") / seconds))
    return timed.withWatermark("at", late).dropDuplicatesWithinWatermark(list(keys)) if events.isStreaming else timed.dropDuplicates(list(keys))


def watch(events: DataFrame, alpha: float = 0.2, least: int = 5, late: str = "1 day") -> DataFrame:
    """(user_id, event_id, value, expected, suspect): each sensor's running mean and spread are its state; a value outside 99% is suspect and does not enter them."""
    schema, state = "user_id long, event_id long, value double, expected double, suspect boolean", "n long, mean double, var double"

    def step(key, frames: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        n, mean, var = held.get if held.exists else (0, 0.0, 0.0)
        rows = pd.concat(list(frames)).sort_values("event_id")
        out = []
        for e, v in zip(rows["event_id"], rows["value"], strict=True):
            missing = pd.isna(v)
            suspect = bool(not missing and n >= least and abs(v - mean) > Z99 * max(var, 1e-12) ** 0.5)
            out.append((key[0], int(e), None if missing else float(v), mean if n else None, suspect))
            if not missing and not suspect:
                n += 1
                rate = max(alpha, 1 / n)
                var = (1 - rate) * (var + rate * (v - mean) ** 2)
                mean += rate * (v - mean)
        held.update((n, mean, var))
        yield pd.DataFrame(out, columns=["user_id", "event_id", "value", "expected", "suspect"])

    timed = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    return timed.select("user_id", "event_id", F.col("value").cast("double").alias("value")).groupBy("user_id").applyInPandasWithState(step, schema, state, "append", GroupStateTimeout.NoTimeout)


def stream_repair(stream: DataFrame, repair: Callable[[DataFrame], DataFrame], path: str, checkpoint: str, once: bool = True):
    """Each micro-batch is repaired by frozen models and appended to ``path``; a batch that is run again replaces its own folder."""

    def batch(rows: DataFrame, number: int) -> None:
        repair(rows).write.mode("overwrite").parquet(f"{path}/batch={number}")

    writer = stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()
