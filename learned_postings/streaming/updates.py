"""Streams of updates: buffers by micro-batch, windows of postings, stateful counts."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans.storage import new_path

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a file stream, ts as a timestamp."""
    return spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def run_once(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Drain what is there into a table: by the file sink in append mode, by foreachBatch in others."""
    spark, path = stream.sparkSession, new_path(stream.sparkSession, "stream")
    w = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", new_path(spark, "progress")).outputMode(mode)
    if mode == "append":
        w.format("parquet").option("path", path).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    w.foreachBatch(lambda df, no: df.write.mode("overwrite").parquet(path)).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def stream_updates(ops: DataFrame, path: str, then: Callable[[SparkSession, str], None] | None = None) -> None:
    """Append a stream of ops (list_id, key, op, seq) to a buffer table, a folder for each batch: a repeated batch replaces its own.

    `then` runs after each batch, for instance a compaction by capacity.
    """

    def batch(df: DataFrame, no: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/batch={no}")
        if then:
            then(df.sparkSession, path)

    ops.writeStream.trigger(availableNow=True).option("checkpointLocation", path + "-progress").foreachBatch(batch).start().awaitTermination()


def event_ops(events: DataFrame) -> DataFrame:
    """Events as ops on user lists: `error` deletes the key before it, others insert their id."""
    err = F.col("event_type") == "error"
    return events.select(F.col("user_id").cast("string").alias("list_id"), F.when(err, F.col("event_id") - 1).otherwise(F.col("event_id")).alias("key"), F.when(err, "del").otherwise("ins").alias("op"), F.col("event_id").alias("seq"))


def windowed(events: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Keys of each type in tumbling or sliding windows; batch or stream."""
    e = events.withWatermark("ts", late) if events.isStreaming else events
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return e.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.min("event_id").alias("first_key"), F.max("event_id").alias("last_key")).select("event_type", F.unix_micros("w.start").alias("start_us"), "n", "first_key", "last_key")


def sessions(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    e = events.withWatermark("ts", late) if events.isStreaming else events
    s = e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.unix_micros("w.start").alias("start_us"), F.unix_micros("w.end").alias("end_us"), "n")


def stateful_lengths(events: DataFrame) -> DataFrame:
    """Running length and last key of each type's list, kept in state across batches."""

    def step(key, frames, state: GroupState):
        n, last = state.get if state.exists else (0, -1)
        for f in frames:
            n, last = n + len(f), max(last, int(f["event_id"].max()))
        state.update((n, last))
        yield pd.DataFrame({"event_type": [key[0]], "n": [n], "last_key": [last]})

    return events.groupBy("event_type").applyInPandasWithState(step, "event_type string, n long, last_key long", "n long, last long", "update", GroupStateTimeout.NoTimeout)
