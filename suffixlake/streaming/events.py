"""Structured Streaming over events and appended sequences."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """File stream of events; the zone-less time becomes a timestamp in the session's zone, as watermarks need it."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_counts(events: DataFrame, kind: str = "tumbling", late: str = "10 minutes") -> DataFrame:
    """Events per type and tumbling, sliding or session window; rows later than the watermark are dropped."""
    base = events.withWatermark("ts", late) if events.isStreaming else events
    frame = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "1 hour", "15 minutes"), "session": F.session_window("ts", "30 minutes")}[kind]
    keys = [frame.alias("w"), "event_type"] + (["user_id"] if kind == "session" else [])
    out = base.groupBy(*keys).agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), *keys[1:], "n")


def next_symbol_counts(events: DataFrame, k: int = 2) -> DataFrame:
    """Per user the last ``k`` symbols are kept as state; each event yields the context it followed."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else ""
        for b in batches:
            out = []
            for c in b.sort_values(["ts", "event_id"]).event_type.str[:1]:
                if len(last) == k:
                    out.append((key[0], last, c))
                last = (last + c)[-k:]
            yield pd.DataFrame(out, columns=["user_id", "context", "symbol"])
        state.update((last,))

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id bigint, context string, symbol string", "last string", "append", GroupStateTimeout.NoTimeout)


def append_sequences(stream: DataFrame, index_path: str, checkpoint: str, k: int = 4):
    """Counts the windows of arriving sequences and adds them to a table of counts, one idempotent batch at a time."""
    from ..operators.tasks import count_windows

    def merge(batch: DataFrame, batch_id: int) -> None:
        counts = count_windows(batch.select("seq_id", "symbols"), k).withColumn("batch", F.lit(batch_id))
        batch.sparkSession.conf.set("spark.sql.sources.partitionOverwriteMode", "dynamic")
        counts.write.mode("overwrite").partitionBy("batch").parquet(index_path)

    return stream.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def deduplicated(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def run_to_memory(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and returns the collected table."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)
