"""Traces from event streams: windows, assembly after a gap, and index maintenance on append."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.store import work_dir
from ..sources.tables import SCHEMAS


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream, time in the session's zone."""
    return spark.readStream.schema(SCHEMAS["events"]).parquet(f"{sf_dir}/events.parque[t]").withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Drives a stream over all that is there, into a table in the shared folder, and reads it back."""
    spark, base = stream.sparkSession, f"{work_dir(stream.sparkSession)}/stream-{uuid.uuid4().hex[:8]}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    else:
        write = lambda df, n: df.write.mode("overwrite").parquet(f"{base}/out")
        q = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{base}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def windows(events: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Counts and values per window and type; also for batch frames."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")).select(F.col("w.start").alias("start"), "event_type", "n", "cents")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    s = F.session_window("ts", gap)
    return events.groupBy(s.alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def assemble(events: DataFrame, gap_ms: int = 30 * 60 * 1000) -> DataFrame:
    """Closes a user's trace after a gap in event time and emits its hops in order.

    State holds the open trace's visits; the watermark ends traces of users who don't come back.
    """

    def close(visits: list[tuple[int, int, str]], user: int) -> list[tuple]:
        visits = sorted(visits)
        start = visits[0][0]
        return [(user, start, i + 1, a[2], b[2], b[0] - a[0]) for i, (a, b) in enumerate(zip(visits, visits[1:]))]

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows: list[tuple] = []
        held = list(zip(*state.get)) if state.exists else []
        if state.hasTimedOut:
            rows = close(held, key[0])
            state.remove()
        else:
            for f in frames:
                held += list(zip(f["ms"], f["event_id"], f["event_type"]))
            held = sorted(held)
            cut = 0
            for i in range(1, len(held)):
                if held[i][0] - held[i - 1][0] > gap_ms:
                    rows += close(held[cut:i], key[0])
                    cut = i
            held = held[cut:]
            state.update(tuple([list(x) for x in zip(*held)]))
            state.setTimeoutTimestamp(max(int(held[-1][0]) + gap_ms, state.getCurrentWatermarkMs() + 1))
        if rows:
            yield pd.DataFrame(rows, columns=["user_id", "start_ms", "pos", "src", "dst", "gap_ms"])

    keyed = events.withColumn("ms", F.unix_millis("ts"))
    return keyed.groupBy("user_id").applyInPandasWithState(
        step, "user_id long, start_ms long, pos long, src string, dst string, gap_ms long", "ms array<long>, event_id array<long>, event_type array<string>", "append", GroupStateTimeout.EventTimeTimeout
    )


def append_presence(stream_rows: DataFrame, path: str) -> None:
    """foreachBatch body: bitmaps of new (elem_id, rec_no) rows are merged with those of the open buckets.

    Buckets that get no new trace stay as they are; the merged ones are written as a
    new version beside the old, and the newest version of a bucket counts.
    """
    spark = stream_rows.sparkSession
    new = stream_rows.groupBy("elem_id", F.bitmap_bucket_number("rec_no").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("rec_no")).alias("bits"))
    try:
        old = spark.read.schema("elem_id int, bucket long, bits binary").parquet(path)
        touched = new.select("bucket").distinct()
        new = new.union(old.join(F.broadcast(touched), "bucket", "left_semi").select("elem_id", "bucket", "bits")).groupBy("elem_id", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    except Exception as e:  # the first batch finds no index
        if "PATH_NOT_FOUND" not in str(e):
            raise
    new.write.mode("append").parquet(path)


def presence_counts(spark: SparkSession, path: str) -> DataFrame:
    """(elem_id, n): traces per element over all versions."""
    merged = spark.read.schema("elem_id int, bucket long, bits binary").parquet(path).groupBy("elem_id", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    return merged.groupBy("elem_id").agg(F.sum(F.bitmap_count("bits")).alias("n"))
