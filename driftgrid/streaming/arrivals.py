"""The arrival machine as a stream: state per user, closed by the end of input or a watermark."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from driftgrid.analytics.events import micros
from driftgrid.sources.scratch import shared_dir

OUT = "user_id long, arrival_us long, residence long, cents long, n long"
STATE = "t0 long, arrival long, residence long, cents long, n long, stage int"
#: stages: before the source event, travelling, arrived, left
BEFORE, TRAVELLING, ARRIVED, LEFT = range(4)


def _machine(source: str, dest: str, idle: int | None):
    """idle: microseconds of event time without an event after which a user's state is dropped, so states don't pile up."""

    def run(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        events = pd.concat(list(frames)).sort_values(["us", "event_id"])
        t0, arrival, residence, cents, n, stage = state.get if state.exists else (0, -1, 0, 0, 0, BEFORE)
        for e in events.itertuples():
            if stage == BEFORE:
                if e.event_type == source:
                    t0, stage = e.us, TRAVELLING
            elif stage == TRAVELLING:
                if e.event_type == dest:
                    arrival, stage = e.us - t0, ARRIVED
                else:
                    cents, n = cents + e.cents, n + 1
            elif stage == ARRIVED:
                if e.event_type == dest:
                    residence += 1
                else:
                    stage = LEFT
        state.update((int(t0), int(arrival), int(residence), int(cents), int(n), int(stage)))
        if idle is not None:
            state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs(), int(events.us.iloc[-1]) // 1000) + idle // 1000 + 1)
        if stage != BEFORE:
            yield pd.DataFrame({"user_id": [key[0]], "arrival_us": [arrival], "residence": [residence], "cents": [cents], "n": [n]})

    return run


def _timed(events: DataFrame, late: str):
    """Rows, and how their times become microseconds.  Watermarks need timestamps with a zone, so a stream's are cast."""
    if not events.isStreaming:
        return events, micros
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late), F.unix_micros


def arrival_stream(events: DataFrame, source: str = "signup", dest: str = "purchase", late: str = "1 hour", idle_days: float | None = None) -> DataFrame:
    """Running statistics per user, in update mode.  Rows later than the watermark are dropped; with `idle_days`, a user without an
    event for so long is forgotten, and would start anew."""
    rows, us = _timed(events, late)
    rows = rows.select("user_id", "event_id", "event_type", us("ts").alias("us"), F.round(F.col("value") * 100).cast("long").alias("cents"), "ts")  # ts carries the watermark
    return rows.groupBy("user_id").applyInPandasWithState(
        _machine(source, dest, None if idle_days is None else int(idle_days * 86_400_000_000)), OUT, STATE, "update",
        GroupStateTimeout.NoTimeout if idle_days is None else GroupStateTimeout.EventTimeTimeout)


def stream_files(spark: SparkSession, path: str, schema) -> DataFrame:
    """Files of a folder as a stream, one file a batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def sliced(events: DataFrame, slices: int) -> str:
    """The events as a folder of `slices` files in order of time, one after the other, as a feed would leave them; its path."""
    root = f"{shared_dir(events.sparkSession)}/driftgrid-feed-{uuid.uuid4().hex}"
    us = events.withColumn("us", micros("ts"))
    edges = us.approxQuantile("us", [i / slices for i in range(1, slices)], 0.01)
    slot = sum((F.col("us") >= e).cast("int") for e in edges) if edges else F.lit(0)
    for i in range(slices):
        us.withColumn("slot", F.lit(0) + slot).filter(F.col("slot") == i).drop("us", "slot").coalesce(1).write.mode("append").parquet(root)
    return root


def windowed_counts(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts and sums by event type in tumbling or sliding windows; the same call serves batch and stream."""
    rows, us = _timed(events, late)
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return rows.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")).select(us("w.start").alias("start_us"), "event_type", "n", "cents")


def sessions(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    rows, us = _timed(events, "1 hour")
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", us("w.start").alias("start_us"), us("w.end").alias("end_us"), "n")


def final_state(stream: DataFrame, key: str, order: tuple[str, ...]) -> DataFrame:
    """Run an update-mode stream over what is there and return the last row of each key, from files in the shared folder.

    Each micro-batch overwrites a folder of its own, so a replayed batch leaves one copy."""
    spark = stream.sparkSession
    root = f"{shared_dir(spark)}/driftgrid-stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{root}/out/part={number}")

    query = stream.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.read.schema(f"{OUT}, batch int").option("recursiveFileLookup", True).parquet(f"{root}/out")
    names = [c for c in stream.columns if c != key]
    return rows.groupBy(key).agg(F.max_by(F.struct(*names), F.struct("batch", *order)).alias("s")).select(key, "s.*")
