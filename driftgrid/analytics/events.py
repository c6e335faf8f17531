"""The arrival and residence machine on given trajectories: a user's events in time order."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def micros(ts: str):
    """Microseconds since 1970 of a timestamp without zone, whatever the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {ts})")


def arrival_stats(events: DataFrame, source: str = "signup", dest: str = "purchase") -> DataFrame:
    """Per user: microseconds from the first source event to the first later destination event, how many destination events
    follow it without a break, and the mean value of the events in between."""
    turn, whole = Window.partitionBy("user_id").orderBy("ts", "event_id"), Window.partitionBy("user_id")
    e = events.select("user_id", "event_type", micros("ts").alias("us"), F.round(F.col("value") * 100).cast("long").alias("cents"), F.row_number().over(turn).alias("k"))
    first = lambda c: F.min(F.when(c, F.struct("k", "us"))).over(whole)  # noqa: E731  all windows share one shuffle and one sort
    k, kind = F.col("k"), F.col("event_type")
    e = e.withColumn("s", first(kind == source)).filter("k > s.k")
    e = e.withColumn("a", first(kind == dest))
    e = e.withColumn("l", first((k > F.col("a.k")) & (kind != dest)))
    before = F.coalesce(k < F.col("a.k"), F.lit(True))
    staying = (k > F.col("a.k")) & F.coalesce(k < F.col("l.k"), F.lit(True))
    out = e.groupBy("user_id").agg(
        F.max(F.col("a.us") - F.col("s.us")).alias("arrival_us"), F.count(F.when(staying, 1)).alias("residence"),
        F.sum(F.when(before, F.col("cents"))).alias("c"), F.count(F.when(before, 1)).alias("n"))
    return out.select("user_id", "arrival_us", "residence", F.round(F.when(F.col("n") > 0, F.col("c") / F.col("n") / 100.0), 6).alias("mean_value"))


def transitions(events: DataFrame) -> DataFrame:
    """Counts of successive event types of a user: (src, dst, n), and the share of each source."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    pairs = events.select(F.col("event_type").alias("src"), F.lead("event_type").over(w).alias("dst")).filter("dst is not null").groupBy("src", "dst").agg(F.count("*").alias("n"))
    return pairs.withColumn("share", F.round(F.col("n") / F.sum("n").over(Window.partitionBy("src")), 6))
