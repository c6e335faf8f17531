"""Merging partial traces, and what is asked of whole ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def merge_traces(parts: DataFrame) -> DataFrame:
    """(seed_id, n_points, points): partial traces joined in step order.  A group is one trace, whose length the program bounds."""
    return parts.groupBy("seed_id").agg(F.array_sort(F.collect_list(F.struct("n", "x", "y", "z"))).alias("points")).withColumn("n_points", F.size("points"))


def trace_summary(parts: DataFrame) -> DataFrame:
    """Points and both ends of each trace, without collecting it."""
    return parts.groupBy("seed_id").agg(
        F.count("*").alias("n_points"), F.max("n").alias("last_n"),
        *[F.round(F.min_by(c, "n"), 6).alias(f"{c}_first") for c in "xyz"], *[F.round(F.max_by(c, "n"), 6).alias(f"{c}_last") for c in "xyz"])


def separation(a: DataFrame, b: DataFrame, nx: int) -> DataFrame:
    """Distance of two sets of traces at their last common step; x wraps."""
    pair = a.select("seed_id", "n", *[F.col(c).alias(f"{c}a") for c in "xyz"]).join(b.select("seed_id", "n", *[F.col(c).alias(f"{c}b") for c in "xyz"]), ["seed_id", "n"])
    dx = F.abs(F.col("xa") - F.col("xb"))
    dx = F.least(dx, F.lit(float(nx)) - dx)
    dy, dz = F.col("ya") - F.col("yb"), F.col("za") - F.col("zb")
    pair = pair.withColumn("d", F.sqrt(dx * dx + dy * dy + dz * dz))
    return pair.groupBy("seed_id").agg(F.max("n").alias("common_n"), F.round(F.max_by("d", "n"), 6).alias("distance"))
