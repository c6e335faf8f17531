"""Folds and maps over particle records of a source-to-destination traversal."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.model.spec import Grid


def tidy(gathered: DataFrame, grid: Grid = Grid()) -> DataFrame:
    """Particle records with month of start, nulls for what did not happen, and the mean tracer before arrival."""
    seen = F.col("arrival_n") >= 0
    return gathered.withColumns({
        "month": F.floor(F.col("n0") / grid.steps).cast("int"),
        "arrived": seen.cast("int"),
        "arrival": F.when(seen, F.col("arrival_n")),
        "residence": F.when(seen, F.col("resid_n")),
        "mean_c": F.when(F.col("c_n") > 0, F.col("c_sum") / F.col("c_n")),
    })


def monthly_fold(particles: DataFrame, grid: Grid = Grid()) -> DataFrame:
    """Arrived particles by member, start cell and start month; sums and counts only, so it combines before the shuffle."""
    sums = particles.filter("arrived = 1").groupBy("member", "x0", "y0", "z0", "month").agg(
        F.count("*").alias("particles"), F.sum("arrival").alias("a"), F.sum("residence").alias("r"), F.sum("c_sum").alias("c"), F.sum("c_n").alias("n"))
    per = F.col("particles") * F.lit(float(grid.steps))
    return sums.select("member", "x0", "y0", "z0", "month", "particles", F.round(F.col("a") / per, 6).alias("arrival_time"), F.round(F.col("r") / per, 6).alias("residence_time"), F.round(F.when(F.col("n") > 0, F.col("c") / F.col("n")), 6).alias("mean_c"))


def arrival_probability(particles: DataFrame, over: str | None = "z") -> DataFrame:
    """Share of a start column's particles (or of a start cell's, over=None) that arrived, by member and month."""
    keys = ["member", "x0", "y0", *([] if over == "z" else ["z0"]), "month"]
    return particles.groupBy(*keys).agg(F.count("*").alias("seeds"), F.sum("arrived").alias("arrivals")).withColumn("p", F.col("arrivals") / F.col("seeds"))


def probability_difference(prob: DataFrame, a: int = 0, b: int = 1) -> DataFrame:
    """|p_a - p_b| and which member is higher (null if equal): colour and opacity of a difference map.  One aggregate, no join."""
    of = lambda m: F.max(F.when(F.col("member") == m, F.col("p")))
    both = prob.filter(F.col("member").isin(a, b)).groupBy("x0", "y0", "month").agg(of(a).alias("p_a"), of(b).alias("p_b"))
    winner = F.when(F.col("p_a") > F.col("p_b"), F.lit(a)).when(F.col("p_b") > F.col("p_a"), F.lit(b))
    return both.withColumns({"abs_diff": F.abs(F.col("p_a") - F.col("p_b")), "winner": winner})


def member_spread(prob: DataFrame) -> DataFrame:
    """Spread of a member map over its members."""
    return prob.groupBy("x0", "y0", "month").agg(F.avg("p").alias("mean_p"), F.stddev_samp("p").alias("std_p"), F.min("p").alias("min_p"), F.max("p").alias("max_p")).withColumn("range_p", F.col("max_p") - F.col("min_p"))


def measure_spread(monthly: DataFrame, measures=("arrival_time", "residence_time", "mean_c")) -> DataFrame:
    """Spread over members of the monthly fold's measures, by start cell and month."""
    each = [f(m) for m in measures for f in (
        lambda m: F.round(F.avg(m), 9).alias(f"mean_{m}"), lambda m: F.round(F.stddev_samp(m), 9).alias(f"std_{m}"), lambda m: F.round(F.max(m) - F.min(m), 9).alias(f"range_{m}"))]  # means of rounded numbers often end in a 5
    return monthly.groupBy("x0", "y0", "z0", "month").agg(F.count("*").alias("members"), *each)


def convergence_series(diff: DataFrame) -> DataFrame:
    """Mean absolute difference by month, its change, and the slope over all months (negative: the members converge)."""
    by = diff.groupBy("month").agg(F.avg("abs_diff").alias("mean_abs_diff"))
    whole = Window.partitionBy()
    return by.withColumn("change", F.col("mean_abs_diff") - F.lag("mean_abs_diff").over(Window.orderBy("month"))).withColumn("slope", F.regr_slope("mean_abs_diff", "month").over(whole))  # one row a month
