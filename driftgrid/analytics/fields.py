"""Statistics of the field itself: means, profiles, range queries, correlations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def monthly_mean(field: DataFrame, variables=("u", "v", "w", "c")) -> DataFrame:
    """Column means by slice."""
    return field.groupBy("t", "x", "y").agg(*[F.round(F.avg(v), 6).alias(f"{v}_mean") for v in variables])


def vertical_profile(field: DataFrame, variable: str = "c") -> DataFrame:
    """Distribution by layer."""
    v = F.col(variable)
    return field.groupBy("z").agg(F.round(F.avg(v), 6).alias("mean"), F.round(F.stddev_samp(v), 6).alias("std"), F.round(F.min(v), 6).alias("lo"), F.round(F.max(v), 6).alias("hi"), F.count("*").alias("cells"))


def range_query(field: DataFrame, **limits: tuple[float | None, float | None]) -> DataFrame:
    """Compound range query: closed intervals per axis or variable, as plain predicates that scans can push down."""
    for name, (lo, hi) in limits.items():
        if lo is not None:
            field = field.filter(F.col(name) >= lo)
        if hi is not None:
            field = field.filter(F.col(name) <= hi)
    return field


def anomalies(field: DataFrame, variable: str) -> DataFrame:
    """(t, z, y, x, a): departures from each cell's mean over time; a window holds one cell's slices."""
    return field.select("t", "z", "y", "x", (F.col(variable) - F.avg(variable).over(Window.partitionBy("z", "y", "x"))).alias("a"))


def correlation_map(field: DataFrame, variable: str, anchor: tuple[int, int, int], min_sep: int, nx: int) -> DataFrame:
    """r of every cell with an anchor cell (x, y, z) over time, for cells at least min_sep columns away, with n and t = r sqrt((n-2)/(1-r^2));
    null where a series does not vary.

    The anchor's series has one value per slice and is broadcast."""
    ax, ay, az = anchor
    one = field.filter((F.col("x") == ax) & (F.col("y") == ay) & (F.col("z") == az)).select("t", F.col(variable).alias("b"))
    d = F.abs(F.col("x") - ax)
    far = field.filter(F.least(d, nx - d) >= min_sep).select("t", "z", "y", "x", F.col(variable).alias("a"))
    r = far.join(F.broadcast(one), "t").groupBy("z", "y", "x").agg(F.try_divide(F.covar_pop("a", "b"), F.stddev_pop("a") * F.stddev_pop("b")).alias("r"), F.count("*").alias("n"))
    return r.withColumn("t_value", F.col("r") * F.sqrt(F.try_divide((F.col("n") - 2).cast("double"), F.greatest(F.lit(0.0), F.lit(1.0) - F.col("r") * F.col("r")))))


def correlation_pairs(field: DataFrame, variable: str, least: float, tile: int = 64, cells_per_axis: tuple[int, int] = (12, 8)) -> DataFrame:
    """All pairs of cells with |r| >= least, as a product of tiles of standardised series: each pair of tiles is one task's
    matrix product, and only strong pairs leave it."""
    import numpy as np
    import pyarrow as pa

    w = Window.partitionBy("z", "y", "x")
    a = F.col(variable) - F.avg(variable).over(w)
    std = field.select("t", ((F.col("z") * cells_per_axis[1] + F.col("y")) * cells_per_axis[0] + F.col("x")).alias("cell"), F.try_divide(a, F.sqrt(F.var_pop(variable).over(w) * F.count("*").over(w))).alias("a"))
    series = std.groupBy("cell").agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "a"))), lambda s: s["a"]).alias("s")).withColumn("tile", F.floor(F.col("cell") / tile))
    last = field.sparkSession.range(1).select(F.lit((series.agg(F.max("tile")).first()[0] or 0)).alias("m"))
    dealt = series.crossJoin(F.broadcast(last)).withColumn("o", F.explode(F.sequence(F.lit(0).cast("long"), F.col("m"))))
    dealt = dealt.select(F.least("tile", "o").alias("i"), F.greatest("tile", "o").alias("j"), "tile", "cell", "s")

    def product(table: pa.Table) -> pa.Table:
        i, j = table["i"][0].as_py(), table["j"][0].as_py()
        tiles, cell = table["tile"].to_numpy(), table["cell"].to_numpy()
        s = np.array(table["s"].to_pylist(), np.float64)
        p, q = np.flatnonzero(tiles == i), np.flatnonzero(tiles == j)
        r = s[p] @ s[q].T
        a, b = np.nonzero((np.abs(r) >= least) & (cell[p][:, None] < cell[q][None, :]))
        return pa.table({"a": pa.array(cell[p][a], pa.int64()), "b": pa.array(cell[q][b], pa.int64()), "r": pa.array(r[a, b])})

    return dealt.groupBy("i", "j").applyInArrow(product, "a long, b long, r double")
