"""The gridded ensemble field, derived exactly from lineitem and part.

Every cell value is a few whole-number sums and one division, so it does not depend on the order of rows and equals what any
other engine computes from the same sums."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftgrid.model.spec import Grid
from driftgrid.sources.scratch import cut

BASE = -1
SUMS = ("p", "q", "d", "tx", "r")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cell_rows(spark: SparkSession, sf_dir: str, grid: Grid = Grid(), member: str = "l_orderkey % {members}") -> DataFrame:
    """One row per line: its cell, slice and member, and its whole-number contributions."""
    hundredths = lambda c: F.round(F.col(c) * 100).cast("long")
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber", "l_shipdate", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_linestatus")
    parts = load(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice")
    days = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-02").cast("date"))
    return lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(
        F.expr(member.format(members=grid.members)).cast("int").alias("member"),
        F.greatest(F.lit(0), F.least(F.lit(grid.nt - 1), F.floor(days / 105).cast("int"))).alias("t"),
        (F.col("l_linenumber") - 1).cast("int").alias("z"),
        F.expr(f"CAST((p_size - 1) * {grid.ny} div 50 AS INT)").alias("y"),
        F.expr(f"CAST(l_partkey % {grid.nx} AS INT)").alias("x"),
        hundredths("l_extendedprice").alias("p"), F.round("l_quantity").cast("long").alias("q"), hundredths("l_discount").alias("d"),
        hundredths("l_tax").alias("tx"), hundredths("p_retailprice").alias("r"), "l_linestatus",
    )


def cell_sums(rows: DataFrame) -> DataFrame:
    """(member, t, z, y, x, whole-number sums, n): the one aggregate over lines that everything else is rolled up from.

    A table of at most one row for each cell of the grid, so lines are scanned once however often it is read."""
    return cut(rows.groupBy("member", "t", "z", "y", "x").agg(*[F.sum(s).alias(s) for s in SUMS], F.count("*").alias("n")), "sums")


def held_columns(rows: DataFrame, *keys: str) -> DataFrame:
    """(keys, z, y, x, cells, lines): in how many slices a column of cells holds lines, and how many they are."""
    return rows.groupBy(*keys, "t", "z", "y", "x").agg(F.count("*").alias("n")).groupBy(*keys, "z", "y", "x").agg(F.count("*").alias("cells"), F.sum("n").alias("lines"))


def _rolled(sums: DataFrame, *keys: str) -> DataFrame:
    return sums.groupBy(*keys).agg(*[F.sum(s).alias(s) for s in SUMS], F.sum("n").alias("n"))


def _means(sums: DataFrame) -> DataFrame:
    """One row: the mean of every quantity over all lines."""
    return sums.agg(*[(F.sum(s) / F.sum("n")).alias(f"m{s}") for s in SUMS])


def _axes(spark: SparkSession, grid: Grid) -> DataFrame:
    """Every cell of every slice, from one range: no product of tables."""
    i, per = F.col("id"), grid.nx * grid.ny * grid.nz
    at = lambda div, mod: ((F.floor(i / div)) % mod).cast("int")
    return spark.range(per * grid.nt).select(at(per, grid.nt).alias("t"), at(grid.nx * grid.ny, grid.nz).alias("z"), at(grid.nx, grid.ny).alias("y"), at(1, grid.nx).alias("x"))


def _anomaly(s: str, n: str, mean: str, gain: float):
    value = F.col(s) / F.col(n)
    return (value - F.col(mean)) / F.col(mean) * gain


def field_of(spark: SparkSession, sums: DataFrame, grid: Grid) -> DataFrame:
    """The pooled field of `cell_sums`."""
    full = _axes(spark, grid).join(_rolled(sums, "t", "z", "y", "x"), ["t", "z", "y", "x"], "left").crossJoin(F.broadcast(_means(sums)))  # one row
    return full.select(
        "t", "z", "y", "x",
        (F.lit(1.0) + F.coalesce(_anomaly("p", "n", "mp", 1.0), F.lit(0.0))).alias("u"),
        F.coalesce(_anomaly("q", "n", "mq", 4.0), F.lit(0.0)).alias("v"),
        F.coalesce(_anomaly("d", "n", "md", 2.0), F.lit(0.0)).alias("w"),
        (F.lit(380.0) + F.coalesce(F.col("tx") / F.col("n"), F.col("mtx"))).alias("c"),
        (F.coalesce(F.col("r") / F.col("n"), F.col("mr")) / 100000.0).alias("dp"), F.coalesce("n", F.lit(0)).alias("n"),
    )


def build_field(spark: SparkSession, sf_dir: str, grid: Grid = Grid(), rows: DataFrame | None = None) -> DataFrame:
    """(t, z, y, x, u, v, w, c, dp, n): all members pooled; empty cells drift east with mean tracer and thickness.

    Lines are scanned and added up once; the roll-up and the means read the sums."""
    return field_of(spark, cell_sums(cell_rows(spark, sf_dir, grid) if rows is None else rows), grid)


def build_member_field(spark: SparkSession, sf_dir: str, grid: Grid = Grid(), rows: DataFrame | None = None) -> DataFrame:
    """(member, t, z, y, x, u, v, w, c, dp, n): the pooled field plus half of each member's own anomaly (0 where it has no rows)."""
    own = cell_sums(cell_rows(spark, sf_dir, grid) if rows is None else rows)
    base = field_of(spark, own, grid).drop("n")
    every = base.withColumn("member", F.explode(F.sequence(F.lit(0), F.lit(grid.members - 1))))
    full = every.join(own, ["member", "t", "z", "y", "x"], "left").crossJoin(F.broadcast(_means(own)))
    half = lambda a: F.coalesce(a * 0.5, F.lit(0.0))
    return full.select(
        "member", "t", "z", "y", "x",
        (F.col("u") + half(_anomaly("p", "n", "mp", 1.0))).alias("u"),
        (F.col("v") + half(_anomaly("q", "n", "mq", 4.0))).alias("v"),
        (F.col("w") + half(_anomaly("d", "n", "md", 2.0))).alias("w"),
        (F.col("c") + half(F.col("tx") / F.col("n") - F.col("mtx"))).alias("c"),
        (F.col("dp") + half((F.col("r") / F.col("n") - F.col("mr")) / 100000.0)).alias("dp"),
        F.coalesce("n", F.lit(0)).alias("n"),
    )
