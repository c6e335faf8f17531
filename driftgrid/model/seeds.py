"""Seeds: the points that a query starts, generated without reading anything, or chosen from the lines' cells, the field or vectors."""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from driftgrid.model.spec import Grid, SeedQuery

SCHEMA = "seed_id long, member int, n0 int, x0 double, y0 double, z0 double"


def seed_id(grid: Grid):
    """member, first step, z, y and x in one number."""
    ne = grid.last_step + 1
    return ((((F.col("member") * F.lit(ne).cast("long") + F.col("n0")) * grid.nz + F.col("zc")) * grid.ny + F.col("yc")) * grid.nx + F.col("xc")).cast("long")


def plan_seeds(spark: SparkSession, query: SeedQuery, grid: Grid, splits: int = 1) -> DataFrame:
    """The seeds of a strided range query; `splits` > 1 starts that many per cell and axis-x, at equal fractions."""
    axes = [range(lo, hi + 1, query.stride) for lo, hi in (query.x, query.y, query.z)]
    steps = range(query.first_step, query.last_step + 1, query.emit_every)
    nx, ny, nz, ns = (len(a) for a in (*axes, steps))
    i = F.col("id")
    at = lambda div, n: F.floor(i / div) % n
    rows = spark.range(nx * ny * nz * ns * query.members * splits).select(
        (at(nx * ny * nz * ns * splits, query.members)).cast("int").alias("member"),
        (F.lit(query.first_step) + at(nx * ny * nz * splits, ns) * query.emit_every).cast("int").alias("n0"),
        (F.lit(query.z[0]) + at(nx * ny * splits, nz) * query.stride).cast("int").alias("zc"),
        (F.lit(query.y[0]) + at(nx * splits, ny) * query.stride).cast("int").alias("yc"),
        (F.lit(query.x[0]) + at(splits, nx) * query.stride).cast("int").alias("xc"),
        (i % splits).alias("part"),
    )
    number = seed_id(grid) * splits + F.col("part") if splits > 1 else seed_id(grid)
    return rows.select(number.alias("seed_id"), "member", "n0", (F.col("xc") + F.col("part") / float(splits)).cast("double").alias("x0"), F.col("yc").cast("double").alias("y0"), F.col("zc").cast("double").alias("z0"))


def held_seeds(rows: DataFrame, query: SeedQuery, grid: Grid) -> DataFrame:
    """The seeds of a strided range query over the cells (member, t, z, y, x) of rows, with the number of rows in the cell: a cell
    emits one at each wanted step of its slice, and a cell without rows emits none."""
    own = [F.col("member").between(0, query.members - 1), F.col("t").between(query.first_step // grid.steps, query.last_step // grid.steps)]
    for name, (lo, hi) in (("x", query.x), ("y", query.y), ("z", query.z)):
        own.append(F.col(name).between(lo, hi) & ((F.col(name) - lo) % query.stride == 0))
    cells = rows.filter(functools.reduce(Column.__and__, own)).groupBy("member", "t", "z", "y", "x").agg(F.count("*").alias("lines"))
    first = F.col("t") * grid.steps
    steps = cells.withColumn("n0", F.explode(F.sequence(first, first + (grid.steps - 1))))
    wanted = F.col("n0").between(query.first_step, min(query.last_step, grid.last_step)) & ((F.col("n0") - query.first_step) % query.emit_every == 0)
    at = steps.filter(wanted).select("member", "n0", *[F.col(c).alias(f"{c}c") for c in "xyz"], "lines")
    return at.select(seed_id(grid).alias("seed_id"), "member", "n0", *[F.col(f"{c}c").cast("double").alias(f"{c}0") for c in "xyz"], "lines")


def field_seeds(spark: SparkSession, grid: Grid, stride: int = 2) -> DataFrame:
    """Every stride-th cell of the first slice, as member 0."""
    q = SeedQuery((0, grid.nx - 1), (0, grid.ny - 1), (0, grid.nz - 1), stride, 0, 0, 1, 1)
    return plan_seeds(spark, q, grid)


def cloud_seeds(points: DataFrame, grid: Grid, id_col: str = "vec_id", vector: str = "embedding", label: str = "label") -> DataFrame:
    """The first three components of vectors, scaled from about +-0.6 into the box, as start points."""
    def scaled(i: int, n: int):
        e = F.element_at(vector, i).cast("double")
        return F.greatest(F.lit(0.0), F.least((e + 0.6) / 1.2 * (n - 1), F.lit(float(n - 1))))

    return points.select(F.col(id_col).cast("long").alias("seed_id"), (F.col(label) % grid.members).cast("int").alias("member"), F.lit(0).alias("n0"), scaled(1, grid.nx).alias("x0"), scaled(2, grid.ny).alias("y0"), scaled(3, grid.nz).alias("z0"))
