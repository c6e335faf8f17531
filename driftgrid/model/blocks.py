"""Ghosted blocks as rows, and the arithmetic that says which block owns a position."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from driftgrid.kernel.sample import Block
from driftgrid.model.halo import ghost_range
from driftgrid.model.spec import VARIABLES, Grid, Layout


def owner(grid: Grid, layout: Layout, x, y, z) -> np.ndarray:
    """Block ids of positions."""
    cells = (np.floor(x).astype(np.int64) % grid.nx, np.clip(np.floor(y), 0, grid.ny - 1).astype(np.int64), np.clip(np.floor(z), 0, grid.nz - 1).astype(np.int64))
    i, j, k = (np.searchsorted([hi for _, hi in b], c, side="right") for b, c in zip(layout.bounds(grid), cells))
    return (k * layout.by + j) * layout.bx + i


def _axis_block(cell: Column, bounds) -> Column:
    out = F.lit(0)
    for i, (lo, _) in enumerate(bounds[1:], start=1):
        out = F.when(cell >= lo, F.lit(i)).otherwise(out)
    return out


def block_of(x: Column, y: Column, z: Column, grid: Grid, layout: Layout) -> Column:
    """The same as a Column, for cells or positions."""
    bx, by, bz = layout.bounds(grid)
    i = _axis_block(F.pmod(F.floor(x), F.lit(grid.nx)), bx)
    j = _axis_block(F.greatest(F.lit(0), F.least(F.floor(y), F.lit(grid.ny - 1))), by)
    k = _axis_block(F.greatest(F.lit(0), F.least(F.floor(z), F.lit(grid.nz - 1))), bz)
    return ((k * layout.by + j) * layout.bx + i).cast("int")


def _axis_table(spark: SparkSession, name: str, n: int, bounds, halo: int, periodic: bool) -> DataFrame:
    """(cell, block, position, length) for each block whose ghosted range covers a cell; bounded by the axis."""
    rows = []
    for b, (lo, hi) in enumerate(bounds):
        o, length = ghost_range(lo, hi, halo, n, periodic)
        rows += [((o + p) % n, b, p, length) for p in range(length)]
    return spark.createDataFrame(rows, f"{name} int, b{name} int, p{name} int, n{name} int")


def block_cells(field: DataFrame, grid: Grid, layout: Layout) -> DataFrame:
    """The field's cells dealt to every ghosted block that covers them, with their place in it: one scan, no re-reading."""
    spark = field.sparkSession
    xs, ys, zs = layout.bounds(grid)
    out = field
    for name, n, bounds, periodic in (("x", grid.nx, xs, True), ("y", grid.ny, ys, False), ("z", grid.nz, zs, False)):
        out = out.join(F.broadcast(_axis_table(spark, name, n, bounds, layout.halo, periodic)), name)
    last = (grid.nt - 1) // layout.slab
    slab = F.floor(F.col("t") / layout.slab).cast("int")
    # the first slice of a slab is also the extra last slice of the slab before
    both = F.when((F.col("t") % layout.slab == 0) & (slab > 0), F.array(slab, slab - 1)).otherwise(F.array(F.least(slab, F.lit(last))))
    out = out.withColumn("slab", F.explode(both)).withColumn("block_id", ((F.col("bz") * layout.by + F.col("by")) * layout.bx + F.col("bx")).cast("int"))
    place = (((F.col("t") - F.col("slab") * layout.slab) * F.col("nz") + F.col("pz")) * F.col("ny") + F.col("py")) * F.col("nx") + F.col("px")
    return out.withColumn("place", place.cast("int"))


def _halo_table(spark: SparkSession, name: str, n: int, bounds, halos, periodic: bool) -> DataFrame:
    """(halo, cell, block) for each block whose range covers a cell with each halo; bounded by the axis."""
    rows = []
    for halo in halos:
        for b, (lo, hi) in enumerate(bounds):
            o, length = ghost_range(lo, hi, halo, n, periodic)
            rows += [(halo, (o + p) % n, b) for p in range(length)]
    return spark.createDataFrame(rows, f"halo int, {name} int, b{name} int")


def ghosted_counts(cells: DataFrame, grid: Grid, layout: Layout, halos: tuple[int, ...], keys: tuple[str, ...] = ()) -> DataFrame:
    """(halo, block_id, keys, cells, lines): what blocks hold with each halo, measured on a table (x, y, z, keys, cells, lines) of what
    columns of cells hold.  A block that holds nothing has no row."""
    spark, on, out = cells.sparkSession, [], cells
    xs, ys, zs = layout.bounds(grid)
    for name, n, bounds, periodic in (("x", grid.nx, xs, True), ("y", grid.ny, ys, False), ("z", grid.nz, zs, False)):
        out, on = out.join(F.broadcast(_halo_table(spark, name, n, bounds, halos, periodic)), [*on, name]), ["halo"]
    block = ((F.col("bz") * layout.by + F.col("by")) * layout.bx + F.col("bx")).cast("int").alias("block_id")
    return out.groupBy("halo", block, *keys).agg(F.sum("cells").alias("cells"), F.sum("lines").alias("lines"))


def build_blocks(field: DataFrame, grid: Grid, layout: Layout, variables: tuple[str, ...] = VARIABLES) -> DataFrame:
    """(member, slab, block_id, one array of doubles per variable): ghosted blocks, clustered by their key.

    A group is one block, whose size the layout bounds."""
    if "member" not in field.columns:
        field = field.withColumn("member", F.lit(0))
    cells = block_cells(field, grid, layout)
    packed = cells.groupBy("member", "slab", "block_id").agg(F.sort_array(F.collect_list(F.struct("place", *variables))).alias("cells"))
    return packed.select("member", "slab", "block_id", *[F.col(f"cells.{v}").alias(v) for v in variables])


def open_block(row, grid: Grid, layout: Layout, reach: int = 1, variables: tuple[str, ...] = VARIABLES) -> Block:
    """A row of `build_blocks` as arrays."""
    b = int(row["block_id"])
    i, j, k = b % layout.bx, b // layout.bx % layout.by, b // (layout.bx * layout.by)
    xs, ys, zs = layout.bounds(grid)
    (ox, nx), (oy, ny), (oz, nz) = ghost_range(*xs[i], layout.halo, grid.nx, True), ghost_range(*ys[j], layout.halo, grid.ny, False), ghost_range(*zs[k], layout.halo, grid.nz, False)
    arrays = {v: np.asarray(row[v], np.float64).reshape(-1, nz, ny, nx) for v in variables}
    return Block(grid, arrays, ox, oy, oz, int(row["slab"]) * layout.slab, False, (xs[i], ys[j], zs[k]), reach)


def whole_block(cells, grid: Grid, variables: tuple[str, ...] = VARIABLES) -> Block:
    """The whole domain of one member as one block, from a pandas table of its cells."""
    cells = cells.sort_values(["t", "z", "y", "x"])
    return Block(grid, {v: cells[v].to_numpy(np.float64).reshape(grid.nt, grid.nz, grid.ny, grid.nx) for v in variables})
