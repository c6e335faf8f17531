"""SQL surface: predicates as Columns, one integration step as an Arrow UDF, traces as a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from driftgrid.engine.program import FieldlineProgram
from driftgrid.engine.traverse import run_serial
from driftgrid.kernel.integrate import rk4_step, settle, wrapped
from driftgrid.model.blocks import block_of, whole_block  # noqa: F401  block_of belongs to this surface
from driftgrid.model.spec import Box, Grid


def in_box(x: Column, y: Column, z: Column, box: Box) -> Column:
    out = F.lit(True)
    for c, (lo, hi) in ((x, box.x), (y, box.y), (z, box.z)):
        if lo != float("-inf"):
            out = out & (c >= lo)
        if hi != float("inf"):
            out = out & (c < hi)
    return out


def step_udf(cells: pd.DataFrame, grid: Grid, step: int = 0):
    """struct(x, y, z) after one steady step; for fields small enough to travel with the function."""
    block = whole_block(cells, grid)

    @F.pandas_udf("x double, y double, z double")
    def run(x: pd.Series, y: pd.Series, z: pd.Series) -> pd.DataFrame:
        a = rk4_step(block, *(s.to_numpy(np.float64) for s in (x, y, z)), np.full(len(x), step), grid.h, steady=True)
        px, py, pz, _ = settle(grid, *a)
        return pd.DataFrame({"x": wrapped(grid, px), "y": py, "z": pz})

    return run


def register_trace(spark: SparkSession, name: str, cells: pd.DataFrame, grid: Grid) -> None:
    """A table function name(x, y, z, max_len) -> (n, x, y, z): the steady fieldline from a point."""
    from pyspark.sql.functions import udtf

    arrays = whole_block(cells, grid).arrays

    @udtf(returnType="n int, x double, y double, z double")
    class Trace:
        def eval(self, x: float, y: float, z: float, max_len: int):
            from driftgrid.kernel.sample import Block

            seed = pd.DataFrame({"seed_id": [0], "n0": [0], "x0": [x], "y0": [y], "z0": [z]})
            for r in run_serial(FieldlineProgram(max_len), Block(grid, arrays), seed).sort_values("n").itertuples():
                yield int(r.n), float(r.x), float(r.y), float(r.z)

    spark.udtf.register(name, Trace)


def rk4_columns(df: DataFrame, grid: Grid, names: tuple[str, str, str] = ("x", "y", "z")) -> DataFrame:
    """One steady step as Column expressions, with no Python: df has positions (names) and arrays u, v, w of one slice in z,
    y, x order; adds x1, y1, z1.  An independent third form of the kernel, for tests on small fields.

    Each stage is a projection of its own, so expressions stay small."""
    n, h = dict(zip("xyz", names)), grid.h

    def stage(df: DataFrame, tag: str, prev: str | None, gain: float) -> DataFrame:
        pos = {p: F.col(n[p]) + F.lit(gain) * F.col(f"{prev}{v}") if prev else F.col(n[p]) for p, v in zip("xyz", "uvw")}
        inside = lambda p, m: F.greatest(F.lit(0.0), F.least(p, F.lit(m - 1.0)))
        df = df.withColumns({"_x": pos["x"], "_y": inside(pos["y"], grid.ny), "_z": inside(pos["z"], grid.nz)})
        df = df.withColumns({f"_{i}": F.floor(f"_{p}").cast("int") for i, p in zip("ijk", "xyz")} | {f"_{w}": F.col(f"_{p}") - F.floor(f"_{p}") for w, p in zip("abc", "xyz")})
        col = lambda c: F.col(f"_{c}")
        lerp = lambda p, q, w: p + (q - p) * w
        j1, k1 = F.least(col("j") + 1, F.lit(grid.ny - 1)), F.least(col("k") + 1, F.lit(grid.nz - 1))
        at = lambda f, i, j, k: F.element_at(f, ((k * grid.ny + j) * grid.nx + F.pmod(i, F.lit(grid.nx)) + 1).cast("int"))
        rows = {f"_{f}{a}{b}": lerp(at(f, col("i"), j, k), at(f, col("i") + 1, j, k), col("a")) for f in "uvw" for a, k in (("0", col("k")), ("1", k1)) for b, j in (("0", col("j")), ("1", j1))}
        df = df.withColumns(rows)
        df = df.withColumns({f"_{f}{a}": lerp(col(f"{f}{a}0"), col(f"{f}{a}1"), col("b")) for f in "uvw" for a in "01"})
        return df.withColumns({f"{tag}{f}": lerp(col(f"{f}0"), col(f"{f}1"), col("c")) for f in "uvw"})

    for tag, prev, gain in (("k1", None, 0.0), ("k2", "k1", h * 0.5), ("k3", "k2", h * 0.5), ("k4", "k3", h)):
        df = stage(df, tag, prev, gain)
    k = lambda i, v: F.col(f"k{i}{v}")
    mix = {f"{p}1": F.col(n[p]) + F.lit(h / 6.0) * (k(1, v) + F.lit(2.0) * k(2, v) + F.lit(2.0) * k(3, v) + k(4, v)) for p, v in zip("xyz", "uvw")}
    out = df.withColumns(mix)
    return out.drop(*[c for c in out.columns if c.startswith("_") or c[:2] in ("k1", "k2", "k3", "k4")])
