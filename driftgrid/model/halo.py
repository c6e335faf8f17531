"""Halo sizes: the least that lets an owner take a step, and the largest that fits a memory budget."""

from __future__ import annotations

import math

from driftgrid.model.spec import Grid, Layout


def reach(grid: Grid, fastest: float) -> int:
    """Cells that one step may cross."""
    return max(1, math.ceil(fastest * grid.h))


def least_halo(grid: Grid, fastest: float) -> int:
    return reach(grid, fastest) + 1


def ghost_range(lo: int, hi: int, halo: int, n: int, periodic: bool) -> tuple[int, int]:
    """(origin, length) of a ghosted range; a periodic axis is covered once at most, others are cut at their ends."""
    if periodic:
        return (0, n) if hi - lo + 2 * halo >= n else (lo - halo, hi - lo + 2 * halo)
    a, b = max(0, lo - halo), min(n, hi + halo)
    return a, b - a


def ghosted_cells(grid: Grid, layout: Layout, halo: int | None = None) -> list[int]:
    """Cells per slice of every block with its halo."""
    g = layout.halo if halo is None else halo
    xs, ys, zs = layout.bounds(grid)
    size = lambda r, n, p: ghost_range(*r, g, n, p)[1]
    return [size(x, grid.nx, True) * size(y, grid.ny, False) * size(z, grid.nz, False) for z in zs for y in ys for x in xs]


def replication(grid: Grid, layout: Layout, halo: int | None = None) -> float:
    """Ghosted cells over field cells."""
    return sum(ghosted_cells(grid, layout, halo)) / (grid.nx * grid.ny * grid.nz)


def elastic_halo(grid: Grid, layout: Layout, budget: int, variables: int = 5, bytes_per_value: int = 8, least: int = 2, most: int | None = None) -> int:
    """The largest halo whose ghosted blocks fit `budget` bytes each, at least `least`; found by bisection, as size grows
    with the halo."""
    most = max(grid.nx, grid.ny, grid.nz) if most is None else most
    slices = min(layout.slab + 1, grid.nt)
    fits = lambda g: max(ghosted_cells(grid, layout, g)) * slices * variables * bytes_per_value <= budget
    if not fits(least):
        raise ValueError("the budget does not hold a block with the least halo")
    lo, hi = least, most
    while lo < hi:
        mid = (lo + hi + 1) // 2
        lo, hi = (mid, hi) if fits(mid) else (lo, mid - 1)
    return lo
