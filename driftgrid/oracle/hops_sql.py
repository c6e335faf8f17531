"""DuckDB text for hop logs: which block a particle is handed to, step by step, along positions that SQL has traced itself."""

from __future__ import annotations

from driftgrid.model.halo import ghost_range
from driftgrid.model.spec import Grid, Layout


def layout_rows(layouts: list[Layout], grid: Grid) -> str:
    """VALUES of (cfg, block, then origin and length of its ghosted range per axis, then its own cells per axis)."""
    rows = []
    for cfg, lay in enumerate(layouts):
        xs, ys, zs = lay.bounds(grid)
        for b in range(lay.blocks):
            x, y, z = xs[b % lay.bx], ys[b // lay.bx % lay.by], zs[b // (lay.bx * lay.by)]
            rows.append((cfg, b, *ghost_range(*x, lay.halo, grid.nx, True), *ghost_range(*y, lay.halo, grid.ny, False), *ghost_range(*z, lay.halo, grid.nz, False), *x, *y, *z))
    return "VALUES " + ", ".join(map(str, rows))


def hops_cte(path: str, layouts: list[Layout], grid: Grid, reach: int = 1) -> str:
    """CTEs `owned_` (path x layouts, with the owner of every position) and `hop` (cfg, seed_id, k, turn, from_block, to_block), to follow
    CTEs among which `path` has (seed_id, k, x, y, z): the start at k = 0 and each later position from which a step follows, x unwrapped.

    A particle stays in a block while the cells of its next step lie in the block's ghosted range, else the owner of its
    position takes it."""
    cx = f"((CAST(floor(x) AS BIGINT) % {grid.nx}) + {grid.nx}) % {grid.nx}"
    cy, cz = (f"CAST(floor(least(greatest({p}, 0), {n - 1})) AS BIGINT)" for p, n in (("y", grid.ny), ("z", grid.nz)))
    inner = f"(((px - b.ox) % {grid.nx}) + {grid.nx}) % {grid.nx}"
    safe_x = f"(b.nx = {grid.nx} OR ({inner} >= {reach} AND {inner} + {1 + reach} < b.nx))"
    safe = lambda p, a, n: f"((b.o{a} = 0 OR {p} - {reach} >= b.o{a}) AND (b.o{a} + b.n{a} >= {n} OR {p} + {1 + reach} < b.o{a} + b.n{a}))"
    stay = f"{safe_x} AND {safe('py', 'y', grid.ny)} AND {safe('pz', 'z', grid.nz)}"
    return f""", box(cfg, block, ox, nx, oy, ny, oz, nz, x0, x1, y0, y1, z0, z1) AS MATERIALIZED ({layout_rows(layouts, grid)}
), cell_ AS MATERIALIZED (SELECT seed_id, k, {cx} AS px, {cy} AS py, {cz} AS pz FROM {path}
), owned_ AS MATERIALIZED (SELECT c.*, o.cfg, o.block AS owner FROM cell_ c JOIN box o ON c.px >= o.x0 AND c.px < o.x1 AND c.py >= o.y0 AND c.py < o.y1 AND c.pz >= o.z0 AND c.pz < o.z1
), move_ AS (
  SELECT cfg, seed_id, k, owner AS block, owner AS was, CAST(0 AS INTEGER) AS turn, false AS moved FROM owned_ WHERE k = 0
  UNION ALL
  SELECT a.cfg, a.seed_id, a.k, CASE WHEN {stay} THEN m.block ELSE a.owner END, m.block, CAST(m.turn + CASE WHEN m.moved THEN 1 ELSE 0 END AS INTEGER), NOT ({stay})
  FROM move_ m JOIN owned_ a ON a.cfg = m.cfg AND a.seed_id = m.seed_id AND a.k = m.k + 1 JOIN box b ON b.cfg = m.cfg AND b.block = m.block
), hop AS MATERIALIZED (SELECT cfg, seed_id, k, turn, was AS from_block, block AS to_block FROM move_ WHERE moved)"""


def trace_path() -> str:
    """CTE `path` of the fieldlines of `traces_cte`."""
    return ", path AS MATERIALIZED (SELECT seed_id, n AS k, x, y, z FROM trace_)"


def walk_path() -> str:
    """CTE `path` of the particles of `particles_cte`."""
    return ", path AS MATERIALIZED (SELECT seed_id, k, x, y, z FROM walk WHERE status = 'live')"
