"""DuckDB text for the field: the same sums and the same divisions, written for another engine."""

from __future__ import annotations

from driftgrid.model.spec import Grid


def rows_cte(grid: Grid = Grid(), member: str = "l_orderkey % {members}") -> str:
    return f"""cell AS (
  SELECT CAST({member.format(members=grid.members)} AS INTEGER) AS member,
    CAST(greatest(0, least({grid.nt - 1}, date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE)) // 105)) AS INTEGER) AS t,
    CAST(l_linenumber - 1 AS INTEGER) AS z, CAST((p_size - 1) * {grid.ny} // 50 AS INTEGER) AS y, CAST(l_partkey % {grid.nx} AS INTEGER) AS x,
    CAST(round(l_extendedprice * 100) AS BIGINT) AS p, CAST(round(l_quantity) AS BIGINT) AS q, CAST(round(l_discount * 100) AS BIGINT) AS d,
    CAST(round(l_tax * 100) AS BIGINT) AS tx, CAST(round(p_retailprice * 100) AS BIGINT) AS r, l_linestatus
  FROM lineitem JOIN part ON l_partkey = p_partkey
), mean AS (
  SELECT CAST(sum(p) AS DOUBLE) / count(*) AS mp, CAST(sum(q) AS DOUBLE) / count(*) AS mq, CAST(sum(d) AS DOUBLE) / count(*) AS md,
    CAST(sum(tx) AS DOUBLE) / count(*) AS mtx, CAST(sum(r) AS DOUBLE) / count(*) AS mr FROM cell
)"""


def _own(n: str = "n") -> str:
    return f"CAST(sum(p) AS DOUBLE) / count(*) AS p, CAST(sum(q) AS DOUBLE) / count(*) AS q, CAST(sum(d) AS DOUBLE) / count(*) AS d, CAST(sum(tx) AS DOUBLE) / count(*) AS tx, CAST(sum(r) AS DOUBLE) / count(*) AS r, count(*) AS {n}"


def base_cte(grid: Grid = Grid()) -> str:
    """CTEs cell, mean and base."""
    per = grid.nx * grid.ny * grid.nz
    return rows_cte(grid) + f""", pooled AS (SELECT t, z, y, x, {_own()} FROM cell GROUP BY ALL
), axes AS (
  SELECT CAST(i // {per} AS INTEGER) AS t, CAST(i // {grid.nx * grid.ny} % {grid.nz} AS INTEGER) AS z, CAST(i // {grid.nx} % {grid.ny} AS INTEGER) AS y, CAST(i % {grid.nx} AS INTEGER) AS x
  FROM range({per * grid.nt}) r(i)
), base AS (
  SELECT a.t, a.z, a.y, a.x, CAST(1 AS DOUBLE) + coalesce((p - mp) / mp * CAST(1 AS DOUBLE), CAST(0 AS DOUBLE)) AS u,
    coalesce((q - mq) / mq * CAST(4 AS DOUBLE), CAST(0 AS DOUBLE)) AS v, coalesce((d - md) / md * CAST(2 AS DOUBLE), CAST(0 AS DOUBLE)) AS w,
    CAST(380 AS DOUBLE) + coalesce(tx, mtx) AS c, coalesce(r, mr) / CAST(100000 AS DOUBLE) AS dp, coalesce(n, 0) AS n
  FROM axes a LEFT JOIN pooled USING (t, z, y, x), mean
)"""


def member_cte(grid: Grid = Grid()) -> str:
    """base_cte and the CTE field, with members."""
    half = "CAST(0.5 AS DOUBLE)"
    return base_cte(grid) + f""", owned AS (SELECT member, t, z, y, x, {_own()} FROM cell GROUP BY ALL
), field AS (
  SELECT CAST(m.i AS INTEGER) AS member, b.t, b.z, b.y, b.x, b.u + coalesce((o.p - mp) / mp * CAST(1 AS DOUBLE) * {half}, CAST(0 AS DOUBLE)) AS u,
    b.v + coalesce((o.q - mq) / mq * CAST(4 AS DOUBLE) * {half}, CAST(0 AS DOUBLE)) AS v, b.w + coalesce((o.d - md) / md * CAST(2 AS DOUBLE) * {half}, CAST(0 AS DOUBLE)) AS w,
    b.c + coalesce((o.tx - mtx) * {half}, CAST(0 AS DOUBLE)) AS c, b.dp + coalesce((o.r - mr) / CAST(100000 AS DOUBLE) * {half}, CAST(0 AS DOUBLE)) AS dp, coalesce(o.n, 0) AS n
  FROM base b CROSS JOIN range({grid.members}) m(i) LEFT JOIN owned o ON o.member = m.i AND o.t = b.t AND o.z = b.z AND o.y = b.y AND o.x = b.x, mean
)"""
