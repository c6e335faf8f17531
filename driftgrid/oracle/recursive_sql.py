"""DuckDB text that traces particles with a recursive query: an independent second engine for every traced workload.

The field is packed in one-row lists; each integration stage is a few nested projections (indices, then linear in x,
y, z and time).  The expressions are those of the kernel in the same order, so positions agree to the last bit."""

from __future__ import annotations

from driftgrid.kernel.metric import Metric
from driftgrid.model.spec import CUTOFF, HORIZON, SOUTH, Box, Grid, SeedQuery
from driftgrid.oracle.field_sql import base_cte, member_cte


def d(v: float) -> str:
    return f"CAST({v!r} AS DOUBLE)"


def _sampled(source: str, names: str, x: str, y: str, z: str, num: str, den: int, tag: str, g: Grid) -> str:
    """A query over `source` (all its columns kept) with columns {tag}_{name}: the field at a position and time num / den."""
    lists = {"u": "fu", "v": "fv", "w": "fw", "c": "fc", "p": "fp"}  # p: layer thickness
    q = f"SELECT *, floor({x}) AS fx_, least(greatest({y}, {d(0.0)}), {d(g.ny - 1.0)}) AS yy_, least(greatest({z}, {d(0.0)}), {d(g.nz - 1.0)}) AS zz_, least(greatest(CAST({num} AS DOUBLE) / {d(float(den))}, {d(0.0)}), {d(g.nt - 1.0)}) AS tt_, {x} AS xx_ FROM ({source})"
    q = f"SELECT *, xx_ - fx_ AS a_, yy_ - floor(yy_) AS b_, zz_ - floor(zz_) AS g_, tt_ - floor(tt_) AS d_, CAST(fx_ AS BIGINT) AS i_, CAST(floor(yy_) AS BIGINT) AS j_, CAST(floor(zz_) AS BIGINT) AS k_, CAST(floor(tt_) AS BIGINT) AS s_ FROM ({q})"
    rows = []
    for s in (0, 1):
        for k in (0, 1):
            for j in (0, 1):
                at = lambda v, b, n: f"{v}" if not b else f"least({v} + 1, {n - 1})"
                rows.append(f"((moff_ + {at('s_', s, g.nt)}) * {g.nz} + {at('k_', k, g.nz)}) * {g.ny * g.nx} + {at('j_', j, g.ny)} * {g.nx} + 1 AS r{s}{k}{j}_")
    q = f"SELECT *, ((i_ % {g.nx}) + {g.nx}) % {g.nx} AS p_, (((i_ + 1) % {g.nx}) + {g.nx}) % {g.nx} AS q_, {', '.join(rows)} FROM ({q})"
    lerp = lambda p, r, w: f"{p} + ({r} - {p}) * {w}"
    corner = [f"{s}{k}{j}" for s in (0, 1) for k in (0, 1) for j in (0, 1)]
    q = "SELECT *, " + ", ".join(f"{lerp(f'{lists[n]}[r{c}_ + p_]', f'{lists[n]}[r{c}_ + q_]', 'a_')} AS x{n}{c}_" for n in names for c in corner) + f" FROM ({q})"
    q = "SELECT *, " + ", ".join(f"{lerp(f'x{n}{c}0_', f'x{n}{c}1_', 'b_')} AS y{n}{c}_" for n in names for c in ("00", "01", "10", "11")) + f" FROM ({q})"
    q = "SELECT *, " + ", ".join(f"{lerp(f'y{n}{c}0_', f'y{n}{c}1_', 'g_')} AS z{n}{c}_" for n in names for c in "01") + f" FROM ({q})"
    drop = ["fx_", "yy_", "zz_", "tt_", "xx_", "a_", "b_", "g_", "d_", "i_", "j_", "k_", "s_", "p_", "q_"] + [f"r{c}_" for c in corner]
    drop += [f"x{n}{c}_" for n in names for c in corner] + [f"y{n}{c}_" for n in names for c in ("00", "01", "10", "11")] + [f"z{n}{c}_" for n in names for c in "01"]
    return f"SELECT * EXCLUDE ({', '.join(drop)}), " + ", ".join(f"{lerp(f'z{n}0_', f'z{n}1_', 'd_')} AS {tag}_{n}" for n in names) + f" FROM ({q})"


def _indexed(source: str, tag: str, y: str, g: Grid, metric: Metric) -> str:
    """The velocity of one stage in cells per slice: cosines of rows are read from a table, linearly."""
    at = f"least(greatest({y}, {d(0.0)}), {d(g.ny - 1.0)})"
    table = "[" + ", ".join(d(c) for c in metric.coslat) + "]"
    low, high = f"{table}[CAST(floor({at}) AS BIGINT) + 1]", f"{table}[least(CAST(floor({at}) AS BIGINT) + 1, {g.ny - 1}) + 1]"
    cos, r = f"({low} + ({high} - {low}) * ({at} - floor({at})))", d(metric.radius)
    return f"SELECT * REPLACE ({tag}_u / ({r} * {cos}) AS {tag}_u, {tag}_v / {r} AS {tag}_v, {tag}_w / {tag}_p AS {tag}_w) FROM ({source})"


def _stepped(source: str, g: Grid, steady: bool, sign: int = 1, metric: Metric | None = None) -> str:
    """Columns x2, y2, z2: positions after one step from columns x, y, z and step number nn."""
    if metric is not None:
        return _metric_stepped(source, g, steady, sign, metric)
    h, den = g.h * sign, 2 * g.steps
    half, full = ("2 * nn", "2 * nn") if steady else (f"2 * nn + {sign}", f"2 * nn + {2 * sign}")
    q = _sampled(source, "uvw", "x", "y", "z", "2 * nn", den, "k1", g)
    for tag, prev, gain, num in (("k2", "k1", h * 0.5, half), ("k3", "k2", h * 0.5, half), ("k4", "k3", h, full)):
        q = _sampled(q, "uvw", f"x + {d(gain)} * {prev}_u", f"y + {d(gain)} * {prev}_v", f"z + {d(gain)} * {prev}_w", num, den, tag, g)
    mix = lambda p, n: f"{p} + {d(h / 6.0)} * (k1_{n} + {d(2.0)} * k2_{n} + {d(2.0)} * k3_{n} + k4_{n})"
    drop = ", ".join(f"k{i}_{n}" for i in (1, 2, 3, 4) for n in "uvw")
    return f"SELECT * EXCLUDE ({drop}), {mix('x', 'u')} AS x2, {mix('y', 'v')} AS y2, least(greatest({mix('z', 'w')}, {d(0.0)}), {d(g.nz - 1.0)}) AS z2 FROM ({q})"


def _metric_stepped(source: str, g: Grid, steady: bool, sign: int, metric: Metric) -> str:
    h, den = g.h * sign, 2 * g.steps
    half, full = ("2 * nn", "2 * nn") if steady else (f"2 * nn + {sign}", f"2 * nn + {2 * sign}")
    q = _indexed(_sampled(source, "uvwp", "x", "y", "z", "2 * nn", den, "k1", g), "k1", "y", g, metric)
    for tag, prev, gain, num in (("k2", "k1", h * 0.5, half), ("k3", "k2", h * 0.5, half), ("k4", "k3", h, full)):
        y = f"(y + {d(gain)} * {prev}_v)"
        q = _indexed(_sampled(q, "uvwp", f"x + {d(gain)} * {prev}_u", y, f"z + {d(gain)} * {prev}_w", num, den, tag, g), tag, y, g, metric)
    mix = lambda p, n: f"{p} + {d(h / 6.0)} * (k1_{n} + {d(2.0)} * k2_{n} + {d(2.0)} * k3_{n} + k4_{n})"
    drop = ", ".join(f"k{i}_{n}" for i in (1, 2, 3, 4) for n in "uvwp")
    return f"SELECT * EXCLUDE ({drop}), {mix('x', 'u')} AS x2, {mix('y', 'v')} AS y2, least(greatest({mix('z', 'w')}, {d(0.0)}), {d(g.nz - 1.0)}) AS z2 FROM ({q})"


def _packed(table: str, order: str) -> str:
    return f"SELECT list(u ORDER BY {order}) AS fu, list(v ORDER BY {order}) AS fv, list(w ORDER BY {order}) AS fw, list(c ORDER BY {order}) AS fc, list(dp ORDER BY {order}) AS fp FROM {table}"


def _inside(box: Box, g: Grid) -> str:
    x = f"x2 - {d(float(g.nx))} * floor(x2 / {d(float(g.nx))})"
    parts = []
    for p, (lo, hi) in ((x, box.x), ("y2", box.y), ("z2", box.z)):
        if lo != float("-inf"):
            parts.append(f"({p}) >= {d(lo)}")
        if hi != float("inf"):
            parts.append(f"({p}) < {d(hi)}")
    return "(" + (" AND ".join(parts) or "true") + ")"


def seeds_select(q: SeedQuery, g: Grid) -> str:
    """(seed_id, member, n0, x0, y0, z0) of a seed query."""
    steps = f"range({q.first_step}, {q.last_step + 1}, {q.emit_every})"
    ne = g.last_step + 1
    return f"""SELECT CAST((((m * {ne} + n0) * {g.nz} + z0) * {g.ny} + y0) * {g.nx} + x0 AS BIGINT) AS seed_id, CAST(m AS INTEGER) AS member, CAST(n0 AS INTEGER) AS n0,
    CAST(x0 AS DOUBLE) AS x0, CAST(y0 AS DOUBLE) AS y0, CAST(z0 AS DOUBLE) AS z0
  FROM range({q.members}) a(m), {steps} b(n0), range({q.x[0]}, {q.x[1] + 1}, {q.stride}) e(x0), range({q.y[0]}, {q.y[1] + 1}, {q.stride}) f(y0), range({q.z[0]}, {q.z[1] + 1}, {q.stride}) i(z0)"""


def particles_cte(g: Grid = Grid(), query: SeedQuery = SeedQuery(), dest: Box = SOUTH, cutoff: int = CUTOFF, horizon: int = HORIZON, stop_at_exit: bool = True, seeds: str | None = None, metric: Metric | None = None) -> str:
    """CTEs ending in `particles`: one finished row per seed.  Starts with WITH RECURSIVE."""
    step = _stepped("SELECT live_.*, packed.*, n0 + k AS nn FROM (SELECT * FROM walk WHERE status = 'live') live_, packed", g, False, 1, metric)
    step = _sampled(f"SELECT *, {_inside(dest, g)} AS in_, y2 < {d(0.0)} OR y2 > {d(g.ny - 1.0)} AS out_, k + 1 AS e_, n0 + k + 1 >= {g.last_step} AS end_ FROM ({step})", "c", "x2", "y2", "z2", "n0 + k + 1", g.steps, "at", g)
    travelling, run = "arrival_n < 0", f"arrival_n < 0 AND NOT out_ AND e_ < {cutoff}"
    stay = "arrival_n >= 0 AND in_ AND NOT out_"
    after = "false" if stop_at_exit else "arrival_n >= 0 AND NOT in_ AND NOT out_"
    status = f"""CASE WHEN {travelling} AND out_ THEN 'left_domain' WHEN {travelling} AND e_ >= {cutoff} THEN 'expired'
      WHEN {travelling} AND end_ THEN CASE WHEN in_ THEN 'capped' ELSE 'expired' END WHEN {travelling} THEN 'live'
      WHEN NOT ({stay}) AND NOT ({after}) THEN 'exited' WHEN e_ >= {horizon} OR end_ THEN 'capped' ELSE 'live' END"""
    return f"""WITH RECURSIVE {member_cte(g)}, packed AS ({_packed('field', 'member, t, z, y, x')}
), seed AS ({seeds or seeds_select(query, g)}
), walk AS (
  SELECT seed_id, member, n0, x0, y0, z0, CAST(0 AS INTEGER) AS k, x0 AS x, y0 AS y, z0 AS z, CAST(-1 AS INTEGER) AS arrival_n, CAST(-1 AS INTEGER) AS resid_n,
    CAST(0 AS DOUBLE) AS c_sum, CAST(0 AS INTEGER) AS c_n, 'live' AS status, CAST(member AS BIGINT) * {g.nt} AS moff_ FROM seed
  UNION ALL
  SELECT seed_id, member, n0, x0, y0, z0, CAST(e_ AS INTEGER), x2, y2, z2, CASE WHEN {run} AND in_ THEN CAST(e_ AS INTEGER) ELSE arrival_n END,
    CAST(CASE WHEN {run} AND in_ THEN 0 WHEN {stay} THEN resid_n + 1 ELSE resid_n END AS INTEGER),
    CASE WHEN ({run} AND NOT in_) OR ({after}) THEN c_sum + at_c ELSE c_sum END, CAST(CASE WHEN ({run} AND NOT in_) OR ({after}) THEN c_n + 1 ELSE c_n END AS INTEGER),
    {status}, moff_ FROM ({step})
), particles AS (
  SELECT seed_id, member, n0, x0, y0, z0, k, x, y, z, CAST(n0 // {g.steps} AS INTEGER) AS month, arrival_n, resid_n, c_sum, c_n, status FROM walk WHERE status <> 'live'
)"""


def traces_cte(g: Grid, seeds: str, max_len: int, steady: bool, sign: int = 1, recording: str = "") -> str:
    """CTEs ending in `trace` (seed_id, n, x, y, z): the points of fieldlines through the pooled field."""
    step = _stepped("SELECT on_.*, packed.*, n0 + CAST(" + ("0" if steady else f"{sign} * n") + " AS BIGINT) AS nn FROM (SELECT * FROM trace_ WHERE n + 1 < " + str(max_len) + ") on_, packed", g, steady, sign)
    gone = f"y2 < {d(0.0)} OR y2 > {d(g.ny - 1.0)}" + ("" if steady else f" OR n0 + {sign} * (n + 1) > {g.last_step} OR n0 + {sign} * (n + 1) < 0")
    return f"""WITH RECURSIVE {base_cte(g)}, packed AS ({_packed('base', 't, z, y, x')}
), seed AS ({seeds}
), trace_ AS (
  SELECT seed_id, n0, CAST(0 AS INTEGER) AS n, x0 AS x, y0 AS y, z0 AS z, CAST(0 AS BIGINT) AS moff_ FROM seed
  UNION ALL
  SELECT seed_id, n0, CAST(n + 1 AS INTEGER), x2, y2, z2, moff_ FROM ({step}) WHERE NOT ({gone})
), trace AS (SELECT seed_id, n0, n, x - {d(float(g.nx))} * floor(x / {d(float(g.nx))}) AS x, y, z FROM trace_)"""


def field_seeds(g: Grid, stride: int = 2) -> str:
    """Every stride-th cell of the first slice."""
    return f"""SELECT CAST((z0 * {g.ny} + y0) * {g.nx} + x0 AS BIGINT) AS seed_id, CAST(0 AS INTEGER) AS n0, CAST(x0 AS DOUBLE) AS x0, CAST(y0 AS DOUBLE) AS y0, CAST(z0 AS DOUBLE) AS z0
  FROM range(0, {g.nx}, {stride}) e(x0), range(0, {g.ny}, {stride}) f(y0), range(0, {g.nz}, {stride}) i(z0)"""
