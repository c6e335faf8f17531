"""DuckDB SQL for the workloads of `plain`."""

from __future__ import annotations

from driftgrid.cost.epochs import EXAMPLE_GROUPS
from driftgrid.model.spec import EXCHANGE_SEEDS, Grid, Layout
from driftgrid.oracle.field_sql import base_cte, member_cte, rows_cte
from driftgrid.oracle.recursive_sql import seeds_select

GRID = Grid()
BLOCKS = Layout(4, 4, 4, 1, 24)
UP = "CAST(0.000000033 AS DOUBLE)"  # half-way values go up, as in the queries
BASE, MEMBERS = "WITH " + base_cte(GRID) + " ", "WITH " + member_cte(GRID) + " "
SEEDS = seeds_select(EXCHANGE_SEEDS, GRID)


def _held_seeds() -> str:
    """The seeds of the case's range query among the cells of lines."""
    q, on = EXCHANGE_SEEDS, lambda c, r: f"{c} BETWEEN {r[0]} AND {r[1]} AND ({c} - {r[0]}) % {EXCHANGE_SEEDS.stride} = 0"
    return "WITH " + rows_cte(GRID) + f""", own AS (SELECT member, t, z, y, x, count(*) AS lines FROM cell WHERE member BETWEEN 0 AND {q.members - 1} AND {on('x', q.x)} AND {on('y', q.y)} AND {on('z', q.z)} GROUP BY ALL
), held AS (SELECT member, CAST(i AS INTEGER) AS n0, z, y, x, lines FROM own JOIN range({q.first_step}, {q.last_step + 1}, {q.emit_every}) r(i) ON i // {GRID.steps} = t
), seed AS (SELECT (((CAST(member AS BIGINT) * {GRID.last_step + 1} + n0) * {GRID.nz} + z) * {GRID.ny} + y) * {GRID.nx} + x AS seed_id, member, n0, CAST(x AS DOUBLE) AS x0, CAST(y AS DOUBLE) AS y0, CAST(z AS DOUBLE) AS z0, lines FROM held)"""


def _rounded(*names: str) -> str:
    return ", ".join(f"round({n}, 6) AS {n}" for n in names)


def _block(x: str, y: str, z: str) -> str:
    part = lambda c, bounds: "CASE " + " ".join(f"WHEN {c} >= {lo} THEN {i}" for i, (lo, _) in reversed(list(enumerate(bounds)))) + " END"
    bx, by, bz = BLOCKS.bounds(GRID)
    return f"CAST(({part(z, bz)} * {BLOCKS.by} + {part(y, by)}) * {BLOCKS.bx} + {part(x, bx)} AS INTEGER)"


def _ttest(source: str, a: str, b: str, keys: str, kind: str, rounded: bool = True) -> str:
    s = f"""s AS (SELECT {keys}, CAST(count(c) FILTER ({a}) AS DOUBLE) AS na, CAST(count(c) FILTER ({b}) AS DOUBLE) AS nb, avg(c) FILTER ({a}) AS ma, avg(c) FILTER ({b}) AS mb,
  var_samp(c) FILTER ({a}) AS sa, var_samp(c) FILTER ({b}) AS sb FROM {source} GROUP BY ALL)"""
    if kind == "pooled":
        q = "SELECT *, na + nb - 2 AS df, sqrt(((na - 1) * sa + (nb - 1) * sb) / (na + nb - 2) * (1 / na + 1 / nb)) AS se FROM s"
    else:
        q = "SELECT *, (sa / na + sb / nb) * (sa / na + sb / nb) / nullif(sa / na * sa / na / (na - 1) + sb / nb * sb / nb / (nb - 1), 0) AS df, sqrt(sa / na + sb / nb) AS se FROM s"
    if not rounded:  # with p: for an even number of degrees of freedom it is a finite sum of powers of the squared cosine
        return f"""{s}, t AS (SELECT {keys}, ma - mb AS mean_diff, CASE WHEN se > 0 THEN (ma - mb) / se END AS t_value, df FROM ({q})
), factor(j, f) AS (SELECT CAST(0 AS BIGINT), CAST(1 AS DOUBLE) UNION ALL SELECT j + 1, f * (2 * j + 1) / (2 * j + 2) FROM factor WHERE j < 500
), term AS (SELECT list(f ORDER BY j) AS fs FROM factor
), p AS (SELECT t.*, 1 - abs(t_value) / sqrt(df + t_value * t_value) * list_sum(list_transform(fs[1:CAST(df / 2 AS BIGINT)], lambda f, i: f * pow(df / (df + t_value * t_value), i - 1))) AS p FROM t, term)
SELECT {keys}, round(mean_diff + {UP}, 6) AS mean_diff, round(t_value + {UP}, 6) AS t_value, df, round(p + {UP}, 6) AS p_value, p < CAST(0.05 AS DOUBLE) AS significant FROM p"""
    return f"{s} SELECT {keys}, round(ma - mb + {UP}, 6) AS mean_diff, round(CASE WHEN se > 0 THEN (ma - mb) / se END + {UP}, 6) AS t_value, round(df + {UP}, 6) AS df FROM ({q})"


def _seat(key: str) -> str:
    """The member of the seed that carries a row: seeds are numbered member by member, rows are dealt to them by id."""
    n = EXCHANGE_SEEDS.count()
    return f"CAST((((coalesce({key}, 0) % {n}) + {n}) % {n}) % {EXCHANGE_SEEDS.members} AS INTEGER)"


HELD_SEEDS = _held_seeds()
TRADE = """WITH t AS (SELECT rs.r_name AS s_region, rc.r_name AS c_region, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents,
  date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS lag, CAST(year(o_orderdate) AS INTEGER) AS y
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey
  JOIN nation ns ON s_nationkey = ns.n_nationkey JOIN region rs ON ns.n_regionkey = rs.r_regionkey JOIN nation nc ON c_nationkey = nc.n_nationkey JOIN region rc ON nc.n_regionkey = rc.r_regionkey)"""
EVENTS = "e AS (SELECT *, epoch_us(ts) AS us, CAST(round(value * 100) AS BIGINT) AS cents, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM events)"
WINDOWED = "SELECT start_us, event_type, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM ({}) GROUP BY ALL"
E0 = lambda i, n: f"greatest(CAST(0 AS DOUBLE), least((CAST(embedding[{i}] AS DOUBLE) + CAST(0.6 AS DOUBLE)) / CAST(1.2 AS DOUBLE) * {n - 1}, CAST({n - 1} AS DOUBLE)))"
TIER = "CASE WHEN from_worker = to_worker THEN 'local' WHEN a.g = b.g THEN 'intra' ELSE 'inter' END"

SQL = {
    "field_cells": BASE + f"SELECT t, z, y, x, {_rounded('u', 'v', 'w', 'c', 'dp')}, n FROM base",
    "member_field_cells": MEMBERS + f"SELECT member, t, z, y, x, {_rounded('u', 'v', 'w', 'c', 'dp')}, n FROM field",
    "monthly_mean": BASE + "SELECT t, x, y, " + ", ".join(f"round(avg({v}), 6) AS {v}_mean" for v in "uvwc") + " FROM base GROUP BY ALL",
    "vertical_profile": BASE + 'SELECT z, round(avg(c), 6) AS mean, round(stddev_samp(c), 6) AS std, round(min(c), 6) AS lo, round(max(c), 6) AS hi, count(*) AS cells FROM base GROUP BY z',
    "range_query_points": BASE + "SELECT t, z, y, x, round(c, 6) AS c FROM base WHERE z <= 1 AND y >= 4 AND t BETWEEN 0 AND 11 AND c >= 384",
    "ensemble_ttest": MEMBERS + ", " + _ttest("field", "member < 4", "member >= 4", "z, y, x", "pooled"),
    "ensemble_ttest_welch": MEMBERS + ", " + _ttest("field", "member < 4", "member >= 4", "z, y, x", "welch"),
    "ttest_p_values": MEMBERS.replace("WITH ", "WITH RECURSIVE ", 1) + ", " + _ttest("field", "member < 4", "member >= 4", "z, y, x", "pooled", rounded=False),
    "ensemble_ttest_paired": MEMBERS + """, d AS (SELECT t, z, y, x, sum(c) FILTER (member = 0) - sum(c) FILTER (member = 1) AS dc FROM field WHERE member IN (0, 1) GROUP BY ALL)
SELECT z, y, x, round(avg(dc), 6) AS mean_diff, round(CASE WHEN stddev_samp(dc) > 0 THEN avg(dc) / (stddev_samp(dc) / sqrt(count(*))) END, 6) AS t_value, CAST(count(*) - 1 AS DOUBLE) AS df FROM d GROUP BY ALL""",
    "ten_member_ttest": "WITH " + rows_cte(GRID, "l_orderkey % 10") + ", own AS (SELECT l_linestatus, member, z, y, CAST(sum(tx) AS DOUBLE) / count(*) AS c FROM cell GROUP BY ALL), " + _ttest("own", "l_linestatus <> 'O'", "l_linestatus = 'O'", "z, y", "pooled"),
    "pointwise_difference": MEMBERS + "SELECT t, z, y, x, " + ", ".join(f"round(sum({v}) FILTER (member = 0) - sum({v}) FILTER (member = 1), 6) AS d{v}" for v in "uvwc") + " FROM field WHERE member IN (0, 1) GROUP BY ALL",
    "eof_variance_share": BASE + "SELECT round(sum(a * a), 6) AS total_variance FROM (SELECT u - avg(u) OVER (PARTITION BY z, y, x) AS a FROM base)",
    "sampled_mean_error": BASE + "SELECT t, round(avg(c) FILTER (((z * 8 + y) * 12 + x) % 4 = 0), 6) AS sampled, round(avg(c), 6) AS whole, round(avg(c) FILTER (((z * 8 + y) * 12 + x) % 4 = 0) - avg(c), 6) AS error FROM base GROUP BY t",
    "correlation_map": BASE + """, p AS (SELECT f.z, f.y, f.x, f.c AS a, o.c AS b FROM base f JOIN base o ON o.t = f.t AND o.x = 0 AND o.y = 4 AND o.z = 0 WHERE least(abs(f.x - 0), 12 - abs(f.x - 0)) >= 3
), r AS (SELECT z, y, x, covar_pop(a, b) / nullif(stddev_pop(a) * stddev_pop(b), 0) AS r, count(*) AS n FROM p GROUP BY ALL) SELECT z, y, x, round(r, 6) AS r, n, round(r * sqrt((n - 2) / nullif(greatest(CAST(0 AS DOUBLE), 1 - r * r), 0)), 6) AS t_value FROM r""",
    "correlation_pairs": BASE + """, s AS (SELECT (z * 8 + y) * 12 + x AS cell, t, c FROM base), r AS (SELECT p.cell AS a, q.cell AS b, covar_pop(p.c, q.c) / nullif(stddev_pop(p.c) * stddev_pop(q.c), 0) AS r FROM s p JOIN s q ON p.t = q.t AND p.cell < q.cell GROUP BY ALL)
SELECT CAST(a AS BIGINT) AS a, CAST(b AS BIGINT) AS b, round(r, 6) AS r FROM r WHERE abs(r) >= 0.7""",
    "block_assignment": f"SELECT CAST(z AS INTEGER) AS z, CAST(y AS INTEGER) AS y, CAST(x AS INTEGER) AS x, {_block('x', 'y', 'z')} AS block_id FROM range(7) a(z), range(8) b(y), range(12) c(x)",
    "ghosted_block_sizes": "WITH " + rows_cte(GRID) + f""", held AS (SELECT z, y, x, count(DISTINCT t) AS n, count(*) AS m FROM cell WHERE x BETWEEN 0 AND 11 AND y BETWEEN 0 AND 7 AND z BETWEEN 0 AND 6 GROUP BY ALL
), c AS (SELECT x, y, z FROM range(12) a(x), range(8) b(y), range(7) d(z)
), g AS (SELECT DISTINCT {_block('x', 'y', 'z')} AS block_id, (x + i.i + 12) % 12 AS gx, y + j.i AS gy, z + k.i AS gz FROM c, range(-1, 2) i(i), range(-1, 2) j(i), range(-1, 2) k(i))
SELECT block_id, CAST(coalesce(sum(n), 0) AS BIGINT) AS cells, CAST(coalesce(sum(m), 0) AS BIGINT) AS lines FROM g LEFT JOIN held ON held.x = gx AND held.y = gy AND held.z = gz GROUP BY block_id""",
    "seed_plan": HELD_SEEDS + " SELECT * FROM seed",
    "blocks_touched": f"SELECT DISTINCT {_block('x0', 'y0', 'z0')} AS block_id FROM ({SEEDS})",
    "seeds_not_admitted": HELD_SEEDS + " SELECT member, n0, count(*) AS n, CAST(sum(lines) AS BIGINT) AS lines FROM seed WHERE n0 >= 36 GROUP BY ALL",
    "points_in_boxes": f"""WITH p AS (SELECT CAST(vec_id AS BIGINT) AS id, {E0(1, 12)} AS x, {E0(2, 8)} AS y FROM embeddings)
SELECT id, CAST(i AS INTEGER) AS box FROM p, range(8) b(i) WHERE x >= i AND x < i + CAST(3.5 AS DOUBLE) AND y >= i * CAST(0.5 AS DOUBLE) AND y < i * CAST(0.5 AS DOUBLE) + CAST(2.25 AS DOUBLE)""",
    "asof_event_before_purchase": f"""WITH {EVENTS}, p AS (SELECT event_id, user_id, k FROM e WHERE event_type = 'purchase'), o AS (SELECT event_id, user_id, k FROM e WHERE event_type <> 'purchase')
SELECT p.event_id, o.event_id AS before_id FROM p ASOF LEFT JOIN o ON p.user_id = o.user_id AND p.k > o.k""",
    "interval_click_to_purchase": f"WITH {EVENTS} SELECT c.event_id AS click_id, p.event_id AS purchase_id, p.us - c.us AS lag_us FROM e c JOIN e p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.us > c.us AND p.us <= c.us + 3600000000",
    "ship_slice_join": "SELECT CAST(least(23, date_diff('day', DATE '1995-01-02', CAST(l_shipdate AS DATE)) // 105) AS INTEGER) AS t, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q FROM lineitem WHERE l_shipdate >= DATE '1995-01-02' GROUP BY 1",
    "trade_transport_matrix": TRADE + ", m AS (SELECT s_region, c_region, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents, CAST(sum(lag) AS DOUBLE) / count(*) AS l FROM t GROUP BY ALL) SELECT s_region, c_region, n, cents, round(l, 6) AS mean_lag, round(CAST(cents AS DOUBLE) / sum(cents) OVER (PARTITION BY s_region), 6) AS share FROM m",
    "trade_rollup": TRADE + " SELECT s_region, c_region, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents, CAST(grouping(s_region, c_region) AS BIGINT) AS level FROM t GROUP BY ROLLUP (s_region, c_region)",
    "trade_grouping_sets": TRADE + " SELECT s_region, c_region, y, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM t GROUP BY GROUPING SETS ((s_region), (c_region), (y))",
    "hop_reachability": """WITH h1 AS (SELECT DISTINCT l_partkey AS part, l_suppkey FROM lineitem JOIN part ON l_partkey = p_partkey
), h2 AS (SELECT DISTINCT l_suppkey, c_nationkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey)
SELECT part, count(DISTINCT c_nationkey) AS nations FROM h1 JOIN h2 USING (l_suppkey) GROUP BY part""",
    "member_pivot": MEMBERS + "SELECT z, " + ", ".join(f"round(avg(c) FILTER (member = {m}), 6) AS m{m}" for m in range(8)) + " FROM field GROUP BY z",
    "distinct_cells_exact": "WITH " + rows_cte(GRID) + " SELECT t, count(DISTINCT (z, y, x)) AS cells FROM cell GROUP BY t",
    "distinct_cells_approx": "WITH " + rows_cte(GRID) + " SELECT t, count(DISTINCT (z, y, x)) AS cells, true AS close FROM cell GROUP BY t",
    "layer_percentiles_approx": "SELECT l_linenumber - 1 AS z, count(*) AS n, true AS close25, true AS close50, true AS close90 FROM lineitem GROUP BY 1",
    "layer_percentiles": "SELECT l_linenumber - 1 AS z, " + ", ".join(f"round(quantile_cont(l_extendedprice, {q}), 6) AS p{int(q * 100)}" for q in (0.25, 0.5, 0.9)) + " FROM lineitem GROUP BY 1",
    "value_histogram": "SELECT CAST(floor(value / 10) AS BIGINT) AS bin, count(*) AS n FROM events GROUP BY 1",
    "moving_mean_field": BASE + "SELECT t, z, y, x, round(avg(c) OVER (PARTITION BY z, y, x ORDER BY t ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS c_smooth FROM base",
    "range_frame_daily": f"WITH {EVENTS} SELECT event_id, CAST(sum(cents) OVER (PARTITION BY user_id ORDER BY us RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS BIGINT) AS cents_day FROM e",
    "rank_source_cells": "WITH " + rows_cte(GRID) + ", n AS (SELECT z, y, x, count(*) AS n FROM cell GROUP BY ALL) SELECT z, y, x, n, CAST(rank() OVER (ORDER BY n DESC) AS INTEGER) AS rank, CAST(dense_rank() OVER (ORDER BY n DESC) AS INTEGER) AS dense, CAST(ntile(4) OVER (ORDER BY n DESC, z, y, x) AS INTEGER) AS quarter FROM n",
    "topk_per_month": "WITH " + rows_cte(GRID) + ", n AS (SELECT t, z, y, x, count(*) AS n FROM cell GROUP BY ALL), r AS (SELECT *, CAST(row_number() OVER (PARTITION BY t ORDER BY n DESC, z, y, x) AS INTEGER) AS at_ FROM n) SELECT t, z, y, x, n, at_ AS \"at\" FROM r WHERE at_ <= 3",
    "residence_islands": f"WITH {EVENTS}, p AS (SELECT user_id, event_id, k - row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS island FROM e WHERE event_type = 'purchase') SELECT user_id, min(event_id) AS first_event, count(*) AS length FROM p GROUP BY user_id, island",
    "transition_lag": f"WITH {EVENTS}, l AS (SELECT event_type, us - lag(us) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS lag_us FROM e) SELECT event_type, count(*) AS n, CAST(sum(lag_us) AS BIGINT) AS total_us FROM l WHERE lag_us IS NOT NULL GROUP BY 1",
    "event_transition_matrix": f"WITH {EVENTS}, p AS (SELECT event_type AS src, lead(event_type) OVER (PARTITION BY user_id ORDER BY k) AS dst FROM e), c AS (SELECT src, dst, count(*) AS n FROM p WHERE dst IS NOT NULL GROUP BY ALL) SELECT src, dst, n, round(CAST(n AS DOUBLE) / sum(n) OVER (PARTITION BY src), 6) AS share FROM c",
    "event_arrival_stats": f"""WITH {EVENTS}, f AS (SELECT user_id, min(k) AS k0, arg_min(us, k) AS t0 FROM e WHERE event_type = 'signup' GROUP BY 1), a AS (SELECT e.*, k0, t0 FROM e JOIN f USING (user_id) WHERE k > k0
), g AS (SELECT *, min(k) FILTER (event_type = 'purchase') OVER (PARTITION BY user_id) AS k1 FROM a), h AS (SELECT *, min(k) FILTER (k > k1 AND event_type <> 'purchase') OVER (PARTITION BY user_id) AS k2 FROM g)
SELECT user_id, max(us - t0) FILTER (k = k1) AS arrival_us, count(*) FILTER (k > k1 AND (k2 IS NULL OR k < k2)) AS residence,
  round(CASE WHEN count(*) FILTER (k1 IS NULL OR k < k1) > 0 THEN CAST(sum(cents) FILTER (k1 IS NULL OR k < k1) AS DOUBLE) / count(*) FILTER (k1 IS NULL OR k < k1) / 100 END, 6) AS mean_value FROM h GROUP BY user_id""",
    "union_round_outputs": "SELECT role, count(*) AS n, CAST(sum(turn) AS BIGINT) AS turns FROM conversations GROUP BY role",
    "conversation_traces": "SELECT conv_id, CAST(count(*) AS INTEGER) AS turns, string_agg(role, '>' ORDER BY turn, role) AS path FROM conversations GROUP BY conv_id",
    "udaf_merge_trace": "SELECT conv_id, string_agg(role, '>' ORDER BY turn, role) AS path FROM conversations GROUP BY conv_id",
    "props_json": "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS INTEGER)) AS BIGINT) AS k_sum, count(json_extract(props, '$.k')) AS k_n FROM events GROUP BY 1",
    "payload_strings": "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, CAST(len(string_split(url, '/')) AS INTEGER) AS parts, CAST(length(url) AS INTEGER) AS chars FROM pages",
    "payload_traffic": f"""WITH s AS (SELECT CAST(i AS INTEGER) AS member FROM range({EXCHANGE_SEEDS.members}) r(i)
), d AS (SELECT {_seat('doc_id')} AS member, count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents GROUP BY 1
), g AS (SELECT {_seat('page_id')} AS member, CAST(sum(length(html)) AS BIGINT) AS html_chars FROM pages GROUP BY 1)
SELECT member, coalesce(n, 0) AS n, coalesce(chars, 0) AS chars, coalesce(html_chars, 0) AS html_chars FROM s LEFT JOIN d USING (member) LEFT JOIN g USING (member)""",
    "token_counts_by_lang": "SELECT lang, count(*) AS words, CAST(sum(length(w)) AS BIGINT) AS chars FROM (SELECT lang, unnest(regexp_split_to_array(text, '[ \n]+')) AS w FROM documents) WHERE w <> '' GROUP BY lang",
    "word_counts_by_lang": "SELECT lang, word, count(*) AS n FROM (SELECT lang, unnest(regexp_split_to_array(text, '[ \n]+')) AS word FROM documents) WHERE word <> '' GROUP BY ALL",
    "label_rates": "SELECT lang, count(*) AS n, CAST(sum(quality) AS BIGINT) AS good, CAST(sum(toxic) AS BIGINT) AS toxic FROM documents JOIN labels USING (doc_id) GROUP BY lang",
    "embedding_arrays": "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda v: CAST(v AS DOUBLE) * CAST(v AS DOUBLE)))), 6) AS norm, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top, CAST(len(embedding) AS INTEGER) AS dims FROM embeddings",
    "tumbling_day": f"WITH {EVENTS} " + WINDOWED.format("SELECT us // 86400000000 * 86400000000 AS start_us, event_type, cents FROM e"),
    "sliding_day": f"WITH {EVENTS} " + WINDOWED.format("SELECT (us // 21600000000 - i) * 21600000000 AS start_us, event_type, cents FROM e, range(4) r(i)"),
    "session_user": f"""WITH {EVENTS}, b AS (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY k) < 43200000000 THEN 0 ELSE 1 END AS new FROM e), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY k) AS sid FROM b)
SELECT user_id, min(us) AS start_us, max(us) + 43200000000 AS end_us, count(*) AS n FROM s GROUP BY user_id, sid""",
    "dedup_latest": "SELECT user_id, event_type, arg_max(event_id, (ts, event_id)) AS event_id FROM events GROUP BY ALL",
    "epoch_example": f"""WITH v AS (SELECT l_orderkey AS seed_id, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber NULLS FIRST, l_suppkey) AS k, CAST(((l_suppkey % 4) + 4) % 4 AS INTEGER) AS w
  FROM lineitem WHERE l_orderkey IS NOT NULL AND l_suppkey IS NOT NULL
), h AS (SELECT seed_id, k, w AS from_worker, lead(w) OVER (PARTITION BY seed_id ORDER BY k) AS to_worker FROM v), g(w, g) AS (VALUES {', '.join(map(str, EXAMPLE_GROUPS.items()))}
), t AS (SELECT h.*, {TIER} AS tier FROM h JOIN g a ON a.w = from_worker JOIN g b ON b.w = to_worker
), u AS (SELECT *, CASE tier WHEN 'inter' THEN 2 ELSE 1 END AS wait, 1 + sum(CASE tier WHEN 'inter' THEN 2 ELSE 1 END) OVER (PARTITION BY seed_id ORDER BY k) AS usable FROM t)
SELECT CAST(usable - wait AS INTEGER) AS epoch, seed_id, from_worker, to_worker, tier, CASE tier WHEN 'local' THEN 0 WHEN 'intra' THEN 1 ELSE 3 END AS legs, CAST(usable AS INTEGER) AS usable FROM u""",
    "scaling_efficiency": "WITH " + rows_cte(GRID) + f""", work AS (SELECT {_block('x', 'y', 'z')} AS b, count(*) AS n FROM cell WHERE x BETWEEN 0 AND 11 AND y BETWEEN 0 AND 7 AND z BETWEEN 0 AND 6 GROUP BY 1
), load AS (SELECT CAST(1 << p AS INTEGER) AS processes, i % (1 << p) AS w, CAST(coalesce(sum(n), 0) AS BIGINT) AS n FROM range(7) r(p) CROSS JOIN range(64) s(i) LEFT JOIN work ON b = i GROUP BY ALL
), run AS (SELECT processes, max(n) AS busiest, CAST(max(n) AS DOUBLE) * processes AS spent FROM load GROUP BY processes)
SELECT processes, busiest, round(lag(spent) OVER (ORDER BY processes) / nullif(spent, 0), 6) AS efficiency FROM run""",
}
SQL["event_arrival_stream"] = SQL["event_arrival_stats"]
