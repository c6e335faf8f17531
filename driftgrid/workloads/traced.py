"""Experiment workloads that trace particles, each with recursive DuckDB text as its second engine.

Every query starts from the given tables; nothing is kept between queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftgrid.analytics import fieldline, teleconnect
from driftgrid.baselines import runtimes
from driftgrid.engine.program import FieldlineProgram, RayProgram, TeleconnectionProgram
from driftgrid.engine.traverse import TraversalResult, traverse
from driftgrid.model import field as fields
from driftgrid.model import seeds as starts
from driftgrid.model.spec import EXCHANGE_SEEDS, Box, Grid, Layout, SeedQuery
from driftgrid.oracle import recursive_sql as rsql
from driftgrid.oracle.field_sql import base_cte
from driftgrid.sources.scratch import cut

GRID = Grid()
POOLED = Grid(members=1)
LAYOUT = Layout(2, 2, 1, 3, 24)
FINE = Layout(4, 2, 2, 2, 24)
MAX_LEN = 32
AREA_SEEDS = SeedQuery((0, 1), (4, 5), (0, 1), 1, 0, 71, 6, 8)
AREA_DEST, AREA_CUTOFF = Box(x=(6.0, 8.0), y=(2.0, 4.0)), 60
BACK_START, WORKERS = 60, 4
#: Five named areas of columns: (name, x from, x to, y from, y to).
AREAS = (("north_west", 0, 6, 4, 8), ("north_east", 6, 12, 4, 8), ("south_west", 0, 6, 0, 2), ("south_east", 6, 12, 0, 2), ("belt", 0, 12, 2, 4))


def member_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fields.build_member_field(spark, sf_dir, GRID)


def pooled_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fields.build_field(spark, sf_dir, GRID)


def exchange_run(spark: SparkSession, sf_dir: str, stop_at_exit: bool = True, layout: Layout = LAYOUT, **options) -> TraversalResult:
    return traverse(member_field(spark, sf_dir), starts.plan_seeds(spark, EXCHANGE_SEEDS, GRID), TeleconnectionProgram(stop_at_exit=stop_at_exit), GRID, layout, **options)


def particles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return teleconnect.tidy(exchange_run(spark, sf_dir).gathered)


def traces(spark: SparkSession, sf_dir: str, steady: bool = True, layout: Layout = LAYOUT) -> TraversalResult:
    return traverse(pooled_field(spark, sf_dir), starts.field_seeds(spark, GRID), FieldlineProgram(MAX_LEN, steady), POOLED, layout)


def _records(p: DataFrame) -> DataFrame:
    return p.select("seed_id", "member", "n0", "month", "x0", "y0", "z0", "k", "arrival", "residence", F.round("mean_c", 6).alias("mean_c"), "status")


def exchange_particles(spark, sf_dir):
    return _records(particles(spark, sf_dir))


def exchange_literal(spark, sf_dir):
    return _records(teleconnect.tidy(exchange_run(spark, sf_dir, False).gathered))


def exchange_monthly(spark, sf_dir):
    return teleconnect.monthly_fold(particles(spark, sf_dir))


def exchange_monthly_chained(spark, sf_dir):
    """The fold as an application of its own, on records that another one stored."""
    stored = cut(exchange_run(spark, sf_dir).gathered, "stored")
    return teleconnect.monthly_fold(teleconnect.tidy(stored))


def arrival_map_jan_jul(spark, sf_dir):
    return exchange_monthly(spark, sf_dir).filter("month in (0, 6) and member in (0, 1)")


def arrival_probability(spark, sf_dir):
    return teleconnect.arrival_probability(particles(spark, sf_dir)).withColumn("p", F.round("p", 6))


def probability_difference(spark, sf_dir):
    d = teleconnect.probability_difference(teleconnect.arrival_probability(particles(spark, sf_dir)))
    return d.select("x0", "y0", "month", *[F.round(c, 6).alias(c) for c in ("p_a", "p_b", "abs_diff")], "winner")


def member_convergence(spark, sf_dir):
    d = teleconnect.convergence_series(teleconnect.probability_difference(teleconnect.arrival_probability(particles(spark, sf_dir))))
    return d.select("month", *[F.round(c, 6).alias(c) for c in ("mean_abs_diff", "change", "slope")])


def member_spread(spark, sf_dir):
    s = teleconnect.member_spread(teleconnect.arrival_probability(particles(spark, sf_dir)))
    return s.select("x0", "y0", "month", *[F.round(c, 6).alias(c) for c in ("mean_p", "std_p", "min_p", "max_p", "range_p")])


def arrival_cube(spark, sf_dir):
    c = particles(spark, sf_dir).cube("member", "month", "y0").agg(F.count("*").alias("seeds"), F.sum("arrived").alias("arrivals"), F.grouping_id().cast("long").alias("level"))
    return c


def reach_both_members(spark, sf_dir):
    a = particles(spark, sf_dir).filter("arrived = 1")
    cells = lambda m: a.filter(F.col("member") == m).select("x0", "y0", "month")
    return cells(0).intersect(cells(1))


def reach_only_first(spark, sf_dir):
    a = particles(spark, sf_dir).filter("arrived = 1")
    cells = lambda m: a.filter(F.col("member") == m).select("x0", "y0", "month")
    return cells(0).subtract(cells(1))


def box_teleconnection(spark, sf_dir):
    r = traverse(member_field(spark, sf_dir), starts.plan_seeds(spark, AREA_SEEDS, GRID), TeleconnectionProgram(AREA_DEST, AREA_CUTOFF), GRID, LAYOUT)
    return _records(teleconnect.tidy(r.gathered))


def fieldline_points(spark, sf_dir):
    return traces(spark, sf_dir).gathered.select("seed_id", "n", *[F.round(c, 6).alias(c) for c in "xyz"])


def fieldline_merged(spark, sf_dir):
    return fieldline.trace_summary(traces(spark, sf_dir).gathered)


def steady_vs_unsteady(spark, sf_dir):
    return fieldline.separation(traces(spark, sf_dir).gathered, traces(spark, sf_dir, False).gathered, GRID.nx)


def backward_traces(spark, sf_dir):
    seeds = starts.field_seeds(spark, GRID).withColumn("n0", F.lit(BACK_START))
    r = traverse(pooled_field(spark, sf_dir), seeds, FieldlineProgram(MAX_LEN, False, sign=-1), POOLED, Layout(2, 2, 1, 3, 6))
    return r.gathered.select("seed_id", "n", *[F.round(c, 6).alias(c) for c in "xyz"])


def cloud_seeded_trace(spark, sf_dir):
    seeds = starts.cloud_seeds(fields.load(spark, sf_dir, "embeddings"), GRID).withColumn("member", F.lit(0))
    r = traverse(pooled_field(spark, sf_dir), seeds, FieldlineProgram(MAX_LEN), POOLED, LAYOUT)
    return fieldline.trace_summary(r.gathered)


def ray_accumulation(spark, sf_dir):
    r = traverse(pooled_field(spark, sf_dir), starts.field_seeds(spark, GRID), RayProgram(), POOLED, LAYOUT)
    return r.gathered.select("seed_id", "steps", F.round("total", 6).alias("total"))


def region_transport_matrix(spark, sf_dir):
    """From which area to which a fieldline leads: points meet areas through the coarse cells that an area covers."""
    ends = traces(spark, sf_dir).gathered.groupBy("seed_id").agg(*[F.min_by(c, "n").alias(f"{c}0") for c in "xy"], *[F.max_by(c, "n").alias(f"{c}1") for c in "xy"])
    areas = spark.createDataFrame(AREAS, "area string, xa int, xb int, ya int, yb int")
    cover = areas.withColumn("cx", F.explode(F.expr("sequence(xa, xb - 1)"))).withColumn("cy", F.explode(F.expr("sequence(ya, yb - 1)")))
    at = lambda s, n: F.broadcast(cover.select(F.col("area").alias(n), F.col("cx").alias(f"cx{s}"), F.col("cy").alias(f"cy{s}")))
    for s in "01":
        ends = ends.withColumn(f"cx{s}", F.floor(f"x{s}").cast("int")).withColumn(f"cy{s}", F.floor(f"y{s}").cast("int"))
    return ends.join(at("0", "source"), ["cx0", "cy0"]).join(at("1", "destination"), ["cx1", "cy1"]).groupBy("source", "destination").agg(F.count("*").alias("n"))


def gathered_field(spark, sf_dir, most: int = 1_000_000):
    """The pooled field in the driver, for functions that close over it; raises where the grid has more than `most` cells."""
    if GRID.nx * GRID.ny * GRID.nz * GRID.nt > most:
        raise ValueError("this field is too large for a closure: trace it with traverse()")
    return pooled_field(spark, sf_dir).toPandas()


def rk4_udf_endpoint(spark, sf_dir):
    """One step from every seed by an Arrow UDF over a small field, which is broadcast with its size known from the grid."""
    from driftgrid.functions.udfs import step_udf

    step = step_udf(gathered_field(spark, sf_dir), POOLED)
    s = starts.field_seeds(spark, GRID).withColumn("e", step("x0", "y0", "z0"))
    return s.select("seed_id", *[F.round(F.col(f"e.{c}"), 6).alias(c) for c in "xyz"])


def trace_udtf(spark, sf_dir):
    """Fieldlines as a table function in SQL."""
    from driftgrid.functions.udfs import register_trace

    register_trace(spark, "driftgrid_trace", gathered_field(spark, sf_dir), POOLED)
    starts.field_seeds(spark, GRID).createOrReplaceTempView("driftgrid_seeds")
    return spark.sql(f"SELECT s.seed_id, t.n, round(t.x, 6) AS x, round(t.y, 6) AS y, round(t.z, 6) AS z FROM driftgrid_seeds s, LATERAL driftgrid_trace(s.x0, s.y0, s.z0, {MAX_LEN}) t")


def lockstep_fieldlines(spark, sf_dir):
    """The lockstep baseline must give the same traces."""
    r = runtimes.lockstep(pooled_field(spark, sf_dir), starts.field_seeds(spark, GRID), FieldlineProgram(8), POOLED, LAYOUT)
    return fieldline.trace_summary(r.gathered)


def fine_hops(spark, sf_dir) -> DataFrame:
    return traverse(pooled_field(spark, sf_dir), starts.field_seeds(spark, GRID), FieldlineProgram(MAX_LEN), POOLED, FINE, variables=("u", "v", "w")).hops


TRACED = {f.__name__: f for f in (
    exchange_particles, exchange_literal, exchange_monthly, exchange_monthly_chained, arrival_map_jan_jul, arrival_probability, probability_difference, member_convergence,
    member_spread, arrival_cube, reach_both_members, reach_only_first, box_teleconnection, fieldline_points, fieldline_merged, steady_vs_unsteady, backward_traces,
    cloud_seeded_trace, ray_accumulation, region_transport_matrix, rk4_udf_endpoint, trace_udtf, lockstep_fieldlines)}


def _sql() -> dict[str, str]:
    tidy = """, tidy AS (SELECT *, CAST(arrival_n >= 0 AS INTEGER) AS arrived, CASE WHEN arrival_n >= 0 THEN arrival_n END AS arrival,
  CASE WHEN arrival_n >= 0 THEN resid_n END AS residence, CASE WHEN c_n > 0 THEN c_sum / c_n END AS mean_c FROM particles)"""
    runs = rsql.particles_cte() + tidy
    records = " SELECT seed_id, member, n0, month, x0, y0, z0, k, arrival, residence, round(mean_c, 6) AS mean_c, status FROM tidy"
    monthly = """, monthly AS (SELECT member, x0, y0, z0, month, count(*) AS particles, round(sum(arrival) / (count(*) * CAST(6 AS DOUBLE)), 6) AS arrival_time,
  round(sum(residence) / (count(*) * CAST(6 AS DOUBLE)), 6) AS residence_time, round(CASE WHEN sum(c_n) > 0 THEN sum(c_sum) / sum(c_n) END, 6) AS mean_c
  FROM tidy WHERE arrived = 1 GROUP BY ALL)"""
    prob = """, prob AS (SELECT member, x0, y0, month, count(*) AS seeds, CAST(sum(arrived) AS BIGINT) AS arrivals, CAST(sum(arrived) AS DOUBLE) / count(*) AS p FROM tidy GROUP BY ALL)"""
    diff = prob + """, sides AS (SELECT x0, y0, month, max(p) FILTER (member = 0) AS p_a, max(p) FILTER (member = 1) AS p_b FROM prob WHERE member IN (0, 1) GROUP BY ALL
), diff AS (SELECT *, abs(p_a - p_b) AS abs_diff, CASE WHEN p_a > p_b THEN 0 WHEN p_b > p_a THEN 1 END AS winner FROM sides)"""
    summary = """ SELECT seed_id, count(*) AS n_points, max(n) AS last_n, round(arg_min(x, n), 6) AS x_first, round(arg_min(y, n), 6) AS y_first, round(arg_min(z, n), 6) AS z_first,
  round(arg_max(x, n), 6) AS x_last, round(arg_max(y, n), 6) AS y_last, round(arg_max(z, n), 6) AS z_last FROM trace GROUP BY seed_id"""
    points = " SELECT seed_id, n, round(x, 6) AS x, round(y, 6) AS y, round(z, 6) AS z FROM trace"
    lines = rsql.traces_cte(GRID, rsql.field_seeds(GRID), MAX_LEN, True)
    unsteady = rsql.traces_cte(GRID, rsql.field_seeds(GRID), MAX_LEN, False)
    second = unsteady[unsteady.index(", packed AS"):].split("), trace_ AS", 1)[1].replace("trace_", "trail_").replace("), trace AS", "), trail AS")
    e = lambda i, n: f"greatest(CAST(0 AS DOUBLE), least((CAST(embedding[{i}] AS DOUBLE) + CAST(0.6 AS DOUBLE)) / CAST(1.2 AS DOUBLE) * {n - 1}, CAST({n - 1} AS DOUBLE)))"
    cloud = f"SELECT CAST(vec_id AS BIGINT) AS seed_id, CAST(0 AS INTEGER) AS n0, {e(1, 12)} AS x0, {e(2, 8)} AS y0, {e(3, 7)} AS z0 FROM embeddings"
    ray = rsql._sampled("SELECT r.*, packed.* FROM (SELECT * FROM ray_ WHERE live) r, packed", "c", "x", "y", "z", "0", 6, "at", GRID)
    h = rsql.d
    gone = f"y2 < {h(0.0)} OR y2 > {h(7.0)} OR z2 < {h(0.0)} OR z2 > {h(6.0)}"
    rays = f"""WITH RECURSIVE {base_cte(GRID)}, packed AS ({rsql._packed('base', 't, z, y, x')}), seed AS ({rsql.field_seeds(GRID)}
), ray_ AS (
  SELECT seed_id, CAST(0 AS INTEGER) AS steps, x0 AS x, y0 AS y, z0 AS z, CAST(0 AS DOUBLE) AS total, true AS live, CAST(0 AS BIGINT) AS moff_ FROM seed
  UNION ALL
  SELECT seed_id, CAST(steps + 1 AS INTEGER), x2, y2, z2, total + at_c * {h(GRID.h)}, NOT ({gone}), moff_
  FROM (SELECT *, x + {h(1.0 * GRID.h)} AS x2, y + {h(0.5 * GRID.h)} AS y2, z + {h(0.25 * GRID.h)} AS z2 FROM ({ray}))
) SELECT seed_id, steps, round(total, 6) AS total FROM ray_ WHERE NOT live"""
    areas = ", ".join(f"('{n}', {a}, {b}, {c}, {d})" for n, a, b, c, d in AREAS)
    region = lines + f""", ends AS (SELECT seed_id, arg_min(x, n) AS x0, arg_min(y, n) AS y0, arg_max(x, n) AS x1, arg_max(y, n) AS y1 FROM trace GROUP BY seed_id
), area(area, xa, xb, ya, yb) AS (VALUES {areas})
SELECT s.area AS source, t.area AS destination, count(*) AS n FROM ends JOIN area s ON x0 >= s.xa AND x0 < s.xb AND y0 >= s.ya AND y0 < s.yb
JOIN area t ON x1 >= t.xa AND x1 < t.xb AND y1 >= t.ya AND y1 < t.yb GROUP BY ALL"""
    one_step = rsql.traces_cte(GRID, rsql.field_seeds(GRID), 2, True).replace(" WHERE NOT (y2 <", " WHERE true OR NOT (y2 <")
    cells = lambda m: f"SELECT x0, y0, month FROM tidy WHERE arrived = 1 AND member = {m}"
    back = rsql.traces_cte(GRID, rsql.field_seeds(GRID).replace("CAST(0 AS INTEGER) AS n0", f"CAST({BACK_START} AS INTEGER) AS n0"), MAX_LEN, False, -1)
    return {
        "exchange_particles": runs + records,
        "exchange_literal": rsql.particles_cte(stop_at_exit=False) + tidy + records,
        "exchange_monthly": runs + monthly + " SELECT * FROM monthly",
        "exchange_monthly_chained": runs + monthly + " SELECT * FROM monthly",
        "arrival_map_jan_jul": runs + monthly + " SELECT * FROM monthly WHERE month IN (0, 6) AND member IN (0, 1)",
        "arrival_probability": runs + prob + " SELECT member, x0, y0, month, seeds, arrivals, round(p, 6) AS p FROM prob",
        "probability_difference": runs + diff + " SELECT x0, y0, month, round(p_a, 6) AS p_a, round(p_b, 6) AS p_b, round(abs_diff, 6) AS abs_diff, winner FROM diff",
        "member_convergence": runs + diff + ", m AS (SELECT month, avg(abs_diff) AS mean_abs_diff FROM diff GROUP BY month) SELECT month, round(mean_abs_diff, 6) AS mean_abs_diff, round(mean_abs_diff - lag(mean_abs_diff) OVER (ORDER BY month), 6) AS change, round(regr_slope(mean_abs_diff, month) OVER (), 6) AS slope FROM m",
        "member_spread": runs + prob + " SELECT x0, y0, month, round(avg(p), 6) AS mean_p, round(stddev_samp(p), 6) AS std_p, round(min(p), 6) AS min_p, round(max(p), 6) AS max_p, round(max(p) - min(p), 6) AS range_p FROM prob GROUP BY ALL",
        "arrival_cube": runs + " SELECT member, month, y0, count(*) AS seeds, CAST(sum(arrived) AS BIGINT) AS arrivals, CAST(grouping(member, month, y0) AS BIGINT) AS level FROM tidy GROUP BY CUBE (member, month, y0)",
        "reach_both_members": runs + f" {cells(0)} INTERSECT {cells(1)}",
        "reach_only_first": runs + f" {cells(0)} EXCEPT {cells(1)}",
        "box_teleconnection": rsql.particles_cte(GRID, AREA_SEEDS, AREA_DEST, AREA_CUTOFF) + tidy + records,
        "fieldline_points": lines + points,
        "fieldline_merged": lines + summary,
        "steady_vs_unsteady": lines + ", trail_ AS" + second + """, pair AS (
  SELECT seed_id, n, least(abs(a.x - b.x), 12 - abs(a.x - b.x)) AS dx, a.y - b.y AS dy, a.z - b.z AS dz FROM trace a JOIN trail b USING (seed_id, n))
SELECT seed_id, max(n) AS common_n, round(arg_max(sqrt(dx * dx + dy * dy + dz * dz), n), 6) AS distance FROM pair GROUP BY seed_id""",
        "backward_traces": back + points,
        "cloud_seeded_trace": rsql.traces_cte(GRID, cloud, MAX_LEN, True) + summary,
        "ray_accumulation": rays,
        "region_transport_matrix": region,
        "rk4_udf_endpoint": one_step + " SELECT seed_id, round(x, 6) AS x, round(y, 6) AS y, round(z, 6) AS z FROM trace WHERE n = 1",
        "trace_udtf": lines + points,
        "lockstep_fieldlines": rsql.traces_cte(GRID, rsql.field_seeds(GRID), 8, True) + summary,
    }


SQL = _sql()
