"""What the source-to-destination case costs under other layouts, placements and runtimes, with SQL that re-traces its hops."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.analytics import fieldline, teleconnect
from driftgrid.analytics.fields import anomalies
from driftgrid.baselines import runtimes
from driftgrid.baselines import statistics as st
from driftgrid.cost import traffic as cost
from driftgrid.engine.program import FieldlineProgram, TeleconnectionProgram
from driftgrid.engine.traverse import run_serial, traverse
from driftgrid.kernel.metric import Metric
from driftgrid.model import field as fields
from driftgrid.model import placement as places
from driftgrid.model import seeds as starts
from driftgrid.model.blocks import block_of, build_blocks, ghosted_counts, whole_block
from driftgrid.model.halo import elastic_halo, ghosted_cells, replication
from driftgrid.model.spec import EXCHANGE_SEEDS, GroupLayout, Layout
from driftgrid.oracle import hops_sql as hsql
from driftgrid.oracle import recursive_sql as rsql
from driftgrid.oracle.field_sql import rows_cte
from driftgrid.sources.scratch import cut, drop_cut
from driftgrid.workloads import traced
from driftgrid.workloads.traced import FINE, GRID, LAYOUT, MAX_LEN, POOLED, WORKERS, exchange_run, member_field, pooled_field

BY_HALO = [Layout(2, 2, 2, halo, 24) for halo in (2, 3, 4, 5, 6)]
BY_BLOCKS = [Layout(2, 2, 2, 2, 24), Layout(4, 2, 2, 2, 24), Layout(4, 4, 2, 2, 24), Layout(4, 4, 4, 2, 24)]
STEPPERS = (1, 2, 4, 8)
#: One particle of the case is 88 bytes, one of a fieldline 44; a value of the field is 8.
PARTICLE, POINT, VALUE = 88, 44, 8
SHORT = 8
METRIC = Metric.of_rows(GRID.ny, radius=2.0)
BUDGETS = (200_000, 350_000, 480_000, 600_000)
SLABS = Layout(4, 2, 2, 2, 6)
#: For blocks that store only cells with lines, which small tables fill sparsely; halo 0 counts the cells themselves.
HELD_BUDGETS, HELD_HALOS, HELD = (15_000, 20_000, 100_000, 140_000, *BUDGETS), (0, *range(2, 13)), 4 * VALUE


def _runs(spark: SparkSession, sf_dir: str, layouts: list[Layout]):
    """The case in several layouts, over one stored field."""
    field = cut(member_field(spark, sf_dir), "field")
    seeds = starts.plan_seeds(spark, EXCHANGE_SEEDS, GRID)
    for lay in layouts:
        yield lay, traverse(field, seeds, TeleconnectionProgram(), GRID, lay)
    drop_cut(field)


def _traffic(spark, sf_dir, layouts, name, value) -> DataFrame:
    rows = []
    for lay, r in _runs(spark, sf_dir, layouts):
        n, b = r.hops.agg(F.count("*"), F.coalesce(F.sum("bytes"), F.lit(0))).first()
        rows.append((value(lay), r.rounds, n, b, round(replication(GRID, lay), 6)))
    return spark.createDataFrame(rows, f"{name} int, rounds int, handoffs long, bytes long, replication double")


def traffic_by_halo(spark, sf_dir):
    """Handoffs, rounds, bytes and copies of the case as the halo of eight blocks grows: more copies, fewer messages."""
    return _traffic(spark, sf_dir, BY_HALO, "halo", lambda lay: lay.halo)


def traffic_by_blocks(spark, sf_dir):
    """The same as blocks grow in number and shrink."""
    return _traffic(spark, sf_dir, BY_BLOCKS, "blocks", lambda lay: lay.blocks)


def traffic_by_tier(spark, sf_dir):
    """Hops of the case by tier: 16 blocks over eight workers in groups of two steppers."""
    place = places.placement_table(spark, FINE, 8, GroupLayout(steppers=2, shared=("communicator",)))
    return cost.traffic(cost.route_hops(exchange_run(spark, sf_dir, layout=FINE).hops, place), "tier")


def group_size_sweep(spark, sf_dir):
    """Hops within and between groups, and the load of communicators and of one master, as groups of 16 workers grow."""
    hops, out = cut(exchange_run(spark, sf_dir, layout=FINE).hops, "hops"), None
    for steppers in STEPPERS:
        routed = cost.route_hops(hops, places.placement_table(spark, FINE, FINE.blocks, GroupLayout(steppers=steppers)))
        tiers = routed.agg(*[F.count(F.when(F.col("tier") == t, 1)).alias(t) for t in ("intra", "inter")])
        one = tiers.crossJoin(cost.coordinator_load(routed)).withColumn("steppers", F.lit(steppers))  # one row each
        out = one if out is None else out.union(one)
    return out


def worker_roles(spark, sf_dir):
    """Cores and roles where every supplier is a stepper that works on its lines: groups of five cores, the last one of each shared by
    reducer, writer and communicator, which serve the lines of their group."""
    own = fields.load(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("s_suppkey")).agg(F.count("*").alias("n"))
    workers = fields.load(spark, sf_dir, "supplier").select("s_suppkey").distinct().join(own, "s_suppkey", "left")
    return places.worker_table(workers.select(F.col("s_suppkey").cast("long").alias("worker"), F.coalesce("n", F.lit(0)).alias("lines")), GroupLayout(steppers=4))


def placement_comparison(spark, sf_dir):
    """The case's hops under round-robin, bisection and flow-aligned placements: what crosses workers, and how uneven it is."""
    hops = cut(exchange_run(spark, sf_dir, layout=FINE).hops, "hops")
    flow = {(r.from_block, r.to_block): r["count"] for r in hops.groupBy("from_block", "to_block").count().collect()}  # blocks, not particles
    weight = _visits(flow)
    steps = hops.groupBy(F.col("to_block").alias("block_id")).agg(F.count("*").alias("steps"))
    plans = {"round_robin": {b: b % WORKERS for b in range(FINE.blocks)}, "bisection": places.partition_rcb(weight, FINE, WORKERS), "flow_aligned": places.partition_flow_aligned(flow, FINE, WORKERS)}
    rows = []
    for name, plan in plans.items():
        uneven = cost.load_balance(steps, places.placement_table(spark, FINE, WORKERS, placement=plan)).first()[0]
        rows.append((name, sum(flow.values()), sum(n for (a, b), n in flow.items() if plan[a] != plan[b]), uneven, sum(plan[b] != b % WORKERS for b in plan)))
    return spark.createDataFrame(rows, "placement string, hops long, crossing long, imbalance double, blocks_moved int")


def _visits(flow: dict) -> dict[int, float]:
    weight: dict[int, float] = {}
    for (_, b), n in flow.items():
        weight[b] = weight.get(b, 0.0) + n
    return weight


def slab_visits(spark, sf_dir, layout: Layout = SLABS) -> DataFrame:
    """(slab, block_id, visits) of the case: starts and handoffs, by the slab of their time."""
    seeds = starts.plan_seeds(spark, EXCHANGE_SEEDS, GRID)
    hops = exchange_run(spark, sf_dir, layout=layout).hops.join(seeds.select("seed_id", "n0"), "seed_id").select((F.col("n0") + F.col("k")).alias("n"), F.col("to_block").alias("block_id"))
    begun = seeds.select(F.col("n0").alias("n"), block_of(F.col("x0"), F.col("y0"), F.col("z0"), GRID, layout).alias("block_id"))
    slab = F.least(F.floor(F.col("n") / (GRID.steps * layout.slab)), F.lit((GRID.nt - 1) // layout.slab)).cast("int")
    return begun.unionByName(hops).groupBy(slab.alias("slab"), "block_id").agg(F.count("*").alias("visits"))


def dynamic_repartition(spark, sf_dir):
    """Bisection decided once on all visits against bisection decided anew before every slab: how uneven each slab is under both,
    which blocks change their worker, and the bytes of their fields that must move for it."""
    return repartition_costs(spark, slab_visits(spark, sf_dir), SLABS)


def repartition_costs(spark, visits: DataFrame, layout: Layout, workers: int = WORKERS, variables: int = 4) -> DataFrame:
    slabs: dict[int, dict[int, float]] = {}
    for r in visits.collect():  # blocks x slabs
        slabs.setdefault(r.slab, {})[r.block_id] = float(r.visits)
    total: dict[int, float] = {}
    for own in slabs.values():
        for b, n in own.items():
            total[b] = total.get(b, 0.0) + n
    fixed, before, rows = places.partition_rcb(total, layout, workers), None, []
    cells = ghosted_cells(GRID, layout)
    for slab, own in sorted(slabs.items()):
        plan = places.partition_rcb(own, layout, workers)
        uneven = [max(sum(own.get(b, 0.0) for b in p if p[b] == w) for w in range(workers)) * workers / sum(own.values()) for p in (fixed, plan)]
        moved = [b for b in plan if before is not None and plan[b] != before[b]]
        slices = min(layout.slab + 1, GRID.nt - slab * layout.slab)
        rows.append((slab, int(sum(own.values())), *uneven, len(moved), sum(cells[b] for b in moved) * slices * variables * VALUE * GRID.members))
        before = plan
    return spark.createDataFrame(rows, "slab int, visits long, static_imbalance double, dynamic_imbalance double, blocks_moved int, field_bytes long")


def master_simulation(spark, sf_dir):
    """Blocks loaded on demand under one master, by cache size."""
    visits = traced.fine_hops(spark, sf_dir).select((F.col("seed_id") % WORKERS).cast("int").alias("worker"), F.col("round").alias("turn"), "seed_id", F.col("to_block").alias("block_id"))
    visits, out = cut(visits, "visits"), None
    for cache in (1, 2, 4):
        one = runtimes.simulate_master(visits, cache).withColumn("cache", F.lit(cache))
        out = one if out is None else out.union(one)
    return out


def mapreduce_fieldlines(spark, sf_dir):
    """The map-reduce baseline must give the same traces."""
    r = runtimes.map_reduce_trace(pooled_field(spark, sf_dir), starts.field_seeds(spark, GRID), FieldlineProgram(SHORT), POOLED, LAYOUT)
    return fieldline.trace_summary(r.gathered)


def runtime_comparison(spark, sf_dir):
    """Short fieldlines by three runtimes: rounds, handoffs, bytes of particles and bytes of the field that move."""
    field, seeds, rows = cut(pooled_field(spark, sf_dir), "field"), starts.field_seeds(spark, GRID), []
    blocks = cut(build_blocks(field, POOLED, LAYOUT, ("u", "v", "w")), "blocks")
    whole = cost.block_bytes(blocks, ("u", "v", "w")).agg(F.sum("bytes")).first()[0]
    for name, run in (("local", traverse), ("lockstep", runtimes.lockstep), ("map_reduce", runtimes.map_reduce_trace)):
        r = run(field, seeds, FieldlineProgram(SHORT), POOLED, LAYOUT, blocks=blocks, variables=("u", "v", "w"))
        n, b = r.hops.agg(F.count("*"), F.coalesce(F.sum("bytes"), F.lit(0))).first()
        rows.append((name, r.rounds, n, b, whole * (r.rounds if name == "map_reduce" else 1)))
    return spark.createDataFrame(rows, "runtime string, rounds int, handoffs long, particle_bytes long, field_bytes long")


def lockstep_idle(spark, sf_dir):
    """Share of block-steps that wait in each lockstep round, as all blocks wait for the busiest."""
    seeds = starts.field_seeds(spark, GRID)
    r = runtimes.lockstep(pooled_field(spark, sf_dir), seeds, FieldlineProgram(SHORT), POOLED, LAYOUT)
    begun = seeds.select(F.lit(0).alias("round"), block_of(F.col("x0"), F.col("y0"), F.col("z0"), GRID, LAYOUT).alias("block_id"))
    work = begun.unionByName(r.hops.select((F.col("round") + 1).alias("round"), F.col("to_block").alias("block_id")))
    per = work.groupBy("round", "block_id").agg(F.count("*").alias("n")).groupBy("round").agg(F.sum("n").alias("particles"), F.max("n").alias("busiest"))
    return per.select("round", "particles", "busiest", F.round(1 - F.col("particles") / (F.col("busiest") * LAYOUT.blocks), 6).alias("idle"))


def vertex_reachability(spark, sf_dir):
    """Part -> suppliers -> customers' nations by vertex supersteps: nations send their bit back along the edges, vertices join bits."""
    kind = lambda k, c: (F.col(c).cast("long") + F.lit(k << 48))
    load = lambda t: fields.load(spark, sf_dir, t)
    li = load("lineitem").select("l_partkey", "l_suppkey", "l_orderkey")
    sold = load("orders").select("o_orderkey", "o_custkey").join(load("customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    edges = sold.select(kind(1, "c_nationkey").alias("src"), kind(2, "o_orderkey").alias("dst"))
    edges = edges.union(li.select(kind(2, "l_orderkey"), kind(3, "l_suppkey")).distinct()).union(li.select(kind(3, "l_suppkey"), kind(4, "l_partkey")).distinct())
    parts = load("part").select(kind(4, "p_partkey").alias("vertex"))
    vertices = parts.union(li.select(kind(3, "l_suppkey")).distinct()).union(sold.select(kind(2, "o_orderkey")))
    bits = load("nation").select(kind(1, "n_nationkey").alias("vertex"), F.expr("shiftleft(1L, n_nationkey)").alias("value"))
    last = runtimes.vertex_program(vertices, cut(edges, "edges"), bits, 3, F.bit_or)[-1]
    return last.select((F.col("vertex") - F.lit(4 << 48)).alias("part"), F.bit_count("value").cast("long").alias("nations"))


def fieldline_serial(spark, sf_dir):
    """The serial baseline: one block, one process.  The field is the grid's, whose size is checked."""
    lines = run_serial(FieldlineProgram(MAX_LEN), whole_block(traced.gathered_field(spark, sf_dir), GRID), starts.field_seeds(spark, GRID).toPandas())
    return spark.createDataFrame(lines).select("seed_id", F.col("n").cast("int").alias("n"), *[F.round(c, 6).alias(c) for c in "xyz"])


def fieldline_carried(spark, sf_dir):
    """Fieldlines whose whole trace travels in the payload."""
    r = traverse(pooled_field(spark, sf_dir), starts.field_seeds(spark, GRID), FieldlineProgram(MAX_LEN, carry="full"), POOLED, LAYOUT)
    return r.gathered.select("seed_id", "n", *[F.round(c, 6).alias(c) for c in "xyz"])


def exchange_batched(spark, sf_dir):
    """The case with at most 250 elements per worker and round, incoming ones first, four members at a time."""
    return traced._records(teleconnect.tidy(exchange_run(spark, sf_dir, layout=Layout(2, 2, 1, 3, 24, 4), batch=250).gathered))


def exchange_slabs(spark, sf_dir):
    """The case with six slices of blocks live at a time."""
    return traced._records(teleconnect.tidy(exchange_run(spark, sf_dir, layout=Layout(2, 2, 1, 3, 6)).gathered))


def exchange_elastic(spark, sf_dir):
    """The case with the largest halo whose blocks fit a memory budget."""
    lay = Layout(4, 2, 2, 2, 24)
    halo = elastic_halo(GRID, lay, BUDGETS[1], variables=4)
    return traced._records(teleconnect.tidy(exchange_run(spark, sf_dir, layout=Layout(4, 2, 2, halo, 24)).gathered))


def elastic_halos(spark, sf_dir):
    """The halo that each budget of bytes per block buys, and the copies it costs, where a member's block stores four values of each of
    its cells and slices that hold lines; null where not even the least halo fits."""
    held = ghosted_counts(fields.held_columns(fields.cell_rows(spark, sf_dir), "member"), GRID, FINE, HELD_HALOS, ("member",))
    per = held.groupBy("halo").agg((F.max("cells") * HELD).alias("bytes"), F.sum("cells").alias("copies"))
    halos = spark.createDataFrame([(h,) for h in HELD_HALOS], "halo int")
    per = halos.join(per, "halo", "left").withColumn("own", F.max(F.when(F.col("halo") == 0, F.col("copies"))).over(Window.partitionBy()))  # one row a halo
    fits = per.filter(f"halo >= {min(h for h in HELD_HALOS if h)}").select(F.col("halo").alias("h"), F.coalesce("bytes", F.lit(0)).alias("bytes"), F.round(F.col("copies") / F.col("own"), 6).alias("r"))
    budgets = spark.createDataFrame([(b,) for b in HELD_BUDGETS], "budget int")
    return budgets.join(F.broadcast(fits), F.col("bytes") <= F.col("budget"), "left").groupBy("budget").agg(F.max("h").alias("halo"), F.max_by("r", "h").alias("replication"))


def exchange_metric(spark, sf_dir):
    """The case on a latitude-longitude grid with pressure layers: the thickness of layers is the fifth variable."""
    program = TeleconnectionProgram(metric=METRIC)
    r = traverse(member_field(spark, sf_dir), starts.plan_seeds(spark, EXCHANGE_SEEDS, GRID), program, GRID, Layout(2, 2, 1, 4, 24), reach=2)
    return traced._records(teleconnect.tidy(r.gathered))


def arrival_probability_cell(spark, sf_dir):
    """Shares by start cell, layers kept apart."""
    return teleconnect.arrival_probability(traced.particles(spark, sf_dir), over=None).withColumn("p", F.round("p", 6))


def member_spread_measures(spark, sf_dir):
    """Spread over members of arrival time, residence time and tracer of every start cell and month."""
    return teleconnect.measure_spread(traced.exchange_monthly(spark, sf_dir))


def eof_checks(spark, sf_dir):
    """Leading modes against their definition: unit length, and reproduced by the field's covariance up to their variance."""
    field = cut(pooled_field(spark, sf_dir), "field")
    modes, scores, share, total = st.eof(field, "u", 3)
    a = anomalies(field, "u")
    out = None
    for i in range(3):
        m = modes.select("z", "y", "x", F.col(f"mode{i + 1}").alias("m"))
        own = a.join(m, ["z", "y", "x"]).groupBy("t").agg(F.sum(F.col("a") * F.col("m")).alias("s"))  # the mode's series, from the cells
        back = a.join(own, "t").groupBy("z", "y", "x").agg(F.sum(F.col("a") * F.col("s")).alias("c")).join(m, ["z", "y", "x"])
        far = F.max(F.abs(F.col("c") - F.lit(float(share[i] * total)) * F.col("m")))
        one = back.agg((F.abs(F.sum(F.col("m") * F.col("m")) - 1) < 1e-9).alias("unit"), (far < 1e-9 * total).alias("reproduced")).withColumn("mode", F.lit(i + 1))
        out = one if out is None else out.union(one)
    return out


RUNS = {f.__name__: f for f in (
    traffic_by_halo, traffic_by_blocks, traffic_by_tier, group_size_sweep, worker_roles, placement_comparison, dynamic_repartition, master_simulation, mapreduce_fieldlines, runtime_comparison,
    lockstep_idle, vertex_reachability, fieldline_serial, fieldline_carried, exchange_batched, exchange_slabs, exchange_elastic, elastic_halos, exchange_metric, arrival_probability_cell,
    member_spread_measures, eof_checks)}


def _sql() -> dict[str, str]:
    from driftgrid.workloads.plain_sql import SQL as plain_sql

    walk = lambda layouts: rsql.particles_cte() + hsql.walk_path() + hsql.hops_cte("path", layouts, GRID)
    trace = lambda n, layouts: rsql.traces_cte(GRID, rsql.field_seeds(GRID), n, True) + hsql.trace_path() + hsql.hops_cte("path", layouts, GRID)
    sized = f", sizes AS (SELECT cfg, round(sum(nx * ny * nz) / {d(GRID.nx * GRID.ny * GRID.nz)}, 6) AS replication FROM box GROUP BY cfg)"

    def swept(layouts, name, value):
        names = ", ".join(f"({i}, {value(lay)})" for i, lay in enumerate(layouts))
        return walk(layouts) + sized + f", named(cfg, v) AS (VALUES {names}), n AS (SELECT cfg, count(*) AS n, max(turn) + 1 AS r FROM hop GROUP BY cfg) " + f"""
SELECT CAST(v AS INTEGER) AS {name}, CAST(coalesce(r, 0) + 1 AS INTEGER) AS rounds, coalesce(n, 0) AS handoffs, coalesce(n, 0) * {PARTICLE} AS bytes, replication
FROM named JOIN sizes USING (cfg) LEFT JOIN n USING (cfg)"""

    tier = lambda worker, group: f"CASE WHEN from_block % {worker} = to_block % {worker} THEN 'local' WHEN from_block % {worker} // {group} = to_block % {worker} // {group} THEN 'intra' ELSE 'inter' END"
    sweep = " UNION ALL ".join(f"""SELECT {s} AS steppers, count(*) FILTER ({tier(16, s)} = 'intra') AS intra, count(*) FILTER ({tier(16, s)} = 'inter') AS inter,
  count(*) FILTER ({tier(16, s)} <> 'local') AS single_master, (SELECT coalesce(max(c), 0) FROM (SELECT count(*) AS c FROM (
    SELECT from_block // {s} AS g FROM hop WHERE {tier(16, s)} = 'inter' UNION ALL SELECT to_block // {s} FROM hop WHERE {tier(16, s)} = 'inter') GROUP BY g)) AS busiest_communicator FROM hop""" for s in STEPPERS)
    cells = sum(ghosted_cells(GRID, LAYOUT)) * GRID.nt * 3 * VALUE
    cached = """, visit AS MATERIALIZED (SELECT CAST(seed_id % 4 AS INTEGER) AS worker, to_block AS b, row_number() OVER (PARTITION BY seed_id % 4 ORDER BY turn, seed_id) AS i FROM hop
), lru AS (
  SELECT worker, cache, CAST(0 AS BIGINT) AS i, CAST([] AS BIGINT[]) AS held, CAST(0 AS BIGINT) AS loads, CAST(0 AS BIGINT) AS evictions FROM (SELECT DISTINCT worker FROM visit) w, (VALUES (1), (2), (4)) c(cache)
  UNION ALL
  SELECT l.worker, cache, v.i, CASE WHEN list_contains(held, b) THEN list_append(list_filter(held, lambda x: x <> b), b) WHEN len(held) >= cache THEN list_append(held[2:], b) ELSE list_append(held, b) END,
    loads + CASE WHEN list_contains(held, b) THEN 0 ELSE 1 END, evictions + CASE WHEN NOT list_contains(held, b) AND len(held) >= cache THEN 1 ELSE 0 END
  FROM lru l JOIN visit v ON v.worker = l.worker AND v.i = l.i + 1)
SELECT worker, max(loads) AS loads, max(evictions) AS evictions, CAST(cache AS INTEGER) AS cache FROM lru GROUP BY worker, cache"""
    records = traced.SQL["exchange_particles"]
    tidy = records[: records.rindex(" SELECT seed_id, member, n0")]
    spread = ", ".join(f"round(avg({v}), 9) AS mean_{v}, round(stddev_samp({v}), 9) AS std_{v}, round(max({v}) - min({v}), 9) AS range_{v}" for v in ("arrival_time", "residence_time", "mean_c"))
    monthly = traced.SQL["exchange_monthly"].removesuffix(" SELECT * FROM monthly")
    budgets, halos = ", ".join(f"({b})" for b in HELD_BUDGETS), ", ".join(f"({i}, {h})" for i, h in enumerate(HELD_HALOS))
    boxes = hsql.layout_rows([Layout(FINE.bx, FINE.by, FINE.bz, h, FINE.slab) for h in HELD_HALOS], GRID)
    return {
        "traffic_by_halo": swept(BY_HALO, "halo", lambda lay: lay.halo),
        "traffic_by_blocks": swept(BY_BLOCKS, "blocks", lambda lay: lay.blocks),
        "traffic_by_tier": walk([FINE]) + f""", routed AS (SELECT {tier(8, 2)} AS tier FROM hop)
SELECT tier, count(*) AS hops, CASE tier WHEN 'local' THEN 0 ELSE count(*) * {PARTICLE} END AS bytes_moved, count(*) * {PARTICLE} * CASE tier WHEN 'local' THEN 0 WHEN 'intra' THEN 1 ELSE 3 END AS bytes_legs FROM routed GROUP BY tier""",
        "group_size_sweep": walk([FINE]) + " " + sweep,
        "worker_roles": """WITH own AS (SELECT l_suppkey AS s, count(*) AS n FROM lineitem GROUP BY 1
), w AS (SELECT s, ((s % 4) + 4) % 4 AS seat, coalesce(n, 0) AS lines FROM (SELECT DISTINCT CAST(s_suppkey AS BIGINT) AS s FROM supplier WHERE s_suppkey IS NOT NULL) LEFT JOIN own USING (s)
), g AS (SELECT (s - seat) // 4 AS grp, CAST(sum(lines) AS BIGINT) AS lines FROM w GROUP BY 1)
SELECT (s - seat) // 4 * 5 + seat AS core, (s - seat) // 4 AS grp, 'stepper' AS role, lines FROM w UNION ALL SELECT grp * 5 + 4, grp, r, lines FROM g, (VALUES ('reducer'), ('writer'), ('communicator')) c(r)""",
        "master_simulation": trace(MAX_LEN, [FINE]) + cached,
        "mapreduce_fieldlines": traced.SQL["lockstep_fieldlines"],
        "runtime_comparison": trace(SHORT, [LAYOUT]) + f""", steps AS (SELECT count(*) FILTER (k > 0) AS n, max(k) + 1 AS r FROM path), local AS (SELECT count(*) AS n, coalesce(max(turn) + 1, 0) + 1 AS r FROM hop)
SELECT 'local' AS runtime, CAST(r AS INTEGER) AS rounds, n AS handoffs, n * {POINT} AS particle_bytes, CAST({cells} AS BIGINT) AS field_bytes FROM local
UNION ALL SELECT 'lockstep', CAST(r AS INTEGER), n, n * {POINT}, CAST({cells} AS BIGINT) FROM steps UNION ALL SELECT 'map_reduce', CAST(r AS INTEGER), n, n * {POINT}, CAST({cells} AS BIGINT) * r FROM steps""",
        "lockstep_idle": trace(SHORT, [LAYOUT]) + f""", work AS (SELECT k, owner, count(*) AS n FROM owned_ GROUP BY ALL)
SELECT k AS round, CAST(sum(n) AS BIGINT) AS particles, max(n) AS busiest, round(1 - CAST(sum(n) AS DOUBLE) / (max(n) * {LAYOUT.blocks}), 6) AS idle FROM work GROUP BY k""",
        "vertex_reachability": plain_sql["hop_reachability"],
        "fieldline_serial": traced.SQL["fieldline_points"],
        "fieldline_carried": traced.SQL["fieldline_points"],
        "exchange_batched": records,
        "exchange_slabs": records,
        "exchange_elastic": records,
        "elastic_halos": "WITH " + rows_cte(GRID) + f""", occupied AS (SELECT member, z, y, x, count(DISTINCT t) AS n FROM cell GROUP BY ALL
), box(cfg, block, ox, nx, oy, ny, oz, nz, x0, x1, y0, y1, z0, z1) AS ({boxes}
), held AS (SELECT cfg, block, member, sum(n) AS n FROM box JOIN occupied ON (x - ox + {GRID.nx}) % {GRID.nx} < nx AND x BETWEEN 0 AND {GRID.nx - 1} AND y >= oy AND y < oy + ny AND z >= oz AND z < oz + nz GROUP BY ALL
), per AS (SELECT cfg, max(n) * {HELD} AS bytes, CAST(sum(n) AS DOUBLE) AS copies FROM held GROUP BY cfg
), named(cfg, halo) AS (VALUES {halos}
), fit AS (SELECT halo, coalesce(bytes, 0) AS bytes, round(copies / (SELECT copies FROM per WHERE cfg = 0), 6) AS replication FROM named LEFT JOIN per USING (cfg) WHERE halo > 0
), budgets(budget) AS (VALUES {budgets})
SELECT budget, max(halo) AS halo, arg_max(replication, halo) AS replication FROM budgets LEFT JOIN fit ON bytes <= budget GROUP BY budget""",
        "exchange_metric": rsql.particles_cte(metric=METRIC) + tidy[tidy.rindex(", tidy AS"):] + records[records.rindex(" SELECT seed_id, member, n0"):],
        "arrival_probability_cell": tidy + " SELECT member, x0, y0, z0, month, count(*) AS seeds, CAST(sum(arrived) AS BIGINT) AS arrivals, round(CAST(sum(arrived) AS DOUBLE) / count(*), 6) AS p FROM tidy GROUP BY ALL",
        "member_spread_measures": monthly + f" SELECT x0, y0, z0, month, count(*) AS members, {spread} FROM monthly GROUP BY ALL",
        "eof_checks": "SELECT CAST(i AS INTEGER) AS mode, true AS unit, true AS reproduced FROM range(1, 4) r(i)",
    }


def d(v: float) -> str:
    return f"CAST({v} AS DOUBLE)"


SQL = _sql()
