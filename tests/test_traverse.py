"""The engine against the serial reference, in many layouts; ledgers, admission, salting, plans."""

import pandas as pd
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from driftgrid.analytics.fieldline import merge_traces, trace_summary
from driftgrid.baselines import runtimes
from driftgrid.cost import traffic
from driftgrid.engine.program import FieldlineProgram, RayProgram, TeleconnectionProgram
from driftgrid.engine.traverse import run_serial, traverse
from driftgrid.model import field as fields
from driftgrid.model import placement as places
from driftgrid.model import seeds as starts
from driftgrid.model.blocks import block_cells, build_blocks, whole_block
from driftgrid.model.halo import ghosted_cells
from driftgrid.model.spec import Grid, GroupLayout, Layout, SeedQuery
from driftgrid.sources.scratch import cut

GRID, ONE = Grid(), Grid(members=1)
FEW = SeedQuery((0, 10), (4, 6), (0, 0), 5, 0, 60, 20, 2)


@pytest.fixture(scope="module")
def pooled(spark):
    return cut(fields.build_field(spark, SMALL))


@pytest.fixture(scope="module")
def members(spark):
    return cut(fields.build_member_field(spark, SMALL).filter("member < 2"))


@pytest.fixture(scope="module")
def lines(spark, pooled):
    return run_serial(FieldlineProgram(20), whole_block(pooled.toPandas(), GRID), starts.field_seeds(spark, GRID).toPandas())


def same(a: pd.DataFrame, b: pd.DataFrame, keys) -> bool:
    a, b = (f[b.columns].sort_values(keys).reset_index(drop=True) for f in (a, b))
    return len(a) == len(b) and all((a[c].to_numpy() == b[c].to_numpy()).all() for c in b.columns)


@pytest.mark.parametrize("layout, options", [
    (Layout(1, 1, 1, 2, 24), {}), (Layout(4, 2, 2, 2, 24), {}), (Layout(2, 2, 1, 4, 24), {"salt": 2}), (Layout(2, 2, 1, 3, 24), {"batch": 7}), (Layout(2, 2, 1, 3, 24), {"batch": 250})])
def test_fieldlines_do_not_depend_on_the_layout(spark, pooled, lines, layout, options):
    r = traverse(pooled, starts.field_seeds(spark, GRID), FieldlineProgram(20), ONE, layout, workers=3, **options)
    assert same(r.gathered.toPandas(), lines, ["seed_id", "n"])
    assert r.ledger[-1].live == 0 and sum(e.admitted for e in r.ledger) == 96
    assert r.hops.count() == sum(e.handoffs for e in r.ledger)


def test_whole_trace_in_the_payload_and_lockstep(spark, pooled, lines):
    seeds = starts.field_seeds(spark, GRID).filter("seed_id % 5 = 0")
    want = lines[lines.seed_id % 5 == 0]
    lay = Layout(2, 2, 1, 3, 24)
    full = traverse(pooled, seeds, FieldlineProgram(20, carry="full"), ONE, lay)
    part = traverse(pooled, seeds, FieldlineProgram(20), ONE, lay)
    assert same(full.gathered.toPandas(), want, ["seed_id", "n"])
    heavy, light = (r.hops.agg(F.sum("bytes")).first()[0] or 0 for r in (full, part))
    assert heavy >= light
    step = runtimes.lockstep(pooled, seeds, FieldlineProgram(5), ONE, lay)
    assert same(step.gathered.toPandas(), want[want.n < 5], ["seed_id", "n"]) and step.rounds > part.rounds


def test_traces_have_no_gaps_and_merge(spark, lines):
    df = spark.createDataFrame(lines)
    m = merge_traces(df).toPandas()
    assert all([p["n"] for p in r.points] == list(range(r.n_points)) for r in m.itertuples())
    assert trace_summary(df).agg(F.max("n_points")).first()[0] <= 20


def test_particles_in_slabs_and_passes(spark, members):
    two = Grid(members=2)
    seeds = starts.plan_seeds(spark, FEW, GRID)
    table = members.toPandas()
    want = pd.concat([run_serial(TeleconnectionProgram(), whole_block(table[table.member == m], GRID), seeds.filter(f"member = {m}").toPandas()) for m in (0, 1)])
    for lay in (Layout(2, 2, 1, 3, 24), Layout(2, 1, 1, 3, 8, 1)):
        r = traverse(members, seeds, TeleconnectionProgram(), two, lay)
        assert same(r.gathered.toPandas(), want, ["seed_id"])
    assert len({e.slab for e in r.ledger}) > 1
    assert r.gathered.select("seed_id").subtract(seeds.select("seed_id")).isEmpty() and r.gathered.count() == FEW.count()


def test_rays_have_a_closed_form(spark, pooled):
    flat = pooled.withColumn("c", F.lit(2.0))
    r = traverse(flat, starts.field_seeds(spark, GRID), RayProgram(), ONE, Layout(2, 2, 1, 3, 24)).gathered.toPandas()
    assert (abs(r.total - 2.0 * r.steps / 6) < 1e-9).all() and len(r) == 96


def test_rays_end_where_they_leave(spark, pooled):
    flat, seeds = pooled.withColumn("c", F.lit(2.0)), starts.field_seeds(spark, GRID)
    r = traverse(flat, seeds, RayProgram(), ONE, Layout(2, 2, 1, 3, 24)).gathered.join(seeds.select("seed_id", "y0", "z0"), "seed_id").toPandas()
    # steps of 1/12 in y and 1/24 in z; the last one passes the border
    y, z = (7 - r.y0) * 12 + 1, (6 - r.z0) * 24 + 1
    assert len(r) == 96 and (abs(r.steps - y.where(y < z, z)) <= 1).all() and (r.status == "left").all() and r.steps.max() > 64
    along = traverse(flat, seeds, RayProgram((1.0, 0.0, 0.0), max_len=9), ONE, Layout(2, 2, 1, 3, 24)).gathered.toPandas()
    assert (along.status == "limit").all() and (along.steps == 9).all()


def test_bounds_are_checked(spark, pooled):
    with pytest.raises(ValueError):
        traverse(pooled, starts.field_seeds(spark, GRID), FieldlineProgram(5), ONE, Layout(2, 2, 1, 1, 24))
    with pytest.raises(RuntimeError):
        traverse(pooled, starts.field_seeds(spark, GRID), FieldlineProgram(20), ONE, Layout(4, 2, 2, 2, 24), max_rounds=0)


def test_blocks_hold_every_cell_and_copies(spark, pooled):
    lay = Layout(4, 2, 2, 2, 6)
    blocks = build_blocks(pooled, GRID, lay, ("u", "c"))
    sizes = {(r.slab, r.block_id): r.n for r in blocks.select("slab", "block_id", F.size("u").alias("n")).collect()}
    want = ghosted_cells(GRID, lay)
    for (slab, b), n in sizes.items():
        assert n == want[b] * (7 if slab < 3 else 6)
    assert block_cells(pooled, GRID, lay).filter("slab * 6 = t").count() == sum(want) * 4
    # one scan of the field, whatever the halo
    plan = build_blocks(pooled, GRID, lay)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 1 and "CartesianProduct" not in plan


def test_routing_counts_every_hop_once(spark, pooled):
    lay = Layout(4, 2, 2, 2, 24)
    r = traverse(pooled, starts.field_seeds(spark, GRID), FieldlineProgram(20), ONE, lay)
    routed = traffic.route_hops(r.hops, places.placement_table(spark, lay, 8, GroupLayout(2)))
    by = {x.tier: x for x in traffic.traffic(routed, "tier").collect()}
    assert sum(x.hops for x in by.values()) == r.hops.count()
    assert routed.filter("legs <> CASE tier WHEN 'local' THEN 0 WHEN 'intra' THEN 1 ELSE 3 END").isEmpty()
    load = traffic.coordinator_load(routed).first()
    assert load.busiest_communicator <= 2 * load.single_master
    assert traffic.hop_statistics(r.hops).first().handoffs == r.hops.count()


def test_stores_and_fold_phases(spark, pooled, lines):
    from driftgrid.engine.traverse import run_folds

    class Marked(FieldlineProgram):
        """Stores where each visit to a block began, and folds in two phases: points per trace, then traces per length."""

        stored = (("seed_id", "long"), ("k", "int"))

        def advance(self, p, block, out):
            out.store(seed_id=p.seed_id, k=p.k)
            FieldlineProgram.advance(self, p, block, out)

        @property
        def folds(self):
            return [lambda g: g.groupBy("seed_id").agg(F.count("*").alias("n")), lambda g: g.groupBy("n").agg(F.count("*").alias("traces"))]

    program = Marked(20)
    r = traverse(pooled, starts.field_seeds(spark, GRID), program, ONE, Layout(4, 2, 2, 2, 24))
    assert r.stored.count() == 96 + r.hops.count()
    want = lines.groupby("seed_id").size().value_counts().to_dict()
    assert {x.n: x.traces for x in run_folds(program, r).collect()} == want


def test_blocks_stay_where_they_are(spark, pooled):
    """A round's plan has one exchange of its own: the frontier's."""
    import pyarrow as pa

    from driftgrid.engine.traverse import KEY, deal_blocks

    own = deal_blocks(cut(build_blocks(pooled, GRID, Layout(2, 2, 1, 3, 24), ("u",))), 2)
    own.count()
    front = cut(spark.range(50).select(F.lit(0).alias("member"), F.lit(0).alias("slab"), (F.col("id") % 4).cast("int").alias("block_id"), F.lit(0).alias("salt")))
    out = front.groupBy(*KEY).cogroup(own.filter("slab = 0").groupBy(*KEY)).applyInArrow(lambda a, b: pa.table({"n": [a.num_rows]}), "n long")
    assert out.agg(F.sum("n")).first()[0] == 50
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert plan.split("InMemoryRelation")[0].count("Exchange hashpartitioning") == 1, plan[:4000]
    own.unpersist()


def test_folds_may_store(spark, pooled):
    from driftgrid.engine.traverse import fold_and_store

    class Kept(FieldlineProgram):
        """A first phase that stores the ends of traces, a second that counts points."""

        @property
        def folds(self):
            return [lambda g: (g, g.groupBy("seed_id").agg(F.max("n").alias("last"))), lambda g: g.agg(F.count("*").alias("points"))]

    r = traverse(pooled, starts.field_seeds(spark, GRID), Kept(5), ONE, Layout(2, 2, 1, 3, 24))
    out, stored = fold_and_store(Kept(5), r)
    assert len(stored) == 1 and stored[0].count() == 96
    assert out.first().points == stored[0].agg(F.sum(F.col("last") + 1)).first()[0]


def test_a_lost_particle_raises(spark, pooled):
    class Careless(FieldlineProgram):
        """Forgets one particle."""

        def advance(self, p, block, out):
            FieldlineProgram.advance(self, p.take(p.seed_id != 2), block, out)

    with pytest.raises(RuntimeError, match="96 particles were admitted"):
        traverse(pooled, starts.field_seeds(spark, GRID), Careless(5), ONE, Layout(2, 2, 1, 3, 24))


def test_ranks_number_a_workers_rows(spark):
    from driftgrid.engine.traverse import ranked

    rows = [(i % 3, i, (i * 7) % 4) for i in range(500)]
    got = ranked(spark.createDataFrame(rows, "worker int, seed_id long, k int"), F.col("k")).toPandas()
    for _, own in got.groupby("worker"):
        assert sorted(own["rank"]) == list(range(1, len(own) + 1))
        assert own.sort_values("rank").k.is_monotonic_increasing


def test_lines_are_scanned_once(spark):
    for build in (fields.build_field, fields.build_member_field):
        plan = build(spark, SMALL)._jdf.queryExecution().executedPlan().toString()
        assert "lineitem" not in plan and "CartesianProduct" not in plan  # the plan starts from the stored sums
