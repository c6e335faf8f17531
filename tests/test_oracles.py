"""Every registered query that has SQL, on the smallest tables; plans of the scans and joins that matter."""

import pytest
from conftest import SMALL, rows_of
from pyspark.sql import functions as F

from driftgrid.model import field as fields
from driftgrid.workloads import costs, plain, plain_sql, traced

CASES = {**{n: (f, plain_sql.SQL[n]) for n, f in plain.PLAIN.items() if n in plain_sql.SQL}, **{n: (f, traced.SQL[n]) for n, f in traced.TRACED.items() if n in traced.SQL}, **{n: (f, costs.SQL[n]) for n, f in costs.RUNS.items() if n in costs.SQL}}
SLOW = {"member_field_cells", "exchange_literal", "exchange_monthly_chained", "cloud_seeded_trace", "lockstep_fieldlines"}


@pytest.mark.parametrize("name", sorted(set(CASES) - SLOW))
def test_query_equals_sql(spark, duck, name):
    query, sql = CASES[name]
    assert rows_of(query(spark, SMALL).toPandas()) == rows_of(duck.sql(sql).df())


def test_queries_without_sql_run(spark):
    assert plain.eof_modes(spark, SMALL).count() == 672
    placed = {r.placement: r for r in costs.placement_comparison(spark, SMALL).collect()}
    assert len({r.hops for r in placed.values()}) == 1 and placed["round_robin"].blocks_moved == 0
    assert placed["flow_aligned"].crossing < placed["round_robin"].crossing  # what that placement is for
    assert all(0 <= r.crossing <= r.hops and 1 <= r.imbalance <= 4 for r in placed.values())


def test_repartition_by_hand(spark):
    """Two slabs whose visits lie at opposite ends of the box."""
    from driftgrid.model.halo import ghosted_cells
    from driftgrid.model.spec import Layout

    lay = Layout(4, 1, 1, 2, 12)
    visits = spark.createDataFrame([(0, 0, 6), (0, 1, 2), (0, 2, 2), (0, 3, 2), (1, 0, 2), (1, 1, 2), (1, 2, 2), (1, 3, 6)], "slab int, block_id int, visits long")
    first, second = costs.repartition_costs(spark, visits, lay, workers=2).orderBy("slab").collect()
    # blocks 0 | 1 2 3 in the first slab, 0 1 2 | 3 in the second, 0 1 | 2 3 over both
    assert (first.blocks_moved, first.field_bytes, second.blocks_moved) == (0, 0, 2)
    assert second.field_bytes == sum(ghosted_cells(costs.GRID, lay)[b] for b in (1, 2)) * 12 * 4 * 8 * 8
    assert (first.static_imbalance, first.dynamic_imbalance) == (8 / 6, 1.0) and (second.static_imbalance, second.dynamic_imbalance) == (8 / 6, 1.0)


def test_scans_are_pruned_and_filtered(spark):
    rows = fields.load(spark, SMALL, "lineitem").select("l_quantity", "l_tax").filter("l_quantity > 40")
    plan = rows._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,40.0)]" in plan and "ReadSchema: struct<l_quantity:double,l_tax:double>" in plan


def test_range_join_makes_no_product(spark):
    plan = plain.points_in_boxes(spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_spectrum_sums_and_reconstructs(spark):
    import numpy as np

    from driftgrid.baselines.statistics import eof
    from driftgrid.workloads.traced import pooled_field

    field = pooled_field(spark, SMALL)
    modes, scores, share, total = eof(field, "u", 24)
    assert np.isclose(share.sum(), 1.0)
    table = field.toPandas()
    a = table.pivot_table(index=["z", "y", "x"], columns="t", values="u")
    a = a.sub(a.mean(axis=1), axis=0)
    m = modes.toPandas().set_index(["z", "y", "x"]).loc[a.index].to_numpy()
    assert np.allclose(m @ scores.T, a.to_numpy(), atol=1e-8) and np.isclose((a.to_numpy() ** 2).sum(), total)


def test_difference_maps_mirror(spark):
    from driftgrid.analytics import teleconnect as tc

    p = tc.arrival_probability(traced.particles(spark, SMALL))
    a, b = tc.probability_difference(p, 0, 1), tc.probability_difference(p, 1, 0)
    j = a.select("x0", "y0", "month", "abs_diff", "winner").join(b.select("x0", "y0", "month", F.col("abs_diff").alias("d2"), F.col("winner").alias("w2")), ["x0", "y0", "month"])
    assert j.filter("abs_diff <> d2 or not (winner <=> w2)").isEmpty() and j.count() == a.count()
