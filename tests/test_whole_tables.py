"""Queries that must answer for whole tables, held against counts made here."""

import numpy as np
import pandas as pd
import pytest
from conftest import MIDDLE, SMALL

from driftgrid.cost import traffic
from driftgrid.cost.epochs import EXAMPLE_GROUPS, EXAMPLE_HOPS, simulate
from driftgrid.model import placement as places
from driftgrid.model import seeds as starts
from driftgrid.model.spec import EXCHANGE_SEEDS, GroupLayout, SeedQuery
from driftgrid.workloads import costs, plain


def lines_by_cell(folder):
    """Lines by (member, t, z, y, x), as one array."""
    li = pd.read_parquet(f"{folder}/lineitem.parquet").merge(pd.read_parquet(f"{folder}/part.parquet"), left_on="l_partkey", right_on="p_partkey")
    t = ((li.l_shipdate - pd.Timestamp("1995-01-02")).dt.days // 105).clip(0, 23)
    n = np.zeros((8, 24, 7, 8, 12), np.int64)
    np.add.at(n, (li.l_orderkey % 8, t, li.l_linenumber - 1, (li.p_size - 1) * 8 // 50, li.l_partkey % 12), 1)
    return n


def ghosted_sums(a, parts, halo):
    """Sums of a[..., z, y, x] over every block with its halo: x goes round, y and z end."""
    edges = lambda n, b: [(n * i // b, n * (i + 1) // b) for i in range(b)]
    inside = lambda lo, hi, n: range(max(0, lo - halo), min(n, hi + halo))
    around = lambda lo, hi: sorted({x % 12 for x in range(lo - halo, hi + halo)})
    bx, by, bz = parts
    return np.stack([a[..., inside(*z, 7), :, :][..., inside(*y, 8), :][..., around(*x)].sum((-1, -2, -3)) for z in edges(7, bz) for y in edges(8, by) for x in edges(12, bx)])


def test_payload_carries_every_row(spark):
    got = plain.payload_traffic(spark, MIDDLE).toPandas()
    docs, pages = (pd.read_parquet(f"{MIDDLE}/{t}.parquet") for t in ("documents", "pages"))
    assert got.n.sum() == len(docs) and got.chars.sum() == docs.text.str.len().sum() and got.html_chars.sum() == pages.html.str.len().sum()
    want = docs.assign(member=docs.doc_id % EXCHANGE_SEEDS.members).groupby("member").size()
    assert got.set_index("member").n.to_dict() == want.to_dict()


def test_every_part_is_followed(spark):
    li, o, c, part = (pd.read_parquet(f"{SMALL}/{t}.parquet") for t in ("lineitem", "orders", "customer", "part"))
    sold = li.merge(o, left_on="l_orderkey", right_on="o_orderkey").merge(c, left_on="o_custkey", right_on="c_custkey")
    nations = sold.groupby("l_suppkey").c_nationkey.agg(set)
    suppliers = li[li.l_partkey.isin(part.p_partkey)].groupby("l_partkey").l_suppkey.agg(set)
    want = {p: len(set().union(*(nations.get(x, set()) for x in s))) for p, s in suppliers.items()}
    got = {r.part: r.nations for r in plain.hop_reachability(spark, SMALL).collect()}
    assert got == {p: n for p, n in want.items() if n}


@pytest.mark.parametrize("folder", [SMALL, MIDDLE])
def test_budgets_buy_halos_of_stored_cells(spark, folder):
    held = (lines_by_cell(folder) > 0).sum(1)
    want = {}
    for budget in costs.HELD_BUDGETS:
        sums = {h: ghosted_sums(held, (4, 2, 2), h) for h in range(2, 13)}
        fits = [h for h in sums if sums[h].max() * 32 <= budget]
        want[budget] = (max(fits), round(sums[max(fits)].sum() / held.sum(), 6)) if fits else (None, None)
    got = {r.budget: (r.halo, r.replication) for r in costs.elastic_halos(spark, folder).collect()}
    assert got == want and len({h for h, _ in want.values()}) > 2


def test_orders_pass_suppliers_as_simulated(spark):
    li = pd.read_parquet(f"{SMALL}/lineitem.parquet").sort_values(["l_orderkey", "l_linenumber", "l_suppkey"])
    chains = (li.l_suppkey % 4).groupby(li.l_orderkey).agg(list).to_dict()
    run = simulate(chains, EXAMPLE_GROUPS, batch=10**9)
    got = plain.epoch_example(spark, SMALL).collect()
    assert sorted((r.epoch, r.seed_id, r.from_worker, r.to_worker, r.tier) for r in got) == sorted(run.deliveries)
    assert len(got) == len(li) - li.l_orderkey.nunique() and all(r.usable - r.epoch == 1 + (r.tier == "inter") for r in got)


def test_two_epochs_made_by_hand(spark):
    chains = {0: [0, 2], 1: [0, 1, 3], 2: [2, 1], 3: [2, 3, 2], 4: [1], 5: [None, 2], None: [0, 1]}
    visits = spark.createDataFrame([(s, i, b) for s, c in chains.items() for i, b in enumerate(c)], "seed_id int, i int, block_id int")
    place = spark.createDataFrame([(w, w, g) for w, g in EXAMPLE_GROUPS.items()], "block_id int, worker int, grp int")
    got = traffic.chain_epochs(visits, place, "i").collect()
    assert sorted((r.epoch, r.seed_id, r.from_worker, r.to_worker) for r in got) == EXAMPLE_HOPS
    assert {(r.epoch, r.seed_id): (r.tier, r.legs, r.usable) for r in got}[2, 1] == ("inter", 3, 4)


def test_ghosted_blocks_hold_lines(spark, tmp_path):
    n = lines_by_cell(SMALL).sum(0)
    cells, lines = ghosted_sums((n > 0).sum(0), (4, 4, 4), 1), ghosted_sums(n.sum(0), (4, 4, 4), 1)
    got = {r.block_id: (r.cells, r.lines) for r in plain.ghosted_block_sizes(spark, SMALL).collect()}
    assert got == {b: (cells[b], lines[b]) for b in range(64)} and len(set(lines)) > 8
    few = pd.read_parquet(f"{SMALL}/lineitem.parquet").query("l_linenumber == 1")
    few.to_parquet(f"{tmp_path}/lineitem.parquet", coerce_timestamps="us", index=False)
    pd.read_parquet(f"{SMALL}/part.parquet").to_parquet(f"{tmp_path}/part.parquet", index=False)
    got = {r.block_id: (r.cells, r.lines) for r in plain.ghosted_block_sizes(spark, str(tmp_path)).collect()}
    assert len(got) == 64 and sum(v == (0, 0) for v in got.values()) == 32  # blocks of the upper layers hold nothing, and are there


def test_efficiency_of_dealt_lines(spark, tmp_path):
    lines = ghosted_sums(lines_by_cell(SMALL).sum((0, 1)), (4, 4, 4), 0)
    busiest = {p: max(lines[w::p].sum() for w in range(p)) for p in (1, 2, 4, 8, 16, 32, 64)}
    got = {r.processes: (r.busiest, r.efficiency) for r in plain.scaling_efficiency(spark, SMALL).collect()}
    assert got == {p: (n, round(busiest[p // 2] / (2 * n), 6) if p > 1 else None) for p, n in busiest.items()}
    assert busiest[1] == len(pd.read_parquet(f"{SMALL}/lineitem.parquet"))
    for t in ("lineitem", "part"):
        spark.read.parquet(f"{SMALL}/{t}.parquet").limit(0).write.parquet(f"{tmp_path}/{t}.parquet")
    assert {(r.busiest, r.efficiency) for r in plain.scaling_efficiency(spark, str(tmp_path)).collect()} == {(0, None)}


def test_efficiency_of_published_times(spark):
    runs = spark.createDataFrame([(1024, 1870.0), (65536, 165.0)], "processes int, seconds double")
    assert [r.efficiency and round(r.efficiency, 6) for r in traffic.parallel_efficiency(runs).orderBy("processes").collect()] == [None, 0.177083]


def seeds_of_lines(folder):
    """(member, n0, z, y, x) -> lines, of the case's query."""
    n = lines_by_cell(folder)
    return {(m, t * 6 + i, z, y, x): n[m, t, z, y, x] for m in range(8) for t in range(12) for i in range(6) for z in (0,) for y in (4, 6) for x in range(0, 12, 2) if n[m, t, z, y, x]}


@pytest.mark.parametrize("folder", [SMALL, MIDDLE])
def test_seeds_start_where_lines_are(spark, folder):
    got, want = plain.seed_plan(spark, folder).collect(), seeds_of_lines(folder)
    assert {(r.member, r.n0, r.z0, r.y0, r.x0): r.lines for r in got} == want and len(got) == len(want) < EXCHANGE_SEEDS.count()
    planned = {tuple(r) for r in starts.plan_seeds(spark, EXCHANGE_SEEDS, plain.GRID).collect()}
    assert {tuple(r)[:-1] for r in got} < planned


def test_seeds_of_odd_windows(spark):
    rows = spark.createDataFrame([(0, 1, 0, 5, 3), (0, 1, 0, 5, 3), (0, 23, 0, 5, 3), (1, 2, 0, 5, 4), (2, 1, 1, 5, 3), (9, 1, 0, 5, 3)], "member int, t int, z int, y int, x int")
    query = SeedQuery((1, 11), (5, 5), (0, 0), 2, 7, 143, 5, 2)
    got = starts.held_seeds(rows, query, plain.GRID).collect()
    assert sorted((r.member, r.n0, r.x0, r.lines) for r in got) == [(0, 7, 3.0, 2)]  # 138 is the grid's last step


def test_seeds_left_when_half_is_admitted(spark):
    want = {}
    for (m, n0, *_), lines in seeds_of_lines(SMALL).items():
        if n0 >= 36:
            n, total = want.get((m, n0), (0, 0))
            want[m, n0] = (n + 1, total + lines)
    got = {(r.member, r.n0): (r.n, r.lines) for r in plain.seeds_not_admitted(spark, SMALL).collect()}
    assert got == want and len({n for n, _ in want.values()}) > 1  # not the same number everywhere


def test_every_supplier_is_a_stepper(spark):
    own = pd.read_parquet(f"{MIDDLE}/lineitem.parquet").groupby("l_suppkey").size()
    want = []
    for s in pd.read_parquet(f"{MIDDLE}/supplier.parquet").s_suppkey:
        want.append((s // 4 * 5 + s % 4, s // 4, "stepper", own.get(s, 0)))
    for g in {w[1] for w in want}:
        want += [(g * 5 + 4, g, r, sum(w[3] for w in want if w[1] == g and w[2] == "stepper")) for r in ("reducer", "writer", "communicator")]
    got = [tuple(r) for r in costs.worker_roles(spark, MIDDLE).collect()]
    assert sorted(got) == sorted(want) and sum(r[3] for r in got if r[2] == "stepper") == own.sum()


def test_groups_with_missing_workers(spark):
    workers = spark.createDataFrame([(0, 5), (2, 7), (3, 0), (9, 1), (None, 4)], "worker long, lines long")
    got = sorted(tuple(r) for r in places.worker_table(workers, GroupLayout(3, ("writer", "reducer"))).collect())
    assert got == [(0, 0, "stepper", 5), (2, 0, "stepper", 7), (3, 0, "reducer", 12), (3, 0, "writer", 12), (4, 1, "stepper", 0), (7, 1, "reducer", 0), (7, 1, "writer", 0), (12, 3, "stepper", 1), (15, 3, "reducer", 1), (15, 3, "writer", 1)]
    assert [r.role for r in places.worker_table(workers.limit(1), GroupLayout(4, ())).collect()] == ["stepper"]
