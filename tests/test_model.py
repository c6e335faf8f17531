"""Grids, halos, placements, jobs, epochs: everything that needs no Spark."""

import math

import numpy as np
import pytest

from driftgrid.baselines.statistics import p_value
from driftgrid.cost.epochs import EXAMPLE_GROUPS, simulate
from driftgrid.model import placement as places
from driftgrid.model.blocks import owner
from driftgrid.model.halo import elastic_halo, ghost_range, ghosted_cells, least_halo, replication
from driftgrid.model.spec import Grid, GroupLayout, Job, Layout, SeedQuery


def test_published_counts():
    q = SeedQuery((0, 287), (0, 89), (0, 21), 2, 0, 72, 1, 8)
    assert q.count() == 144 * 45 * 11 * 73 * 8 and 41e6 < q.count() < 42e6
    assert 8 * 730 == 5840
    assert abs(5 * 288 * 181 * 72 * 4 * 5840 / 2**30 - 408) < 1
    assert abs(1870 * 1024 / (165 * 65536) - 0.177) < 1e-3
    assert SeedQuery().count() == 6912


def test_every_cell_has_one_owner():
    g, lay = Grid(), Layout(4, 4, 4)
    z, y, x = (a.ravel() for a in np.indices((g.nz, g.ny, g.nx)))
    ids = owner(g, lay, x.astype(float), y.astype(float), z.astype(float))
    assert set(ids) == set(range(64))
    assert sum((b[1] - b[0]) for b in lay.bounds(g)[2]) == g.nz


def test_halo_sizes():
    g, lay = Grid(), Layout(4, 4, 4)
    assert least_halo(g, 5.8) == 2
    assert ghost_range(0, 3, 2, 12, True) == (-2, 7) and ghost_range(0, 3, 5, 12, True) == (0, 12) and ghost_range(0, 2, 1, 8, False) == (0, 3)
    grown = [replication(g, lay, h) for h in range(5)]
    assert grown[0] == 1.0 and grown == sorted(grown)
    for budget in (260_000, 330_000, 10**7):
        h = elastic_halo(g, lay, budget)
        per = 24 * 5 * 8
        assert max(ghosted_cells(g, lay, h)) * per <= budget
        assert h == 12 or max(ghosted_cells(g, lay, h + 1)) * per > budget
    with pytest.raises(ValueError):
        elastic_halo(g, lay, 1000)


def test_placements_cover_all_blocks():
    lay = Layout(4, 2, 2)
    weights = {b: 1.0 + b for b in range(16)}
    rcb = places.partition_rcb(weights, lay, 4)
    assert set(rcb) == set(range(16)) and set(rcb.values()) == set(range(4))
    flow = {(a, a + 1): 100.0 for a in range(0, 16, 2)} | {(a, a + 2): 1.0 for a in range(14)}
    merged = places.partition_flow_aligned(flow, lay, 8)
    assert all(merged[a] == merged[a + 1] for a in range(0, 16, 2)) and len(set(merged.values())) == 8
    even = places.partition_rcb({b: 1.0 for b in range(16)}, lay, 4)
    assert all(sum(v == w for v in even.values()) == 4 for w in range(4))


def test_job_by_code_json_and_xml():
    job = Job(Grid(nx=24), Layout(halo=4), GroupLayout(7, ("writer",)), 250)
    assert Job.from_json(job.to_json()) == job
    text = '<job batch="250"><grid nx="24"/><layout halo="4"/><group steppers="7" shared="writer"/></job>'
    assert Job.from_xml(text) == job
    assert GroupLayout().size == 16


def test_epochs_of_two_groups():
    r = simulate({0: [0, 2], 1: [0, 1]}, EXAMPLE_GROUPS, batch=250)
    by_seed = {s: (e, tier) for e, s, _, _, tier in r.deliveries}
    assert by_seed == {0: (1, "inter"), 1: (1, "intra")}
    assert r.epochs == 3 and r.executed == 4  # the routed message is used one epoch after the direct one
    assert simulate({0: [0, 1]}, EXAMPLE_GROUPS).epochs == 2


def test_epochs_finish_all_work_and_batch_only_delays():
    rng = np.random.default_rng(3)
    chains = {s: rng.integers(0, 4, rng.integers(1, 6)).tolist() for s in range(200)}
    total = sum(map(len, chains.values()))
    runs = [simulate(chains, EXAMPLE_GROUPS, b) for b in (1, 7, 250)]
    assert all(r.executed == total for r in runs)
    assert runs[0].epochs > runs[1].epochs >= runs[2].epochs
    tight = simulate(chains, EXAMPLE_GROUPS, 250, max_inflight=1)
    assert tight.executed == total and tight.epochs > runs[2].epochs


@pytest.mark.parametrize("t", [0.1, 0.5, 1.0, 2.5, 8.0])
def test_p_values_in_closed_form(t):
    assert math.isclose(p_value(t, 1), 1 - 2 / math.pi * math.atan(t), rel_tol=1e-10)
    assert math.isclose(p_value(t, 2), 1 - t / math.sqrt(2 + t * t), rel_tol=1e-10)
