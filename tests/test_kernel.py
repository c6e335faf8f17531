"""Closed forms: interpolation, integration order, boundaries, the particle machine, metric terms."""

import numpy as np
import pytest

from driftgrid.kernel.integrate import rk4_step, settle, wrapped
from driftgrid.kernel.metric import Metric
from driftgrid.kernel.sample import Block
from driftgrid.kernel.update import CAPPED, EXITED, EXPIRED, LEFT, LIVE, teleconnect_update
from driftgrid.model.spec import Grid

GRID = Grid(nx=16, ny=17, nz=5, nt=5, members=1)


def block_of(fn, grid=GRID):
    t, z, y, x = np.meshgrid(*(np.arange(n, dtype=float) for n in (grid.nt, grid.nz, grid.ny, grid.nx)), indexing="ij")
    u, v, w, c = fn(x, y, z, t)
    full = lambda a: np.broadcast_to(np.asarray(a, float), x.shape).copy()
    return Block(grid, {"u": full(u), "v": full(v), "w": full(w), "c": full(c), "dp": full(2.0)})


def test_linear_fields_are_read_exactly():
    b = block_of(lambda x, y, z, t: (1, 2 * y - 3 * z, t, y * z))
    rng = np.random.default_rng(0)
    x, y, z = rng.uniform(0, 15, 50), rng.uniform(0, 16, 50), rng.uniform(0, 4, 50)
    n = rng.integers(0, 24, 50)
    v, w, c = b.sample(("v", "w", "c"), x, y, z, n, GRID.steps)
    assert np.allclose(v, 2 * y - 3 * z) and np.allclose(w, n / 6) and np.allclose(c, y * z)


def test_nodes_seam_and_clamp():
    b = block_of(lambda x, y, z, t: (x, y, z, x))
    one = lambda p: np.array([p], float)
    assert b.sample(("u",), one(3), one(2), one(1), np.array([6]), 6)[0][0] == 3.0
    assert b.sample(("c",), one(15.5), one(2), one(1), np.array([0]), 6)[0][0] == 7.5  # between column 15 and column 0
    assert b.sample(("v",), one(3), one(99), one(1), np.array([0]), 6)[0][0] == 16.0
    assert b.sample(("c",), one(-1), one(2), one(1), np.array([0]), 6)[0][0] == 15.0
    assert b.nearest(("u",), one(3.6), one(2), one(1), np.array([0]), 6)[0][0] == 4.0


def test_uniform_flow_is_exact():
    b = block_of(lambda x, y, z, t: (0.5, 0.25, -0.125, 0))
    x = y = z = np.array([2.0])
    for n in range(6):
        x, y, z = rk4_step(b, x, y, z, np.array([n]), GRID.h)
    assert np.allclose([x[0], y[0], z[0]], [2.5, 2.25, 1.875], atol=1e-14)


def test_order_is_four_and_rotation_keeps_its_radius():
    b = block_of(lambda x, y, z, t: (-(y - 8), x - 8, 0, 0))

    def error(h):
        x, y, z = np.array([10.0]), np.array([8.0]), np.array([1.0])
        for _ in range(round(1.0 / h)):
            x, y, z = rk4_step(b, x, y, z, np.array([0]), h, steady=True)
        return np.hypot(x - 8 - 2 * np.cos(1), y - 8 - 2 * np.sin(1))[0], np.hypot(x - 8, y - 8)[0]

    (coarse, _), (fine, radius) = error(0.1), error(0.05)
    assert 14 < coarse / fine < 18
    assert abs(radius - 2) < 1e-6


def test_time_linear_flow_and_way_back():
    b = block_of(lambda x, y, z, t: (0, t, 0, 0))
    y = np.array([1.0])
    x, y1, z = rk4_step(b, np.array([3.0]), y, np.array([1.0]), np.array([6]), GRID.h)
    assert np.isclose(y1[0], 1 + (1 / 6 + (1 / 6) ** 2 / 2))
    _, back, _ = rk4_step(b, x, y1, z, np.array([7]), GRID.h, sign=-1)
    assert np.isclose(back[0], 1.0, atol=1e-12)


def test_shift_in_x_shifts_the_way():
    rng = np.random.default_rng(1)
    base = {k: rng.normal(size=(GRID.nt, GRID.nz, GRID.ny, GRID.nx)) for k in ("u", "v", "w")}
    a, b = Block(GRID, base), Block(GRID, {k: np.roll(v, 3, axis=3) for k, v in base.items()})
    x, y, z, n = np.array([5.3]), np.array([7.7]), np.array([2.1]), np.array([4])
    p, q = rk4_step(a, x, y, z, n, GRID.h), rk4_step(b, x + 3, y, z, n, GRID.h)
    assert np.allclose(p[0] + 3, q[0]) and np.allclose(p[1:], q[1:])


def test_boundary_rules():
    x, y, z, gone = settle(GRID, np.array([17.0, 3.0]), np.array([4.0, -0.1]), np.array([9.0, -2.0]))
    assert gone.tolist() == [False, True] and z.tolist() == [4.0, 0.0]
    assert wrapped(GRID, x)[0] == 1.0


def run(positions, cutoff=3, horizon=6, end=99, **kw):
    """One particle; positions: i inside, o outside, g gone."""
    s = {"arrival_n": np.array([-1]), "resid_n": np.array([-1]), "c_sum": np.zeros(1), "c_n": np.zeros(1, int), "status": np.zeros(1, int)}
    for k, p in enumerate(positions, 1):
        teleconnect_update(s, np.array([p == "i"]), np.array([p == "g"]), np.array([k]), np.array([k >= end]), np.array([10.0 * k]), cutoff, horizon, **kw)
        if s["status"][0] != LIVE:
            break
    return {k: v[0] for k, v in s.items()}


@pytest.mark.parametrize("way, want", [
    ("oo" + "o", (EXPIRED, -1, -1, 2)), ("oi", (LIVE, 2, 0, 1)), ("oiii", (LIVE, 2, 2, 1)), ("oiio", (EXITED, 2, 1, 1)), ("oiig", (EXITED, 2, 1, 1)),
    ("og", (LEFT, -1, -1, 1)), ("ooi", (EXPIRED, -1, -1, 2)), ("iiiiii", (CAPPED, 1, 5, 0))])
def test_particle_machine(way, want):
    s = run(way)
    assert (s["status"], s["arrival_n"], s["resid_n"], s["c_n"]) == want


def test_cutoff_inclusive_and_literal_reading():
    assert run("ooi", inclusive=True)["arrival_n"] == 3
    literal = run("oioo", stop_at_exit=False)
    assert literal["status"] == LIVE and literal["c_n"] == 3 and literal["c_sum"] == 10 + 30 + 40
    assert run("oi", end=2)["status"] == CAPPED


def test_metric():
    m = Metric.of_rows(17)
    b = block_of(lambda x, y, z, t: (1.0, 0.0, 4.0, 0))
    x, y, z = rk4_step(b, np.array([2.0]), np.array([8.0]), np.array([0.0]), np.array([0]), 0.1, metric=m)
    assert np.isclose(x[0], 2.1) and np.isclose(z[0], 0.2)  # at the equator; w over thickness 2
    far = rk4_step(b, np.array([2.0]), np.array([2.0]), np.array([0.0]), np.array([0]), 0.1, metric=m)[0]
    assert np.isclose(far[0], 2 + 0.1 / m.coslat[2])
