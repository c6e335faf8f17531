"""Fourth-order Runge-Kutta steps, steady or through time, forward or backward.  NumPy only."""

from __future__ import annotations

import numpy as np

from driftgrid.kernel.metric import Metric
from driftgrid.kernel.sample import Block


def velocity(block: Block, x, y, z, num, den, metric: Metric | None = None, order: str = "linear"):
    read = block.sample if order == "linear" else block.nearest
    if metric is None:
        return read(("u", "v", "w"), x, y, z, num, den)
    u, v, w, dp = read(("u", "v", "w", "dp"), x, y, z, num, den)
    return metric.to_index(u, v, w, dp, y)


def rk4_step(block: Block, x, y, z, n, h: float, sign: int = 1, steady: bool = False, metric: Metric | None = None, order: str = "linear"):
    """Positions after one step from step number n (whole numbers; time is n / steps); sign -1 goes back in time.

    A steady step keeps the slice of n at all four stages."""
    den2 = 2 * block.grid.steps
    now, half, full = 2 * n, 2 * n + sign, 2 * n + 2 * sign
    if steady:
        half = full = now
    hh = h * sign
    u1, v1, w1 = velocity(block, x, y, z, now, den2, metric, order)
    g = hh * 0.5
    u2, v2, w2 = velocity(block, x + g * u1, y + g * v1, z + g * w1, half, den2, metric, order)
    u3, v3, w3 = velocity(block, x + g * u2, y + g * v2, z + g * w2, half, den2, metric, order)
    u4, v4, w4 = velocity(block, x + hh * u3, y + hh * v3, z + hh * w3, full, den2, metric, order)
    s = hh / 6.0
    mix = lambda p, k1, k2, k3, k4: p + s * (k1 + 2.0 * k2 + 2.0 * k3 + k4)
    return mix(x, u1, u2, u3, u4), mix(y, v1, v2, v3, v4), mix(z, w1, w2, w3, w4)


def settle(grid, x, y, z):
    """(x, y, z, gone) after the boundary rules: wrap leaves x as it is (it wraps on output), exit ends, clamp holds."""
    gone = np.zeros(len(x), bool)
    out = []
    for p, n, rule in ((x, grid.nx, grid.x_rule), (y, grid.ny, grid.y_rule), (z, grid.nz, grid.z_rule)):
        if rule == "exit":
            gone |= (p < 0.0) | (p > float(n - 1))
        elif rule == "clamp":
            p = np.minimum(np.maximum(p, 0.0), float(n - 1))
        out.append(p)
    return *out, gone


def wrapped(grid, x):
    return x - grid.nx * np.floor(x / grid.nx) if grid.x_rule == "wrap" else x
