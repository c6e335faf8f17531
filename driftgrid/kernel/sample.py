"""Reading the field at a real position.  NumPy only.

A `Block` holds the arrays of one ghosted box, (slices, nz, ny, nx) per variable, and where that box begins on the grid.
Interpolation is linear in x, y, z and time, in that order, each as p + (q - p) * w, on coordinates that do
not depend on the box: a position gives the same bits from any block that holds it."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from driftgrid.model.spec import Grid


@dataclass
class Block:
    grid: Grid
    arrays: dict[str, np.ndarray]
    ox: int = 0
    oy: int = 0
    oz: int = 0
    ot: int = 0
    whole: bool = True
    core: tuple[tuple[int, int], ...] | None = None
    reach: int = 1

    @property
    def shape(self) -> tuple[int, int, int, int]:
        return next(iter(self.arrays.values())).shape

    def index_x(self, i: np.ndarray) -> np.ndarray:
        return (i - self.ox) % self.grid.nx

    def safe(self, x, y, z) -> np.ndarray:
        """Positions from which one more step needs nothing beyond this block."""
        if self.whole:
            return np.ones(len(x), bool)
        g, (_, nz, ny, nx), r = self.grid, self.shape, self.reach
        ok = np.ones(len(x), bool)
        if nx < g.nx:
            at = (np.floor(x).astype(np.int64) - self.ox) % g.nx
            ok &= (at >= r) & (at + 1 + r < nx)
        for pos, o, n, full in ((y, self.oy, ny, g.ny), (z, self.oz, nz, g.nz)):
            lo = np.floor(np.clip(pos, 0, full - 1)).astype(np.int64)
            ok &= np.where(o > 0, lo - r >= o, True) & np.where(o + n < full, lo + 1 + r < o + n, True)
        return ok

    def holds(self, x, y, z) -> np.ndarray:
        """Positions that lie in the block's own cells, without halo."""
        if self.core is None:
            return np.ones(len(x), bool)
        g = self.grid
        cells = (np.floor(x).astype(np.int64) % g.nx, np.clip(np.floor(y), 0, g.ny - 1).astype(np.int64), np.clip(np.floor(z), 0, g.nz - 1).astype(np.int64))
        ok = np.ones(len(x), bool)
        for c, (lo, hi) in zip(cells, self.core):
            ok &= (c >= lo) & (c < hi)
        return ok

    def corners(self, x, y, z, num, den):
        """Indices and weights of the 16 neighbours of positions at times num / den (whole numbers)."""
        g = self.grid
        fx = np.floor(x)
        a = x - fx
        i = fx.astype(np.int64)
        i0 = self.index_x(i)
        nx = self.shape[3]
        i1 = np.where(i0 + 1 < nx, i0 + 1, 0) if nx == g.nx else i0 + 1
        y = np.minimum(np.maximum(y, 0.0), float(g.ny - 1))
        z = np.minimum(np.maximum(z, 0.0), float(g.nz - 1))
        t = np.minimum(np.maximum(num / den, 0.0), float(g.nt - 1))
        fy, fz, ft = np.floor(y), np.floor(z), np.floor(t)
        j, k, s = fy.astype(np.int64), fz.astype(np.int64), ft.astype(np.int64)
        j1, k1, s1 = np.minimum(j + 1, g.ny - 1), np.minimum(k + 1, g.nz - 1), np.minimum(s + 1, g.nt - 1)
        return (i0, i1, j - self.oy, j1 - self.oy, k - self.oz, k1 - self.oz, s - self.ot, np.minimum(s1 - self.ot, self.shape[0] - 1)), (a, y - fy, z - fz, t - ft)

    def sample(self, names, x, y, z, num, den) -> list[np.ndarray]:
        (i0, i1, j0, j1, k0, k1, s0, s1), (a, b, c, d) = self.corners(x, y, z, num, den)
        out = []
        for name in names:
            f = self.arrays[name]

            def along_x(s, k, j):
                p = f[s, k, j, i0]
                return p + (f[s, k, j, i1] - p) * a

            def along_y(s, k):
                p = along_x(s, k, j0)
                return p + (along_x(s, k, j1) - p) * b

            def along_z(s):
                p = along_y(s, k0)
                return p + (along_y(s, k1) - p) * c

            p = along_z(s0)
            out.append(p + (along_z(s1) - p) * d)
        return out

    def nearest(self, names, x, y, z, num, den) -> list[np.ndarray]:
        """The value of the nearest cell and slice."""
        g = self.grid
        i = self.index_x(np.floor(x + 0.5).astype(np.int64))
        j = np.clip(np.floor(y + 0.5), 0, g.ny - 1).astype(np.int64) - self.oy
        k = np.clip(np.floor(z + 0.5), 0, g.nz - 1).astype(np.int64) - self.oz
        s = np.clip(np.floor(num / den + 0.5), 0, g.nt - 1).astype(np.int64) - self.ot
        return [self.arrays[n][s, k, j, i] for n in names]
