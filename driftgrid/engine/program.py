"""What a user writes: an advance function over the particles of one block, emits, and folds.

`advance` sees all particles of a block at once as arrays.  It may send a particle to whichever block owns its place
(`handoff`), send a record to a fold (`gather`), or store one (`store`), and says of every other particle that it is done
(`finish`); a traversal whose finished and live particles are not all that were admitted raises.  It knows of no other block or worker."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame

from driftgrid.kernel.integrate import rk4_step, settle, wrapped
from driftgrid.kernel.metric import Metric
from driftgrid.kernel.sample import Block
from driftgrid.kernel.update import CAPPED, EXPIRED, LEFT, LIVE, MAXLEN, STATUS, teleconnect_update
from driftgrid.model.spec import CUTOFF, HORIZON, SOUTH, Box

COMMON = (("seed_id", "long"), ("member", "int"), ("n0", "int"), ("k", "int"), ("x", "double"), ("y", "double"), ("z", "double"))


@dataclass
class Points:
    """Particles in one block: start step n0, steps made k, position (x unwrapped), and the program's payload."""

    seed_id: np.ndarray
    member: np.ndarray
    n0: np.ndarray
    k: np.ndarray
    x: np.ndarray
    y: np.ndarray
    z: np.ndarray
    payload: dict[str, np.ndarray]

    def __len__(self) -> int:
        return len(self.seed_id)

    def take(self, rows) -> "Points":
        return Points(*(getattr(self, n)[rows] for n, _ in COMMON), {k: v[rows] for k, v in self.payload.items()})


@dataclass
class Out:
    """What a call emits."""

    handoffs: list[Points] = field(default_factory=list)
    gathers: list[dict[str, np.ndarray]] = field(default_factory=list)
    stores: list[dict[str, np.ndarray]] = field(default_factory=list)
    finished: int = 0

    def finish(self, points: Points) -> None:
        self.finished += len(points)

    def handoff(self, points: Points) -> None:
        if len(points):
            self.handoffs.append(points)

    def gather(self, **columns) -> None:
        if len(next(iter(columns.values()))):
            self.gathers.append(columns)

    def store(self, **columns) -> None:
        if len(next(iter(columns.values()))):
            self.stores.append(columns)


class Program:
    """Base of all programs.  payload, gathered and stored are (name, Spark type, start value) or (name, type) lists."""

    payload: tuple[tuple[str, str, object], ...] = ()
    gathered: tuple[tuple[str, str], ...] = ()
    stored: tuple[tuple[str, str], ...] = ()
    steady = False
    sign = 1
    inner_steps: int | None = None

    def advance(self, p: Points, block: Block, out: Out) -> None:
        raise NotImplementedError

    def fold(self, gathered: DataFrame) -> DataFrame:
        """Reduce what was gathered; phases may be chained in `folds`."""
        return gathered

    @property
    def folds(self):
        return [self.fold]


def _local(program: Program, p: Points, block: Block, made: int) -> np.ndarray:
    """Which particles may take one more step in this block."""
    ok = block.safe(p.x, p.y, p.z)
    if program.inner_steps is not None and made >= program.inner_steps:
        ok[:] = False
    if not block.whole and not program.steady:
        n = p.n0 + program.sign * p.k
        first = block.ot * block.grid.steps
        last = (block.ot + block.shape[0] - 1) * block.grid.steps
        ok &= ((n >= first) & (n < last)) if program.sign > 0 else ((n > first) & (n <= last))
    return ok


class FieldlineProgram(Program):
    """Fieldlines of at most max_len points, gathered as partial traces, or carried whole in the payload."""

    def __init__(self, max_len: int = 32, steady: bool = True, carry: str = "partial", sign: int = 1, inner_steps: int | None = None, metric: Metric | None = None, order: str = "linear"):
        self.max_len, self.steady, self.carry, self.sign, self.inner_steps, self.metric, self.order = max_len, steady, carry, sign, inner_steps, metric, order
        self.gathered = (("seed_id", "long"), ("n", "int"), ("x", "double"), ("y", "double"), ("z", "double"))
        if carry == "full":
            self.payload = (("trace", "array<double>", ()),)

    def advance(self, p: Points, block: Block, out: Out) -> None:
        grid, made = block.grid, 0
        while len(p):
            if self.carry == "full":
                p.payload["trace"] = np.array([[*t, x, y, z] for t, x, y, z in zip(p.payload["trace"], p.x, p.y, p.z)] + [None], object)[:-1]
            else:
                out.gather(seed_id=p.seed_id, n=p.k, x=wrapped(grid, p.x), y=p.y, z=p.z)
            x, y, z = rk4_step(block, p.x, p.y, p.z, p.n0 + (0 if self.steady else self.sign * p.k), grid.h, self.sign, self.steady, self.metric, self.order)
            x, y, z, gone = settle(grid, x, y, z)
            n = p.n0 + self.sign * (p.k + 1)
            done = gone | (p.k + 1 >= self.max_len)
            if not self.steady:
                done |= (n > grid.last_step) | (n < 0)
            if self.carry == "full" and done.any():
                ended = p.take(done)
                rows = [np.asarray(t, np.float64).reshape(-1, 3) for t in ended.payload["trace"]]
                size = [len(r) for r in rows]
                all_ = np.concatenate(rows)
                out.gather(seed_id=np.repeat(ended.seed_id, size), n=np.concatenate([np.arange(s) for s in size]), x=wrapped(grid, all_[:, 0]), y=all_[:, 1], z=all_[:, 2])
            p.x, p.y, p.z, p.k = x, y, z, p.k + 1
            out.finish(p.take(done))
            p, made = p.take(~done), made + 1
            stay = _local(self, p, block, made)
            out.handoff(p.take(~stay))
            p = p.take(stay)


class TeleconnectionProgram(Program):
    """Arrival, residence and mean tracer from a source to a destination; one record per seed, whatever became of it."""

    def __init__(self, dest: Box = SOUTH, cutoff: int = CUTOFF, horizon: int = HORIZON, stop_at_exit: bool = True, inclusive: bool = False, inner_steps: int | None = None, metric: Metric | None = None):
        self.dest, self.cutoff, self.horizon, self.stop_at_exit, self.inclusive, self.inner_steps, self.metric = dest, cutoff, horizon, stop_at_exit, inclusive, inner_steps, metric
        self.payload = (("x0", "double", "x"), ("y0", "double", "y"), ("z0", "double", "z"), ("arrival_n", "int", -1), ("resid_n", "int", -1), ("c_sum", "double", 0.0), ("c_n", "int", 0))
        self.gathered = (("seed_id", "long"), ("member", "int"), ("n0", "int"), ("x0", "double"), ("y0", "double"), ("z0", "double"), ("k", "int"), ("arrival_n", "int"), ("resid_n", "int"), ("c_sum", "double"), ("c_n", "int"), ("status", "string"))

    def advance(self, p: Points, block: Block, out: Out) -> None:
        grid, made = block.grid, 0
        while len(p):
            x, y, z = rk4_step(block, p.x, p.y, p.z, p.n0 + p.k, grid.h, metric=self.metric)
            x, y, z, gone = settle(grid, x, y, z)
            e = p.k + 1
            c = block.sample(("c",), x, y, z, p.n0 + e, grid.steps)[0]
            state = {n: np.array(p.payload[n]) for n in ("arrival_n", "resid_n", "c_sum", "c_n")} | {"status": np.zeros(len(p), np.int64)}
            teleconnect_update(state, self.dest.holds(wrapped(grid, x), y, z), gone, e, p.n0 + e >= grid.last_step, c, self.cutoff, self.horizon, self.stop_at_exit, self.inclusive)
            status = state.pop("status")
            p.payload.update(state)
            p.x, p.y, p.z, p.k = x, y, z, e
            done = status != LIVE
            d = p.take(done)
            out.finish(d)
            out.gather(seed_id=d.seed_id, member=d.member, n0=d.n0, x0=d.payload["x0"], y0=d.payload["y0"], z0=d.payload["z0"], k=d.k, arrival_n=d.payload["arrival_n"], resid_n=d.payload["resid_n"], c_sum=d.payload["c_sum"], c_n=d.payload["c_n"], status=np.array(STATUS, object)[status[done]])
            p, made = p.take(~done), made + 1
            stay = _local(self, p, block, made)
            out.handoff(p.take(~stay))
            p = p.take(stay)


class RayProgram(Program):
    """Straight rays through the volume that add up the tracer along their way: a traversal that is not advection.

    A ray ends where it leaves the volume (status `left`).  Only a direction along x alone, which is periodic, never
    leaves: such rays end after `max_len` steps, with status `limit`."""

    steady = True

    def __init__(self, direction: tuple[float, float, float] = (1.0, 0.5, 0.25), max_len: int = 64, inner_steps: int | None = None):
        self.direction, self.max_len, self.inner_steps = direction, max_len, inner_steps
        self.payload = (("total", "double", 0.0),)
        self.gathered = (("seed_id", "long"), ("steps", "int"), ("total", "double"), ("status", "string"))

    def advance(self, p: Points, block: Block, out: Out) -> None:
        grid, made = block.grid, 0
        dx, dy, dz = (a * grid.h for a in self.direction)
        periodic = dy == 0 and dz == 0
        while len(p):
            c = block.sample(("c",), p.x, p.y, p.z, p.n0, grid.steps)[0]
            p.payload["total"] = p.payload["total"] + c * grid.h
            p.x, p.y, p.z, p.k = p.x + dx, p.y + dy, p.z + dz, p.k + 1
            left = (p.y < 0) | (p.y > grid.ny - 1) | (p.z < 0) | (p.z > grid.nz - 1)
            gone = left | (p.k >= self.max_len) if periodic else left
            d = p.take(gone)
            out.finish(d)
            out.gather(seed_id=d.seed_id, steps=d.k, total=d.payload["total"], status=np.where(left[gone], "left", "limit").astype(object))
            p, made = p.take(~gone), made + 1
            stay = _local(self, p, block, made)
            out.handoff(p.take(~stay))
            p = p.take(stay)
