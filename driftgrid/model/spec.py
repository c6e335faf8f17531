"""What a dataset and a job look like: grid, blocks, seeds, boxes, boundaries.  Plain values, no Spark."""

from __future__ import annotations

import json
import xml.etree.ElementTree as ET
from dataclasses import asdict, dataclass, field

VARIABLES = ("u", "v", "w", "c", "dp")


@dataclass(frozen=True)
class Grid:
    """Cells per axis; x is periodic, y and z are bounded, t are time slices; `steps` integration steps make a slice."""

    nx: int = 12
    ny: int = 8
    nz: int = 7
    nt: int = 24
    members: int = 8
    steps: int = 6
    x_rule: str = "wrap"
    y_rule: str = "exit"
    z_rule: str = "clamp"

    @property
    def h(self) -> float:
        return 1.0 / self.steps

    @property
    def last_step(self) -> int:
        return (self.nt - 1) * self.steps


@dataclass(frozen=True)
class Layout:
    """Blocks per axis, halo cells, slices per slab, members per pass."""

    bx: int = 2
    by: int = 2
    bz: int = 1
    halo: int = 3
    slab: int = 24
    members_per_pass: int = 8

    @property
    def blocks(self) -> int:
        return self.bx * self.by * self.bz

    def bounds(self, grid: Grid) -> tuple[list[tuple[int, int]], ...]:
        """Per axis, the half-open cell range of each block; sizes differ by one at most."""
        cut = lambda n, b: [(n * i // b, n * (i + 1) // b) for i in range(b)]
        return cut(grid.nx, self.bx), cut(grid.ny, self.by), cut(grid.nz, self.bz)


@dataclass(frozen=True)
class Box:
    """A half-open region of positions."""

    x: tuple[float, float] = (float("-inf"), float("inf"))
    y: tuple[float, float] = (float("-inf"), float("inf"))
    z: tuple[float, float] = (float("-inf"), float("inf"))

    def holds(self, x, y, z):
        """Works on numbers, arrays and Columns alike."""
        return (x >= self.x[0]) & (x < self.x[1]) & (y >= self.y[0]) & (y < self.y[1]) & (z >= self.z[0]) & (z < self.z[1])


@dataclass(frozen=True)
class SeedQuery:
    """A compound range query over cells, strided, emitted every so many steps of a window of steps."""

    x: tuple[int, int] = (0, 11)
    y: tuple[int, int] = (4, 7)
    z: tuple[int, int] = (0, 1)
    stride: int = 2
    first_step: int = 0
    last_step: int = 71
    emit_every: int = 1
    members: int = 8

    def count(self) -> int:
        cells = 1
        for lo, hi in (self.x, self.y, self.z):
            cells *= len(range(lo, hi + 1, self.stride))
        return cells * len(range(self.first_step, self.last_step + 1, self.emit_every)) * self.members


@dataclass(frozen=True)
class GroupLayout:
    """Roles of the workers of one group; the last worker shares the listed roles."""

    steppers: int = 15
    shared: tuple[str, ...] = ("reducer", "writer", "communicator")

    @property
    def size(self) -> int:
        return self.steppers + 1


@dataclass(frozen=True)
class Job:
    """One application: everything a user may configure, by code, JSON or XML."""

    grid: Grid = field(default_factory=Grid)
    layout: Layout = field(default_factory=Layout)
    group: GroupLayout = field(default_factory=GroupLayout)
    batch: int | None = None
    max_rounds: int = 500

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @classmethod
    def from_dict(cls, d: dict) -> "Job":
        made = {"grid": Grid, "layout": Layout, "group": GroupLayout}
        out = {}
        for k, v in d.items():
            if k == "group":
                v = {**v, "shared": tuple(v.get("shared", GroupLayout.shared))}
            out[k] = made[k](**v) if k in made else v
        return cls(**out)

    @classmethod
    def from_json(cls, text: str) -> "Job":
        return cls.from_dict(json.loads(text))

    @classmethod
    def from_xml(cls, text: str) -> "Job":
        """<job batch="250"><grid nx="12"/><layout halo="3"/><group steppers="15" shared="reducer,writer"/></job>"""
        root, out = ET.fromstring(text), {}
        kind = lambda s: int(s) if s.lstrip("-").isdigit() else s
        for k, v in root.attrib.items():
            out[k] = None if v == "none" else kind(v)
        for part in root:
            out[part.tag] = {k: tuple(v.split(",")) if k == "shared" else kind(v) for k, v in part.attrib.items()}
        return cls.from_dict(out)


EXCHANGE_SEEDS = SeedQuery()
SOUTH = Box(y=(0.0, 3.5), z=(0.0, 2.0))
CUTOFF, HORIZON = 12, 72
