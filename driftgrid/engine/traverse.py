"""The traversal loop: rounds in which live particles meet their blocks, until started work equals finished work.

A round is one plan: the frontier is dealt to its blocks (the blocks, persisted with the same partitioning, don't move),
a cogroup runs the program on each block's particles, and its tagged rows are written once.  Handoffs are the next frontier; a
ledger counts what was admitted and what the program called finished, and the two must meet.  Only live particles are shuffled.  The driver sees counts, never particles."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.engine.program import COMMON, Out, Points, Program
from driftgrid.kernel.sample import Block
from driftgrid.model.blocks import block_of, build_blocks, open_block, owner
from driftgrid.model.spec import Grid, Layout
from driftgrid.sources.scratch import cut, drop_cut

HOP = (("from_block", "int"), ("to_block", "int"), ("bytes", "int"))


@dataclass
class Ledger:
    """Counts of one round; `finished` are the particles that the program itself called done, up to this round."""

    round: int
    slab: int
    admitted: int
    handoffs: int
    finished: int
    live: int


@dataclass
class TraversalResult:
    gathered: DataFrame
    stored: DataFrame
    hops: DataFrame
    ledger: list[Ledger] = field(default_factory=list)

    @property
    def rounds(self) -> int:
        return len(self.ledger)


def start_values(program: Program, n: int, x, y, z) -> dict[str, np.ndarray]:
    """The payload of new particles; a start value may name a coordinate."""
    out = {}
    for name, kind, v in program.payload:
        if kind.startswith("array"):
            col = np.empty(n, object)
            col[:] = [list(v) for _ in range(n)]
            out[name] = col
        else:
            out[name] = {"x": x, "y": y, "z": z}[v].copy() if isinstance(v, str) else np.full(n, v)
    return out


def run_serial(program: Program, block: Block, seeds: pd.DataFrame, order: str | None = None) -> pd.DataFrame:
    """What was gathered when one block holds the whole domain: the reference that every layout must equal."""
    frames = []
    for _, own in seeds.groupby("member") if "member" in seeds else [(0, seeds)]:
        x, y, z = (own[c].to_numpy(np.float64) for c in ("x0", "y0", "z0"))
        member = own["member"].to_numpy(np.int64) if "member" in own else np.zeros(len(own), np.int64)
        points = Points(own["seed_id"].to_numpy(np.int64), member, own["n0"].to_numpy(np.int64), np.zeros(len(own), np.int64), x, y, z, start_values(program, len(own), x, y, z))
        out = Out()
        program.advance(points, block, out)
        while out.handoffs:
            again, out.handoffs = out.handoffs, []
            for p in again:
                program.advance(p, block, out)
        frames += [pd.DataFrame(g) for g in out.gathers]
    return pd.concat(frames, ignore_index=True)


def _schema(program: Program) -> list[tuple[str, str]]:
    columns = [("tag", "string"), *COMMON, ("slab", "int"), ("block_id", "int"), ("salt", "int"), *((n, t) for n, t, _ in program.payload), *HOP]
    columns += [(f"g_{n}", t) for n, t in program.gathered] + [(f"s_{n}", t) for n, t in program.stored]
    return columns


def _slab_of(program: Program, grid: Grid, layout: Layout, n):
    """Slab of a step number; going back, a step from a slab's first slice belongs to the slab before."""
    if program.sign < 0 and not program.steady:
        n = n - 1
    return np.clip(n // grid.steps // layout.slab, 0, (grid.nt - 1) // layout.slab)


def _kernel(program: Program, grid: Grid, layout: Layout, reach: int, variables):
    arrow = {"string": pa.string(), "long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "array<double>": pa.list_(pa.float64())}
    schema = pa.schema([(n, arrow[t]) for n, t in _schema(program)])
    size_of = {"long": 8, "double": 8, "int": 4}
    fixed = sum(size_of[t] for _, t in COMMON) + sum(size_of.get(t, 0) for _, t, _ in program.payload)

    def table(columns: dict, n: int) -> pa.Table:
        own = [pa.nulls(n, f.type) if f.name not in columns else pa.array(list(columns[f.name]) if pa.types.is_list(f.type) else columns[f.name], f.type, from_pandas=False) for f in schema]
        return pa.Table.from_arrays(own, schema=schema)

    def values(points: pa.Table, name: str, kind: str) -> np.ndarray:
        if kind.startswith("array"):
            return np.array([*points[name].to_pylist(), None], object)[:-1]
        return points[name].to_numpy().astype(np.float64 if kind == "double" else np.int64)

    def run(points: pa.Table, blocks: pa.Table) -> pa.Table:
        if not points.num_rows:
            return schema.empty_table()
        if not blocks.num_rows:
            raise AssertionError("particles without a block")
        row = {n: blocks[n][0].as_py() for n in ("slab", "block_id")} | {v: blocks[v].combine_chunks().flatten().to_numpy() for v in variables}
        block = open_block(row, grid, layout, reach, variables)
        payload = {n: values(points, n, t) for n, t, _ in program.payload}
        out = Out()
        program.advance(Points(*(values(points, n, t) for n, t in COMMON), payload), block, out)
        frames = []
        for p in out.handoffs:
            n = p.n0 if program.steady else p.n0 + program.sign * p.k
            to = owner(grid, layout, p.x, p.y, p.z)
            f = {c: getattr(p, c) for c, _ in COMMON} | p.payload
            extra = sum((np.array([8 * len(v) for v in p.payload[c]]) for c, t, _ in program.payload if t.startswith("array")), np.zeros(len(p), np.int64))
            f |= {"tag": ["handoff"] * len(p), "slab": _slab_of(program, grid, layout, n), "block_id": to, "salt": np.zeros(len(p), np.int64), "from_block": np.full(len(p), row["block_id"]), "to_block": to, "bytes": fixed + extra}
            frames.append(table(f, len(p)))
        for tag, prefix, got in (("gather", "g_", out.gathers), ("store", "s_", out.stores)):
            for g in got:
                n = len(next(iter(g.values())))
                frames.append(table({"tag": [tag] * n, **{prefix + c: v for c, v in g.items()}}, n))
        if out.finished:
            frames.append(table({"tag": ["finish"], "bytes": [out.finished]}, 1))
        return pa.concat_tables(frames) if frames else schema.empty_table()

    return run


def start_frontier(seeds: DataFrame, program: Program, grid: Grid, layout: Layout) -> DataFrame:
    """Seeds as particles with the program's payload, on their blocks."""
    n = F.col("n0") if program.steady or program.sign > 0 else F.col("n0") - 1
    slab = F.greatest(F.lit(0), F.least(F.floor(n / grid.steps / layout.slab), F.lit((grid.nt - 1) // layout.slab))).cast("int")
    values = []
    for name, kind, v in program.payload:
        col = F.array().cast(kind) if kind.startswith("array") else F.col(f"{v}0") if isinstance(v, str) else F.lit(v)
        values.append(col.cast(kind).alias(name))
    return seeds.select(
        F.col("seed_id").cast("long").alias("seed_id"), F.col("member").cast("int").alias("member"), F.col("n0").cast("int").alias("n0"), F.lit(0).alias("k"),
        F.col("x0").alias("x"), F.col("y0").alias("y"), F.col("z0").alias("z"), slab.alias("slab"),
        block_of(F.col("x0"), F.col("y0"), F.col("z0"), grid, layout).alias("block_id"), F.lit(0).alias("salt"), *values,
    )


KEY = ("member", "slab", "block_id", "salt")


def deal_blocks(blocks: DataFrame, salt: int = 1, stationary: bool = True) -> DataFrame:
    """Blocks, `salt` copies of each, dealt and persisted as the rounds' cogroup asks for, so that no round moves them again.

    The key's columns must not be literals: a partitioning by a folded constant would not be recognised."""
    parts = int(blocks.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    copies = blocks.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    return copies.repartition(parts, *KEY).persist(StorageLevel.MEMORY_AND_DISK) if stationary else copies


def traverse(field_cells: DataFrame, seeds: DataFrame, program: Program, grid: Grid = Grid(), layout: Layout = Layout(), *, reach: int = 1, batch: int | None = None, workers: int = 8, salt: int = 1, max_rounds: int = 500, blocks: DataFrame | None = None, stationary: bool = True, variables: tuple[str, ...] = ("u", "v", "w", "c")) -> TraversalResult:
    """Run a program from its seeds to the end.

    batch: at most so many work elements per worker and round, incoming ones before new seeds (None: no limit).
    salt: copies of every block, to spread the particles of crowded ones; results don't change, as particles don't meet.
    stationary: blocks stay where they were dealt; otherwise every round reads and shuffles them again, as separate jobs would.
    Raises when `max_rounds` is not enough; nothing is ever cut short silently."""
    if layout.halo < reach + 1:
        raise ValueError("the halo must exceed the reach of a step, else an owner could not take one")
    spark = field_cells.sparkSession
    if getattr(program, "metric", None) is not None:
        variables = tuple(dict.fromkeys((*variables, "dp")))
    # blocks are a table, as they would be at scale: written once, read by every run
    own = deal_blocks(blocks if blocks is not None else cut(build_blocks(field_cells, grid, layout, variables), "blocks"), salt, stationary)
    key = list(KEY)
    schema = ", ".join(f"{n} {t}" for n, t in _schema(program))
    kernel = _kernel(program, grid, layout, reach, variables)
    columns = [n for n, _ in COMMON] + ["slab", "block_id", "salt"] + [n for n, _, _ in program.payload]
    waiting_seeds = start_frontier(seeds, program, grid, layout)
    frontier, outs, ledger = None, [], []
    try:
        for members in _passes(grid, layout):
            inside = F.col("member").isin(members)
            frontier = None if batch is not None else cut(waiting_seeds.filter(inside).select(*columns), "frontier")
            admitted = finished = turn = 0
            todo = cut(ranked(waiting_seeds.filter(inside).withColumn("worker", F.col("block_id") % workers), F.lit(0)), "seeds") if batch is not None else None
            cursors = {w: 0 for w in range(workers)}
            while True:
                if turn > max_rounds:
                    raise RuntimeError(f"traversal did not end in {max_rounds} rounds")
                if batch is not None:
                    now, later, new, quota_left = _admit(todo, frontier, columns, batch, workers, cursors)
                else:
                    # only the earliest slab moves, so one slab of blocks is live at a time
                    slabs = {r.slab: r["count"] for r in frontier.groupBy("slab").count().collect()}
                    if not slabs:
                        break
                    first = (min if program.sign > 0 else max)(slabs)
                    now, later = frontier.filter(F.col("slab") == first), frontier.filter(F.col("slab") != first) if len(slabs) > 1 else None
                    new = sum(slabs.values()) if turn == 0 else 0
                    quota_left = False
                if salt > 1:
                    now = now.withColumn("salt", F.pmod(F.xxhash64("seed_id"), F.lit(salt)).cast("int"))
                live = own if batch is not None else own.filter(F.col("slab") == first)
                done = now.groupBy(*key).cogroup(live.groupBy(*key)).applyInArrow(kernel, schema)
                done = cut(done.withColumn("round", F.lit(turn)), "round")
                counts = {r.tag: (r.n, r.b) for r in done.groupBy("tag").agg(F.count("*").alias("n"), F.sum("bytes").alias("b")).collect()}
                outs.append(done)
                handed = counts.get("handoff", (0, 0))[0]
                finished += counts.get("finish", (0, 0))[1]
                moved = done.filter("tag = 'handoff'").select(*columns)
                old = frontier
                frontier = cut(moved.union(later) if later is not None else moved, "frontier")
                drop_cut(old)
                total = frontier.count() if later is not None else handed
                admitted += new
                ledger.append(Ledger(len(ledger), -1 if batch is not None else first, new, handed, finished, total))
                if admitted != finished + total:
                    raise RuntimeError(f"round {turn}: {admitted} particles were admitted, {finished} have finished and {total} are under way")
                turn += 1
                if total == 0 and not quota_left:
                    break
            drop_cut(frontier)
    finally:
        own.unpersist()
    tagged = outs[0]
    for o in outs[1:]:
        tagged = tagged.union(o)
    gathered = tagged.filter("tag = 'gather'").select(*[F.col(f"g_{n}").alias(n) for n, _ in program.gathered])
    stored = tagged.filter("tag = 'store'").select("round", *[F.col(f"s_{n}").alias(n) for n, _ in program.stored])
    hops = tagged.filter("tag = 'handoff'").select("seed_id", "member", "round", "k", *[n for n, _ in HOP])
    return TraversalResult(gathered, stored, hops, ledger)


def _passes(grid: Grid, layout: Layout) -> list[list[int]]:
    n = max(grid.members, 1)
    return [list(range(a, min(a + layout.members_per_pass, n))) for a in range(0, n, layout.members_per_pass)]


SHELVES = 64


def ranked(df: DataFrame, first: Column) -> DataFrame:
    """Adds rank: the number, from 1, of a row within its worker, in order of `first` and then of a hash of the seed.

    Rows are dealt to SHELVES shelves for each worker and value of `first`, and numbered within; shelves are counted beforehand and
    their offsets are a table of workers x values x SHELVES rows at most.  So no task numbers all of a worker's rows."""
    placed = df.withColumn("first", first).withColumn("shelf", F.pmod(F.xxhash64("seed_id"), F.lit(SHELVES)).cast("int"))
    before = Window.partitionBy("worker").orderBy("first", "shelf").rowsBetween(Window.unboundedPreceding, -1)
    sizes = placed.groupBy("worker", "first", "shelf").agg(F.count("*").alias("size"))
    offsets = sizes.select("worker", "first", "shelf", F.coalesce(F.sum("size").over(before), F.lit(0)).alias("offset"))
    own = F.row_number().over(Window.partitionBy("worker", "first", "shelf").orderBy("seed_id", "k"))
    return placed.withColumn("own", own).join(F.broadcast(offsets), ["worker", "first", "shelf"]).withColumn("rank", F.col("own") + F.col("offset")).drop("first", "shelf", "own", "offset")


def _admit(todo, frontier, columns, batch, workers, cursors):
    """Up to `batch` elements per worker: incoming handoffs first, then seeds by their rank.  Ranks and quotas are a table of
    one row per worker; the rest of the incoming work waits."""
    spark = todo.sparkSession
    now = later = None
    incoming = {w: 0 for w in range(workers)}
    if frontier is not None:
        queue = ranked(frontier.withColumn("worker", F.col("block_id") % workers), F.col("k"))
        incoming |= {r.worker: r["count"] for r in queue.groupBy("worker").count().collect()}
        now, later = queue.filter(F.col("rank") <= batch).select(*columns), queue.filter(F.col("rank") > batch).select(*columns)
    sizes = {r.worker: r["n"] for r in todo.groupBy("worker").agg(F.max("rank").alias("n")).collect()}
    span = [(w, cursors[w], cursors[w] + max(0, batch - incoming.get(w, 0))) for w in range(workers)]
    table = spark.createDataFrame(span, "worker int, lo int, hi int")
    fresh = todo.join(F.broadcast(table), "worker").filter("rank > lo and rank <= hi")
    new = sum(max(0, min(hi, sizes.get(w, 0)) - lo) for w, lo, hi in span)
    for w, _, hi in span:
        cursors[w] = min(hi, sizes.get(w, 0))
    left = any(cursors[w] < sizes.get(w, 0) for w in range(workers))
    fresh = fresh.select(*columns)
    return (fresh if now is None else now.union(fresh)), later, new, left


def run_folds(program: Program, result: TraversalResult) -> DataFrame:
    """All fold phases, one after the other, over what the traversal gathered."""
    return fold_and_store(program, result)[0]


def fold_and_store(program: Program, result: TraversalResult) -> tuple[DataFrame, list[DataFrame]]:
    """The last phase's rows, and what phases stored on their way: a phase that stores returns (rows, rows to store)."""
    out, stored = result.gathered, []
    for phase in program.folds:
        out = phase(out)
        if isinstance(out, tuple):
            out, kept = out
            stored.append(kept)
    return out, stored
