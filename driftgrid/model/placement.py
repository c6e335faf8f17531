"""Which worker holds a block: static round-robin, recursive coordinate bisection, flow-aligned merging."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from driftgrid.model.spec import Grid, GroupLayout, Layout


def place_round_robin(block_id: Column, workers: int | Column) -> Column:
    return (block_id % workers).cast("int")


def placement_table(spark: SparkSession, layout: Layout, workers: int, group: GroupLayout = GroupLayout(), placement: dict[int, int] | None = None) -> DataFrame:
    """(block_id, worker, grp): steppers are numbered across groups."""
    rows = [(b, w, w // group.steppers) for b in range(layout.blocks) for w in [(placement or {}).get(b, b % workers)]]
    return spark.createDataFrame(rows, "block_id int, worker int, grp int")


def worker_table(workers: DataFrame, group: GroupLayout = GroupLayout()) -> DataFrame:
    """(core, grp, role, lines) of a table of workers (worker, lines), numbered from 0: the configured group, replicated for all workers;
    the last core of each group holds the shared roles and serves all lines of its group.  A number that is missing leaves its core out."""
    steppers = workers.filter("worker is not null").select(F.expr(f"(worker - pmod(worker, {group.steppers})) div {group.steppers}").alias("grp"), F.pmod("worker", F.lit(group.steppers)).alias("seat"), "lines")
    first = F.col("grp") * group.size
    own = steppers.select((first + F.col("seat")).alias("core"), "grp", F.lit("stepper").alias("role"), "lines")
    shared = F.array(*map(F.lit, group.shared)).cast("array<string>")
    last = steppers.groupBy("grp").agg(F.sum("lines").alias("lines")).select((first + group.steppers).alias("core"), "grp", F.explode(shared).alias("role"), "lines")
    return own.union(last)


def partition_rcb(weights: dict[int, float], layout: Layout, workers: int) -> dict[int, int]:
    """Recursive coordinate bisection: split the blocks' longest axis where the weight halves, until each part has a worker."""
    where = lambda b: (b % layout.bx, b // layout.bx % layout.by, b // (layout.bx * layout.by))
    out: dict[int, int] = {}

    def cut(blocks: list[int], first: int, count: int) -> None:
        if count == 1 or len(blocks) <= 1:
            out.update({b: first for b in blocks})
            return
        spread = [max(where(b)[a] for b in blocks) - min(where(b)[a] for b in blocks) for a in range(3)]
        axis = spread.index(max(spread))
        blocks = sorted(blocks, key=lambda b: (where(b)[axis], b))
        left, total, run, at = count // 2, sum(weights.get(b, 0.0) for b in blocks), 0.0, 1
        for at in range(1, len(blocks)):
            run += weights.get(blocks[at - 1], 0.0)
            if run >= total * left / count:
                break
        cut(blocks[:at], first, left)
        cut(blocks[at:], first + left, count - left)

    cut(list(range(layout.blocks)), 0, workers)
    return out


def partition_flow_aligned(transitions: dict[tuple[int, int], float], layout: Layout, workers: int) -> dict[int, int]:
    """Merge the pair of parts with the heaviest flow between them, while neither grows beyond its share, until there is a
    part for each worker.  Works on block counts, never on particles."""
    part = {b: b for b in range(layout.blocks)}
    size = {b: 1 for b in part}
    most = -(-layout.blocks // workers)
    flow: dict[tuple[int, int], float] = defaultdict(float)
    for (a, b), n in transitions.items():
        if a != b:
            flow[min(a, b), max(a, b)] += n
    while len(size) > workers:
        fits = [(n, pair) for pair, n in flow.items() if size[pair[0]] + size[pair[1]] <= most]
        if fits:
            a, b = max(fits, key=lambda f: (f[0], -f[1][0], -f[1][1]))[1]
        else:
            a, b = sorted(sorted(size, key=lambda p: (size[p], p))[:2])
            most = max(most, size[a] + size[b])
        for block, p in part.items():
            if p == b:
                part[block] = a
        size[a] += size.pop(b)
        merged: dict[tuple[int, int], float] = defaultdict(float)
        for (p, q), n in flow.items():
            p, q = (a if p == b else p), (a if q == b else q)
            if p != q:
                merged[min(p, q), max(p, q)] += n
        flow = merged
    number = {p: i for i, p in enumerate(sorted(size))}
    return {b: number[p] for b, p in part.items()}
