"""Other ways to move the same work: lockstep rounds, iterated map and reduce, vertices and edges, a single master."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftgrid.engine.traverse import TraversalResult, traverse
from driftgrid.model.spec import Grid, Layout
from driftgrid.sources.scratch import cut, drop_cut


def lockstep(field: DataFrame, seeds: DataFrame, program, grid: Grid, layout: Layout, **options) -> TraversalResult:
    """Synchronous exchange after every single step."""
    program.inner_steps = 1
    return traverse(field, seeds, program, grid, layout, **options)


def map_reduce(df: DataFrame, mapper: Callable, mapped: str, keys: list[str], reducer: Callable[[DataFrame], DataFrame], rounds: int = 1) -> DataFrame:
    """rounds x (map rows to (key, value) rows, then reduce by key); each round is a job of its own with a full shuffle."""
    for _ in range(rounds):
        pairs = df.mapInPandas(mapper, mapped).repartition(*keys)
        df, old = cut(reducer(pairs), "mapreduce"), df
        drop_cut(old)
    return df


def map_reduce_trace(field: DataFrame, seeds: DataFrame, program, grid: Grid, layout: Layout, **options) -> TraversalResult:
    """Traces with one map-reduce job per step: a map deals particles and blocks to the blocks' keys, a reduce takes one step.  Nothing
    outlives a job, so the whole field is read and shuffled again with every step."""
    program.inner_steps = 1
    return traverse(field, seeds, program, grid, layout, stationary=False, **options)


def vertex_program(vertices: DataFrame, edges: DataFrame, messages: DataFrame, rounds: int, combine: Callable = F.sum) -> list[DataFrame]:
    """Supersteps that may send along edges only: (vertex, value) messages are combined per vertex and passed to all
    out-neighbours.  Returns the state after each step."""
    out, now = [], messages
    for _ in range(rounds):
        moved = now.join(edges, now["vertex"] == edges["src"]).select(F.col("dst").alias("vertex"), "value")
        now = cut(moved.groupBy("vertex").agg(combine("value").alias("value")).join(vertices, "vertex", "left_semi"), "vertices")
        out.append(now)
    return out


def simulate_master(visits: DataFrame, cache_blocks: int) -> DataFrame:
    """Block loads and evictions per worker when workers load blocks on demand and keep the latest `cache_blocks`; visits
    (worker, turn, seed_id, block_id), one group per worker."""
    def lru(pdf: pd.DataFrame) -> pd.DataFrame:
        held: OrderedDict[int, None] = OrderedDict()
        loads = evictions = 0
        for b in pdf.sort_values(["turn", "seed_id"]).block_id:
            if b in held:
                held.move_to_end(b)
                continue
            loads += 1
            held[b] = None
            if len(held) > cache_blocks:
                held.popitem(last=False)
                evictions += 1
        return pd.DataFrame({"worker": [int(pdf.worker.iloc[0])], "loads": [loads], "evictions": [evictions]})

    return visits.groupBy("worker").applyInPandas(lru, "worker int, loads long, evictions long")
