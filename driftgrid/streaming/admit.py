"""A traversal fed by a stream: each micro-batch of seeds is one admission, run to its end before the next."""

from __future__ import annotations

from pyspark.sql import DataFrame

from driftgrid.engine.traverse import Ledger, traverse
from driftgrid.model.spec import Grid, Layout


def admit_stream(seeds: DataFrame, field: DataFrame, program, grid: Grid, layout: Layout, out_dir: str, checkpoint: str, blocks: DataFrame | None = None) -> list[Ledger]:
    """Run the program on every micro-batch of a seed stream and append what it gathers; returns the ledger of all rounds.

    A batch overwrites its own folder, so a replay after a failure leaves one copy."""
    ledger: list[Ledger] = []

    def one(batch: DataFrame, number: int) -> None:
        if batch.isEmpty():
            return
        result = traverse(field, batch, program, grid, layout, blocks=blocks)
        result.gathered.write.mode("overwrite").parquet(f"{out_dir}/batch={number}")
        ledger.extend(result.ledger)

    query = seeds.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return ledger
