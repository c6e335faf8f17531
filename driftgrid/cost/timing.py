"""Wall-clock measures: phases of a run, raw scan speed, share of it that a block build reaches."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


class Phases:
    """Seconds by name."""

    def __init__(self):
        self.seconds: dict[str, float] = {}

    @contextmanager
    def phase(self, name: str):
        t = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - t


def run_to_nowhere(df: DataFrame) -> float:
    """Seconds to compute every row of a DataFrame and write none."""
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def io_ceiling(spark: SparkSession, path: str, size: int) -> float:
    """MB per second of a scan of all columns."""
    return size / 1e6 / max(run_to_nowhere(spark.read.parquet(path)), 1e-9)
