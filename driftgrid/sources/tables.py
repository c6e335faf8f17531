"""Reading tables in several formats, writing results, reading them back for the next application."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv")


def read_table(spark: SparkSession, path: str, kind: str = "parquet", schema=None) -> DataFrame:
    """A table in one of the built-in formats; text formats need a schema, so that no pass is spent on inference."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind}")
    if kind in ("json", "csv") and schema is None:
        raise ValueError("text formats need a schema")
    reader = spark.read.schema(schema) if schema is not None else spark.read
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_result(result: DataFrame, path: str, partition_by: tuple[str, ...] = (), targets: int = 1, rows_per_file: int = 0, kind: str = "parquet") -> None:
    """One file per task, at most rows_per_file rows each; with several storage targets, tasks are spread over target folders
    in turn."""
    if targets > 1:
        result = result.withColumn("target", F.spark_partition_id() % targets)
        partition_by = ("target", *partition_by)
    writer = result.write.mode("overwrite").format(kind)
    if rows_per_file:
        writer = writer.option("maxRecordsPerFile", rows_per_file)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def read_result(spark: SparkSession, path: str) -> DataFrame:
    """What `write_result` wrote, for the next application."""
    out = spark.read.parquet(path)
    return out.drop("target") if "target" in out.columns else out


def output_volume(spark: SparkSession, path: str) -> tuple[int, int]:
    """(files, bytes) of what was written to a folder, in whatever store Spark reads."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    total = where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where)
    return total.getFileCount(), total.getLength()


def write_elsewhere(result: DataFrame, send: Callable) -> None:
    """A write function of the user's own, called with an iterator of the rows of each partition."""
    result.foreachPartition(send)
