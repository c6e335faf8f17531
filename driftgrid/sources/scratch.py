"""Lineage cuts: intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: `spark.checkpoint.dir`, else the context's checkpoint folder.  Only a local master,
    as in tests, may do with a folder of this machine."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        set_ = spark.sparkContext._jsc.sc().getCheckpointDir()
        where = set_.get() if set_.isDefined() else getattr(spark, "_driftgrid_core_scratch", None)
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = spark._driftgrid_core_scratch = tempfile.mkdtemp(prefix="driftgrid-core-")
    return where.rstrip("/")


def cut(df: DataFrame, label: str = "cut", partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Write a DataFrame as Parquet and read it back: the next round depends on files, not on earlier rounds."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/driftgrid-{label}-{uuid.uuid4().hex}"
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._driftgrid_path = path
    return out


def drop_cut(df: DataFrame | None) -> None:
    path = getattr(df, "_driftgrid_path", None)
    if path:
        where = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)
