"""Shared pieces of the corpus operators: hashing, lineage cuts, connected components, text columns."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_GOLD = np.uint64(0x9E3779B97F4A7C15)
_MIX1 = np.uint64(0xBF58476D1CE4E5B9)
_MIX2 = np.uint64(0x94D049BB133111EB)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (splitmix64), element by element."""
    z = x.astype(np.uint64) + _GOLD
    z = (z ^ (z >> np.uint64(30))) * _MIX1
    z = (z ^ (z >> np.uint64(27))) * _MIX2
    return z ^ (z >> np.uint64(31))


def unit(x: np.ndarray) -> np.ndarray:
    """Hashes to doubles in the open interval (0, 1)."""
    return ((x >> np.uint64(11)).astype(np.float64) + 0.5) * (1.0 / (1 << 53))


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold_of(doc_id: str = "doc_id"):
    """The held-out fold of a document: crc32 of its id as text, modulo 4; fold 2 is never learned from."""
    return F.crc32(F.col(doc_id).cast("string")) % 4


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: `spark.checkpoint.dir`, else the context's checkpoint folder.  Only a local master,
    as in tests, may do with a folder of this machine."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        set_ = spark.sparkContext._jsc.sc().getCheckpointDir()
        where = set_.get() if set_.isDefined() else getattr(spark, "_driftgrid_scratch", None)
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = spark._driftgrid_scratch = tempfile.mkdtemp(prefix="driftgrid-")
    return where.rstrip("/")


def cut(df: DataFrame, label: str = "cut") -> DataFrame:
    """Write a DataFrame as a Parquet table in the shared folder and read it back, so lineage ends there.

    The table lives as long as that folder, like the files of DataFrame.checkpoint(); `drop_cut` frees it early."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/driftgrid-{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._driftgrid_path = path
    return out


def drop_cut(df: DataFrame | None) -> None:
    path = getattr(df, "_driftgrid_path", None)
    if path:
        jvm = df.sparkSession._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def least_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, smallest node reachable from each) of an undirected graph, by halving pointers."""
    nodes, inv = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = inv[: len(a)], inv[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        for end in (x, y, label[x], label[y]):
            np.minimum.at(new, end, low)
        new = new[new]
        if (new == label).all():
            return nodes, nodes[label]
        label = new


def _finish(batches):
    pairs = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
    if pairs:
        node, least = least_reachable(*(np.concatenate([p[c] for p in pairs]) for c in (0, 1)))
        yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(least)], ["node", "component"])


def connected_components(edges: DataFrame, one_task: int = 1_000_000, max_rounds: int = 60) -> DataFrame:
    """(u, v) bigint links -> (node, component): the smallest node reachable, for every node on a link.

    Alternates two contractions: every node hands the smallest member of its neighbourhood to its larger
    neighbours, then to its smaller ones.  A hub is never gathered: its minimum is a partial aggregate and the
    join back to its links can be split by Spark's skew join.  Once at most `one_task` links are left (16 MB),
    one task finishes.  Nothing reaches the driver but counts.  Raises if `max_rounds` did not suffice; it
    never returns unfinished classes."""
    cur = cut(
        edges.select(F.greatest("u", "v").alias("hi"), F.least("u", "v").alias("lo")).filter("hi <> lo").distinct(),
        "links",
    )
    before = None
    for _ in range(max_rounds):
        now = tuple(cur.agg(F.count("*"), F.sum(F.col("lo").cast("decimal(38,0)")), F.sum(F.col("hi").cast("decimal(38,0)"))).first())
        if now[0] <= one_task:
            return cut(cur.repartition(1).mapInArrow(_finish, "node long, component long"), "components")
        if now == before:  # stars: nobody is both a child and a parent
            roots = cur.select(F.col("lo").alias("node"), F.col("lo").alias("component")).distinct()
            return cur.select(F.col("hi").alias("node"), F.col("lo").alias("component")).union(roots)
        before = now
        both = cur.union(cur.select("lo", "hi")).toDF("n", "m")
        least = both.groupBy("n").agg(F.least(F.min("m"), F.col("n")).alias("small"))
        large = both.filter("m > n").join(least, "n").select(F.col("m").alias("hi"), F.col("small").alias("lo"))
        large = large.filter("hi <> lo").distinct()
        low = large.groupBy("hi").agg(F.min("lo").alias("small"))
        to_least = large.join(low, "hi").filter("lo <> small").select(F.col("lo").alias("hi"), F.col("small").alias("lo"))
        cur, old = cut(to_least.union(low.toDF("hi", "lo")).distinct(), "links"), cur
        drop_cut(old)
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def text_or_empty(column: str = "text"):
    return F.coalesce(F.col(column), F.lit(""))


def utf32(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """All characters of the texts as code points, and the offsets at which each text starts (n + 1 of them).

    Lone surrogates survive the trip, so any string that Spark hands over can be indexed."""
    sizes = np.fromiter((len(t) for t in texts), np.int64, len(texts))
    code = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    return code, np.concatenate(([0], np.cumsum(sizes)))


def chunks(column, limit: int = 1_000_000):
    """Runs of an Arrow string column, as (first row, texts), of about `limit` characters; one long text is a run alone."""
    texts, first, held = [], 0, 0
    for i, t in enumerate(column):
        t = t.as_py() or ""
        if texts and held + len(t) > limit:
            yield first, texts
            texts, first, held = [], i, 0
        texts.append(t)
        held += len(t)
    if texts:
        yield first, texts


def sampled(labels: DataFrame, column: str, most: int, seed: int = 0, holdout: bool = True) -> DataFrame:
    """At most `most` rows (doc_id, column) of labels 0 or 1, in an order fixed by a hash of the id; fold 2 left out."""
    rows = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(column).cast("int").alias(column)).filter(F.col(column).isin(0, 1) & F.col("doc_id").isNotNull())
    if holdout:
        rows = rows.filter(fold_of() != 2)
    return rows.orderBy(F.xxhash64("doc_id", F.lit(seed)), "doc_id", column).limit(most)
