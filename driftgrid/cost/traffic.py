"""What a traversal's messages cost: tiers, bytes, balance, replication.  Works on hop logs, by broadcast of small placements."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.model.placement import place_round_robin
from driftgrid.model.spec import Layout

LEGS = {"local": 0, "intra": 1, "inter": 3}


def route_hops(hops: DataFrame, placement: DataFrame) -> DataFrame:
    """Each hop with its tier and legs: none within a worker, one within a group, three between groups (to the own
    communicator, to the other group's, to the worker)."""
    side = lambda s: F.broadcast(placement.select(F.col("block_id").alias(f"{s}_block"), F.col("worker").alias(f"{s}_worker"), F.col("grp").alias(f"{s}_grp")))
    out = hops.join(side("from"), "from_block").join(side("to"), "to_block")
    tier = F.when(F.col("from_worker") == F.col("to_worker"), "local").when(F.col("from_grp") == F.col("to_grp"), "intra").otherwise("inter")
    return out.withColumn("tier", tier).withColumn("legs", F.expr("CASE tier WHEN 'local' THEN 0 WHEN 'intra' THEN 1 ELSE 3 END"))


def chain_epochs(visits: DataFrame, placement: DataFrame, *order: str) -> DataFrame:
    """The messages of seeds that visit blocks in turn, of (seed_id, block_id and the columns that order a seed's visits): each hop
    with its tier, the epoch that sends it and the one that can use it.

    As in `epochs.simulate` with room for all work: the first visit is made in epoch 1, a message is of use one epoch after it
    is sent, and two after where it passes between groups; the next visit is made at once."""
    w = Window.partitionBy("seed_id").orderBy(*order)
    hops = visits.filter("seed_id is not null and block_id is not null").select("seed_id", F.row_number().over(w).alias("k"), F.col("block_id").alias("from_block"), F.lead("block_id").over(w).alias("to_block"))
    routed = route_hops(hops.filter("to_block is not null"), placement).withColumn("wait", F.when(F.col("tier") == "inter", 2).otherwise(1))
    usable = 1 + F.sum("wait").over(Window.partitionBy("seed_id").orderBy("k"))
    return routed.withColumn("usable", usable.cast("int")).withColumn("epoch", (F.col("usable") - F.col("wait")).cast("int")).drop("wait")


def traffic(routed: DataFrame, *by: str) -> DataFrame:
    """Hops, bytes that crossed workers, and bytes over all legs."""
    moved = F.when(F.col("tier") != "local", F.col("bytes")).otherwise(0)
    return routed.groupBy(*by).agg(F.count("*").alias("hops"), F.sum(moved).alias("bytes_moved"), F.sum(F.col("bytes") * F.col("legs")).alias("bytes_legs"))


def coordinator_load(routed: DataFrame) -> DataFrame:
    """Messages at the busiest communicator, and at one master that all would use."""
    inter = routed.filter("tier = 'inter'")
    ends = inter.select(F.col("from_grp").alias("g")).union(inter.select(F.col("to_grp").alias("g")))
    busiest = ends.groupBy("g").agg(F.count("*").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("busiest_communicator"))
    master = routed.agg(F.count(F.when(F.col("tier") != "local", 1)).alias("single_master"))
    return busiest.crossJoin(master)  # one row each


def load_balance(steps: DataFrame, placement: DataFrame) -> DataFrame:
    """Most over mean particle-steps per worker, of (block_id, steps)."""
    per = steps.join(F.broadcast(placement), "block_id").groupBy("worker").agg(F.sum("steps").alias("s"))
    return per.agg((F.max("s") / F.avg("s")).alias("imbalance"))


def hop_statistics(hops: DataFrame) -> DataFrame:
    per = hops.groupBy("seed_id").agg(F.count("*").alias("n"))
    return per.agg(F.sum("n").alias("handoffs"), F.max("n").alias("max_hops"), F.avg("n").alias("mean_hops"), F.count("*").alias("particles"))


def block_bytes(blocks: DataFrame, variables) -> DataFrame:
    """Bytes of every ghosted block: halo cells included."""
    return blocks.select("member", "slab", "block_id", sum(F.size(v) for v in variables).cast("long").alias("values")).withColumn("bytes", F.col("values") * 8)


def parallel_efficiency(runs: DataFrame) -> DataFrame:
    """(T1 p1) / (T2 p2) of successive scales, from (processes, seconds); null after a run that takes no time."""
    w = Window.orderBy("processes")  # one row per scale
    spent = F.col("seconds") * F.col("processes")
    return runs.withColumn("efficiency", F.lag(spent).over(w) / F.nullif(spent, F.lit(0.0)))


def busiest_loads(work: DataFrame, layout: Layout, scales: tuple[int, ...]) -> DataFrame:
    """(processes, busiest): the load of the busiest process as blocks, of (block_id, n), are dealt in turn to more and more of them."""
    runs = work.sparkSession.createDataFrame([(p, b) for p in scales for b in range(layout.blocks)], "processes int, block_id int")
    dealt = runs.join(F.broadcast(work), "block_id", "left").groupBy("processes", place_round_robin(F.col("block_id"), F.col("processes")).alias("w"))  # a row a block
    return dealt.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).groupBy("processes").agg(F.max("n").alias("busiest"))
