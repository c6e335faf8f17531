"""Workloads and operators that need no traversal, each with plain DuckDB SQL as its second engine."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.analytics import events as ev
from driftgrid.analytics import fields as fa
from driftgrid.analytics.events import micros
from driftgrid.baselines import runtimes
from driftgrid.baselines import statistics as st
from driftgrid.cost import epochs
from driftgrid.cost import traffic as cost
from driftgrid.model import field as fields
from driftgrid.model import seeds as starts
from driftgrid.model.blocks import block_of, ghosted_counts
from driftgrid.model.spec import EXCHANGE_SEEDS, Grid, Layout
from driftgrid.sources.scratch import cut
from driftgrid.streaming import arrivals
from driftgrid.workloads.traced import member_field, pooled_field

GRID = Grid()
BLOCKS = Layout(4, 4, 4, 1, 24)
load = fields.load
VARS = ("u", "v", "w", "c", "dp")
UP = 3.3e-8
QUARTERS = (0.25, 0.5, 0.9)
SCALES = (1, 2, 4, 8, 16, 32, 64)


def r6(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(n, 6) for n in names})


def _up(df: DataFrame, *names: str) -> DataFrame:
    """Six digits of means of few whole numbers, which often lie half-way: those go up, whatever the order of a sum left in the last bit."""
    return df.withColumns({n: F.round(F.col(n) + UP, 6) for n in names})


def field_cells(spark, sf):
    return r6(fields.build_field(spark, sf), *VARS)


def member_field_cells(spark, sf):
    return r6(fields.build_member_field(spark, sf), *VARS)


def monthly_mean(spark, sf):
    return fa.monthly_mean(pooled_field(spark, sf))


def vertical_profile(spark, sf):
    return fa.vertical_profile(pooled_field(spark, sf))


def range_query_points(spark, sf):
    return r6(fa.range_query(pooled_field(spark, sf), z=(None, 1), y=(4, None), t=(0, 11), c=(384.0, None)).select("t", "z", "y", "x", "c"), "c")


def ensemble_ttest(spark, sf):
    return _up(st.ensemble_ttest(member_field(spark, sf), (0, 1, 2, 3), (4, 5, 6, 7)), "mean_diff", "t_value", "df")


def ensemble_ttest_welch(spark, sf):
    return _up(st.ensemble_ttest(member_field(spark, sf), (0, 1, 2, 3), (4, 5, 6, 7), kind="welch"), "mean_diff", "t_value", "df")


def ensemble_ttest_paired(spark, sf):
    return r6(st.paired_ttest(member_field(spark, sf), 0, 1), "mean_diff", "t_value", "df")


def ten_member_ttest(spark, sf):
    """Two ten-member ensembles by line status: tax of every cell and member, mean by member, pooled t between the two."""
    rows = fields.cell_rows(spark, sf, GRID, "l_orderkey % 10")
    own = rows.groupBy("l_linestatus", "member", "z", "y").agg((F.sum("tx") / F.count("*")).alias("c"))
    tagged = own.withColumn("member", F.col("member") + F.when(F.col("l_linestatus") == "O", 10).otherwise(0))
    return _up(st.ensemble_ttest(tagged, tuple(range(10)), tuple(range(10, 20)), keys=("z", "y")), "mean_diff", "t_value", "df")


def ttest_p_values(spark, sf):
    tests = st.with_p_value(st.ensemble_ttest(member_field(spark, sf), (0, 1, 2, 3), (4, 5, 6, 7)))
    return _up(tests, "mean_diff", "t_value", "p_value")


def pointwise_difference(spark, sf):
    return r6(st.pointwise_difference(member_field(spark, sf), 0, 1), "du", "dv", "dw", "dc")


def eof_variance_share(spark, sf):
    """Total variance of u anomalies as the trace of the Gram matrix."""
    _, _, _, total = st.eof(pooled_field(spark, sf), "u", 3)
    return spark.createDataFrame([(round(total, 6),)], "total_variance double")


def eof_modes(spark, sf):
    modes, _, share, _ = st.eof(pooled_field(spark, sf), "u", 3)
    return modes.select("z", "y", "x", *[F.round(F.abs(f"mode{i}"), 6).alias(f"mode{i}") for i in (1, 2, 3)], *[F.lit(round(float(s), 6)).alias(f"share{i + 1}") for i, s in enumerate(share)])


def sampled_mean_error(spark, sf):
    return r6(st.sampled_statistic(pooled_field(spark, sf), "c"), "sampled", "whole", "error")


def correlation_map(spark, sf):
    return r6(fa.correlation_map(pooled_field(spark, sf), "c", (0, 4, 0), 3, GRID.nx), "r", "t_value")


def correlation_pairs(spark, sf):
    return r6(fa.correlation_pairs(pooled_field(spark, sf), "c", 0.7), "r")


def block_assignment(spark, sf):
    f = pooled_field(spark, sf).filter("t = 0")
    return f.select("z", "y", "x", block_of(F.col("x"), F.col("y"), F.col("z"), GRID, BLOCKS).alias("block_id"))


def ghosted_block_sizes(spark, sf):
    """What every block of the pooled field holds with its halo: cells of all slices that hold lines, and the lines in them."""
    held = ghosted_counts(fields.held_columns(fields.cell_rows(spark, sf)), GRID, BLOCKS, (BLOCKS.halo,))
    every = spark.range(BLOCKS.blocks).select(F.col("id").cast("int").alias("block_id"))
    return every.join(F.broadcast(held), "block_id", "left").select("block_id", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("cells", "lines")])  # a row a block


def seed_plan(spark, sf):
    """The starts that the case's range query finds among the cells of lines, and the lines of each."""
    return starts.held_seeds(fields.cell_rows(spark, sf), EXCHANGE_SEEDS, GRID)


def blocks_touched(spark, sf):
    """Blocks that hold a start, and how many; the cells that none of them holds are `seeds_not_admitted`."""
    s = starts.plan_seeds(spark, EXCHANGE_SEEDS, GRID)
    b = block_of(F.col("x0"), F.col("y0"), F.col("z0"), GRID, BLOCKS).alias("block_id")
    every = block_assignment(spark, sf).select("block_id").distinct()
    return every.join(s.select(b), "block_id", "left_semi")


def seeds_not_admitted(spark, sf):
    """Seeds of the second half year, found among the cells of lines, when only the first half has been admitted.

    The plan is a table of at most the query's seeds, so lines are scanned once."""
    s = cut(seed_plan(spark, sf), "seeds")
    done = s.filter("n0 < 36").select("seed_id")
    return s.join(done, "seed_id", "left_anti").groupBy("member", "n0").agg(F.count("*").alias("n"), F.sum("lines").alias("lines"))


def points_in_boxes(spark, sf):
    """Range join of a point cloud with boxes through the coarse cells that a box covers; each pair is found in one cell."""
    pts = starts.cloud_seeds(load(spark, sf, "embeddings"), GRID).select(F.col("seed_id").alias("id"), F.col("x0").alias("x"), F.col("y0").alias("y"))
    boxes = spark.createDataFrame([(i, float(i), i + 3.5, 0.5 * i, 0.5 * i + 2.25) for i in range(8)], "box int, xa double, xb double, ya double, yb double")
    cells = boxes.withColumn("cx", F.explode(F.expr("sequence(CAST(floor(xa) AS INT), CAST(floor(xb) AS INT))"))).withColumn("cy", F.explode(F.expr("sequence(CAST(floor(ya) AS INT), CAST(floor(yb) AS INT))")))
    p = pts.withColumn("cx", F.floor("x").cast("int")).withColumn("cy", F.floor("y").cast("int"))
    return p.join(F.broadcast(cells), ["cx", "cy"]).filter("x >= xa and x < xb and y >= ya and y < yb").select("id", "box")


def asof_event_before_purchase(spark, sf):
    """The latest earlier event that is not a purchase, for every purchase."""
    e = load(spark, sf, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    prev = F.last(F.when(F.col("event_type") != "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.select("event_id", "event_type", prev.alias("before_id")).filter("event_type = 'purchase'").select("event_id", "before_id")


def interval_click_to_purchase(spark, sf):
    """Purchases within an hour after a click of the same user: equal hour or the next, then the exact interval."""
    e = load(spark, sf, "events").select("user_id", "event_id", "event_type", micros("ts").alias("us"))
    hour = 3_600_000_000
    c = e.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("us").alias("c_us"), F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) + 1)).alias("slot"))
    p = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("us").alias("p_us"), F.floor(F.col("us") / hour).alias("slot"))
    return c.join(p, ["user_id", "slot"]).filter(f"p_us > c_us and p_us <= c_us + {hour}").select("click_id", "purchase_id", (F.col("p_us") - F.col("c_us")).alias("lag_us"))


def ship_slice_join(spark, sf):
    """Lines meet a calendar of 24 slices; the calendar is broadcast, as the grid bounds it."""
    cal = spark.range(GRID.nt).select(F.col("id").cast("int").alias("t"), (F.col("id") * 105).cast("int").alias("d0"), F.when(F.col("id") == GRID.nt - 1, 10**6).otherwise((F.col("id") + 1) * 105).cast("int").alias("d1"))
    d = load(spark, sf, "lineitem").select(F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-02").cast("date")).alias("d"), "l_quantity")
    return d.join(F.broadcast(cal), (F.col("d") >= F.col("d0")) & (F.col("d") < F.col("d1"))).groupBy("t").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("q"))


def _trade(spark, sf):
    nat = load(spark, sf, "nation").join(F.broadcast(load(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    s = load(spark, sf, "supplier").select("s_suppkey", "s_nationkey").join(F.broadcast(nat.select(F.col("n_nationkey").alias("s_nationkey"), F.col("r_name").alias("s_region"))), "s_nationkey")
    c = load(spark, sf, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(nat.select(F.col("n_nationkey").alias("c_nationkey"), F.col("r_name").alias("c_region"))), "c_nationkey")
    li = load(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate", F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"))
    o = load(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    return j.select("s_region", "c_region", "cents", F.datediff(F.col("l_shipdate").cast("date"), F.col("o_orderdate").cast("date")).alias("lag"), F.year("o_orderdate").alias("y"))


def trade_transport_matrix(spark, sf):
    """Flow of value from supplier regions to customer regions, with mean lag and share of the source."""
    t = _trade(spark, sf).groupBy("s_region", "c_region").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"), (F.sum("lag") / F.count("*")).alias("mean_lag"))
    return t.select("s_region", "c_region", "n", "cents", F.round("mean_lag", 6).alias("mean_lag"), F.round(F.col("cents") / F.sum("cents").over(Window.partitionBy("s_region")), 6).alias("share"))


def trade_rollup(spark, sf):
    return _trade(spark, sf).rollup("s_region", "c_region").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"), F.grouping_id().cast("long").alias("level"))


def trade_grouping_sets(spark, sf):
    return _trade(spark, sf).groupingSets([[F.col("s_region")], [F.col("c_region")], [F.col("y")]], "s_region", "c_region", "y").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


def hop_reachability(spark, sf):
    """Part -> suppliers -> customers' nations for every part.  The second hop is taken once per supplier, so a part's frontier is at most its suppliers times the nations."""
    li = load(spark, sf, "lineitem").select("l_partkey", "l_suppkey", "l_orderkey")
    o = load(spark, sf, "orders").select("o_orderkey", "o_custkey").join(load(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    reached = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("l_suppkey", "c_nationkey").distinct()
    parts = load(spark, sf, "part").select(F.col("p_partkey").alias("part"))
    hop1 = li.join(parts, F.col("l_partkey") == F.col("part")).select("part", "l_suppkey").distinct()
    return hop1.join(reached, "l_suppkey").select("part", "c_nationkey").distinct().groupBy("part").agg(F.count("*").alias("nations"))


def member_pivot(spark, sf):
    p = member_field(spark, sf).groupBy("z").pivot("member", list(range(GRID.members))).agg(F.round(F.avg("c"), 6))
    return p.select("z", *[F.col(str(m)).alias(f"m{m}") for m in range(GRID.members)])


def distinct_cells_exact(spark, sf):
    return fields.cell_rows(spark, sf).groupBy("t").agg(F.count_distinct("z", "y", "x").alias("cells"))


def distinct_cells_approx(spark, sf):
    """Occupied cells by slice from sketches, beside the exact number: is the sketch within 5 %?"""
    cell = F.struct("z", "y", "x")
    n = fields.cell_rows(spark, sf).groupBy("t").agg(F.count_distinct("z", "y", "x").alias("cells"), F.approx_count_distinct(cell, 0.01).alias("about"))
    return n.select("t", "cells", (F.abs(F.col("about") - F.col("cells")) <= 0.05 * F.col("cells")).alias("close"))


def layer_percentiles(spark, sf):
    li = load(spark, sf, "lineitem").select("l_linenumber", "l_extendedprice")
    return li.groupBy((F.col("l_linenumber") - 1).alias("z")).agg(*[F.round(F.percentile("l_extendedprice", q), 6).alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.9)])


def layer_percentiles_approx(spark, sf):
    """Percentiles from sketches: is the rank of each within 1 / 1,000 of the rows of the rank asked for?"""
    li = load(spark, sf, "lineitem").select((F.col("l_linenumber") - 1).alias("z"), "l_extendedprice")
    about = li.groupBy("z").agg(*[F.percentile_approx("l_extendedprice", q, 10000).alias(f"p{int(q * 100)}") for q in QUARTERS])
    both = li.join(F.broadcast(about), "z").groupBy("z")  # one row a layer
    share = lambda c: F.count(F.when(c, 1)) / F.count("*")
    ranks = both.agg(F.count("*").alias("n"), *[f(q, F.col(f"p{int(q * 100)}")) for q in QUARTERS for f in (
        lambda q, p: share(F.col("l_extendedprice") < p).alias(f"lo{int(q * 100)}"), lambda q, p: share(F.col("l_extendedprice") <= p).alias(f"hi{int(q * 100)}"))])
    return ranks.select("z", "n", *[((F.col(f"lo{int(q * 100)}") <= q + 0.001) & (F.col(f"hi{int(q * 100)}") >= q - 0.001)).alias(f"close{int(q * 100)}") for q in QUARTERS])


def value_histogram(spark, sf):
    return load(spark, sf, "events").groupBy(F.floor(F.col("value") / 10).cast("long").alias("bin")).agg(F.count("*").alias("n"))


def moving_mean_field(spark, sf):
    w = Window.partitionBy("z", "y", "x").orderBy("t").rowsBetween(-1, 1)
    return pooled_field(spark, sf).select("t", "z", "y", "x", F.round(F.avg("c").over(w), 6).alias("c_smooth"))


def range_frame_daily(spark, sf):
    """Sum of a user's cents over the day up to each event."""
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    e = load(spark, sf, "events").select("event_id", "user_id", micros("ts").alias("us"), F.round(F.col("value") * 100).cast("long").alias("cents"))
    return e.select("event_id", F.sum("cents").over(w).alias("cents_day"))


def rank_source_cells(spark, sf):
    """Cells by how many lines they hold.  Counts are few; ranks are over that aggregate."""
    n = fields.cell_rows(spark, sf).groupBy("z", "y", "x").agg(F.count("*").alias("n"))
    w, full = Window.orderBy(F.desc("n")), Window.orderBy(F.desc("n"), "z", "y", "x")
    return n.select("z", "y", "x", "n", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(full).alias("quarter"))


def topk_per_month(spark, sf):
    n = fields.cell_rows(spark, sf).groupBy("t", "z", "y", "x").agg(F.count("*").alias("n"))
    w = Window.partitionBy("t").orderBy(F.desc("n"), "z", "y", "x")
    return n.withColumn("at", F.row_number().over(w)).filter("at <= 3")


def residence_islands(spark, sf):
    """Runs of consecutive purchases of a user: start, length."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load(spark, sf, "events").select("user_id", "event_id", "event_type", "ts", F.row_number().over(w).alias("k")).filter("event_type = 'purchase'")
    e = e.withColumn("island", F.col("k") - F.row_number().over(w))
    return e.groupBy("user_id", "island").agg(F.min("event_id").alias("first_event"), F.count("*").alias("length")).drop("island")


def transition_lag(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    us = micros("ts")
    e = load(spark, sf, "events").select("event_type", (us - F.lag(us).over(w)).alias("lag_us"))
    return e.filter("lag_us is not null").groupBy("event_type").agg(F.count("*").alias("n"), F.sum("lag_us").alias("total_us"))


def event_transition_matrix(spark, sf):
    return ev.transitions(load(spark, sf, "events"))


def event_arrival_stats(spark, sf):
    return ev.arrival_stats(load(spark, sf, "events"))


def event_arrival_stream(spark, sf):
    """The arrival machine as a stream over the same events in six files, one a micro-batch, state carried between them; its final state is the batch result."""
    events = load(spark, sf, "events")
    stream = arrivals.stream_files(spark, arrivals.sliced(events, 6), events.schema)
    last = arrivals.final_state(arrivals.arrival_stream(stream, late="1 day", idle_days=3650), "user_id", ("n", "residence"))
    last = last.filter("n > 0 or arrival_us >= 0")
    return last.select("user_id", F.when(F.col("arrival_us") >= 0, F.col("arrival_us")).alias("arrival_us"), "residence", F.round(F.when(F.col("n") > 0, F.col("cents") / F.col("n") / 100.0), 6).alias("mean_value"))


def union_round_outputs(spark, sf):
    """Two partial outputs of conversations, put together by name, count what the whole counts."""
    c = load(spark, sf, "conversations").select("conv_id", "turn", "role")
    odd, even = c.filter("turn % 2 = 1"), c.filter("turn % 2 = 0").select("turn", "role", "conv_id")
    return odd.unionByName(even).groupBy("role").agg(F.count("*").alias("n"), F.sum("turn").alias("turns"))


def conversation_traces(spark, sf):
    """Ordered partial traces merged: roles of a conversation in turn order."""
    c = load(spark, sf, "conversations").select("conv_id", "turn", "role")
    merged = c.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role"))).alias("t"))
    return merged.select("conv_id", F.size("t").alias("turns"), F.array_join(F.transform("t", lambda s: s["role"]), ">").alias("path"))


def udaf_merge_trace(spark, sf):
    """The same merge as a grouped Arrow aggregate of the user's own."""
    @F.pandas_udf("string")
    def joined(turn: pd.Series, role: pd.Series) -> str:
        d = pd.DataFrame({"t": turn, "r": role}).sort_values(["t", "r"])
        return ">".join(d["r"])

    return load(spark, sf, "conversations").groupBy("conv_id").agg(joined("turn", "role").alias("path"))


def props_json(spark, sf):
    e = load(spark, sf, "events").select("event_type", F.from_json("props", "map<string,int>").alias("m"))
    return e.groupBy("event_type").agg(F.sum(F.col("m")["k"]).alias("k_sum"), F.count(F.col("m")["k"]).alias("k_n"))


def payload_strings(spark, sf):
    p = load(spark, sf, "pages").select("page_id", "url")
    return p.select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"), F.size(F.split("url", "/")).alias("parts"), F.length("url").alias("chars"))


def payload_traffic(spark, sf):
    """Characters that documents and pages would add to the seeds that carry them: every row of both tables goes with one seed, dealt by its id."""
    rank = F.row_number().over(Window.partitionBy("member").orderBy("seed_id")) - 1
    s = starts.plan_seeds(spark, EXCHANGE_SEEDS, GRID).select("member", (rank * EXCHANGE_SEEDS.members + F.col("member")).cast("long").alias("place"))
    seat = lambda key: F.pmod(F.coalesce(F.col(key), F.lit(0)).cast("long"), F.lit(s.count())).alias("place")
    d = load(spark, sf, "documents").groupBy(seat("doc_id")).agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"))
    g = load(spark, sf, "pages").groupBy(seat("page_id")).agg(F.sum(F.length("html")).alias("html_chars"))
    return s.join(d, "place", "left").join(g, "place", "left").groupBy("member").agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n", "chars", "html_chars")])


def token_counts_by_lang(spark, sf):
    """Map and reduce on text: words per language, the map side combined before the shuffle."""
    d = load(spark, sf, "documents").select("lang", F.explode(F.split("text", "[ \n]+")).alias("w")).filter("w <> ''")
    return d.groupBy("lang").agg(F.count("*").alias("words"), F.sum(F.length("w")).alias("chars"))


def word_counts_by_lang(spark, sf):
    """The map-reduce baseline on text: how often each word occurs in each language; a map adds up its own rows first."""
    def words(frames):
        for f in frames:
            w = f.assign(word=f["text"].fillna("").str.split(r"[ \n]+", regex=True)).explode("word")
            w = w[w.word.fillna("") != ""]
            yield w.groupby(["lang", "word"], dropna=False).size().rename("n").reset_index().astype({"n": "int64"})

    d = load(spark, sf, "documents").select("lang", "text")
    return runtimes.map_reduce(d, words, "lang string, word string, n long", ["lang", "word"], lambda p: p.groupBy("lang", "word").agg(F.sum("n").alias("n")))


def label_rates(spark, sf):
    d = load(spark, sf, "documents").select("doc_id", "lang").join(load(spark, sf, "labels"), "doc_id")
    return d.groupBy("lang").agg(F.count("*").alias("n"), F.sum("quality").alias("good"), F.sum("toxic").alias("toxic"))


def embedding_arrays(spark, sf):
    x = F.transform("embedding", lambda v: v.cast("double"))
    norm = F.sqrt(F.aggregate(F.zip_with(x, x, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v))
    return load(spark, sf, "embeddings").select("vec_id", F.round(norm, 6).alias("norm"), F.round(F.array_max(x), 6).alias("top"), F.size("embedding").alias("dims"))


def tumbling_day(spark, sf):
    return arrivals.windowed_counts(load(spark, sf, "events"))


def sliding_day(spark, sf):
    return arrivals.windowed_counts(load(spark, sf, "events"), "1 day", "6 hours")


def session_user(spark, sf):
    return arrivals.sessions(load(spark, sf, "events"))


def dedup_latest(spark, sf):
    """The latest event of each user and type."""
    return load(spark, sf, "events").groupBy("user_id", "event_type").agg(F.max_by("event_id", F.struct("ts", "event_id")).alias("event_id"))


def epoch_example(spark, sf):
    """Orders pass from supplier to supplier in the order of their lines; suppliers are dealt to the four steppers of two groups.  In
    which epoch each message is sent and can be used, and over which tier it came."""
    workers = len(epochs.EXAMPLE_GROUPS)
    visits = load(spark, sf, "lineitem").select(F.col("l_orderkey").alias("seed_id"), F.pmod("l_suppkey", F.lit(workers)).cast("int").alias("block_id"), "l_linenumber", "l_suppkey")
    place = spark.createDataFrame([(w, w, g) for w, g in epochs.EXAMPLE_GROUPS.items()], "block_id int, worker int, grp int")
    return cost.chain_epochs(visits, place, "l_linenumber", "l_suppkey").select("epoch", "seed_id", "from_worker", "to_worker", "tier", "legs", "usable")


def scaling_efficiency(spark, sf):
    """Parallel efficiency from 1 to 64 processes, each twice the one before, that deal the 64 blocks in turn: a line takes a unit of
    time, and a run takes as long as its busiest process."""
    lines = fields.held_columns(fields.cell_rows(spark, sf)).filter(f"x between 0 and {GRID.nx - 1} and y between 0 and {GRID.ny - 1} and z between 0 and {GRID.nz - 1}")
    work = lines.groupBy(block_of(F.col("x"), F.col("y"), F.col("z"), GRID, BLOCKS).alias("block_id")).agg(F.sum("lines").alias("n"))
    runs = cost.busiest_loads(work, BLOCKS, SCALES)
    return r6(cost.parallel_efficiency(runs.withColumn("seconds", F.col("busiest").cast("double"))), "efficiency").drop("seconds")


PLAIN = {f.__name__: f for f in (
    field_cells, member_field_cells, monthly_mean, vertical_profile, range_query_points, ensemble_ttest, ensemble_ttest_welch, ensemble_ttest_paired, ten_member_ttest, ttest_p_values,
    pointwise_difference, eof_variance_share, eof_modes, sampled_mean_error, correlation_map, correlation_pairs, block_assignment, ghosted_block_sizes, seed_plan, blocks_touched,
    seeds_not_admitted, points_in_boxes, asof_event_before_purchase, interval_click_to_purchase, ship_slice_join, trade_transport_matrix, trade_rollup, trade_grouping_sets, hop_reachability,
    member_pivot, distinct_cells_exact, distinct_cells_approx, layer_percentiles, layer_percentiles_approx, value_histogram, moving_mean_field, range_frame_daily, rank_source_cells,
    topk_per_month, residence_islands, transition_lag, event_transition_matrix, event_arrival_stats, event_arrival_stream, union_round_outputs, conversation_traces, udaf_merge_trace, props_json, payload_strings,
    payload_traffic, token_counts_by_lang, word_counts_by_lang, label_rates, embedding_arrays, tumbling_day, sliding_day, session_user, dedup_latest, epoch_example, scaling_efficiency)}
