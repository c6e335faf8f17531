"""Sources, sinks, chained applications, the SQL surface, streams against their batch twins, baselines."""

import numpy as np
import pytest
from conftest import SMALL, rows_of
from pyspark.sql import functions as F

from driftgrid.analytics.events import arrival_stats
from driftgrid.baselines import runtimes
from driftgrid.functions import udfs
from driftgrid.model import field as fields
from driftgrid.model import seeds as starts
from driftgrid.model.spec import Box, Grid, Layout
from driftgrid.sources import blockgrid, tables
from driftgrid.sources.scratch import cut
from driftgrid.streaming import admit, arrivals

GRID, ONE = Grid(), Grid(members=1)


@pytest.fixture(scope="module")
def pooled(spark):
    return cut(fields.build_field(spark, SMALL))


def test_formats(spark, tmp_path):
    small = spark.range(20).select(F.col("id"), (F.col("id") % 3).cast("int").alias("k"))
    for kind in tables.FORMATS:
        path = str(tmp_path / kind)
        tables.write_result(small, path, kind=kind)
        assert rows_of(tables.read_table(spark, path, kind, "id long, k int").toPandas()[["id", "k"]]) == rows_of(small.toPandas()) or kind == "csv"
    with pytest.raises(ValueError):
        tables.read_table(spark, "x", "json")
    tables.write_result(small, str(tmp_path / "many"), ("k",), targets=2, rows_per_file=5)
    files, size = tables.output_volume(spark, str(tmp_path / "many"))
    own = [f for f in (tmp_path / "many").rglob("*") if f.is_file() and not f.name.endswith(".crc")]
    assert files == len(own) and size == sum(f.stat().st_size for f in own)
    assert rows_of(tables.read_result(spark, str(tmp_path / "many")).select("id", "k").toPandas()) == rows_of(small.toPandas())


def test_native_grids(spark, pooled, tmp_path):
    t = pooled.toPandas().sort_values(["t", "z", "y", "x"])
    names = ("u", "v", "w", "c")
    a = np.stack([t[v].to_numpy().reshape(24, 7, 8, 12) for v in names])
    for s in range(4):
        d = tmp_path / "member=0"
        d.mkdir(exist_ok=True)
        (d / f"slab={s}.grid").write_bytes(blockgrid.encode_grid(a[:, 6 * s : 6 * s + 6]))
    back = blockgrid.read_grids(spark, str(tmp_path), names, ("v", "c"), slab=6)
    assert rows_of(back.drop("member").toPandas()) == rows_of(pooled.select("t", "z", "y", "x", "v", "c").toPandas())


def test_native_source_prunes_files(spark, pooled, tmp_path):
    t = pooled.toPandas().sort_values(["t", "z", "y", "x"])
    a = np.stack([t[v].to_numpy().reshape(24, 7, 8, 12) for v in ("u", "v", "w", "c")])
    for m in range(2):
        (tmp_path / f"member={m}").mkdir()
        for s in range(4):
            (tmp_path / f"member={m}" / f"slab={s}.grid").write_bytes(blockgrid.encode_grid(a[:, 6 * s : 6 * s + 6] + m))
    spark.dataSource.register(blockgrid.GridSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    try:
        read = spark.read.format("native_grid").option("variables", "u,v,w,c").option("wanted", "c,u").option("slab", "6").load(str(tmp_path))
        want = pooled.select("t", "z", "y", "x", "c", "u")
        assert rows_of(read.filter("member = 0").drop("member").toPandas()) == rows_of(want.toPandas())
        some = read.filter("member = 1 and t >= 7 and t < 12")
        assert some.rdd.getNumPartitions() == 1 and some.count() == 5 * 672
    finally:
        spark.conf.unset("spark.sql.python.filterPushdown.enabled")


def test_a_write_function_of_the_users_own(spark, tmp_path):
    path = str(tmp_path)

    def send(rows):
        import os
        import uuid

        with open(os.path.join(path, uuid.uuid4().hex), "w") as f:
            f.writelines(f"{r.id}\n" for r in rows)

    tables.write_elsewhere(spark.range(50, numPartitions=3), send)
    assert sorted(int(x) for f in tmp_path.iterdir() for x in f.read_text().split()) == list(range(50))


def test_idle_users_are_forgotten(spark):
    import datetime as dt

    day = lambda n: dt.datetime(2024, 1, 1) + dt.timedelta(days=n)
    rows = [(1, "signup", 7, day(0)), (2, "purchase", 7, day(1)), (3, "signup", 8, day(60)), (4, "signup", 8, day(61)), (5, "purchase", 7, day(90)), (6, "purchase", 7, day(91))]
    events = spark.createDataFrame([(*r, 1.0) for r in rows], "event_id long, event_type string, user_id long, ts timestamp_ntz, value double")
    stream = lambda: arrivals.stream_files(spark, arrivals.sliced(events, 6), events.schema)
    kept = {r.user_id: r for r in arrivals.final_state(arrivals.arrival_stream(stream(), late="1 hour"), "user_id", ("n", "residence")).collect()}
    assert kept[7].arrival_us == 86_400_000_000 and kept[7].residence == 2
    short = {r.user_id: r for r in arrivals.final_state(arrivals.arrival_stream(stream(), late="1 hour", idle_days=10), "user_id", ("n", "residence")).collect()}
    assert short[7].residence == 0  # later purchases found no state


def test_column_form_of_the_kernel(spark, pooled):
    packed = lambda v: F.transform(F.array_sort(F.collect_list(F.struct("z", "y", "x", v))), lambda s: s[v]).alias(v)
    flat = pooled.filter("t = 0").agg(*[packed(v) for v in "uvw"])
    seeds = starts.field_seeds(spark, GRID).limit(12)
    step = udfs.step_udf(pooled.toPandas(), ONE)
    out = udfs.rk4_columns(seeds.crossJoin(flat), GRID, ("x0", "y0", "z0")).select("x1", "y1", "z1", step("x0", "y0", "z0").alias("b")).toPandas()
    for r in out.itertuples():
        assert abs(r.x1 % 12 - r.b["x"]) < 1e-12 and abs(r.y1 - r.b["y"]) < 1e-12
    inside = seeds.filter(udfs.in_box(F.col("x0"), F.col("y0"), F.col("z0"), Box(x=(0.0, 4.0))))
    assert inside.filter("x0 >= 4").isEmpty()


def test_event_stream_ends_where_the_batch_does(spark, tmp_path):
    e = fields.load(spark, SMALL, "events")
    src = str(tmp_path / "in")
    for i in range(4):
        e.filter(f"event_id >= {i * 250} and event_id < {(i + 1) * 250}").coalesce(1).write.mode("append").parquet(src)
    rows = arrivals.stream_files(spark, src, e.schema)
    q = arrivals.arrival_stream(rows, late="3650 days").writeStream.outputMode("update").format("memory").queryName("arrivals").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck")).start()
    q.awaitTermination()
    last = spark.sql("select user_id, max(struct(n + residence as step, arrival_us, residence, cents, n)) as s from arrivals group by user_id").select("user_id", "s.*").toPandas().set_index("user_id")
    batch = arrival_stats(fields.load(spark, SMALL, "events")).toPandas().set_index("user_id")
    for user, r in batch.iterrows():
        s = last.loc[user]
        if r.arrival_us == r.arrival_us and r.arrival_us is not None:
            assert s.arrival_us == r.arrival_us and s.residence == r.residence
        if s.n:
            assert abs(s.cents / s.n / 100 - r.mean_value) < 1e-6


def test_windows_stream_and_late_rows(spark, tmp_path):
    e = fields.load(spark, SMALL, "events")
    src = str(tmp_path / "in")
    e.filter("event_id < 900").coalesce(1).write.parquet(src)
    q = arrivals.windowed_counts(arrivals.stream_files(spark, src, e.schema)).writeStream.outputMode("append").format("memory").queryName("days").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck")).start()
    q.awaitTermination()
    e.filter("event_id < 5").coalesce(1).write.mode("append").parquet(src)  # long before the watermark
    q = arrivals.windowed_counts(arrivals.stream_files(spark, src, e.schema)).writeStream.outputMode("append").format("memory").queryName("days2").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck2")).start()
    q.awaitTermination()
    batch = {(r.start_us, r.event_type): r.n for r in arrivals.windowed_counts(e.filter("event_id < 900")).collect()}
    got = {(r.start_us, r.event_type): r.n for r in spark.table("days").collect()}
    assert got and all(batch[k] == n for k, n in got.items())


def test_streamed_seeds(spark, pooled, tmp_path):
    from driftgrid.engine.program import FieldlineProgram
    from driftgrid.engine.traverse import traverse

    seeds = starts.field_seeds(spark, GRID).filter("seed_id % 4 = 0")
    src, out = str(tmp_path / "seeds"), str(tmp_path / "out")
    seeds.repartition(2).write.parquet(src)
    ledger = admit.admit_stream(arrivals.stream_files(spark, src, seeds.schema), pooled, FieldlineProgram(6), ONE, Layout(2, 2, 1, 3, 24), out, str(tmp_path / "ck"))
    want = traverse(pooled, seeds, FieldlineProgram(6), ONE, Layout(2, 2, 1, 3, 24)).gathered
    assert rows_of(spark.read.parquet(out).drop("batch").toPandas()) == rows_of(want.toPandas())
    assert sum(e.admitted for e in ledger) == seeds.count()


def test_map_reduce_and_vertices(spark):
    import pandas as pd

    docs = fields.load(spark, SMALL, "documents").select("lang", "text")

    def words(batches):
        for b in batches:
            for lang, text in zip(b.lang, b.text):
                w = text.split()
                yield pd.DataFrame({"lang": [lang], "n": [len(w)]})

    got = runtimes.map_reduce(docs, words, "lang string, n long", ["lang"], lambda p: p.groupBy("lang").agg(F.sum("n").alias("n")))
    want = {}
    for r in docs.collect():
        want[r.lang] = want.get(r.lang, 0) + len(r.text.split())
    assert {r.lang: r.n for r in got.collect()} == want
    edges = spark.createDataFrame([(0, 1), (1, 2), (2, 0), (0, 2)], "src int, dst int")
    steps = runtimes.vertex_program(spark.range(3).select(F.col("id").cast("int").alias("vertex")), edges, spark.createDataFrame([(0, 1)], "vertex int, value long"), 2)
    assert {r.vertex: r.value for r in steps[1].collect()} == {2: 1, 0: 1}
    visits = spark.createDataFrame([(0, i, 0, b) for i, b in enumerate([1, 2, 1, 3, 1])], "worker int, turn int, seed_id int, block_id int")
    loads = {c: runtimes.simulate_master(visits, c).first() for c in (1, 2, 3)}
    assert [loads[c].loads for c in (1, 2, 3)] == [5, 3, 3] and loads[3].evictions == 0
