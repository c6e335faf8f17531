"""Near-duplicate vectors by lattice hashing: random projections decoded to the E8 lattice.

Unit vectors are projected to eight dimensions once per table and decoded to the nearest point of the E8 lattice.  A
vector is entered in that cell and in the nearest neighbouring cells.  Vectors that share a cell are compared by their
exact cosine, in blocks: a crowded cell is cut in chunks, and each pair of chunks is one block of bounded size.
A pair is counted in its first common cell only, so no list of pairs exists anywhere: a block
returns, per vector, how many links it has there and one link towards the smallest vector it reaches there.

Equal vectors are one node with a multiplicity, so a group of copies of any size costs one row.

Edge cases: vectors that are null, empty or zero, or hold null or non-finite components, link with nothing; vectors
of different length don't link; a null id takes no part and stays; rows that repeat an id count as vectors of their own."""

from __future__ import annotations

import itertools
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftgrid.llm.common import connected_components, cut, drop_cut, mix64


def _nearest_d8(x: np.ndarray) -> np.ndarray:
    f = np.rint(x)
    err = x - f
    odd = np.flatnonzero(f.sum(axis=1) % 2)
    worst = np.abs(err[odd]).argmax(axis=1)
    f[odd, worst] += np.where(err[odd, worst] >= 0, 1.0, -1.0)
    return f


def nearest_e8(x: np.ndarray) -> np.ndarray:
    """The nearest lattice point: of the whole-number points with even sum, or of those shifted by a half."""
    a, b = _nearest_d8(x), _nearest_d8(x - 0.5) + 0.5
    return np.where((((x - a) ** 2).sum(axis=1) <= ((x - b) ** 2).sum(axis=1))[:, None], a, b)


@cache
def shortest() -> np.ndarray:
    """The 240 shortest lattice vectors, from their rule."""
    out = []
    for i, j in itertools.combinations(range(8), 2):
        for s, t in itertools.product((1.0, -1.0), repeat=2):
            v = np.zeros(8)
            v[i], v[j] = s, t
            out.append(v)
    out += [np.array(s) for s in itertools.product((0.5, -0.5), repeat=8) if sum(x < 0 for x in s) % 2 == 0]
    return np.array(out)


@cache
def _projection(dim: int, tables: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(dim)
    return rng.normal(size=(dim, tables * 8)), rng.uniform(size=tables * 8)


def cells(unit: np.ndarray, tables: int, probes: int, scale: float) -> np.ndarray:
    """(vectors, tables, 1 + probes) hashes of the home cell and of the nearest neighbouring ones."""
    n, dim = unit.shape
    p, shift = _projection(dim, tables)
    out = np.empty((n, tables, 1 + probes), np.uint64)
    for t in range(tables):
        x = unit @ p[:, 8 * t : 8 * t + 8] * scale + shift[8 * t : 8 * t + 8]
        home = nearest_e8(x)
        side = np.argsort(-((x - home) @ shortest().T), axis=1, kind="stable")[:, :probes]
        points = np.concatenate([home[:, None], home[:, None] + shortest()[side]], axis=1)
        acc = np.full(points.shape[:2], t * 4096 + dim, np.uint64)
        for c in range(8):
            acc = mix64(acc + np.rint(2 * points[:, :, c]).astype(np.int64).view(np.uint64))
        out[:, t] = acc
    return out


def _enter(tables: int, probes: int, scale: float):
    def run(batches):
        for batch in batches:
            ids, lists = batch.column(0), batch.column(1)
            flat, off = lists.values.to_numpy(zero_copy_only=False), lists.offsets.to_numpy()
            size = np.diff(off)
            for dim in np.unique(size):
                rows = np.flatnonzero(size == dim)
                x = flat[off[rows][:, None] + np.arange(dim)]
                key = cells(x / np.linalg.norm(x, axis=1)[:, None], tables, probes, scale).reshape(len(rows), -1)
                flat_keys = pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1) * key.shape[1], pa.int32()), pa.array(key.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(rows)), flat_keys], ["id", "keys"])

    return run


def _components(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest reachable index of each of n nodes."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, a, low), np.minimum.at(new, b, low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    return label


def _block(ids, many, chunk, x, keys, table, key, i, j, least):
    """(ids, links, target) of the vectors of one block that have links counted here."""
    norm = np.linalg.norm(x, axis=1)
    if i == j:
        a, b = np.nonzero(np.triu((x @ x.T) / np.outer(norm, norm) >= least, 1))
    else:
        one, two = np.flatnonzero(chunk == i), np.flatnonzero(chunk == j)
        r, c = np.nonzero((x[one] @ x[two].T) / np.outer(norm[one], norm[two]) >= least)
        a, b = one[r], two[c]
    # only in the first common cell: an earlier table's, or the smaller one of this table's
    first = np.ones(len(a), bool)
    for t in range(table + 1):
        for p, q in itertools.product(range(keys.shape[2]), repeat=2):
            same = keys[a, t, p] == keys[b, t, q]
            first &= ~(same if t < table else same & (keys[a, t, p] < key))
    a, b = a[first], b[first]
    if not len(a):
        return None
    links = np.bincount(a, many[b], len(ids)) + np.bincount(b, many[a], len(ids))
    order = np.argsort(ids, kind="stable")
    place = np.empty(len(ids), np.int64)
    place[order] = np.arange(len(ids))
    root = order[_components(len(ids), place[a], place[b])[place]]
    has = np.flatnonzero(links)
    return ids[has], links[has].astype(np.int64), ids[root[has]]


def _blocks(least: float, tables: int, per: int):
    """Batches are in order of block; each block is answered once all its rows are there."""

    def run(batches):
        held = None
        for batch in itertools.chain(batches, [None]):
            if batch is not None:
                held = batch if held is None else pa.concat_batches([held, batch])
            if held is None or not held.num_rows:
                continue
            head = [held.column(c).to_numpy() for c in range(4)]  # key, i, j, table
            new = np.flatnonzero(np.concatenate(([True], (head[0][1:] != head[0][:-1]) | (head[1][1:] != head[1][:-1]) | (head[2][1:] != head[2][:-1]))))
            stop = len(new) - 1 if batch is not None else len(new)
            edge = np.concatenate((new, [held.num_rows]))
            if stop > 0:
                ids, many, chunk = (held.column(c).to_numpy() for c in (4, 5, 6))
                keys = held.column(7).flatten().to_numpy().view(np.uint64).reshape(-1, tables, per)
                lists = held.column(8)
                flat, off = lists.values.to_numpy(zero_copy_only=False), lists.offsets.to_numpy()
                got = []
                for lo, hi in zip(edge[:stop], edge[1 : stop + 1]):
                    if hi - lo > 1:
                        x = flat[off[lo] : off[hi]].reshape(hi - lo, -1)
                        got.append(_block(ids[lo:hi], many[lo:hi], chunk[lo:hi], x, keys[lo:hi], int(head[3][lo]), head[0][lo : lo + 1].view(np.uint64)[0], head[1][lo], head[2][lo], least))
                got = [g for g in got if g]
                if got:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([g[c] for g in got])) for c in range(3)], ["id", "links", "target"])
            held = held.slice(edge[stop]) if batch is not None else None

    return run


def near_vectors(vectors: DataFrame, id_col: str = "vec_id", vector: str = "embedding", least: float = 0.95, tables: int = 10, probes: int = 1, scale: float = 0.7, chunk: int = 1024) -> DataFrame:
    """One row per vector: id, n_links, component_id (the smallest id reachable by links), kept."""
    spark = vectors.sparkSession
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.transform(F.col(vector), lambda x: x.cast("double")).alias("x"))
    bad = F.exists("x", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == F.lit(float("inf"))))
    sound = F.col("id").isNotNull() & F.col("x").isNotNull() & (F.size("x") > 0) & ~F.coalesce(bad, F.lit(True)) & F.exists("x", lambda v: v != 0)
    prints = (F.xxhash64("x").alias("p0"), F.xxhash64(F.lit(1), "x").alias("p1"))
    all_rows = rows.select("id", F.coalesce(sound, F.lit(False)).alias("sound"), *prints)
    nodes = cut(rows.filter(sound).groupBy(*prints).agg(F.min("id").alias("id"), F.count("*").alias("many"), F.first("x").alias("x")), "nodes")
    keyed = nodes.select("id", "x").mapInArrow(_enter(tables, probes, scale), "id long, keys array<long>")
    keyed = cut(nodes.select("id", "many", "x").join(keyed, "id"), "keyed")
    spots = keyed.select("id", F.posexplode("keys").alias("pos", "key")).withColumn("table", F.expr(f"pos div {1 + probes}").cast("int"))
    crowd = spots.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1")
    spots = spots.join(crowd.withColumn("parts", F.expr(f"(n + {chunk - 1}L) div {chunk}L")), "key").withColumn("own", F.expr("pmod(xxhash64(id), parts)"))
    other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    dealt = spots.select("key", "table", "id", "own", other.alias("mate"))
    dealt = dealt.select("key", F.least("own", "mate").alias("i"), F.greatest("own", "mate").alias("j"), "table", "id", "own")
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    full = dealt.join(keyed, "id").select("key", "i", "j", "table", "id", "many", "own", "keys", "x")
    full = full.repartition(parts, "key", "i", "j").sortWithinPartitions("key", "i", "j")
    found = cut(full.mapInArrow(_blocks(least, tables, 1 + probes), "id long, links long, target long"), "links")
    drop_cut(keyed)
    links = found.groupBy("id").agg(F.sum("links").alias("links"))
    classes = connected_components(found.select(F.col("id").alias("u"), F.col("target").alias("v")))
    node = nodes.select("p0", "p1", F.col("id").alias("rep"), "many")
    node = node.join(links.withColumnRenamed("id", "rep"), "rep", "left").join(classes.withColumnRenamed("node", "rep"), "rep", "left")
    node = cut(node.select("p0", "p1", (F.coalesce("links", F.lit(0)) + F.col("many") - 1).alias("n"), F.coalesce("component", "rep").alias("c"), F.lit(True).alias("sound")), "classes")
    out = all_rows.join(node, ["p0", "p1", "sound"], "left")
    component = F.coalesce("c", "id")
    return out.select(F.col("id").alias(id_col), F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))


def near_vectors_sql(least: float = 0.95) -> str:
    return f"""
WITH RECURSIVE v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda e: e IS NULL OR NOT isfinite(e))) = 0 AND len(list_filter(embedding, lambda e: e <> 0)) > 0
), link AS (
  SELECT a.vec_id AS u, b.vec_id AS w FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.x) = len(b.x)
  WHERE list_cosine_similarity(a.x, b.x) >= {least}
), reach AS (
  SELECT vec_id AS u, vec_id AS w FROM embeddings UNION SELECT r.u, l.w FROM reach r JOIN link l ON l.u = r.w
), least_of AS (SELECT u, min(w) AS c FROM reach GROUP BY u
), n AS (SELECT u, count(*) AS k FROM link GROUP BY u)
SELECT e.vec_id, CAST(coalesce(k, 0) AS BIGINT) AS n_links, c AS component_id, e.vec_id = c AS kept
FROM embeddings e JOIN least_of m ON m.u = e.vec_id LEFT JOIN n ON n.u = e.vec_id"""
