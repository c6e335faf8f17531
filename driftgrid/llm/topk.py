"""Exact top-k search by distributed histogram selection.

Every candidate is scored against a block of queries.  Each pass counts scores in a histogram per query,
the histograms are summed, and the bin that holds the k-th score becomes the range of the next pass, until
that range is one value wide.  A last pass keeps what lies above each k-th score, and of its ties the smallest
ids.  A task reports no bin below its own k-th score, and no more ties than are still wanted: neither
can hold the global k-th.  Queries are taken in blocks of bounded size; a block is all that is broadcast.
The quantised candidates are stored once; each block makes about log(range) / log(bins) passes over them, so work grows with
candidates times queries.

Edge cases: a vector that is null, empty, or has null or non-finite components takes no part on either
side; vectors of another length than the query's are no candidates; rows with the query's own id are none;
equal scores go to the smaller id (a repeated id counts each time); a query with fewer than k candidates returns them all.  Scores are
exact whole numbers up to FAR = 2**62 - 1 in size, and larger ones count as FAR: products that a double does not hold are added up
as whole numbers, without limit, which is slow and meant for few vectors."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.llm.common import cut

LOW = np.iinfo(np.int64).min
FAR = (1 << 62) - 1
HUGE = 1e300  # a component's size, scaled, is cut here; its products are far beyond FAR


def sound(vector: str):
    """True where a vector is there, not empty, and every component is a finite number."""
    bad = F.exists(F.col(vector), lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    return F.col(vector).isNotNull() & (F.size(vector) > 0) & ~F.coalesce(bad, F.lit(True))


def quantised(df: DataFrame, id_col: str, vector: str, scale: int) -> DataFrame:
    """(id, q, top): whole-number components floor(scale * x) as doubles, of sound vectors only, and the largest in size."""
    v = df.select(F.col(id_col).cast("long").alias("id"), F.transform(F.col(vector), lambda x: x.cast("double")).alias("v"))

    def run(batches):
        for batch in batches:
            lists = batch.column(1)
            with np.errstate(over="ignore"):
                flat = np.clip(np.floor(lists.flatten().to_numpy(zero_copy_only=False) * float(scale)), -HUGE, HUGE)
            off = lists.offsets.to_numpy() - lists.offsets[0].as_py()
            top = np.maximum.reduceat(np.abs(flat), off[:-1]) if len(off) > 1 else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.array(flat)), pa.array(top)], ["id", "q", "top"])

    return v.filter(sound("v") & F.col("id").isNotNull()).mapInArrow(run, "id long, q array<double>, top double")


def _by_length(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, matrix) for each vector length of a batch."""
    ids, lists = batch.column(0).to_numpy(), batch.column(1)
    flat, off = lists.values.to_numpy(), lists.offsets.to_numpy()
    size = np.diff(off)
    for n in np.unique(size):
        rows = np.flatnonzero(size == n)
        yield ids[rows], flat[off[rows][:, None] + np.arange(n)].astype(np.float64)


def inner_products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Whole-number inner products of all rows of q with all rows of x, none above FAR in size."""
    bound = np.abs(q).sum(axis=1)[:, None] * np.abs(x).max(axis=1)[None, :]
    if bound.max(initial=0) < 2.0**53:
        return (q @ x.T).astype(np.int64)
    out = np.zeros((len(q), len(x)), np.int64)
    fits = bound < 2.0**53
    if fits.any():
        with np.errstate(over="ignore", invalid="ignore"):
            out[fits] = (q @ x.T)[fits].astype(np.int64)
    whole: dict[tuple[int, int], list[int]] = {}
    for i, j in zip(*np.nonzero(~fits)):
        a, b = (whole.get((s, k)) or whole.setdefault((s, k), [int(v) for v in m[k]]) for s, k, m in ((0, i, q), (1, j, x)))
        out[i, j] = max(-FAR, min(FAR, sum(v * w for v, w in zip(a, b))))
    return out


def _scores(batches: Iterator[pa.RecordBatch], qid: np.ndarray, groups: list, step: int = 4096):
    """(query rows, candidate ids, scores)."""
    for batch in batches:
        for ids, x in _by_length(batch):
            for rows, q in groups:
                if q.shape[1] == x.shape[1]:
                    for a in range(0, len(ids), step):
                        own = ids[a : a + step]
                        yield rows, own, inner_products(q, x[a : a + step]), qid[rows][:, None] != own[None, :]


def _histogram(qid, groups, lo, width, bins, k):
    def run(batches):
        counts = np.zeros((len(qid), bins + 1), np.int64)  # the last one holds what lies above the range
        for rows, _, s, other in _scores(batches, qid, groups):
            at = (s - lo[rows][:, None]) // width[rows][:, None]
            ok = other & (at >= 0)
            r, c = np.nonzero(ok)
            at = np.minimum(at[r, c], bins)
            counts += np.bincount(rows[r] * (bins + 1) + at, minlength=counts.size).reshape(counts.shape)
        above = np.cumsum(counts[:, ::-1], axis=1)[:, ::-1] - counts
        r, b = np.nonzero((counts > 0) & (above < k))
        yield pa.RecordBatch.from_arrays([pa.array(r.astype(np.int32)), pa.array(b.astype(np.int32)), pa.array(counts[r, b])], ["query", "bin", "n"])

    return run


def _winners(qid, groups, kth, k):
    def run(batches):
        best: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for rows, ids, s, other in _scores(batches, qid, groups):
            r, c = np.nonzero(other & (s >= kth[rows][:, None]))
            value = s[r, c]
            order = np.lexsort((ids[c], -value, r))
            r, ids_, value = r[order], ids[c][order], value[order]
            for part in np.split(np.arange(len(r)), np.flatnonzero(np.diff(r)) + 1) if len(r) else []:
                q = int(rows[r[part[0]]])
                v, i = value[part], ids_[part]
                if q in best:
                    v, i = np.concatenate((best[q][0], v)), np.concatenate((best[q][1], i))
                    o = np.lexsort((i, -v))
                    v, i = v[o], i[o]
                best[q] = v[:k], i[:k]
        q = np.concatenate([np.full(len(v), qid[j]) for j, (v, _) in best.items()] or [np.zeros(0, np.int64)])
        v, i = (np.concatenate([x[j] for x in best.values()] or [np.zeros(0, np.int64)]) for j in (0, 1))
        yield pa.RecordBatch.from_arrays([pa.array(q.astype(np.int64)), pa.array(i.astype(np.int64)), pa.array(v.astype(np.int64))], ["query_id", "vec_id", "score"])

    return run


def exact_topk(candidates: DataFrame, queries: DataFrame, k: int = 10, id_col: str = "vec_id", vector: str = "embedding", scale: int = 1024, block: int = 1024, bins: int = 1024) -> DataFrame:
    """query_id, rank (from 1), vec_id, score of the k largest integer inner products of every query."""
    spark = candidates.sparkSession
    pool = cut(quantised(candidates, id_col, vector, scale), "pool")  # every pass reads it
    asked = cut(quantised(queries, id_col, vector, scale), "asked")
    top, n = pool.agg(F.max("top")).first()[0], asked.count()
    pool = pool.select("id", "q")
    blocks = -(-n // block)
    schema = "query_id long, vec_id long, score long"
    found = spark.createDataFrame([], schema)
    for b in range(blocks if top is not None else 0):
        own = asked.filter(F.expr(f"pmod(xxhash64(id), {blocks}L) = {b}L")).select("id", "q").collect()  # one block of bounded size
        qid = np.array([r.id for r in own], np.int64)
        groups = []
        for size in sorted({len(r.q) for r in own}):
            rows = np.array([i for i, r in enumerate(own) if len(r.q) == size], np.int64)
            groups.append((rows, np.array([own[i].q for i in rows], np.float64)))
        reach = np.array([min(FAR, int(top) * sum(abs(int(v)) for v in r.q)) for r in own], np.int64)
        lo, high, done = -reach, reach + 1, np.zeros(len(own), bool)
        while len(own) and not done.all():
            width = np.maximum(1, -(-(high - lo) // bins))
            hist = pool.mapInArrow(_histogram(qid, groups, lo, width, bins, k), "query int, bin int, n long").groupBy("query", "bin").agg(F.sum("n").alias("n")).toPandas()
            for q, part in hist.sort_values("bin", ascending=False).groupby("query"):
                if done[q]:
                    continue
                run = part.n.cumsum().to_numpy()
                at = int(np.searchsorted(run, k))
                if at == len(run):  # fewer than k candidates: all of them win
                    lo[q], done[q] = LOW, True
                    continue
                hit = int(part.bin.iloc[at])
                lo[q] += hit * width[q]
                high[q], done[q] = lo[q] + width[q], width[q] == 1
            missing = np.setdiff1d(np.arange(len(own)), hist["query"].unique())
            lo[missing], done[missing] = LOW, True
        hits = cut(pool.mapInArrow(_winners(qid, groups, lo, k), schema), "topk") if len(own) else found
        found = hits if b == 0 else found.union(hits)
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def topk_sql(k: int = 10, scale: int = 1024, every: int = 100) -> str:
    return f"""
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor({scale} * CAST(x AS DOUBLE)) AS DOUBLE)) AS q FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score
  FROM v a JOIN v b ON a.vec_id % {every} = 0 AND a.vec_id <> b.vec_id AND len(a.q) = len(b.q)
), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rk FROM s)
SELECT query_id, CAST(rk AS INTEGER) AS rank, vec_id, score FROM r WHERE rk <= {k}"""
