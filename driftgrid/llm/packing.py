"""Length-bucketed packing: optimal bucket boundaries, then token-budget batches inside each bucket.

`plan_buckets` minimises padded tokens exactly by dynamic programming over the histogram of lengths of the
whole table; lengths above 8,191 are points rounded up by at most 1/4,096, so the plan is optimal to within that there,
and each boundary is then the longest real length of its bucket.  `pack` gives every document its bucket, batch and slot.  A batch holds as many documents as
fit its budget when each is padded to the bucket's boundary (one at least, so a document longer than the
budget is a batch of its own and is never cut).

Edge cases: null and empty texts have length 1 (the end mark alone); repeated rows get slots of their own;
ids may be of any type that can be sorted; a null id is placed like any other; an empty table gives an empty result; other
columns are ignored.  The histogram has at most 4,096 points an octave, and a bucket at most `max_shards` shards, which then
grow beyond `shard_rows` rows (above 268 million documents with the defaults) but lose none."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.llm.common import cut

WORD = "[^ \\t\\n\\r]+"
FINE_BITS = 13  # boundaries keep this many leading bits, so the histogram has a bounded number of points


def token_length(text: str = "text"):
    """Words and the end mark."""
    return (F.regexp_count(F.coalesce(F.col(text), F.lit("")), F.lit(WORD)) + 1).cast("long")


def boundary_of(length):
    """Round a length up to a number with FINE_BITS leading bits: exact below 8,192, within 1/4,096 above."""
    step = F.expr(f"shiftleft(1L, greatest(0, length(bin({length})) - {FINE_BITS}))")
    return F.ceil(F.col(length) / step).cast("long") * step


def plan_buckets(points: np.ndarray, counts: np.ndarray, k: int) -> list[int]:
    """The k boundaries (fewer if there are fewer points) with the least sum of boundary x documents.

    Splitting costs satisfy the quadrangle inequality, so each row's best split moves one way only and a row
    is found by halving: O(k m log m).  Of equally good splits the leftmost is taken."""
    order = np.argsort(points)
    p, n = points[order].astype(np.int64), np.cumsum(counts[order].astype(np.int64))
    m = len(p)
    if not m:
        return []
    k = min(k, m)
    cost, back = p * n, []
    for row in range(1, k):
        best, arg = np.zeros(m, np.int64), np.zeros(m, np.int64)
        todo = [(row, m - 1, row - 1, m - 2)]
        while todo:
            a, b, lo, hi = todo.pop()
            if a > b:
                continue
            j = (a + b) // 2
            i = np.arange(lo, min(hi, j - 1) + 1)
            c = cost[i] + p[j] * (n[j] - n[i])
            w = int(np.argmin(c))
            best[j], arg[j] = c[w], i[w]
            todo += [(a, j - 1, lo, int(i[w])), (j + 1, b, int(i[w]), hi)]
        cost = best
        back.append(arg)
    out, j = [int(p[m - 1])], m - 1
    for arg in reversed(back):
        j = int(arg[j])
        out.append(int(p[j]))
    return out[::-1]


def pack(docs: DataFrame, id_col: str = "doc_id", text: str = "text", buckets: int = 16, budget: int = 32768, shard_rows: int = 4096, max_shards: int = 65536) -> DataFrame:
    """One row per document: id, n_tokens, bucket, bucket_len, batch (number within the bucket), slot, padding.

    Rows of a bucket are numbered by shards (id modulo a count that grows with the table), so a bucket with
    most of the rows is sorted by many tasks; the shards' sizes give each its first number."""
    turn = F.when(F.col(id_col).isNull(), F.crc32(F.coalesce(F.col(text), F.lit("")).cast("binary"))).alias("turn")
    sized = cut(docs.select(F.col(id_col).alias("doc_id"), token_length(text).alias("n_tokens"), turn), "lengths")
    sized = sized.withColumn("point", boundary_of("n_tokens"))
    hist = sized.groupBy("point").agg(F.count("*").alias("n"), F.max("n_tokens").alias("longest")).collect()  # bounded: 4,096 points an octave
    bounds = plan_buckets(np.array([h.point for h in hist], np.int64), np.array([h.n for h in hist], np.int64), buckets)
    # the longest real length within each boundary's points takes the place of the rounded number
    longest = {h.point: h.longest for h in hist}
    bounds = [longest[b] for b in bounds]
    shards = max(1, min(max_shards, -(-sum(h.n for h in hist) // shard_rows)))
    bucket = F.coalesce(*[F.when(F.col("n_tokens") <= b, F.lit(i)) for i, b in enumerate(bounds)]) if bounds else F.lit(0)
    length = F.element_at(F.array(*[F.lit(b).cast("long") for b in bounds or [1]]), F.col("bucket") + 1)
    whole = dict(sized.dtypes)["doc_id"] in ("tinyint", "smallint", "int", "bigint")
    seat = F.expr(f"pmod(doc_id, {shards}L)") if whole else F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(shards))
    spare = F.pmod(F.xxhash64("n_tokens", "turn"), F.lit(shards))  # many null ids must not share a shard
    rows = sized.select("doc_id", "n_tokens", bucket.alias("bucket"), F.coalesce(seat, spare).alias("shard"))
    sizes = rows.groupBy("bucket", "shard").agg(F.count("*").alias("rows"))
    ahead = Window.partitionBy("bucket").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    firsts = sizes.select("bucket", "shard", F.coalesce(F.sum("rows").over(ahead), F.lit(0)).alias("first"))
    own = Window.partitionBy("bucket", "shard").orderBy(F.col("n_tokens"), F.col("doc_id"))
    placed = rows.withColumn("at", F.row_number().over(own)).join(firsts, ["bucket", "shard"])
    placed = placed.withColumn("bucket_len", length).withColumn("number", F.col("first") + F.col("at") - 1)
    room = f"greatest(1L, {budget}L div bucket_len)"
    return placed.select(
        "doc_id", "n_tokens", F.col("bucket").cast("int").alias("bucket"), "bucket_len",
        F.expr(f"number div {room}").alias("batch"), F.expr(f"number % {room}").alias("slot"), (F.col("bucket_len") - F.col("n_tokens")).alias("padding"),
    )


def pack_sql(buckets: int = 16, budget: int = 32768, shard_rows: int = 4096, max_shards: int = 65536) -> str:
    """DuckDB SQL for the same rows: the dynamic programme is a recursive query with one level per bucket."""
    return f"""
WITH RECURSIVE sized AS (
  SELECT doc_id, CAST(len(regexp_extract_all(coalesce(text, ''), '[^ \\t\\n\\r]+')) + 1 AS BIGINT) AS n_tokens FROM documents
), stepped AS (
  SELECT *, CAST(1 AS BIGINT) << greatest(0, length(bin(n_tokens)) - {FINE_BITS}) AS st FROM sized
), hist AS (
  SELECT CAST(ceil(n_tokens / st) AS BIGINT) * st AS p, count(*) AS c, max(n_tokens) AS longest FROM stepped GROUP BY 1
), pts AS (
  SELECT row_number() OVER (ORDER BY p) AS j, p, longest, CAST(sum(c) OVER (ORDER BY p) AS BIGINT) AS n FROM hist
), m AS (SELECT count(*) AS m FROM pts
), dp AS (
  SELECT CAST(1 AS BIGINT) AS k, j, p * n AS cost, CAST(0 AS BIGINT) AS prev FROM pts
  UNION ALL
  SELECT k + 1, j, best.c, best.i FROM (
    SELECT d.k, q.j, min({{'c': d.cost + q.p * (q.n - a.n), 'i': d.j}}) AS best
    FROM dp d JOIN pts a ON a.j = d.j JOIN pts q ON q.j > d.j
    WHERE d.k < {buckets} AND d.j >= d.k GROUP BY d.k, q.j)
), walk AS (
  SELECT k, j, prev FROM dp WHERE k = (SELECT least({buckets}, m) FROM m) AND j = (SELECT m FROM m)
  UNION ALL
  SELECT d.k, d.j, d.prev FROM walk w JOIN dp d ON d.k = w.k - 1 AND d.j = w.prev
), bounds AS (
  SELECT CAST(row_number() OVER (ORDER BY j) - 1 AS INTEGER) AS bucket, p, longest AS bucket_len,
         coalesce(lag(p) OVER (ORDER BY j), 0) AS below FROM (SELECT DISTINCT j FROM walk) JOIN pts USING (j)
), shards AS (SELECT greatest(1, least({max_shards}, (count(*) + {shard_rows} - 1) // {shard_rows})) AS s FROM documents
), numbered AS (
  SELECT doc_id, n_tokens, bucket, bucket_len, greatest(1, {budget} // bucket_len) AS room,
    row_number() OVER (PARTITION BY bucket ORDER BY coalesce(((doc_id % s) + s) % s, 0), n_tokens, doc_id) - 1 AS number
  FROM sized JOIN bounds ON n_tokens <= p AND n_tokens > below, shards
)
SELECT doc_id, n_tokens, bucket, bucket_len, CAST(number // room AS BIGINT) AS batch, CAST(number % room AS BIGINT) AS slot,
       bucket_len - n_tokens AS padding FROM numbered"""
