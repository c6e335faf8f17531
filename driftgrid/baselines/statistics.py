"""Baselines that look at points, not paths: differences, tests, variance modes, samples."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftgrid.analytics.fields import anomalies
from driftgrid.sources.scratch import cut, drop_cut


def pointwise_difference(field: DataFrame, a: int, b: int, variables=("u", "v", "w", "c")) -> DataFrame:
    """Cell by cell, member a minus member b: one conditional aggregate instead of a self-join."""
    of = lambda m, v: F.sum(F.when(F.col("member") == m, F.col(v)))
    both = field.filter(F.col("member").isin(a, b)).groupBy("t", "z", "y", "x").agg(*[(of(a, v) - of(b, v)).alias(f"d{v}") for v in variables])
    return both


def ensemble_ttest(field: DataFrame, group_a, group_b, variable: str = "c", kind: str = "pooled", keys=("z", "y", "x")) -> DataFrame:
    """Student's t of two groups of members per cell, each slice a sample: mean difference, t, df (pooled or Welch).

    State per cell and group is three numbers."""
    v = F.col(variable)
    part = lambda ms, n: [F.count(F.when(F.col("member").isin(*ms), v)).alias(f"n{n}"), F.avg(F.when(F.col("member").isin(*ms), v)).alias(f"m{n}"), F.var_samp(F.when(F.col("member").isin(*ms), v)).alias(f"s{n}")]
    s = field.groupBy(*keys).agg(*part(group_a, "a"), *part(group_b, "b"))
    na, nb, sa, sb = (F.col(c) for c in ("na", "nb", "sa", "sb"))
    if kind == "pooled":
        df = (na + nb - 2).cast("double")
        se = F.sqrt(((na - 1) * sa + (nb - 1) * sb) / df * (F.lit(1.0) / na + F.lit(1.0) / nb))
    else:
        qa, qb = sa / na, sb / nb
        se, df = F.sqrt(qa + qb), F.try_divide((qa + qb) * (qa + qb), qa * qa / (na - 1) + qb * qb / (nb - 1))
    diff = F.col("ma") - F.col("mb")
    return s.select(*keys, diff.alias("mean_diff"), F.when(se > 0, diff / se).alias("t_value"), df.alias("df"))


def paired_ttest(field: DataFrame, a: int, b: int, variable: str = "c", keys=("z", "y", "x")) -> DataFrame:
    """The paired form: differences of two members slice by slice."""
    d = pointwise_difference(field, a, b, (variable,)).groupBy(*keys).agg(F.avg(f"d{variable}").alias("mean_diff"), F.stddev_samp(f"d{variable}").alias("s"), F.count("*").alias("n"))
    return d.select(*keys, "mean_diff", F.when(F.col("s") > 0, F.col("mean_diff") / (F.col("s") / F.sqrt("n"))).alias("t_value"), (F.col("n") - 1).cast("double").alias("df"))


def incomplete_beta(a: np.ndarray, b: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Regularised incomplete beta function by its continued fraction (modified Lentz), all values at once."""
    a, b, x = (np.array(v, np.float64) for v in np.broadcast_arrays(a, b, x))
    swap = x > (a + 1) / (a + b + 2)
    a, b, x = np.where(swap, b, a), np.where(swap, a, b), np.where(swap, 1 - x, x)
    inside = (x > 0) & (x < 1)
    y = np.where(inside, x, 0.5)
    gamma = np.frompyfunc(math.lgamma, 1, 1)
    front = np.exp(np.asarray(gamma(a + b) - gamma(a) - gamma(b), np.float64) + a * np.log(y) + b * np.log1p(-y)) / a
    safe = lambda v: np.where(np.abs(v) > 1e-300, v, 1e-300)
    c, d = np.ones_like(y), 1.0 / safe(1.0 - (a + b) * y / (a + 1))
    out = d.copy()
    for m in range(1, 500):
        for term in (m * (b - m) * y / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * y / ((a + 2 * m) * (a + 2 * m + 1))):
            d, c = 1.0 / safe(1.0 + term * d), safe(1.0 + term / c)
            out *= d * c
        if (np.abs(d * c - 1.0) < 1e-14).all():
            break
    out = np.where(inside, front * out, np.where(x <= 0, 0.0, 1.0))
    return np.where(swap, 1 - out, out)


def p_value(t, df):
    """Two-sided p of Student's t, for numbers or arrays."""
    t, df = np.asarray(t, np.float64), np.asarray(df, np.float64)
    return incomplete_beta(df / 2, 0.5, df / (df + t * t))


def with_p_value(tests: DataFrame, alpha: float = 0.05) -> DataFrame:
    """Adds p_value and significant; p needs a special function that Spark lacks, evaluated on Arrow batches."""
    @F.pandas_udf("double")
    def p(t: pd.Series, df: pd.Series) -> pd.Series:
        known = (t.notna() & df.notna()).to_numpy()
        out = np.full(len(t), np.nan)
        out[known] = p_value(t[known], df[known])
        return pd.Series(out).where(known, None).astype("float64")

    return tests.withColumn("p_value", p("t_value", "df")).withColumn("significant", F.col("p_value") < alpha)


FAN = 64


def _summed(batches):
    total = None
    for b in batches:
        for g in b.column(0):
            g = np.frombuffer(g.as_buffer(), np.float64)
            total = g.copy() if total is None else total + g
    if total is not None:
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["g"])


def eof(field: DataFrame, variable: str, k: int = 3):
    """(modes, time scores, explained shares, total variance): eigenvectors of the slices' Gram matrix.

    Spark adds up the T x T matrix from cells (each cell gives one outer product of its series, added within tasks first);
    the driver solves that small matrix; modes go back to cells by a map.  An empty field has no modes: nulls, and no variance."""
    series = anomalies(field, variable).groupBy("z", "y", "x").agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "a"))), lambda s: s["a"]).alias("s"))

    def gram(batches):
        total = 0.0
        for b in batches:
            if b.num_rows:
                s = np.array(b.column(0).to_pylist(), np.float64)
                total = total + s.T @ s
        if not isinstance(total, float):
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["g"])

    # one T x T matrix a task, added up in sets of FAN until one set is left
    parts = cut(series.select("s").mapInArrow(gram, "g binary"), "gram")
    many = parts.count()
    while many > FAN:
        many = -(-many // FAN)
        parts, old = cut(parts.repartition(many).mapInArrow(_summed, "g binary"), "gram"), parts
        drop_cut(old)
    total = sum(np.frombuffer(r.g, np.float64) for r in parts.collect())  # at most FAN matrices
    drop_cut(parts)
    if np.ndim(total) == 0:
        none = [F.lit(None).cast("double").alias(f"mode{i + 1}") for i in range(k)]
        return series.select("z", "y", "x", *none), np.zeros((0, k)), np.full(k, np.nan), 0.0
    n = int(round(math.sqrt(len(total))))
    values, vectors = np.linalg.eigh(total.reshape(n, n))
    values, vectors = values[::-1], vectors[:, ::-1]
    share = values / values.sum()
    scale = np.sqrt(np.maximum(values[:k], 1e-300))
    lit = lambda i: F.array(*[F.lit(float(v)) for v in vectors[:, i] / scale[i]])
    dot = lambda i: F.aggregate(F.zip_with("s", lit(i), lambda p, q: p * q), F.lit(0.0), lambda acc, e: acc + e)
    modes = series.select("z", "y", "x", *[dot(i).alias(f"mode{i + 1}") for i in range(k)])
    return modes, vectors[:, :k] * scale, share[:k], float(values.sum())


def sampled_statistic(field: DataFrame, variable: str, every: int = 4, nx: int = 12, ny: int = 8, nz: int = 7) -> DataFrame:
    """Slice means from every so-many-th cell against all cells, and the error of the sample."""
    cell = (F.col("z") * ny + F.col("y")) * nx + F.col("x")
    s = field.groupBy("t").agg(F.avg(F.when(cell % every == 0, F.col(variable))).alias("sampled"), F.avg(variable).alias("whole"))
    return s.withColumn("error", F.col("sampled") - F.col("whole"))
