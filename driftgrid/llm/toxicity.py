"""Toxicity severity by cumulative-link ordinal regression on sparse word counts.

One weight per word serves every threshold: P(grade >= g) = sigmoid(w.x - theta_g) with increasing thetas,
x being log(1 + occurrences).  An L1 penalty leaves a short list of words with weights, so scoring is a look-up.
The expected severity is the sum of P(grade >= g) over the grades.

Labels that say only toxic or not are graded first: a model with one threshold finds the words that mark toxic
documents, and toxic training documents are split into grades of equal size by how often those words occur.

The fit uses a bounded sample of labelled documents: at most `most`, and of those that share their smallest five-word shingle
(copies and near copies mostly do; so do texts with a common short passage, and texts without a word) the one with the smallest
id.  Scoring takes whole texts.

Edge cases: null and empty texts have no words and get the severity of the empty text; without labels, or with labels
of one kind, nothing is toxic (severity 0); repeated rows are each answered; other columns are ignored."""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftgrid.llm.common import chunks, cut, drop_cut, sampled
from driftgrid.llm.darts import shingles

TOKEN = re.compile(r"\w+")


def sigmoid(x):
    return 0.5 * (1 + np.tanh(0.5 * np.asarray(x, np.float64)))


@dataclass
class Ordinal:
    weights: dict[str, float] = field(default_factory=dict)
    thetas: np.ndarray = field(default_factory=lambda: np.zeros(0))

    def above(self, z: np.ndarray) -> np.ndarray:
        """P(grade >= g) for g = 1, 2, ... of each z = w.x."""
        return sigmoid(np.asarray(z, np.float64)[:, None] - self.thetas[None, :])

    def linear(self, text: str | None) -> float:
        if not text or not self.weights:
            return 0.0
        w = self.weights
        hits = Counter(x for x in TOKEN.findall(text.lower()) if x in w)
        return sum(w[x] * np.log1p(n) for x, n in sorted(hits.items()))


def fit_link(rows: np.ndarray, cols: np.ndarray, vals: np.ndarray, n_rows: int, n_cols: int, grades: np.ndarray, l1: float = 2e-4, steps: int = 300, rate: float = 0.1):
    """(weights, thetas): proximal Adam on the cumulative-link likelihood of grades 0..top.

    Thetas are a first one and positive gaps, so their order is kept."""
    top = int(grades.max())
    w = np.zeros(n_cols)
    share = np.clip([(grades >= g).mean() for g in range(1, top + 1)], 1e-3, 1 - 1e-3)
    start = np.maximum.accumulate(-np.log(share / (1 - share)))
    free = np.concatenate(([start[0]], np.log(np.maximum(np.diff(start), 0.1))))
    m, v = np.zeros(n_cols + top), np.zeros(n_cols + top)
    for step in range(1, steps + 1):
        z = np.bincount(rows, vals * w[cols], n_rows)
        gaps = np.exp(free[1:])
        theta = np.concatenate(([free[0]], free[0] + np.cumsum(gaps)))
        cum = np.column_stack([np.ones(n_rows), sigmoid(z[:, None] - theta), np.zeros(n_rows)])
        at = np.arange(n_rows)
        hi, lo = cum[at, grades], cum[at, grades + 1]
        p = np.maximum(hi - lo, 1e-12)
        dhi, dlo = hi * (1 - hi) / p, lo * (1 - lo) / p
        gz = (dhi - dlo) / n_rows
        gt = np.bincount(grades, -dhi, top + 2)[1 : top + 1] / n_rows + np.bincount(grades + 1, dlo, top + 2)[1 : top + 1] / n_rows
        gf = np.concatenate(([gt.sum()], np.cumsum(gt[::-1])[::-1][1:] * gaps))
        grad = np.concatenate((np.bincount(cols, vals * gz[rows], n_cols), gf))
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        scale = rate / (np.sqrt(v / (1 - 0.999**step)) + 1e-6)
        move = scale * m / (1 - 0.9**step)
        w = w + move[:n_cols]
        w = np.sign(w) * np.maximum(np.abs(w) - scale[:n_cols] * l1, 0)
        free = free + move[n_cols:]
    return w, np.concatenate(([free[0]], free[0] + np.cumsum(np.exp(free[1:]))))


def chance_bound(words: int) -> float:
    """The z value that the most extreme of so many words reaches by chance."""
    return float(np.sqrt(2 * np.log(max(words, 2))))


def fit_hits(hits: list[list[tuple[str, int]]], grades: np.ndarray) -> Ordinal:
    """Fit on the counts of telling words in each document."""
    vocabulary = sorted({w for h in hits for w, _ in h})
    number = {w: i for i, w in enumerate(vocabulary)}
    rows = np.array([i for i, h in enumerate(hits) for _ in h], np.int64)
    cols = np.array([number[w] for h in hits for w, _ in h], np.int64)
    vals = np.log1p(np.array([n for h in hits for _, n in h], np.float64))
    w, theta = fit_link(rows, cols, vals, len(grades), len(vocabulary), grades)
    return Ordinal({vocabulary[i]: float(w[i]) for i in np.flatnonzero(np.abs(w) > 1e-3)}, theta)


def severity_grades(hits: list[list[tuple[str, int]]], toxic: np.ndarray, levels: int) -> np.ndarray:
    """0 for clean documents, 1..levels for toxic ones, by how often marking words occur in them."""
    marks = {w for w, x in fit_hits(hits, toxic).weights.items() if x > 0.5}
    often = np.array([sum(n for w, n in h if w in marks) for h in hits])
    own = np.sort(often[toxic == 1])
    edges = [own[min(len(own) - 1, len(own) * g // levels)] for g in range(1, levels)]
    grades = np.where(toxic == 1, 1 + sum(((often > e).astype(int) for e in edges), np.zeros(len(often), int)), 0)
    return np.unique(grades, return_inverse=True)[1]  # no empty grade


def _smallest_shingle(batches):
    for batch in batches:
        least = []
        for _, texts in chunks(batch.column(2)):
            text, shingle = shingles(texts)
            first = np.searchsorted(text, np.arange(len(texts)))
            has = np.bincount(text, minlength=len(texts)) > 0
            least += [int(shingle[f]) if h else None for f, h in zip(first, has)]
        yield pa.RecordBatch.from_arrays([pa.array(least, pa.int64()), *batch.columns], ["least", "doc_id", "toxic", "text"])


def _word_counts(batches):
    """(word, documents, toxic documents) of a task's rows; the row with a null word counts the documents."""
    n, hit, docs, toxic = Counter(), Counter(), 0, 0
    for batch in batches:
        for y, t in zip(batch.column(1).to_pylist(), batch.column(2)):
            words = set(TOKEN.findall((t.as_py() or "").lower()))
            n.update(words)
            docs, toxic = docs + 1, toxic + y
            if y:
                hit.update(words)
    words = list(n)
    yield pa.RecordBatch.from_arrays([pa.array([None, *words], pa.string()), pa.array([docs, *(n[w] for w in words)], pa.int64()), pa.array([toxic, *(hit[w] for w in words)], pa.int64())], ["word", "n", "hit"])


def fit(docs: DataFrame, labels: DataFrame, most: int = 20000, levels: int = 3, least: int = 5, most_words: int = 65536) -> Ordinal:
    """Fit on at most `most` labelled documents, chosen by a hash of their ids, over at most `most_words` telling words
    (those in `least` documents or more whose share of toxic ones is beyond chance)."""
    chosen = sampled(labels, "toxic", most, seed=1, holdout=False)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "toxic", "text")
    # of copies and near copies, which mostly share their smallest shingle, one speaks: else a copied text makes its words telling
    one = F.min_by(F.struct("doc_id", "toxic", "text"), F.struct("doc_id", "toxic"))
    rows = cut(rows.mapInArrow(_smallest_shingle, "least long, doc_id long, toxic int, text string").groupBy("least").agg(one.alias("r")).select("r.*"), "toxic")
    words = cut(rows.mapInArrow(_word_counts, "word string, n long, hit long").groupBy("word").agg(F.sum("n").alias("n"), F.sum("hit").alias("hit")).filter(f"word is null or n >= {least}"), "words")
    total = words.filter("word is null").first()
    if total is None or not 0 < total.hit < total.n:
        drop_cut(rows), drop_cut(words)
        return Ordinal()
    rate, n, hit = total.hit / total.n, F.col("n"), F.col("hit")
    # signed root of the likelihood ratio, which holds for rare words too
    part = lambda seen, share: F.when(seen > 0, seen * F.log(seen / (n * share))).otherwise(0.0)
    z = F.sqrt(F.greatest(F.lit(0.0), 2 * (part(hit, rate) + part(n - hit, 1 - rate))))
    bound = chance_bound(words.count() - 1)
    kept = words.filter("word is not null").withColumn("z", z).filter(F.col("z") > bound).orderBy(F.desc("z"), "word").limit(most_words).collect()
    vocabulary = frozenset(r.word for r in kept)

    def run(batches):
        kind = pa.list_(pa.struct([("w", pa.string()), ("n", pa.int64())]))
        for batch in batches:
            hits = [sorted(Counter(w for w in TOKEN.findall((t.as_py() or "").lower()) if w in vocabulary).items()) for t in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([[{"w": w, "n": n} for w, n in h] for h in hits], kind)], ["doc_id", "toxic", "hits"])

    got = rows.mapInArrow(run, "doc_id long, toxic int, hits array<struct<w string, n long>>").collect()
    got = sorted((r.doc_id, r.toxic, [(x.w, x.n) for x in r.hits]) for r in got)
    drop_cut(rows), drop_cut(words)
    toxic, hits = np.array([r[1] for r in got], np.int64), [r[2] for r in got]
    return fit_hits(hits, severity_grades(hits, toxic, levels)) if vocabulary else Ordinal()


def _columns(texts, model: Ordinal):
    p = model.above(np.array([model.linear(t.as_py()) for t in texts], np.float64))
    return p.sum(axis=1), (p[:, 0] if p.shape[1] else np.zeros(len(p))), (p > 0.5).sum(axis=1).astype(np.int32)


def score(docs: DataFrame, model: Ordinal, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """id, severity (expected grade), p_toxic (P(grade >= 1)), grade (the median grade), toxic (1 if p_toxic >= 0.5)."""

    def run(batches):
        for batch in batches:
            severity, p, grade = _columns(batch.column(1), model)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(severity), pa.array(p), pa.array(grade), pa.array((p >= 0.5).astype(np.int32))], ["id", "severity", "p_toxic", "grade", "toxic"])

    rows = docs.select(F.col(id_col).alias("id"), F.col(text).alias("text"))
    return rows.mapInArrow(run, f"id {dict(rows.dtypes)['id']}, severity double, p_toxic double, grade int, toxic int").withColumnRenamed("id", id_col)


def keep_clean(docs: DataFrame, model: Ordinal) -> DataFrame:
    """The rows of docs, all columns, that are not toxic."""
    at = docs.columns.index("text")

    def run(batches):
        for batch in batches:
            yield batch.filter(pa.array(_columns(batch.column(at), model)[1] < 0.5))

    return docs.mapInArrow(run, docs.schema)
