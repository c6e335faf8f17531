"""Document quality from a linear-chain conditional random field over lines.

Every line is good or bad.  Its features are shares of character classes, word shapes and repetitions, of
itself and of the lines before and after; the chain adds a weight for each pair of neighbouring labels.
Labels exist for documents only, so lines of good documents start as good and lines of bad ones as bad, and
after each fit the lines of bad documents that the model takes for good are relabelled (the worst always stays bad).
A document's mean P(good), weighted by line length, is calibrated by logistic regression on the training documents,
shifted so that the most accurate threshold becomes 0.7.

The fit uses a bounded sample of labelled documents: at most `most` of them, in the order of a hash of their ids, and of
those, in the same order, whole documents while they have at most `most_lines` lines together.  Scoring takes every line of every text.

Edge cases: null, empty and blank texts score 0; labels other than 0 and 1 are ignored; with no labels, or labels of
one kind only, the score is the mean P(good) of an unfitted chain (0.5); repeated rows are each answered."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.llm.common import chunks, cut, drop_cut, fold_of, mix64, sampled, utf32

OWN = 16
WIDE = 3 * OWN
CUT = 0.7


@cache
def classes() -> np.ndarray:
    """Code point -> 0 space, 1 small letter, 2 capital, 3 digit, 4 sentence mark, 5 anything else."""
    def kind(c: str) -> int:
        if c.isspace():
            return 0
        if c.isalpha():
            return 2 if c.isupper() else 1
        return 3 if c.isdigit() else 4 if c in ".,;:?'\"()-" else 5

    return np.fromiter((kind(chr(c)) for c in range(65536)), np.int8, 65536)


@cache
def powers(n: int) -> np.ndarray:
    return np.cumprod(np.full(n, 0x100000001B3, np.uint64))


def line_features(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, characters, OWN features) of every line that is not blank."""
    code, off = utf32([t + "\n" for t in texts])
    kind = classes()[np.minimum(code, 65535)]
    end = np.flatnonzero(code == 10)
    start = np.concatenate(([0], end[:-1] + 1))
    size = end - start
    full = kind != 0
    first = full & np.concatenate(([True], ~full[:-1]))  # where words start; the last character is a line end
    word = np.flatnonzero(first)
    last = np.flatnonzero(full & ~np.concatenate((full[1:], [False])))
    sums = lambda mask: np.concatenate(([0], np.cumsum(mask)))
    per = lambda mask: (lambda c: (c[end] - c[start]).astype(np.float64))(sums(mask))
    words = per(first)
    keep = words > 0
    n = np.maximum(size, 1)
    counts = [per(kind == k) for k in range(6)]
    letters = np.maximum(counts[1] + counts[2], 1)
    # word hashes, for repetition
    length = last - word + 1
    at = np.arange(len(code))
    place = at - np.maximum.accumulate(np.where(first, at, 0))
    place[~full] = 0
    h = mix64(code) * powers(1 << max(4, int(place.max(initial=0)).bit_length()))[place]
    h[~full] = 0
    hashed = np.add.reduceat(h, word) if len(word) else np.zeros(0, np.uint64)
    line = np.searchsorted(end, word)
    again = np.concatenate(([False], (hashed[1:] == hashed[:-1]) & (line[1:] == line[:-1]))) if len(word) else np.zeros(0, bool)
    bins = lambda mask: np.bincount(line[mask], minlength=len(end)).astype(np.float64)
    packed = np.sort((line.astype(np.uint64) << np.uint64(36)) | (mix64(hashed) >> np.uint64(28)))
    fresh = np.concatenate(([True], packed[1:] != packed[:-1])) if len(packed) else np.zeros(0, bool)
    distinct = np.bincount((packed[fresh] >> np.uint64(36)).astype(np.int64), minlength=len(end)).astype(np.float64)
    whole = np.bincount(line, (hashed >> np.uint64(40)).astype(np.float64), len(end)) if len(word) else np.zeros(len(end))
    text = np.searchsorted(off, start, side="right") - 1
    mark = np.lexsort((np.arange(len(end)), whole, text))
    twin = np.zeros(len(end))
    twin[mark[1:]] = (whole[mark[1:]] == whole[mark[:-1]]) & (text[mark[1:]] == text[mark[:-1]])
    w = np.maximum(words, 1)
    tail = code[np.maximum(end - 1, 0)]
    own = np.column_stack([
        np.ones(len(end)), np.log1p(size) / 5, counts[2] / letters, counts[3] / n, counts[0] / n, counts[4] / n, counts[5] / n,
        np.minimum(counts[5] / w, 2), (letters / w) / 10, np.log1p(words) / 5, distinct / w, bins(again) / w,
        bins(length == 1) / w, np.isin(tail, (46, 33, 63)).astype(float), (kind[start] == 2).astype(float), twin,
    ])
    return text[keep], size[keep], own[keep]


def widened(text: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Each line's features, then those of the line before and of the line after (zeros beyond the text)."""
    out = np.zeros((len(own), WIDE))
    out[:, :OWN] = own
    same = text[1:] == text[:-1]
    out[1:, OWN : 2 * OWN][same] = own[:-1][same]
    out[:-1, 2 * OWN :][same] = own[1:][same]
    return out


def marginals(u: np.ndarray, text: np.ndarray, t: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Log-odds of good for every line by the forward and the backward pass, and both passes' own log-odds.

    u holds each line's own log-odds, t the weights of (label, next label).  All texts of the call move a line at a time."""
    n = len(u)
    r, b = u.copy(), np.zeros(n)
    if not n:
        return r, r, b
    first = np.flatnonzero(np.concatenate(([True], text[1:] != text[:-1])))
    size = np.diff(np.concatenate((first, [n])))
    order = np.argsort(-size, kind="stable")
    first, size = first[order], size[order]
    active = np.searchsorted(-size, -np.arange(1, size[0] + 1), side="right")
    for k in range(1, size[0]):
        i = first[: active[k]] + k
        p = r[i - 1]
        r[i] = u[i] + np.logaddexp(t[0, 1], p + t[1, 1]) - np.logaddexp(t[0, 0], p + t[1, 0])
    for k in range(size[0] - 1, 0, -1):
        i = first[: active[k]] + k
        q = u[i] + b[i]
        b[i - 1] = np.logaddexp(t[1, 0], q + t[1, 1]) - np.logaddexp(t[0, 0], q + t[0, 1])
    return r + b, r, b


def sigmoid(x):
    return 0.5 * (1 + np.tanh(0.5 * np.asarray(x, np.float64)))


@dataclass
class Chain:
    weights: np.ndarray
    pairs: np.ndarray
    slope: float = 1.0
    shift: float = 0.0

    def good(self, text: np.ndarray, own: np.ndarray) -> np.ndarray:
        return sigmoid(marginals(widened(text, own) @ self.weights, text, self.pairs)[0])

    def scores(self, texts: list[str]) -> np.ndarray:
        text, size, own = line_features(texts)
        return self.of_lines(text, size, self.good(text, own), len(texts))

    def of_lines(self, text, size, good, n) -> np.ndarray:
        total = np.bincount(text, size, n)
        mean = np.bincount(text, size * good, n) / np.maximum(total, 1)
        return np.where(total > 0, sigmoid(self.slope * squeezed(mean) + self.shift), 0.0)


def squeezed(p):
    p = np.clip(p, 1e-4, 1 - 1e-4)
    return np.log(p) - np.log1p(-p)


def fit_chain(x: np.ndarray, text: np.ndarray, y: np.ndarray, weights, pairs, steps: int, rate: float = 0.15, ridge: float = 1e-4):
    """Maximum likelihood of the label sequences by Adam; the gradient is observed minus expected counts."""
    theta = np.concatenate((weights, pairs.ravel()))
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    link = np.flatnonzero(text[1:] == text[:-1])
    seen = np.bincount(2 * y[link] + y[link + 1], minlength=4)
    for step in range(1, steps + 1):
        w, t = theta[:-4], theta[-4:].reshape(2, 2)
        u = x @ w
        logit, r, b = marginals(u, text, t)
        p = sigmoid(logit)
        a, z = r[link], u[link + 1] + b[link + 1]
        e = np.stack([np.full(len(link), t[0, 0]), t[0, 1] + z, t[1, 0] + a, t[1, 1] + a + z])
        e = np.exp(e - e.max(axis=0))
        grad = np.concatenate((x.T @ (y - p), seen - (e / e.sum(axis=0)).sum(axis=1))) / len(y) - ridge * theta
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad**2
        theta = theta + rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return theta[:-4], theta[-4:].reshape(2, 2)


def calibrate(mean: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a logistic curve, shifted so that the most accurate cut between training documents is at CUT."""
    s, a, b = squeezed(mean), 1.0, 0.0
    for _ in range(50):
        p = sigmoid(a * s + b)
        w = p * (1 - p) + 1e-6
        g = np.array([((y - p) * s).sum() - 0.1 * a, (y - p).sum()])
        h = np.array([[(w * s * s).sum() + 0.1, (w * s).sum()], [(w * s).sum(), w.sum() + 1e-6]])
        step = np.clip(np.linalg.solve(h, g), -2, 2)
        a, b = a + step[0], b + step[1]
    order = np.argsort(s)
    s, y = s[order], y[order]
    right = np.concatenate(([y.sum()], y.sum() + np.cumsum(1 - 2 * y)))  # cut before row i: rows from i on are called good
    best = np.flatnonzero(right == right.max())
    i = int(best[len(best) // 2])
    at = s[0] - 1 if i == 0 else s[-1] + 1 if i == len(s) else (s[i - 1] + s[i]) / 2
    a = max(a, 0.2)
    return float(a), float(np.log(CUT / (1 - CUT)) - a * at)


def fit(docs: DataFrame, labels: DataFrame, most: int = 6000, most_lines: int = 2_000_000, window: int = 64, rounds: int = 3, steps: int = 60) -> Chain:
    """Fit on at most `most` labelled documents and `most_lines` lines (68 bytes each in the driver); long documents are cut into runs of
    `window` lines, all of which are used."""
    chosen = sampled(labels, "quality", most)

    def run(batches):
        for batch in batches:
            for first, texts in chunks(batch.column(2)):
                text, size, own = line_features(texts)
                at = np.searchsorted(text, np.arange(len(texts) + 1))
                rows = [(size[a:b].astype(np.int32).tobytes(), own[a:b].astype(np.float32).tobytes()) for a, b in zip(at[:-1], at[1:])]
                part = batch.slice(first, len(texts))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(np.diff(at)), *(pa.array([r[j] for r in rows], pa.binary()) for j in (0, 1))], ["doc_id", "quality", "lines", "size", "own"])

    wanted = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "quality", "text")
    found = wanted.mapInArrow(run, "doc_id long, quality int, lines long, size binary, own binary").filter("lines > 0")
    found = cut(found.withColumn("row", F.monotonically_increasing_id()), "lines")
    order = Window.orderBy(F.xxhash64("doc_id"), "doc_id", "quality", "lines", "digest")  # one small row a document of the sample
    within = found.select("row", "doc_id", "quality", "lines", F.xxhash64("size", "own").alias("digest")).withColumn("upto", F.sum("lines").over(order)).filter(F.col("upto") <= most_lines)
    got = sorted(found.join(F.broadcast(within.select("row")), "row", "left_semi").collect(), key=lambda r: (r.doc_id, r.quality, r.size, r.own))
    drop_cut(found)
    weights, pairs = np.zeros(WIDE), np.zeros((2, 2))
    if len({r.quality for r in got}) < 2:
        return Chain(weights, pairs)
    size = np.concatenate([np.frombuffer(r.size, np.int32) for r in got]).astype(np.int64)
    own = np.frombuffer(b"".join(r.own for r in got), np.float32).reshape(-1, OWN).astype(np.float64)
    lines = np.array([len(r.size) // 4 for r in got])
    text = np.repeat(np.arange(len(got)), lines)
    label = np.array([r.quality for r in got])
    within = np.arange(len(text)) - np.repeat(np.cumsum(lines) - lines, lines)
    piece = np.cumsum(np.concatenate(([0], (text[1:] != text[:-1]) | (within[1:] % window == 0))))
    x, y = widened(text, own), label[text]
    for k in range(rounds):
        weights, pairs = fit_chain(x, piece, y, weights, pairs, steps)
        p = sigmoid(marginals(x @ weights, piece, pairs)[0])
        if k < rounds - 1:
            y = np.where(label[text] == 1, 1, (p > 0.5).astype(np.int64))
            worst = np.lexsort((p, text))[np.cumsum(lines) - lines]
            y[worst] = label
    chain = Chain(weights, pairs)
    good = chain.good(text, own)
    mean = np.bincount(text, size * good) / np.maximum(np.bincount(text, size), 1)
    chain.slope, chain.shift = calibrate(mean, label)
    return chain


def score(docs: DataFrame, chain: Chain, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """id, score of every row."""

    def run(batches):
        for batch in batches:
            out = [chain.scores(texts) for _, texts in chunks(batch.column(1), 2_000_000)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(out or [np.zeros(0)]))], ["id", "score"])

    rows = docs.select(F.col(id_col).alias("id"), F.col(text).alias("text"))
    return rows.mapInArrow(run, f"id {dict(rows.dtypes)['id']}, score double").withColumnRenamed("id", id_col)


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    out = score(docs, fit(docs, labels))
    return out.select("doc_id", F.coalesce(fold_of() == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, chain: Chain) -> DataFrame:
    """The rows of docs, all columns, whose text reaches the cut; no join, so repeated and null ids are safe."""
    at = docs.columns.index("text")

    def run(batches):
        for batch in batches:
            s = np.concatenate([chain.scores(texts) for _, texts in chunks(batch.column(at), 2_000_000)] or [np.zeros(0)])
            yield batch.filter(pa.array(s >= CUT))

    return docs.mapInArrow(run, docs.schema)
