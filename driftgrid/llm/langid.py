"""Language identification with hyperdimensional profiles.

Each letter has a random vector of +1 and -1.  A trigram is its three letters' vectors, rotated by their
place and multiplied; a text is the sum of its trigrams; a language is the sum of its training texts.
A text goes to the language whose sum has the largest cosine with its own.  Anything but a letter counts
as a gap, and trigrams are centred on letters; letters beyond a to z share 101 symbols by hash.  Tasks turn the trigram
counts of their training texts into sums of vectors, which are whole numbers and added up by Spark; the driver gets `dim`
numbers a language.

Edge cases: null texts and texts without a letter are `und` with score 0, and so is everything where no
language was learned; equal cosines go to the first language in sorted order; repeated rows are each
answered; very long texts are taken whole."""

from __future__ import annotations

from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftgrid.llm.common import chunks, fold_of, mix64, utf32

BITS, MASK = 7, 127


@cache
def symbols() -> np.ndarray:
    """Code point -> symbol: 0 a gap, 1 to 26 the plain letters, the rest by hash."""
    code = np.arange(65536, dtype=np.uint64)
    letter = np.fromiter((chr(c).isalpha() for c in range(65536)), bool, 65536)
    out = np.where(letter, 27 + mix64(code) % np.uint64(101), 0)
    out[97:123] = np.arange(1, 27)
    return out.astype(np.int64)


def symbols_of(code: np.ndarray) -> np.ndarray:
    out = symbols()[np.minimum(code, 65535)]
    far = np.flatnonzero(code > 65535)
    if len(far):
        out[far] = [27 + int(mix64(np.array([c]))[0] % np.uint64(101)) if chr(c).isalpha() else 0 for c in code[far]]
    return out


def trigrams(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, trigram, times) of each distinct trigram of each text, in order."""
    code, off = utf32([t.lower() + "\n" for t in texts])
    s = symbols_of(code)
    at = np.flatnonzero(s)
    before = np.where(at > 0, s[np.maximum(at - 1, 0)], 0)
    gram = (before << (2 * BITS)) | (s[at] << BITS) | s[at + 1]
    text = np.repeat(np.arange(len(texts)), np.diff(off))[at]
    key = np.sort((text << (3 * BITS)) | gram)
    if not len(key):
        return key, key, key
    first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
    times = np.diff(np.concatenate((first, [len(key)])))
    return key[first] >> (3 * BITS), key[first] & ((1 << 3 * BITS) - 1), times


@cache
def letters(dim: int) -> np.ndarray:
    """The letters' vectors at each of the three places of a trigram."""
    base = np.where(mix64(np.arange((MASK + 1) * dim)) >> np.uint64(63), 1.0, -1.0).astype(np.float32).reshape(MASK + 1, dim)
    return np.stack([np.roll(base, 2, axis=1), np.roll(base, 1, axis=1), base])


def bound(gram: np.ndarray, dim: int) -> np.ndarray:
    v = letters(dim)
    return v[0][gram >> (2 * BITS)] * v[1][(gram >> BITS) & MASK] * v[2][gram & MASK]


def _bundles(dim: int):
    def run(batches):
        """The sum of the trigram vectors of each language's texts; trigrams are counted first, and their counts merged as they grow."""
        names: dict[str, int] = {}
        keys, times = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]

        def merge():
            key, inv = np.unique(np.concatenate(keys), return_inverse=True)
            keys[:], times[:] = [key], [np.bincount(inv, np.concatenate(times), len(key)).astype(np.int64)]

        for batch in batches:
            langs = [names.setdefault(x, len(names)) for x in batch.column(1).to_pylist()]
            for first, texts in chunks(batch.column(0)):
                text, gram, n = trigrams(texts)
                lang = np.array(langs[first : first + len(texts)], np.int64)[text]
                keys.append((lang << (3 * BITS)) | gram)
                times.append(n)
                if sum(map(len, keys)) > 2_000_000:
                    merge()
        merge()
        lang, gram, n = keys[0] >> (3 * BITS), keys[0] & ((1 << 3 * BITS) - 1), times[0].astype(np.float64)
        for i, name in enumerate(names):
            own = np.flatnonzero(lang == i)
            v = sum((n[own[a : a + 8192]] @ bound(gram[own[a : a + 8192]], dim).astype(np.float64) for a in range(0, len(own), 8192)), np.zeros(dim))
            yield pa.RecordBatch.from_arrays([pa.array([name] * dim, pa.string()), pa.array(np.arange(dim, dtype=np.int32)), pa.array(v.astype(np.int64))], ["lang", "place", "n"])

    return run


def learn(docs: DataFrame, dim: int = 512, text: str = "text", lang: str = "lang") -> tuple[list[str], np.ndarray]:
    """(languages in sorted order, their unit vectors), from every row with a text and a language."""
    rows = docs.select(F.col(text).alias("text"), F.col(lang).cast("string").alias("lang")).filter("text is not null and lang is not null")
    sums = rows.mapInArrow(_bundles(dim), "lang string, place int, n long").groupBy("lang", "place").agg(F.sum("n").alias("n")).collect()  # dim numbers a language
    names = sorted({r.lang for r in sums})
    out = np.zeros((len(names), dim))
    for r in sums:
        out[names.index(r.lang), r.place] = r.n
    return names, out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-300)


def similarities(texts: list[str], profiles: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cosines of the texts with the profiles, and whether each text has a letter."""
    dim = profiles.shape[1]
    text, gram, n = trigrams(texts)
    grams, which = np.unique(gram, return_inverse=True)
    table, n = bound(grams, dim), n.astype(np.float32)
    start = np.searchsorted(text, np.arange(len(texts) + 1))
    v = np.zeros((len(texts), dim))
    for i in np.flatnonzero(np.diff(start)):
        a, b = start[i], start[i + 1]
        v[i] = n[a:b] @ table[which[a:b]]
    norm = np.linalg.norm(v, axis=1)
    return v @ profiles.T / np.maximum(norm, 1e-300)[:, None], np.diff(start) > 0


def predict(docs: DataFrame, names: list[str], profiles: np.ndarray, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """id, lang_pred, score (the best cosine, 0 if negative) of every row."""

    def run(batches):
        for batch in batches:
            label, score = [], []
            for _, texts in chunks(batch.column(1)):
                if not names:
                    label += ["und"] * len(texts)
                    score += [0.0] * len(texts)
                    continue
                cos, has = similarities(texts, profiles)
                best = cos.argmax(axis=1)
                label += [names[b] if h else "und" for b, h in zip(best, has)]
                score += np.where(has, np.clip(cos.max(axis=1), 0, 1), 0.0).tolist()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(label, pa.string()), pa.array(score, pa.float64())], ["id", "lang_pred", "score"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).alias("text"))
    return rows.mapInArrow(run, "id long, lang_pred string, score double").withColumnRenamed("id", id_col)


def identify(docs: DataFrame, dim: int = 512) -> DataFrame:
    """Learn from the folds that are not held out, then answer every document."""
    names, profiles = learn(docs.filter(fold_of() != 2), dim)
    out = predict(docs, names, profiles)
    return out.select("doc_id", F.coalesce(fold_of() == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")
