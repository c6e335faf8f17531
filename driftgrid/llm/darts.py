"""Word shingles as weighted sets, and their sparse weighted signatures by dart throwing.

A text's shingles are runs of five words, weighted by how often they occur.  Darts fall, independently of the text, on
every shingle's weight axis as a Poisson process in rank; a text keeps those inside its own weights.  Each dart
belongs to one coordinate of the signature, which keeps its earliest dart.  Two texts share a coordinate's dart with
the probability of their weighted Jaccard similarity.  A text looks only as far along the rank axis as fills its
coordinates: the work is the size of the text plus k ln k darts, not the text times k."""

from __future__ import annotations

from functools import cache

import numpy as np

from driftgrid.llm.common import mix64, unit, utf32

CELL = np.uint64(0xD1342543DE82EF95)
TURN = 0xA0761D6478BD642F
SIDE = np.uint64(0xE7037ED1A0B428DB)
SLOT = np.uint64(0x8EBC6AF09C88C6E3)
ID_BITS = 44


@cache
def _word_chars() -> np.ndarray:
    return np.fromiter((chr(c).isalnum() for c in range(65536)), bool, 65536)


@cache
def _powers(n: int) -> np.ndarray:
    return np.cumprod(np.full(n, 0x100000001B3, np.uint64))


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(text number, hash) of every word: a run of letters and digits, in small letters."""
    code, off = utf32([t.lower() + "\n" for t in texts])
    full = _word_chars()[np.minimum(code, 65535)] | (code > 65535)
    first = full & ~np.concatenate(([False], full[:-1]))
    start = np.flatnonzero(first)
    if not len(start):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at = np.flatnonzero(full)
    head = np.searchsorted(at, start)
    place = np.arange(len(at)) - np.repeat(head, np.diff(np.concatenate((head, [len(at)]))))
    h = mix64(code[at]) * _powers(1 << int(place.max()).bit_length())[place]
    return np.searchsorted(off, start, side="right") - 1, mix64(np.add.reduceat(h, head))


def shingles(texts: list[str], words: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(text number, shingle) in order of both; a text of fewer words has one shingle, of all of them."""
    text, h = word_hashes(texts)
    n = np.bincount(text, minlength=len(texts))
    first = np.cumsum(n) - n
    brief = np.flatnonzero((n > 0) & (n < words))
    out_text, out = [], []
    if len(h) >= words:
        begin = np.flatnonzero(np.arange(len(h)) + words <= (first + n)[text])
        acc = np.zeros(len(begin), np.uint64)
        for j in range(words):
            acc = mix64(acc + h[begin + j])
        out_text, out = [text[begin]], [acc]
    for i in brief:
        acc = np.zeros(1, np.uint64)
        for j in range(n[i]):
            acc = mix64(acc + h[first[i] + j : first[i] + j + 1])
        out_text.append(np.array([i])), out.append(acc + np.uint64(n[i]))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    packed = np.sort((np.concatenate(out_text).astype(np.uint64) << np.uint64(ID_BITS)) | (np.concatenate(out) >> np.uint64(64 - ID_BITS)))
    return (packed >> np.uint64(ID_BITS)).astype(np.int64), packed & np.uint64((1 << ID_BITS) - 1)


def weighted(text: np.ndarray, shingle: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, shingle, occurrences) from sorted shingles."""
    if not len(text):
        return text, shingle, np.zeros(0)
    new = np.flatnonzero(np.concatenate(([True], (text[1:] != text[:-1]) | (shingle[1:] != shingle[:-1]))))
    return text[new], shingle[new], np.diff(np.concatenate((new, [len(text)]))).astype(np.float64)


def cells(text: np.ndarray, element: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Unit cells of the weight axes: (text number, cell id, covered part of the cell)."""
    count = np.ceil(weight).astype(np.int64)
    row = np.repeat(np.arange(len(text)), count)
    c = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    return text[row], mix64(element[row] + c.astype(np.uint64) * CELL), np.minimum(1.0, weight[row] - c)


def signatures(text: np.ndarray, cell: np.ndarray, part: np.ndarray, n: int, k: int) -> np.ndarray:
    """The (n, k) earliest darts; rows of texts without weight are 0.  `text` must be in order."""
    total = np.bincount(text, part, n)
    rank, dart = np.full(n * k, np.inf), np.zeros(n * k, np.uint64)
    reach = (k * np.log(k) + 2 * k) / np.maximum(total, 1e-300)
    todo = np.arange(len(text))
    while len(todo):
        t, uid, cover, r = text[todo], cell[todo], part[todo], np.zeros(len(todo))
        turn = 0
        while len(t):
            turn = (turn + TURN) % (1 << 64)
            h = mix64(uid + np.uint64(turn))
            u = unit(h)
            near = np.flatnonzero(u >= np.exp(r - reach[t]))
            t, uid, cover, h = t[near], uid[near], cover[near], h[near]
            r = r[near] - np.log(u[near])
            inside = unit(mix64(h ^ SIDE)) < cover
            at = t[inside] * k + (mix64(h[inside] ^ SLOT) % np.uint64(k)).astype(np.int64)
            np.minimum.at(rank, at, r[inside])
            won = rank[at] == r[inside]
            dart[at[won]] = h[inside][won]
        bare = (np.isinf(rank).reshape(n, k).any(axis=1)) & (total > 0)
        reach[bare] *= 2
        todo = np.flatnonzero(bare[text])
    return dart.reshape(n, k)


def bands(signature: np.ndarray, rows: int) -> np.ndarray:
    """One hash for each band of `rows` coordinates."""
    n, k = signature.shape
    out = np.empty((n, k // rows), np.uint64)
    for b in range(k // rows):
        acc = np.full(n, b + 1, np.uint64)
        for c in range(rows):
            acc = mix64(acc + signature[:, b * rows + c])
        out[:, b] = acc
    return out


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    """Weighted Jaccard similarity of two sorted arrays of whole cells."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / max(len(a) + len(b) - both, 1)
