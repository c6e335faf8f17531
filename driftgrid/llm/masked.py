"""Document scores from a masked language model: pseudo-likelihood by a bidirectional window network.

Words (runs of letters, digits and underscores, in small letters) are known by a 64-bit hash.  The network's tokens are the most
frequent words of the whole corpus, and hash buckets for all others.  A word of a bucket has the bucket's probability times
the word's part of the bucket's occurrences, counted over all texts, so probabilities are normalised over words; the table of
counts holds every word and grows with the corpus, and words meet it in slices of the hash range.
The network adds an embedding of each neighbour by its place (two to the left, two to the right), takes tanh,
and predicts the masked word in two steps, its class and its member within the class, so a word costs two short
softmaxes.  A document's score is the sum of the conditional log-probabilities of all its words.

1. Texts are split into words once and stored in chunks: each chunk's distinct words and the places where they stand.
   Successive chunks of a task form sets of about `SET_WORDS` words, in which a text has a number of its own.
2. Word counts of the chunks are added up by slice of the hash range.
3. Training visits every position of every text once, in one of two rounds.  Texts are dealt by their hash to groups of about
   `GROUP_WORDS` words; every group runs stochastic gradient steps from the common weights, and weights are averaged by the words
   behind them.  Groups and their order depend on the texts alone, not on files or tasks, and what is
   learned from grows with the corpus while what the driver holds does not.
4. Chunks are scored by the network; their rare words travel by slice to the counts, and sums come back by document.

Edge cases: null and empty texts have no words, log-probability 0 and a null mean; single words are predicted from padding alone;
an empty table leaves the starting weights.  Repeated rows are each answered."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftgrid.llm.common import chunks, cut, drop_cut, mix64

TOKEN = re.compile(r"\w+")
REACH = (-2, -1, 1, 2)
CLASSES = MEMBERS = 48
SIZE = CLASSES * MEMBERS
BUCKETS = 384
GROUP_WORDS = 2_000_000
SET_WORDS = 1_000_000


def word_hash(word: str) -> int:
    return xxhash.xxh64_intdigest(word.encode("utf-8", "surrogatepass")) - (1 << 63)


class Hashes(dict):
    """Word -> hash, remembered up to a bounded number of words."""

    def __missing__(self, word: str) -> int:
        h = word_hash(word)
        if len(self) < 300_000:
            self[word] = h
        return h


def hashed(texts: list[str], look: Hashes) -> tuple[np.ndarray, np.ndarray]:
    """(words of each text, hash of every word)."""
    words, sizes = [], []
    for t in texts:
        own = TOKEN.findall(t.lower())
        sizes.append(len(own))
        words += own
    return np.array(sizes, np.int64), np.fromiter(map(look.__getitem__, words), np.int64, len(words))


def tokens_of(word: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Tokens of hashed words; `known` holds the vocabulary's hashes by token."""
    out = SIZE - BUCKETS + word % BUCKETS
    if len(known):
        order = np.argsort(known)
        at = np.minimum(np.searchsorted(known[order], word), len(known) - 1)
        hit = known[order][at] == word
        out[hit] = order[at[hit]]
    return out


def _blob(values, kind) -> bytes:
    return np.ascontiguousarray(values, kind).tobytes()


def _small(values: np.ndarray, most: int) -> bytes:
    """Whole numbers below `most` in two or four bytes each."""
    return _blob(values, np.uint16 if most <= 1 << 16 else np.uint32)


def _wide(value, many: int) -> np.ndarray:
    """So many numbers of `_small`."""
    buffer = value.as_buffer()
    return np.frombuffer(buffer, np.uint16 if buffer.size < 4 * many else np.uint32)


def store_chunks(docs: DataFrame, id_col: str = "doc_id", text: str = "text", set_words: int | None = None) -> DataFrame:
    """Texts as words, split once: (number of the set, base: texts of the set before, ids, sizes, words: distinct hashes, n: their
    counts, at: index of every word)."""
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("id"), F.col(text).alias("text"))
    kind, most = dict(rows.dtypes)["id"], SET_WORDS if set_words is None else set_words

    def run(batches):
        look, number, base, held = Hashes(), None, 0, 0
        for batch in batches:
            for first, texts in chunks(batch.column(2)):
                sizes, word = hashed(texts, look)
                at, distinct = pd.factorize(word)
                if number is None or held >= most:
                    number, base, held = batch.column(0)[first], 0, 0
                ids = pa.ListArray.from_arrays(pa.array([0, len(texts)], pa.int32()), batch.column(1).slice(first, len(texts)))
                blobs = _blob(sizes, np.int64), _blob(distinct, np.int64), _blob(np.bincount(at, minlength=len(distinct)), np.int64), _small(at, len(distinct))
                yield pa.RecordBatch.from_arrays([pa.array([number], pa.int64()), pa.array([base], pa.int32()), ids, *(pa.array([b], pa.binary()) for b in blobs)], ["number", "base", "ids", "sizes", "words", "n", "at"])
                base, held = base + len(texts), held + len(word)

    return cut(rows.mapInArrow(run, f"number long, base int, ids array<{kind}>, sizes binary, words binary, n binary, at binary"), "chunks")


def _read(value, kind) -> np.ndarray:
    return np.frombuffer(value.as_buffer(), kind)


def _merged(words: list[np.ndarray], n: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    word, n = (np.concatenate(v) if v else np.zeros(0, np.int64) for v in (words, n))
    order = np.argsort(word)
    word, n = word[order], n[order]
    head = np.flatnonzero(np.concatenate(([True], word[1:] != word[:-1]))) if len(word) else np.zeros(0, np.int64)
    return word[head], np.add.reduceat(n, head) if len(head) else n


def _slices(word: np.ndarray, parts: int) -> np.ndarray:
    return ((word.view(np.uint64) >> np.uint64(33)) % np.uint64(parts)).astype(np.int64)


def count_words(stored: DataFrame, parts: int, flush: int = 4_000_000) -> DataFrame:
    """(part, parts, words, n): the counts of all words over every text, one row per slice of the hash range, of which there are
    `parts`.  Tasks add up their own first."""

    def emit(batches):
        held = [[], []]

        def out():
            word, n = _merged(*held)
            held[:] = [], []
            part = _slices(word, parts)
            order = np.argsort(part, kind="stable")
            edge = np.searchsorted(part[order], np.arange(parts + 1))
            rows = [(p, _blob(word[order[a:b]], np.int64), _blob(n[order[a:b]], np.int64)) for p, (a, b) in enumerate(zip(edge[:-1], edge[1:])) if a < b]
            return pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], t) for c, t in enumerate((pa.int32(), pa.binary(), pa.binary()))], ["part", "words", "n"])

        for batch in batches:
            for w, n in zip(batch.column(0), batch.column(1)):
                held[0].append(_read(w, np.int64))
                held[1].append(_read(n, np.int64))
                if sum(map(len, held[0])) > flush:
                    yield out()
        yield out()

    def add(batches):
        at, held = None, [[], []]

        def out():
            word, n = _merged(*held)
            return pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([parts], pa.int32()), pa.array([_blob(word, np.int64)], pa.binary()), pa.array([_blob(n, np.int64)], pa.binary())], ["part", "parts", "words", "n"])

        for batch in batches:
            for p, w, n in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2)):
                if p != at:
                    if at is not None:
                        yield out()
                    at, held = p, [[], []]
                held[0].append(_read(w, np.int64))
                held[1].append(_read(n, np.int64))
                if sum(map(len, held[0][1:])) > flush:
                    held = [[x] for x in _merged(*held)]
        if at is not None:
            yield out()

    own = stored.select("words", "n").mapInArrow(emit, "part int, words binary, n binary")
    return cut(own.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(add, "part int, parts int, words binary, n binary"), "counts")


def vocabulary(counts: DataFrame, most: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of the most frequent words, equal counts in order of hash; occurrences of all other words by bucket)."""
    most = SIZE - BUCKETS if most is None else most

    def best(batches):
        word, n = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for batch in batches:
            for w, m in zip(batch.column(0), batch.column(1)):
                word, n = np.concatenate((word, _read(w, np.int64))), np.concatenate((n, _read(m, np.int64)))
                top = np.lexsort((word, -n))[:most]
                word, n = word[top], n[top]
        yield pa.RecordBatch.from_arrays([pa.array(word), pa.array(n)], ["word", "n"])

    def whole(batches):
        total = np.zeros(BUCKETS)
        for batch in batches:
            for w, n in zip(batch.column(0), batch.column(1)):
                total += np.bincount(_read(w, np.int64) % BUCKETS, _read(n, np.int64), BUCKETS)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(BUCKETS)), pa.array(total.astype(np.int64))], ["bucket", "n"])

    rows = counts.select("words", "n")
    top = rows.mapInArrow(best, "word long, n long").orderBy(F.desc("n"), "word").limit(most).collect()
    total = np.zeros(BUCKETS)
    for r in rows.mapInArrow(whole, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        total[r.bucket] = r.n
    known = np.array([r.word for r in top], np.int64)
    return known, total - np.bincount(known % BUCKETS, [r.n for r in top], BUCKETS)


def neighbours(text: np.ndarray, token: np.ndarray) -> np.ndarray:
    """(words, places) tokens around each word; SIZE stands beyond the text."""
    n = len(token)
    out = np.full((n, len(REACH)), SIZE)
    for c, d in enumerate(REACH):
        a, b = max(0, -d), min(n, n - d)
        if a < b:
            same = text[a:b] == text[a + d : b + d]
            out[a:b, c][same] = token[a + d : b + d][same]
    return out


class Network:
    """The weights, as one flat array cut into parts."""

    def __init__(self, width: int = 16, flat: np.ndarray | None = None):
        self.width = width
        self.shapes = {"near": (len(REACH), SIZE + 1, width), "bias": (width,), "top": (width, CLASSES), "top0": (CLASSES,), "low": (CLASSES, width, MEMBERS), "low0": (CLASSES, MEMBERS)}
        total = sum(int(np.prod(s)) for s in self.shapes.values())
        if flat is None:
            flat = (np.random.default_rng(7).normal(size=total) * 0.1).astype(np.float32)
        self.flat = np.array(flat, np.float32)
        at = 0
        for name, shape in self.shapes.items():
            setattr(self, name, self.flat[at : at + int(np.prod(shape))].reshape(shape))
            at += int(np.prod(shape))

    def hidden(self, around: np.ndarray) -> np.ndarray:
        z = self.near[0].take(around[:, 0], axis=0) + self.bias
        for c in range(1, len(REACH)):
            z += self.near[c].take(around[:, c], axis=0)
        return np.tanh(z, out=z)

    def log_probability(self, around: np.ndarray, token: np.ndarray) -> np.ndarray:
        """log P(token | its neighbours) of each position."""
        out = np.empty(len(token))
        group = token // MEMBERS
        order = np.argsort(group.astype(np.int16), kind="stable")
        h, member, own = self.hidden(around[order]), (token % MEMBERS)[order], group[order]
        out[order] = _picked(h @ self.top + self.top0, own)
        edge = np.searchsorted(own, np.arange(CLASSES + 1))
        for g in range(CLASSES):
            a, b = edge[g], edge[g + 1]
            if a < b:
                out[order[a:b]] += _picked(h[a:b] @ self.low[g] + self.low0[g], member[a:b])
        return out

    def train(self, around: np.ndarray, token: np.ndarray, batch: int = 2048, rate: float = 0.5) -> None:
        """One pass of Adagrad over the positions given."""
        seen = {k: np.full(s, 1e-2, np.float32) for k, s in self.shapes.items()}

        def move(name, index, grad):
            acc = getattr(self, name)
            total = seen[name][index] + grad * grad
            seen[name][index] = total
            acc[index] -= rate * grad / np.sqrt(total)

        low, low0 = np.empty_like(self.low), np.empty_like(self.low0)
        for a in range(0, len(token), batch):
            x, y = around[a : a + batch], token[a : a + batch]
            order = np.argsort((y // MEMBERS).astype(np.int16), kind="stable")
            x, y = x[order], y[order]
            g, m, n = y // MEMBERS, y % MEMBERS, len(y)
            each, ones = np.arange(n), np.ones(n, np.float32)
            h = self.hidden(x)
            d = _softmax(h @ self.top + self.top0)
            d[each, g] -= 1
            d /= np.float32(n)
            dh = d @ self.top.T
            edge = np.searchsorted(g, np.arange(CLASSES + 1))
            e = np.empty((n, MEMBERS), np.float32)
            for k in range(CLASSES):
                p, q = edge[k], edge[k + 1]
                if p < q:
                    np.matmul(h[p:q], self.low[k], out=e[p:q])
            e = _softmax(e + self.low0[g])
            e[each, m] -= 1
            e /= np.float32(n)
            for k in range(CLASSES):
                p, q = edge[k], edge[k + 1]
                if p < q:
                    dh[p:q] += e[p:q] @ self.low[k].T
                    np.matmul(h[p:q].T, e[p:q], out=low[k])
                    np.matmul(ones[p:q], e[p:q], out=low0[k])
                else:
                    low[k], low0[k] = 0, 0
            dz = dh * (1 - h * h)
            for name, grad in (("top", h.T @ d), ("top0", ones @ d), ("low", low), ("low0", low0), ("bias", ones @ dz)):
                move(name, ..., grad)
            for c in range(len(REACH)):
                by = np.argsort(x[:, c].astype(np.int16), kind="stable")
                own = x[by, c]
                head = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1])))
                move("near", (c, own[head]), np.add.reduceat(dz[by], head, axis=0))


def _softmax(z: np.ndarray) -> np.ndarray:
    """Softmax of each row, in place.  Logits beyond 60 are moved down first; float32 holds the rest."""
    if z.max(initial=0) > 60:
        z -= z.max(axis=1, keepdims=True)
    np.exp(z, out=z)
    z /= (z @ np.ones(z.shape[1], z.dtype) + np.float32(1e-30))[:, None]
    return z


def _picked(z: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Logarithm of the softmax of each row at one place.  Logits beyond 60 are moved down first; float32 holds the rest."""
    if z.max(initial=0) > 60:
        z -= z.max(axis=1, keepdims=True)
    chosen = z[np.arange(len(z)), at].astype(np.float64)
    np.exp(z, out=z)
    return chosen - np.log((z @ np.ones(z.shape[1], z.dtype)).astype(np.float64) + 1e-300)


def stored_texts(batch: pa.RecordBatch, known: np.ndarray) -> Iterator[tuple]:
    """(ids, sizes, tokens, distinct words, index of every word) of each chunk of a batch (ids, sizes, words, at)."""
    for ids, sizes, words, at in zip(*(batch.column(c) for c in range(4))):
        word, sizes = _read(words, np.int64), _read(sizes, np.int64)
        at = _wide(at, sizes.sum())
        yield ids.values, sizes, tokens_of(word, known)[at], word, at


def store_groups(stored: DataFrame, known: np.ndarray, group_words: int = GROUP_WORDS) -> DataFrame:
    """(part, sizes, tokens): texts dealt by their own hash to groups of about `group_words` words, one row per group."""

    def lengths(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([int(_read(s, np.int64).sum()) for s in batch.column(0)], pa.int64())], ["n"])

    total = stored.select("sizes").mapInArrow(lengths, "n long").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    groups = max(1, -(-total // group_words))

    def deal(batches):
        for batch in batches:
            for _, sizes, token, _, _ in stored_texts(batch, known):
                end = np.cumsum(sizes)
                token = token.astype(np.uint16)
                own = [token[b - n : b].tobytes() for b, n in zip(end[sizes > 0].tolist(), sizes[sizes > 0].tolist())]
                key = np.array([xxhash.xxh64_intdigest(t) for t in own], np.uint64)
                yield pa.RecordBatch.from_arrays([pa.array((mix64(key) % np.uint64(groups)).astype(np.int64)), pa.array(key.view(np.int64)), pa.array(own, pa.binary())], ["part", "key", "tokens"])

    def pack(batches):
        at, held = None, []

        def out():
            return pa.RecordBatch.from_arrays([pa.array([at], pa.int64()), pa.array([_blob([len(t) // 2 for t in held], np.int64)], pa.binary()), pa.array([b"".join(held)], pa.binary())], ["part", "sizes", "tokens"])

        for batch in batches:
            for p, t in zip(batch.column(0).to_pylist(), batch.column(1)):
                if p != at:
                    if held:
                        yield out()
                    at, held = p, []
                held.append(t.as_py())
        if held:
            yield out()

    tasks = int(stored.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = stored.select("ids", "sizes", "words", "at").mapInArrow(deal, "part long, key long, tokens binary")
    rows = rows.repartition(tasks, "part").sortWithinPartitions("part", "key", "tokens").select("part", "tokens")
    return cut(rows.mapInArrow(pack, "part long, sizes binary, tokens binary"), "groups")


def learn(net: Network, sizes: np.ndarray, token: np.ndarray, turn: int, rounds: int, step: int = 1 << 18) -> int:
    """Train on those positions of the texts whose turn it is; how many they were."""
    text, seen = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes), 0
    around, start = neighbours(text, token), np.cumsum(sizes) - sizes
    for a in range(0, len(token), step):
        own = np.arange(a, min(a + step, len(token)))
        own = own[mix64((token[own] + (own - start[text[own]]) * 4099).astype(np.uint64)) % np.uint64(rounds) == turn]
        own = own[np.argsort(mix64(own.astype(np.uint64)))]
        net.train(around[own], token[own])
        seen += len(own)
    return seen


LIMB = 26


def train(groups: DataFrame, rounds: int = 2, width: int = 16, fan: int = 64) -> Network:
    """Average, `rounds` times, the networks that groups of texts train; each position is learned from in one of the rounds.

    Weights are added up as whole numbers (of 2**-20, times the words behind them) in two limbs, so sums don't depend on which task
    held which groups; every task adds up its own first."""
    net, schema = Network(width), "words long, high binary, low binary"

    def one(words, high, low):
        return pa.RecordBatch.from_arrays([pa.array([words], pa.int64()), pa.array([high.tobytes()], pa.binary()), pa.array([low.tobytes()], pa.binary())], ["words", "high", "low"])

    def step(weights: np.ndarray, turn: int):
        def run(batches):
            words, high, low = 0, np.zeros(len(weights), np.int64), np.zeros(len(weights), np.int64)
            for batch in batches:
                for sizes, token in zip(batch.column(0), batch.column(1)):
                    own = Network(width, weights)
                    n = learn(own, _read(sizes, np.int64), _read(token, np.uint16).astype(np.int64), turn, rounds)
                    whole = np.rint(own.flat.astype(np.float64) * (1 << 20)).astype(np.int64) * n
                    words, high, low = words + n, high + (whole >> LIMB), low + (whole & ((1 << LIMB) - 1))
            if words:
                yield one(words, high, low)

        return run

    def add(batches):
        words, high, low = 0, 0, 0
        for batch in batches:
            for n, h, l in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2)):
                words, high, low = words + n, high + _read(h, np.int64), low + _read(l, np.int64)
        if words:
            yield one(words, high, low)

    for turn in range(rounds):
        parts = cut(groups.select("sizes", "tokens").mapInArrow(step(net.flat, turn), schema), "weights")
        many = parts.count()
        while many > fan:
            many = -(-many // fan)
            summed = cut(parts.repartition(many).mapInArrow(add, schema), "weights")
            drop_cut(parts)
            parts = summed
        got = parts.collect()  # at most `fan` rows of a fixed size
        drop_cut(parts)
        words = sum(r.words for r in got)
        if words:
            high, low = (sum(np.frombuffer(r[c], np.int64) for r in got) for c in ("high", "low"))
            net = Network(width, (high * float(1 << LIMB) + low) / words / (1 << 20))
    return net


def score_tokens(sizes: np.ndarray, token: np.ndarray, net: Network) -> np.ndarray:
    """Summed log-probability of the tokens of each text."""
    text, logp = np.repeat(np.arange(len(sizes)), sizes), np.zeros(len(token))
    around = neighbours(text, token)
    for a in range(0, len(token), 1 << 13):
        logp[a : a + (1 << 13)] = net.log_probability(around[a : a + (1 << 13)], token[a : a + (1 << 13)])
    return np.bincount(text, logp, len(sizes)).astype(np.float64)  # of nothing, bincount makes integers


def _rare_sums(stored: DataFrame, counts: DataFrame, known: np.ndarray, parts: int) -> DataFrame:
    """(number, place, more): for texts with words outside the vocabulary, the sum of the logarithms of those words' counts.

    A set's rare words go to their slice of the counts as (distinct words, which of them, whose, how many of a text), sums
    come back as (whose, how much)."""

    def emit(batches):
        held: list[tuple] = []

        def out():
            number = held[0][0]
            word, index = np.unique(np.concatenate([h[1] for h in held]), return_inverse=True)
            index = np.split(index, np.cumsum([len(h[1]) for h in held])[:-1])
            at = np.concatenate([i[h[2]] for i, h in zip(index, held)])
            text = np.concatenate([np.repeat(np.arange(len(h[3]), dtype=np.uint32) + np.uint32(h[4]), h[3]) for h in held])
            held.clear()
            part = np.where(tokens_of(word, known) >= SIZE - BUCKETS, _slices(word, parts), parts)
            order = np.argsort(part, kind="stable")
            first = np.searchsorted(part[order], np.arange(parts + 2))
            local = np.empty(len(word), np.int64)  # number of a word within its slice
            local[order] = np.arange(len(word)) - first[part[order]]
            own = part[at]
            by = np.argsort(own.astype(np.uint16) if parts < 1 << 16 else own, kind="stable")
            edge = np.searchsorted(own[by], np.arange(parts + 1))
            rows = []
            for p in np.flatnonzero(np.diff(edge)).tolist():
                mine = by[edge[p] : edge[p + 1]]
                whose, times = np.unique(text[mine], return_counts=True)  # texts stand in order
                size = first[p + 1] - first[p]
                rows.append((p, _blob(word[order[first[p] : first[p + 1]]], np.int64), _small(local[at[mine]], size), _blob(whose, np.uint32), _blob(times, np.uint32)))
            columns = [pa.array([r[0] for r in rows], pa.int32()), pa.array([number] * len(rows), pa.int64()), *(pa.array([r[c] for r in rows], pa.binary()) for c in (1, 2, 3, 4))]
            return pa.RecordBatch.from_arrays(columns, ["part", "number", "words", "which", "whose", "times"])

        for batch in batches:
            for number, base, (_, sizes, _, word, at) in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), stored_texts(batch, known)):
                if held and held[0][0] != number:
                    yield out()
                held.append((number, word, at, sizes, base))
        if held:
            yield out()

    def look_up(batches):
        word, log_n = np.zeros(0, np.int64), np.zeros(0)
        for batch in batches:
            out = [], [], []
            for number, words, which, whose, times in zip(batch.column(1).to_pylist(), *(batch.column(c) for c in (2, 3, 4, 5))):
                if number is None:  # the counts of a slice come before the words that ask for them
                    word, log_n = _read(words, np.int64), np.log(_read(which, np.int64))
                    continue
                times = _read(times, np.uint32).astype(np.int64)
                got = log_n[np.searchsorted(word, _read(words, np.int64))][_wide(which, times.sum())]
                sums = np.add.reduceat(got, np.cumsum(times) - times)
                for o, v in zip(out, (number, whose.as_py(), _blob(sums, np.float64))):
                    o.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, (pa.int64(), pa.binary(), pa.binary()))], ["number", "whose", "more"])

    def add(batches):
        now, held = None, []

        def out():
            text, inverse = np.unique(np.concatenate([w for w, _ in held]), return_inverse=True)
            total = np.bincount(inverse, np.concatenate([m for _, m in held]), len(text)).astype(np.float64)
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(text), now)), pa.array(text.astype(np.int32)), pa.array(total)], ["number", "place", "more"])

        for batch in batches:
            for number, whose, more in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2)):
                if number != now:
                    if held:
                        yield out()
                    now, held = number, []
                held.append((_read(whose, np.uint32), _read(more, np.float64)))
        if held:
            yield out()

    asked = stored.select("ids", "sizes", "words", "at", "number", "base").mapInArrow(emit, "part int, number long, words binary, which binary, whose binary, times binary")
    none = F.lit(None).cast("binary")
    tables = counts.select("part", F.lit(None).cast("long").alias("number"), "words", F.col("n").alias("which"), none.alias("whose"), none.alias("times"))
    met = tables.union(asked).repartition(parts, "part").sortWithinPartitions("part", F.asc_nulls_first("number"))
    sums = met.mapInArrow(look_up, "number long, whose binary, more binary").repartition(parts, "number").sortWithinPartitions("number")
    return sums.mapInArrow(add, "number long, place int, more double")


def score(stored: DataFrame, known: np.ndarray, net: Network, id_col: str = "doc_id", counts: DataFrame | None = None, whole: np.ndarray | None = None) -> DataFrame:
    """id, n_tokens, log_prob (summed), mean_log_prob (null without words), perplexity, from texts of `store_chunks`.

    With `counts` and `whole` (see `vocabulary`) the log-probabilities are those of words, else of their tokens."""

    flat, width = net.flat, net.width
    log_whole = np.zeros(SIZE)
    if whole is not None:
        log_whole[SIZE - BUCKETS :] = np.log(np.maximum(whole, 1))

    def run(batches):
        own = Network(width, flat)
        for batch in batches:
            for number, base, (ids, sizes, token, _, _) in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), stored_texts(batch, known)):
                total = score_tokens(sizes, token, own)
                total = total - np.bincount(np.repeat(np.arange(len(sizes)), sizes), log_whole[token], len(sizes))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(sizes), number)), pa.array(np.arange(base, base + len(sizes), dtype=np.int32)), ids, pa.array(sizes), pa.array(total)], ["number", "place", "id", "n_tokens", "log_prob"])

    kind = dict(stored.dtypes)["ids"].removeprefix("array<").removesuffix(">")
    out = stored.select("ids", "sizes", "words", "at", "number", "base").mapInArrow(run, f"number long, place int, id {kind}, n_tokens long, log_prob double")
    any_ = counts.select("parts").first() if counts is not None else None
    if any_ is not None:
        out = out.join(_rare_sums(stored, counts, known, any_[0]).hint("merge"), ["number", "place"], "left").withColumn("log_prob", F.col("log_prob") + F.coalesce("more", F.lit(0.0)))
    out = out.select(F.col("id").alias(id_col), "n_tokens", "log_prob")
    mean = F.when(F.col("n_tokens") > 0, F.col("log_prob") / F.col("n_tokens"))
    return out.withColumn("mean_log_prob", mean).withColumn("perplexity", F.exp(-mean))


def pseudo_likelihood(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    stored = store_chunks(docs, id_col, text)
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counts = count_words(stored, parts)
    known, whole = vocabulary(counts)
    groups = store_groups(stored, known)
    net = train(groups)
    drop_cut(groups)
    return score(stored, known, net, id_col, counts, whole)
