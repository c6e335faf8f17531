"""The ten corpus operators and the pipeline: brute force, round trips, held-out accuracy, edge cases."""

import math
import random
from collections import Counter

import numpy as np
import pytest
from conftest import MIDDLE, SMALL, rows_of
from pyspark.sql import functions as F

corpus = pytest.importorskip("driftgrid.llm.queries")
import corpus_pipeline  # noqa: E402

from driftgrid.llm import common, darts, langid, lattice, masked, neardup, packing, pieces, quality, topk, toxicity, urlfilter  # noqa: E402

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Null ids and texts, empty, blank and marks-only texts, a very long text, repeated rows, ties, and clashing extra columns.
ODD = [(1, None, "en", "s", 0), (2, "", None, "s", 0), (3, "   \n\n", "fr", None, 3), (4, "!!! ???", "de", "s", 7), (None, "some words without an id here", "en", "s", 5),
       (5, "word " * 30000, "en", "s", 9), (6, "the same text twice over and over", "en", "s", 1), (6, "the same text twice over and over", "en", "s", 1), (7, "the same text twice over and over", "en", "s", 1), (8, "ein 😀 Wort", "de", "s", 1)]
LABELS = "doc_id long, quality int, toxic int"
LARGE = "/root/testdata/sf0.1"


@pytest.fixture(scope="module")
def odd(spark):
    extra = {c: F.lit(1) for c in ("id", "band", "class", "key", "bucket", "score", "n", "size", "cells", "host")}
    return spark.createDataFrame(ODD, DOCS).withColumns(extra)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def texts_of(spark, sf=SMALL, n=None):
    t = [r.text for r in common.load(spark, sf, "documents").orderBy("doc_id").select("text").collect()]
    return t[:n]


def brute_classes(docs, least=0.8, words=5):
    """Smallest id reachable by exact weighted similarity, all pairs."""
    import regex

    sets = {}
    for i, t in docs:
        w = regex.findall(r"[\p{L}\p{N}]+", (t or "").lower())
        g = [tuple(w[k : k + words]) for k in range(len(w) - words + 1)] if len(w) >= words else [tuple(w)] if w else []
        sets[i] = Counter(g)
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    inverted = {}
    for i in ids:
        for g in sets[i]:
            inverted.setdefault(g, []).append(i)
    pairs = {(a, b) for same in inverted.values() for k, b in enumerate(same) for a in same[:k]}
    for a, b in pairs:
        both = sum((sets[a] & sets[b]).values())
        if both >= least * (sum(sets[a].values()) + sum(sets[b].values()) - both):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


# --- shared pieces


def test_components(spark):
    rng = random.Random(0)
    edges = [(rng.randrange(400), rng.randrange(400)) for _ in range(260)] + [(i, i + 1) for i in range(500, 560)]
    root = {}

    def find(i):
        while root.setdefault(i, i) != i:
            i = root[i]
        return i

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    want = {i: find(i) for a, b in edges if a != b for i in (a, b)}
    df = spark.createDataFrame(edges, "u long, v long")
    for one_task in (10**6, 0):
        assert {r.node: r.component for r in common.connected_components(df, one_task).collect()} == want


# --- 1 toxicity


def test_ordinal_thresholds_are_in_order_and_learned():
    rng = np.random.default_rng(0)
    n = 3000
    x = rng.poisson(0.5, (n, 6))
    z = np.log1p(x) @ np.array([3.0, 2.0, 0, 0, -1.0, 0])
    grades = sum((z + rng.logistic(size=n) * 0.3 > t).astype(int) for t in (1.0, 2.0, 3.0))
    rows, cols = np.nonzero(x)
    w, theta = toxicity.fit_link(rows, cols, np.log1p(x[rows, cols]), n, 6, grades)
    assert (np.diff(theta) > 0).all() and w[0] > w[1] > 0.5 and abs(w[2]) < 0.5 * w[1] and w[4] < 0
    m = toxicity.Ordinal({"a": 1.0}, theta)
    p = m.above(np.array([0.0, 5.0]))
    assert (np.diff(p, axis=1) <= 0).all() and (p[1] >= p[0]).all()


def test_toxicity_on_held_out_rows(spark):
    docs, labels = common.load(spark, LARGE, "documents"), common.load(spark, LARGE, "labels")
    model = toxicity.fit(docs, labels.filter("doc_id % 4 <> 2"))
    out = toxicity.score(docs, model).join(labels.select("doc_id", F.col("toxic").alias("is_toxic")), "doc_id").filter("doc_id % 4 = 2").toPandas()
    assert out[out.is_toxic == 0].toxic.mean() <= 0.01  # clean documents are left alone
    assert out[out.is_toxic == 1].toxic.mean() >= 0.8
    assert ((out.severity >= 0) & (out.severity <= 3)).all()


def test_toxicity_query_against_brute_force(spark):
    """Every row of the query, from the fitted weights alone, one word at a time."""
    docs, labels = common.load(spark, MIDDLE, "documents"), common.load(spark, MIDDLE, "labels")
    model = toxicity.fit(docs, labels)
    assert (np.diff(model.thetas) > 0).all() and len(model.thetas) == 3
    out = corpus.op1_toxicity(spark, MIDDLE).toPandas().set_index("doc_id")
    table = docs.select("doc_id", "text").toPandas()
    assert len(out) == len(table)
    for doc_id, text in table.itertuples(index=False):
        z = 0.0
        for word, n in Counter(toxicity.TOKEN.findall(text.lower())).items():
            z += model.weights.get(word, 0.0) * math.log(1 + n)
        p = [1 / (1 + math.exp(t - z)) for t in model.thetas]
        r = out.loc[doc_id]
        assert math.isclose(r.severity, sum(p), abs_tol=1e-9) and math.isclose(r.p_toxic, p[0], abs_tol=1e-9)
        assert r.toxic == (p[0] >= 0.5) and r.grade == sum(x > 0.5 for x in p)
    marked = out.join(labels.toPandas().set_index("doc_id"), rsuffix="_label", how="inner")
    assert marked[marked.toxic_label == 0].toxic.mean() <= 0.01 and marked[marked.toxic_label == 1].toxic.mean() >= 0.6  # 34 toxic documents are little to learn from
    # of the toxic, those with more of the marking words get higher grades
    assert marked[marked.toxic_label == 1].severity.std() > 0.3


def test_toxicity_edges(spark, odd, empty):
    labels = spark.createDataFrame([(1, 1, 1), (6, 1, None), (7, 1, 3)], LABELS)
    model = toxicity.fit(odd, labels)
    out = toxicity.score(odd, model)
    assert out.count() == len(ODD) and out.filter("toxic <> 0").isEmpty()
    assert toxicity.score(empty, model).count() == 0 and toxicity.fit(empty, labels).weights == {}
    assert toxicity.keep_clean(odd, model).columns == odd.columns


# --- 2 packing


@pytest.mark.parametrize("seed", range(5))
def test_buckets_are_optimal(seed):
    import itertools

    rng = np.random.default_rng(seed)
    p = np.sort(rng.choice(np.arange(1, 60), 9, replace=False))
    n = rng.integers(1, 20, 9)
    pad = lambda cut: sum(int(c) * min(b for b in cut if b >= q) for q, c in zip(p, n))
    for k in (1, 2, 3, 4):
        best = min(pad((*c, p[-1])) for c in itertools.combinations(p[:-1].tolist(), k - 1))
        got = packing.plan_buckets(p, n, k)
        assert len(got) == k and pad(got) == best


def test_packing_invariants(spark, odd, empty):
    out = packing.pack(common.load(spark, MIDDLE, "documents"), shard_rows=100).toPandas()
    assert (out.padding >= 0).all() and len(out) == 1000
    per = out.groupby(["bucket", "batch"]).agg(n=("doc_id", "size"), length=("bucket_len", "first"), slots=("slot", "nunique"))
    assert ((per.n * per.length <= 32768) | (per.n == 1)).all() and (per.n == per.slots).all()
    full = per.groupby("bucket").n.apply(lambda s: (s.iloc[:-1] == s.iloc[0]).all())
    assert full.all()
    assert packing.pack(odd).count() == len(ODD) and packing.pack(empty).count() == 0
    assert {r.n_tokens for r in packing.pack(odd).filter("doc_id in (1, 2, 3)").collect()} == {1}


def test_packing_takes_any_id(spark):
    docs = spark.createDataFrame([(None if i % 3 == 0 else f"doc-{i}", "w " * (i % 40)) for i in range(600)], "doc_id string, text string")
    out = packing.pack(docs, shard_rows=20, budget=200).toPandas()
    assert len(out) == 600 and not out.duplicated(["bucket", "batch", "slot"]).any() and out.doc_id.isna().sum() == 200
    per = out.groupby(["bucket", "batch"]).agg(n=("slot", "size"), length=("bucket_len", "first"))
    assert (per.n * per.length <= 200).all()


def test_boundaries_are_real_lengths(spark):
    sizes = [3, 8191, 8193, 9001, 20001, 40003]
    docs = spark.createDataFrame([(i, "w " * (n - 1)) for i, n in enumerate(sizes)], "doc_id long, text string")
    out = packing.pack(docs).toPandas()
    assert sorted(out.n_tokens) == sizes and (out.bucket_len == out.n_tokens).all() and (out.padding == 0).all()
    two = packing.pack(docs, buckets=2).toPandas()
    assert set(two.groupby("bucket").n_tokens.max()) == set(two.bucket_len) and (two.padding >= 0).all()


# --- 3 masked language model


def known_of(words):
    return np.array([masked.word_hash(w) for w in words], np.int64)


def test_masked_model_against_brute_force(spark):
    texts = texts_of(spark, n=12)
    known, net = known_of(["the", "of", "and"]), masked.Network(8)
    sizes, word = masked.hashed(texts, masked.Hashes())
    token = masked.tokens_of(word, known)
    got = masked.score_tokens(sizes, token, net)
    wide = masked.CLASSES
    for t, count, total in zip(texts, sizes, got):
        words = masked.TOKEN.findall(t.lower())
        ids = [["the", "of", "and"].index(w) if w in ("the", "of", "and") else masked.SIZE - masked.BUCKETS + masked.word_hash(w) % masked.BUCKETS for w in words]
        want = 0.0
        for k, w in enumerate(ids):
            z = net.bias.astype(float).copy()
            for c, d in enumerate(masked.REACH):
                z += net.near[c][ids[k + d] if 0 <= k + d < len(ids) else masked.SIZE]
            h = np.tanh(z)
            for logits, at in ((h @ net.top + net.top0, w // wide), (h @ net.low[w // wide] + net.low0[w // wide], w % wide)):
                want += logits[at] - np.log(np.exp(logits).sum())
        assert count == len(ids) and math.isclose(total, want, rel_tol=1e-4, abs_tol=1e-3)


def test_masked_training_beats_counts(spark):
    rng = np.random.default_rng(0)
    # the middle word is told by both neighbours together
    left, right = rng.integers(0, 4, 4000), rng.integers(0, 4, 4000)
    text = np.repeat(np.arange(4000), 3)
    token = np.column_stack([left, 8 + (left + right) % 4, 4 + right]).ravel().astype(np.int64)
    net, around = masked.Network(16), masked.neighbours(text, token)
    for _ in range(12):
        net.train(around, token, batch=512)
    middle = np.arange(1, len(token), 3)
    assert net.log_probability(around[middle], token[middle]).mean() > math.log(1 / 4) + 0.5


def test_masked_query(spark, odd, empty):
    docs = common.load(spark, SMALL, "documents")
    counts = Counter(w for t in texts_of(spark) for w in masked.TOKEN.findall(t.lower()))
    table = masked.count_words(masked.store_chunks(docs), 3)
    rows = [(w, n) for r in table.collect() for w, n in zip(np.frombuffer(r.words, np.int64).tolist(), np.frombuffer(r.n, np.int64).tolist())]
    assert dict(rows) == {masked.word_hash(w): n for w, n in counts.items()} and len(rows) == len(counts)
    known, whole = masked.vocabulary(table)
    most = masked.SIZE - masked.BUCKETS
    assert known.tolist() == [h for h, _ in sorted(rows, key=lambda r: (-r[1], r[0]))[:most]]
    assert whole.sum() == sum(counts.values()) - sum(n for _, n in sorted(rows, key=lambda r: (-r[1], r[0]))[:most])
    out = masked.pseudo_likelihood(docs).toPandas()
    assert (out.log_prob <= 0).all() and out.n_tokens.sum() == sum(counts.values())
    few = masked.score(masked.store_chunks(odd), known, masked.Network()).toPandas()
    assert len(few) == len(ODD) and few[few.doc_id.isin([1, 2, 3, 4])].mean_log_prob.isna().all()
    assert masked.pseudo_likelihood(odd).count() == len(ODD) and masked.pseudo_likelihood(empty).count() == 0


def test_masked_words_outside_the_vocabulary_have_their_own_probability(spark):
    texts = texts_of(spark)
    counts = Counter(w for t in texts for w in masked.TOKEN.findall(t.lower()))
    most = masked.SIZE - masked.BUCKETS
    order = sorted(counts, key=lambda w: (-counts[w], masked.word_hash(w)))
    by_bucket = {}
    for w in order[most:]:
        by_bucket.setdefault(masked.word_hash(w) % masked.BUCKETS, []).append(w)
    often, seldom = next((ws[0], ws[-1]) for ws in by_bucket.values() if counts[ws[0]] > counts[ws[-1]])
    texts += [f"{order[0]} {w} {order[1]}" for w in (often, seldom)] + [None, texts[0]]
    docs = spark.createDataFrame([(i if i else None, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(5)
    stored = masked.store_chunks(docs)
    table = masked.count_words(stored, 4)
    known, whole = masked.vocabulary(table)
    net = masked.Network(8)
    counts = Counter(w for t in texts for w in masked.TOKEN.findall((t or "").lower()))
    inside = set(known.tolist())
    rare = {w: n for w, n in counts.items() if masked.word_hash(w) not in inside}
    total = Counter()
    for w, n in rare.items():
        total[masked.word_hash(w) % masked.BUCKETS] += n
    assert np.array_equal(whole, [total[b] for b in range(masked.BUCKETS)])
    share = {w: math.log(n / total[masked.word_hash(w) % masked.BUCKETS]) for w, n in rare.items()}
    sizes, word = masked.hashed([t or "" for t in texts], masked.Hashes())
    plain = masked.score_tokens(sizes, masked.tokens_of(word, known), net)
    want = sorted(p + sum(share.get(w, 0.0) for w in masked.TOKEN.findall((t or "").lower())) for p, t in zip(plain, texts))
    got = masked.score(stored, known, net, "doc_id", table, whole).toPandas()
    assert np.allclose(np.sort(got.log_prob), want, atol=1e-6) and got.doc_id.isna().sum() == 1
    out = masked.pseudo_likelihood(docs).toPandas().set_index("doc_id").log_prob
    assert out[len(texts) - 4] > out[len(texts) - 3]


def test_masked_training_visits_every_position(spark):
    # one word at one place: whichever word it is, it must be a target of training
    stored = masked.store_chunks(spark.createDataFrame([(i, "word") for i in range(20)], "doc_id long, text string"))
    for k in range(12):
        known = np.concatenate((np.arange(k), known_of(["word"])))
        assert not np.array_equal(masked.train(masked.store_groups(stored, known)).flat, masked.Network().flat)
    rng = np.random.default_rng(3)
    sizes, token = np.array([0, 7, 40, 1]), rng.integers(0, masked.SIZE, 48)
    assert sum(masked.learn(masked.Network(4), sizes, token, turn, 2) for turn in (0, 1)) == 48


def test_masked_scores_do_not_depend_on_files_or_tasks(spark):
    docs = common.load(spark, SMALL, "documents")
    out = []
    for shape in (docs.repartition(1), docs.repartition(7, F.col("text")).sortWithinPartitions(F.desc("doc_id"))):
        stored = masked.store_chunks(shape, set_words=3000)
        counts = masked.count_words(stored, len(out) + 2)
        known, whole = masked.vocabulary(counts)
        groups = masked.store_groups(stored, known, group_words=5000)
        assert groups.count() > 5
        net = masked.train(groups, fan=3)
        out.append((known, net.flat, masked.score(stored, known, net, "doc_id", counts, whole).orderBy("doc_id").toPandas().log_prob))
    (k1, w1, s1), (k2, w2, s2) = out
    assert np.array_equal(k1, k2) and np.array_equal(w1, w2) and np.allclose(s1, s2, rtol=1e-6)


# --- 4 lattice


def test_nearest_lattice_point():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(200, 8)) * 2
    near = lattice.nearest_e8(x)
    assert len(lattice.shortest()) == 240 and np.allclose((lattice.shortest() ** 2).sum(axis=1), 2)
    halves = np.rint(2 * near) == 2 * near
    assert halves.all() and (np.rint(near.sum(axis=1)) % 2 == 0).all()
    away = ((x[:, None] - near[:, None] - lattice.shortest()[None]) ** 2).sum(axis=2).min(axis=1)
    assert (((x - near) ** 2).sum(axis=1) <= away + 1e-9).all()


def test_vectors_against_brute_force(spark):
    rng = np.random.default_rng(1)
    base = rng.normal(size=(40, 16))
    rows = [(i, (base[i % 40] + rng.normal(size=16) * rng.choice([0.0, 0.05, 0.25])).tolist()) for i in range(400)]
    x = np.array([r[1] for r in rows])
    u = x / np.linalg.norm(x, axis=1)[:, None]
    link = (u @ u.T >= 0.95) & ~np.eye(400, dtype=bool)
    label = np.arange(400)
    while True:
        new = np.where(link, label[None, :], 10**6).min(axis=1)
        new = np.minimum(label, new)
        if (new == label).all():
            break
        label = new
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    out = lattice.near_vectors(df, chunk=16).toPandas().sort_values("vec_id")
    found = out.n_links.sum() / link.sum()
    assert found >= 0.99 and (out.n_links.to_numpy() <= link.sum(axis=1)).all()
    assert (out.component_id.to_numpy() == label).mean() > 0.97


def test_vector_edges(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [float("inf"), 1.0]), (8, [1.0, 0.0, 0.0]), (None, [1.0, 0.0]), (9, []), (10, [1.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("id", F.lit(1))
    out = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in lattice.near_vectors(df).collect()}
    assert out[1] == (2, 1, True) and out[2] == (2, 1, False) and out[10] == (2, 1, False)
    assert all(out[i] == (0, i, True) for i in (3, 4, 5, 6, 7, 8, 9)) and len(out) == 11
    assert lattice.near_vectors(df.limit(0)).count() == 0
    q = topk.exact_topk(df, df.filter("vec_id = 1"), k=3).collect()
    assert [(r.vec_id, r.score) for r in q] == [(2, 2 * 1024 * 1024), (10, 1024 * 1024), (4, 0)]


# --- 5 near-duplicate documents


def test_darts_estimate_similarity():
    rng = np.random.default_rng(0)
    a = {int(e): float(w) for e, w in zip(rng.integers(0, 2**40, 60), rng.uniform(0.2, 3, 60))}
    b = dict(list(a.items())[10:]) | {int(e): 1.5 for e in rng.integers(0, 2**40, 8)}
    both, either = sum(min(a.get(k, 0), b.get(k, 0)) for k in a | b), sum(max(a.get(k, 0), b.get(k, 0)) for k in a | b)
    k = 2000
    sig = []
    for s in (a, b):
        e = np.array(sorted(s), np.uint64)
        text = np.zeros(len(e), np.int64)
        sig.append(darts.signatures(*darts.cells(text, e, np.array([s[int(x)] for x in e])), 1, k)[0])
    assert abs((sig[0] == sig[1]).mean() - both / either) < 0.05 and (sig[0] != 0).all()


def test_near_duplicates_against_brute_force(spark):
    rng = random.Random(4)
    vocab = [f"w{i}" for i in range(400)]
    base = [[rng.choice(vocab) for _ in range(rng.choice([6, 40, 120]))] for _ in range(12)]
    rows = []
    for i in range(260):
        w = list(base[i % 12])
        for _ in range(rng.choice([0, 0, 1, 2, 3])):
            w[rng.randrange(len(w))] = rng.choice(vocab)
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    out = neardup.near_duplicates(df).toPandas().set_index("doc_id")
    want = brute_classes(rows)
    assert np.mean([out.class_id[i] == c for i, c in want.items()]) > 0.99
    assert set(out.index[out.kept]) == set(out.class_id)


def test_blocks_of_a_crowded_band_meet_every_pair(spark, monkeypatch):
    # one band of many texts, most of them alone: blocks must still hold every pivot against every row
    monkeypatch.setattr(neardup, "CHUNK", 7)
    rng = random.Random(8)
    cells = {i: {rng.randrange(10**9) for _ in range(20)} for i in range(40)}
    for i in range(40, 60):
        cells[i] = set(list(cells[i - 40])[:19]) | {i}
    as_bytes = lambda c: np.sort(np.array(list(c), np.uint64)).tobytes()
    table = spark.createDataFrame([(i, bytearray(as_bytes(c))) for i, c in cells.items()], "id long, cells binary")
    entries = table.select("id", F.lit(1).cast("long").alias("band"), F.lit(60).cast("long").alias("n"))
    got = {r.id: r["class"] for r in neardup.link_classes(entries, table, 0.8).collect()}
    assert got == {i: i - 40 if i >= 40 else i for i in range(60)}


def test_near_duplicates_on_documents(spark):
    docs = [(r.doc_id, r.text) for r in common.load(spark, SMALL, "documents").collect()]
    out = {r.doc_id: r.class_id for r in neardup.near_duplicates(common.load(spark, SMALL, "documents")).collect()}
    assert out == brute_classes(docs)


def test_near_duplicate_edges(spark, odd, empty):
    out = neardup.near_duplicates(odd).toPandas()
    assert len(out) == len(ODD)
    of = {i: g for i, g in out.groupby("doc_id")}
    assert all(of[i].kept.all() and (of[i].class_id == i).all() for i in (1, 2, 3, 4, 5, 8))
    assert of[6].kept.sum() == 1 and (of[7].class_id == 6).all() and not of[7].kept.any()
    assert out[out.doc_id.isna()].kept.all()
    kept = neardup.keep_first(odd)
    assert kept.columns == odd.columns and sorted(str(r.doc_id) for r in kept.collect()) == ["1", "2", "3", "4", "5", "6", "8", "None"]
    assert neardup.near_duplicates(empty).count() == 0 and neardup.keep_first(empty).count() == 0


def test_near_copies_of_every_text_of_a_repeated_id(spark):
    rng = random.Random(5)
    a, b, c, d = (" ".join(f"w{rng.randrange(10**6)}" for _ in range(120)) for _ in range(4))
    rows = [(1, a), (1, b), (1, b), (2, a + " more"), (3, b + " more"), (4, ""), (4, c), (5, c + " more"), (6, d), (7, d), (None, a), (8, "alone among them all here")]
    out = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).toPandas()
    assert len(out) == len(rows) and out[out.doc_id.isna()].kept.all()
    own = out.dropna(subset="doc_id")
    assert dict(zip(own.doc_id, own.class_id)) == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 6: 6, 7: 6, 8: 8}
    assert own.groupby("doc_id").kept.sum().to_dict() == {1: 1, 2: 0, 3: 0, 4: 1, 5: 0, 6: 1, 7: 0, 8: 1}


# --- 6 and 7 and SQL-checked queries


@pytest.mark.parametrize("name", ["op2_packing", "op4_lattice", "op6_url_filter", "op7_topk"])
def test_query_equals_sql(spark, duck, name):
    assert rows_of(corpus.QUERIES[name](spark, SMALL).toPandas()) == rows_of(duck.sql(corpus.ORACLES[name]).df())


def test_url_edges_and_precedence(spark):
    entries = spark.createDataFrame([("example.com", "2024-01-10", "block"), ("a.example.com", "2024-01-20", "allow"), ("example.com", "2024-02-01", "remove"), ("b.org", "2024-01-01", "allow"), ("b.org", "2024-01-01", "block"), (None, "2024-01-01", "block"), ("c.org", None, "block")], "pattern string, day string, action string")
    urls = [(1, "http://A.example.com:80/x", "2024-01-09"), (2, "http://a.example.com/", "2024-01-15"), (3, "https://user@a.example.com", "2024-01-25"), (4, "http://b.a.example.com", "2024-03-01"), (5, "http://example.com.", "2024-02-01"), (6, None, "2024-01-15"), (7, "nonsense", "2024-01-15"), (8, "http://b.org", "2024-05-05"), (9, "http://xexample.com", "2024-01-15"), (10, "http://example.com", None), (2, "http://a.example.com/", "2024-01-15")]
    df = spark.createDataFrame(urls, "page_id long, url string, fetched string").withColumn("action", F.lit("mine"))
    out = urlfilter.judge(df, entries)
    got = {r.page_id: (r.verdict, r.pattern) for r in out.collect()}
    assert got == {1: ("none", None), 2: ("block", "example.com"), 3: ("allow", "a.example.com"), 4: ("allow", "a.example.com"), 5: ("none", None), 6: ("none", None), 7: ("none", None), 8: ("block", "b.org"), 9: ("none", None), 10: ("none", None)}
    assert out.count() == len(urls) and "action" in out.columns
    assert urlfilter.judge(df, entries.limit(0)).filter("verdict <> 'none'").isEmpty() and urlfilter.judge(df.limit(0), entries).count() == 0
    plan = corpus.op6_url_filter(spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert not any(w in plan for w in ("Python", "Arrow", "Pandas", "CartesianProduct"))


def test_url_answers_replace_columns_of_their_names(spark):
    entries = spark.createDataFrame([("example.com", "2024-01-10", "block")], "pattern string, day string, action string")
    df = spark.createDataFrame([(1, "http://a.example.com/", "2024-02-01", "p", "v", 3, "l")], "page_id long, url string, fetched string, pattern string, Verdict string, host int, listed_since string")
    out = urlfilter.judge(df, entries)
    assert sorted(out.columns) == ["fetched", "host", "listed_since", "page_id", "pattern", "url", "verdict"]
    r = out.first()
    assert (r.host, r.verdict, r.pattern, str(r.listed_since)) == ("a.example.com", "block", "example.com", "2024-01-10")


def test_topk_ties_and_blocks(spark):
    rng = np.random.default_rng(2)
    rows = [(i, rng.integers(-2, 3, 4).astype(float).tolist()) for i in range(300)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    x = np.array([r[1] for r in rows], np.int64)
    out = topk.exact_topk(df, df.filter("vec_id % 10 = 0"), k=7, scale=1, block=8, bins=4).toPandas()
    for q, part in out.groupby("query_id"):
        s = x @ x[q]
        want = sorted((i for i in range(300) if i != q), key=lambda i: (-s[i], i))[:7]
        part = part.sort_values("rank")
        assert part.vec_id.tolist() == want and part.score.tolist() == [s[i] for i in want]
    assert out.query_id.nunique() == 30
    few = topk.exact_topk(df.limit(4), df.limit(1), k=10)
    assert few.count() == 3 and topk.exact_topk(df.limit(0), df.limit(0)).count() == 0


def test_topk_of_large_components(spark):
    rng = np.random.default_rng(5)
    x = rng.integers(-9, 10, (250, 16)).astype(float)
    x[0, 3], x[1, 2], x[2, 5], x[3, 1] = 1e7, 1e12, -1e15, 1e300
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    out = topk.exact_topk(df, df.filter("vec_id < 6"), k=5).toPandas()
    whole = [[int(v * 1024) for v in r] for r in x.tolist()]
    whole[3][1] = int(topk.HUGE)
    for q in range(6):
        s = [max(-topk.FAR, min(topk.FAR, sum(a * b for a, b in zip(whole[q], w)))) for w in whole]
        want = sorted((i for i in range(250) if i != q), key=lambda i: (-s[i], i))[:5]
        part = out[out.query_id == q].sort_values("rank")
        assert part.vec_id.tolist() == want and part.score.tolist() == [s[i] for i in want]


# --- 8 languages


def test_language_profiles_are_sums_over_all_training_texts(spark):
    rows = [(i, t, lang) for i, (t, lang) in enumerate([("the cat sat", "en"), ("le chat noir", "fr"), ("the dog ran", "en"), (None, "en"), ("", "fr"), ("x", None)] * 3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(5)
    names, profiles = langid.learn(df, dim=64)
    v = langid.letters(64)
    for name, profile in zip(names, profiles):
        total = np.zeros(64)
        for _, t, lang in rows:
            if lang == name and t:
                s = [0] + langid.symbols_of(np.array([ord(c) for c in t], np.uint32)).tolist() + [0]
                total += sum((v[0][s[k - 1]] * v[1][s[k]] * v[2][s[k + 1]] for k in range(1, len(s) - 1) if s[k]), np.zeros(64))
        assert np.allclose(profile, total / np.linalg.norm(total), atol=1e-12)
    assert names == ["en", "fr"]


def test_language_vectors_against_brute_force():
    texts, dim = ["Abc ab!", "", "xyz", "été 12 à"], 64
    profiles = np.random.default_rng(0).normal(size=(3, dim))
    profiles /= np.linalg.norm(profiles, axis=1)[:, None]
    cos, has = langid.similarities(texts, profiles)
    v = langid.letters(dim)
    for i, t in enumerate(texts):
        s = [0] + langid.symbols_of(np.array([ord(c) for c in t.lower()], np.uint32)).tolist() + [0]
        total = sum((v[0][s[k - 1]] * v[1][s[k]] * v[2][s[k + 1]] for k in range(1, len(s) - 1) if s[k]), np.zeros(dim))
        assert has[i] == any(s)
        if has[i]:
            assert np.allclose(cos[i], profiles @ total / np.linalg.norm(total), atol=1e-5)


def test_languages_held_out(spark, odd, empty):
    out = corpus.op8_langid(spark, MIDDLE).join(common.load(spark, MIDDLE, "documents").select("doc_id", "lang"), "doc_id").filter("held_out").toPandas()
    assert len(out) > 200 and (out.lang == out.lang_pred).mean() > 0.98 and out.score.between(0, 1).all()
    o = langid.identify(odd).toPandas()
    assert len(o) == len(ODD) and set(o[o.doc_id.isin([1, 2, 3, 4])].lang_pred) == {"und"}
    assert langid.identify(empty).count() == 0


# --- 9 quality


def test_chain_against_brute_force():
    import itertools

    rng = np.random.default_rng(0)
    u, t = rng.normal(size=6), rng.normal(size=(2, 2))
    text = np.array([0, 0, 0, 0, 1, 1])
    logit, _, _ = quality.marginals(u, text, t)
    for a, b in ((0, 4), (4, 6)):
        weight = {y: math.exp(sum(u[a + i] * v for i, v in enumerate(y)) + sum(t[p, q] for p, q in zip(y, y[1:]))) for y in itertools.product((0, 1), repeat=b - a)}
        for i in range(b - a):
            good = sum(w for y, w in weight.items() if y[i]) / sum(weight.values())
            assert math.isclose(1 / (1 + math.exp(-logit[a + i])), good, rel_tol=1e-9)


def test_chain_gradient():
    rng = np.random.default_rng(1)
    x, text, y = rng.normal(size=(40, 3)), np.repeat(np.arange(8), 5), rng.integers(0, 2, 40)
    w, t = quality.fit_chain(x, text, y, np.zeros(3), np.zeros((2, 2)), 400, rate=0.05)

    def loglik(w, t):
        import itertools

        total = 0.0
        for d in range(8):
            u, own = x[text == d] @ w, y[text == d]
            score = lambda s: sum(u[i] * v for i, v in enumerate(s)) + sum(t[p, q] for p, q in zip(s, s[1:]))
            total += score(own) - np.logaddexp.reduce([score(s) for s in itertools.product((0, 1), repeat=5)])
        return total

    best = loglik(w, t)
    assert all(loglik(w + 0.1 * rng.normal(size=3), t + 0.1 * rng.normal(size=(2, 2))) <= best + 1e-2 for _ in range(10))


def test_quality_held_out(spark, odd, empty):
    out = corpus.op9_quality(spark, MIDDLE).join(common.load(spark, MIDDLE, "labels"), "doc_id").filter("held_out").toPandas()
    assert (out.predicted == out.quality).mean() > 0.93 and out[out.quality == 1].predicted.mean() > 0.95
    labels = spark.createDataFrame([(6, 1, 0), (3, 0, 0), (5, None, 0)], LABELS)
    o = quality.classify(odd, labels).toPandas()
    assert len(o) == len(ODD) and (o[o.doc_id.isin([1, 2, 3])].score == 0).all() and o.score.between(0, 1).all()
    assert quality.classify(empty, labels).count() == 0


def test_quality_sample_is_bounded_by_lines(spark, monkeypatch):
    docs = spark.createDataFrame([(i, ("good line of words here.\n" if i % 2 else "@@ ## 11\n") * (1 + 50 * (i % 3))) for i in range(60)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(60)], LABELS)
    seen = []
    plain = quality.fit_chain
    monkeypatch.setattr(quality, "fit_chain", lambda x, *a, **k: seen.append(len(x)) or plain(x, *a, **k))
    whole = quality.fit(docs, labels)
    part = quality.fit(docs, labels, most_lines=700)
    assert seen[0] > 700 and 0 < seen[-1] <= 700
    text = ["good line of words here.\n" * 3, "@@ ## 11\n" * 3]
    assert all((lambda s: s[0] >= 0.7 > s[1])(c.scores(text)) for c in (whole, part))


def test_line_features_by_hand():
    text, size, own = quality.line_features(["Ab 1.\n\nxx xx yy|", "", "Ab 1."])
    assert text.tolist() == [0, 0, 2] and size.tolist() == [5, 9, 5]
    assert np.allclose(own[0], own[2]) and own[0][2] == 0.5 and own[0][3] == 0.2 and own[0][13] == 1 and own[0][14] == 1
    assert np.isclose(own[1][10], 2 / 3) and np.isclose(own[1][11], 1 / 3) and np.isclose(own[1][6], 1 / 9)


# --- 10 pieces


@pytest.fixture(scope="module")
def codec():
    return pieces.Codec(pieces.Vocabulary(*pieces._parts(pieces.MODEL)))


def test_pieces_equal_the_library(spark, codec):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL)
    rng = random.Random(1)
    texts = ["", "a", " ", "  ", "   a  b", "Hello  wörld\n\n😀 x▁y ab<s>", "\0a\0", "a" * 700, "the" * 200, "▁▁", "\n", "x" * 500 + " y", "中文字符 テスト"] + texts_of(spark, n=60)
    texts += ["".join(rng.choice("abcdetuirn oswh  \n.,éñ") for _ in range(rng.randint(1, 200))) for _ in range(300)]
    words = list(codec.vocab.ids)
    texts += ["".join(rng.choice(words) for _ in range(rng.randint(1, 30))).replace("▁", " ") for _ in range(500)]
    for t, got in zip(texts, codec.encode(texts)):
        assert got.tolist() == sp.encode(t), t[:60]
        assert codec.decode(got.tolist()) == t.replace("▁", " ")


def test_long_stretches_equal_the_library_in_little_time(codec):
    import time

    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL)
    rng = random.Random(3)
    long = [" " * 100_000 + "word", "a" * 1_000_000, "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(200_000)), "".join(chr(rng.randrange(0x4E00, 0x9FA0)) for _ in range(1_000_000)), "的一是在不了有和人这" * 20_000]
    long += ["".join(rng.choices("etaoinshrdlu0123=+/", k=rng.randint(150, 900))) for _ in range(120)]  # more than few at once, then few
    slowest = 0.0
    for t in long[:5]:
        at = time.process_time()
        got = codec.encode([t])[0].tolist()
        slowest = max(slowest, time.process_time() - at)
        assert got == sp.encode(t) and codec.decode(got) == t
    assert slowest < 10  # merging step by step took minutes to hours
    for t, got in zip(long[5:], codec.encode(long[5:])):
        assert got.tolist() == sp.encode(t)
    assert codec.decode([5, 10**6, -1, None]) == codec.decode([5]) + "\ufffd" * 3


def test_occurrences_are_all_there(codec):
    v = codec.vocab.prepare()
    code = np.frombuffer("▁the▁other\0▁then\0".encode("utf-32-le"), np.uint32).copy()
    s = "▁the▁other\0▁then\0"
    begin, piece = pieces.occurrences(code, v)
    got = {(int(b), v.pieces[p]) for b, p in zip(begin, piece)}
    want = {(i, p) for p, n in v.ids.items() if v.usable[n] for i in range(len(s)) if s.startswith(p, i)}
    assert got == want


def test_pieces_query_and_edges(spark, odd, empty):
    out = corpus.op10_sentencepiece(spark, SMALL).toPandas()
    assert out.round_trip.all() and (out.n_tokens > 0).all()
    o = pieces.encode(odd)
    assert o.count() == len(ODD) and o.filter("doc_id = 1 and ids is null").count() == 1 and o.filter("doc_id = 2 and size(ids) = 0").count() == 1
    assert o.filter("not round_trip").isEmpty()
    back = pieces.decode(o).join(odd.select("doc_id", F.col("text").alias("was")).distinct(), "doc_id")
    assert back.filter("not (text <=> was)").isEmpty()
    assert pieces.encode(empty).count() == 0


# --- the pipeline


def test_pipeline_stages_by_their_rules(spark):
    docs = common.load(spark, SMALL, "documents")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "toxicity", "near_duplicates", "packing"]
    labels = common.load(spark, SMALL, "labels")
    one = common.cut(corpus_pipeline.quality_stage(spark, docs, SMALL))
    scores = {r.doc_id: r.score for r in quality.score(docs, quality.fit(docs, labels)).collect()}
    assert {r.doc_id for r in one.collect()} == {i for i, s in scores.items() if s >= 0.7} and one.columns == docs.columns
    two = common.cut(corpus_pipeline.toxicity_stage(spark, one, SMALL))
    marks = {r.doc_id: r.toxic for r in toxicity.score(one, toxicity.fit(one, labels)).collect()}
    assert {r.doc_id for r in two.collect()} == {i for i, t in marks.items() if not t}
    three = common.cut(corpus_pipeline.dedup_stage(spark, two, SMALL))
    assert {r.doc_id for r in three.collect()} == set(brute_classes([(r.doc_id, r.text) for r in two.collect()]).values())
    four = corpus_pipeline.run(spark, SMALL)
    assert {r.doc_id for r in four.collect()} == {r.doc_id for r in three.collect()}
    assert four.agg(F.min("padding")).first()[0] >= 0


def test_pipeline_edges(spark, odd, empty, tmp_path):
    spark.createDataFrame([(6, 1, 0)], LABELS).write.parquet(str(tmp_path / "labels.parquet"))
    for docs in (odd, empty):
        for name, stage in corpus_pipeline.STAGES:
            docs = common.cut(stage(spark, docs, str(tmp_path)))
        assert docs.count() == 0
    odd.write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
