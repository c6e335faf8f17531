"""Near-duplicate classes of documents by dart signatures and banded joining, links verified exactly.

1. Every text gets a fingerprint of its weighted shingles, a signature and its band hashes, in one pass.
2. Texts with the same weighted shingles are one node (a partial aggregate by fingerprint; a group of copies may be
   of any size).  The smallest id stands for them, or a number where an id repeats with other texts.
3. Nodes that share a band hash are candidates.  A band's nodes are never paired all with all.  First a band is
   dealt by hash into hands of about eight, and of a hand neighbours in hash order are verified (all pairs of a small band).
   Over all its bands a node so meets many others, and links merge most of a group into one class.  Then the members
   outside their band's largest class are held against all of the band in blocks of bounded size, by counting common
   shingles with many texts at once.  No link between candidates is lost, and no list of pairs is made.
4. A link is a weighted Jaccard similarity of five-word shingles of at least 0.8, counted exactly.

Classes are what links connect; of each class the smallest id stays.

Edge cases: texts without a word (null, empty, only marks) link with nothing; a null id is a class of its own and stays; rows that
repeat an id share its class, and one of them stays; texts shorter than five words are one shingle."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.llm import darts
from driftgrid.llm.common import chunks, connected_components, cut, drop_cut, mix64


def _prints(text: np.ndarray, cell: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(cells, two 64-bit fingerprints of them) of each of n texts; equal for equal weighted shingles."""
    size, print_ = np.bincount(text, minlength=n), np.zeros((2, n), np.uint64)
    if len(text):
        full = np.flatnonzero(size)
        at = (np.cumsum(size) - size)[full]
        print_[0, full] = np.add.reduceat(mix64(cell), at)
        print_[1, full] = np.bitwise_xor.reduceat(mix64(cell ^ darts.SIDE), at)
    return size, print_.view(np.int64)


def _sign(k: int, rows: int, words: int):
    def run(batches):
        for batch in batches:
            for first, texts in chunks(batch.column(1)):
                text, cell, part = darts.cells(*darts.weighted(*darts.shingles(texts, words)))
                n = len(texts)
                size, print_ = _prints(text, cell, n)
                band = darts.bands(darts.signatures(text, cell, part, n, k), rows)
                flat = pa.array(band.view(np.int64).ravel())
                lists = pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * band.shape[1], pa.int32()), flat)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, n), pa.array(size), pa.array(print_[0]), pa.array(print_[1]), lists], ["id", "size", "p0", "p1", "bands"])

    return run


def _cells(words: int):
    def run(batches):
        for batch in batches:
            for first, texts in chunks(batch.column(1)):
                text, cell, _ = darts.cells(*darts.weighted(*darts.shingles(texts, words)))
                at = np.searchsorted(text, np.arange(len(texts) + 1))
                own = [np.sort(cell[a:b]).tobytes() for a, b in zip(at[:-1], at[1:])]
                size, print_ = _prints(text, cell, len(texts))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, len(texts)), pa.array(size), pa.array(print_[0]), pa.array(print_[1]), pa.array(own, pa.binary())], ["id", "size", "p0", "p1", "cells"])

    return run


def _linked(least: float):
    def run(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3)):
                a, b = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                short, wide = sorted((len(a), len(b)))
                keep.append(short >= least * wide and darts.similarity(a, b) >= least)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["u", "v"]).filter(pa.array(keep, pa.bool_()))

    return run


def _verify(pairs: DataFrame, cells: DataFrame, least: float) -> DataFrame:
    """Those (u, v) whose texts are similar enough."""
    one = cells.select(F.col("id").alias("u"), F.col("cells").alias("one"))
    two = cells.select(F.col("id").alias("v"), F.col("cells").alias("two"))
    return pairs.join(one, "u").join(two, "v").select("u", "v", "one", "two").mapInArrow(_linked(least), "u long, v long")


def _relabel(labels: DataFrame, links: DataFrame) -> DataFrame:
    """Labels after links between classes."""
    merged = connected_components(links)
    out = labels.join(merged.select(F.col("node").alias("class"), "component"), "class", "left")
    return cut(out.select("id", F.coalesce("component", "class").alias("class")), "classes")


HAND = 8
SMALL = 4
CHUNK = 128


def _first_links(entries: DataFrame, cells: DataFrame, least: float) -> DataFrame:
    """Links between a few members of every band: neighbours in hands of about HAND, all pairs of bands up to SMALL."""
    pair = f"transform(sequence(0, size(hand) - 2), i -> transform(sequence(i + 1, if(size(hand) <= {SMALL}, size(hand) - 1, i + 1)), j -> struct(hand[i].id AS a, hand[j].id AS b)))"
    dealt = entries.withColumn("deal", F.expr(f"pmod(xxhash64(id, band), (n + {HAND - 1}L) div {HAND}L)"))
    hands = dealt.groupBy("band", "deal").agg(F.sort_array(F.collect_list(F.struct(F.xxhash64("band", "id").alias("o"), "id"))).alias("hand"))
    met = hands.filter("size(hand) > 1").select(F.explode(F.flatten(F.expr(pair))).alias("p")).filter("p.a <> p.b")
    return _verify(met.select(F.least("p.a", "p.b").alias("u"), F.greatest("p.a", "p.b").alias("v")).distinct(), cells, least)


def _block_links(least: float):
    """Links that join classes, among blocks of rows (band, pivot part, part, pivot, class, cells) in order of block.

    Every pivot is held against every other row of its block at once: its cells are marked, and the marks are added up by row."""

    def block(pivot, label, cells):
        universe, where = np.unique(np.concatenate(cells), return_inverse=True)
        size = np.array([len(c) for c in cells])
        at = np.cumsum(size) - size
        rows = np.flatnonzero(~pivot)
        row_size, row_label = size[rows], label[rows]
        row_where = where[np.repeat(~pivot, size)]
        row_at = np.cumsum(row_size) - row_size
        root: dict[int, int] = {}

        def find(x):
            while root.get(x, x) != x:
                x = root[x]
            return x

        out, mark = [], np.zeros(len(universe), np.int32)
        for p in np.flatnonzero(pivot) if len(rows) else []:
            own = where[at[p] : at[p] + size[p]]
            mark[own] = 1
            both = np.add.reduceat(mark[row_where], row_at)
            mark[own] = 0
            near = (both >= least * (row_size + size[p] - both)) & (row_label != label[p])
            for c in np.unique(row_label[near]).tolist():
                x, y = find(int(label[p])), find(c)
                if x != y:
                    root[max(x, y)] = min(x, y)
                    out.append((x, y))
        return out

    def run(batches):
        held, key = [], None

        def done():
            if len(held) > 1:
                pivot, label, cells = (list(c) for c in zip(*held))
                got = block(np.array(pivot), np.array(label, np.int64), [np.frombuffer(c, np.uint64) for c in cells])
                if got:
                    yield pa.RecordBatch.from_arrays([pa.array([g[c] for g in got], pa.int64()) for c in (0, 1)], ["u", "v"])

        for batch in batches:
            band, across, part, pivot, label, cells = (batch.column(c) for c in range(6))
            for k, p, c, x in zip(zip(band.to_pylist(), across.to_pylist(), part.to_pylist()), pivot.to_pylist(), label.to_pylist(), cells):
                if k != key:
                    yield from done()
                    held, key = [], k
                held.append((p, c, x.as_py()))
        yield from done()

    return run


def _rest_links(entries: DataFrame, labels: DataFrame, cells: DataFrame, least: float) -> DataFrame:
    """All links between different classes of a band.  Members outside the band's largest class are its pivots.  The pivots
    are cut in parts of about CHUNK, the band's rows as well, and a block holds one part of each: every pivot meets every row
    in one block, and no block grows with the band."""
    own = entries.join(labels, "id").select("band", "id", "class")
    sides = own.groupBy("band", "class").agg(F.count("*").alias("m"))
    bands = sides.groupBy("band").agg(F.sum("m").alias("n"), F.max("m").alias("top"), F.max_by("class", F.struct("m", "class")).alias("major")).filter("n > top")
    # bands come from a table: next to an aggregate by band the join could not split a crowded one
    placed = own.join(cut(bands, "bands"), "band").withColumn("parts", F.expr(f"(n + {CHUNK - 1}L) div {CHUNK}L")).withColumn("acrosses", F.expr(f"(n - top + {CHUNK - 1}L) div {CHUNK}L"))
    every, seat = lambda n: F.expr(f"sequence(0L, {n} - 1L)"), lambda n: F.array(F.pmod(F.xxhash64("id"), n))
    spots = lambda pivot, across, part: F.transform(across, lambda i: F.transform(part, lambda j: F.struct(F.lit(pivot).alias("pivot"), i.alias("across"), j.alias("part"))))
    as_row = F.flatten(spots(False, every("acrosses"), seat(F.col("parts"))))
    as_pivot = F.flatten(spots(True, seat(F.col("acrosses")), every("parts")))
    placed = placed.withColumn("at", F.explode(F.when(F.col("class") != F.col("major"), F.concat(as_row, as_pivot)).otherwise(as_row)))
    full = placed.join(cells, "id").select("band", "at.across", "at.part", "at.pivot", "class", "cells")
    tasks = int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return full.repartition(tasks, "band", "across", "part").sortWithinPartitions("band", "across", "part").mapInArrow(_block_links(least), "u long, v long")


def link_classes(entries: DataFrame, cells: DataFrame, least: float) -> DataFrame:
    """(id, class) of every id of `entries` (id, band, n); candidates are ids that share a band, n of them."""
    labels = entries.select("id", F.col("id").alias("class")).distinct()
    labels = _relabel(labels, cut(_first_links(entries, cells, least), "found"))
    return _relabel(labels, cut(_rest_links(entries.filter(f"n > {SMALL}"), labels, cells, least), "found"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text: str = "text", words: int = 5, least: float = 0.8, k: int = 100, rows: int = 5) -> DataFrame:
    """One row per document: id, class_id (smallest id of its class), kept."""
    mine = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text).alias("text"))
    signed = cut(mine.mapInArrow(_sign(k, rows, words), "id long, size long, p0 long, p1 long, bands array<long>"), "signed")
    full = signed.filter("size > 0 and id is not null")
    # an id whose rows differ in text stands for several nodes, so nodes then get numbers of their own
    text_of = F.struct("size", "p0", "p1")
    mixed = not signed.filter("id is not null").groupBy("id").agg(F.min(text_of).alias("low"), F.max(text_of).alias("high")).filter("low <> high").isEmpty()
    groups = full.groupBy("size", "p0", "p1").agg(F.min_by("bands", "id").alias("bands"), F.min("id").alias("rep"))
    groups = cut(groups.withColumn("node", F.monotonically_increasing_id() if mixed else F.col("rep")), "groups")
    spots = groups.select(F.col("node").alias("id"), F.explode("bands").alias("band"))
    shared = cut(spots.groupBy("band").agg(F.count("*").alias("n")).filter("n > 1"), "shared")  # a table, for the same reason as in _rest_links
    entries = cut(spots.join(shared, "band"), "entries")
    # texts move by id at every size: the ids wanted grow with the table, so they are not broadcast
    nodes = entries.select(F.col("id").alias("node")).distinct()
    if mixed:
        nodes = groups.join(nodes, "node", "left_semi").select(F.col("rep").alias("id"), "size", "p0", "p1", "node")
        wanted = mine.join(nodes.select("id").distinct().hint("merge"), "id", "left_semi")
    else:
        wanted = mine.join(nodes.select(F.col("node").alias("id")).hint("merge"), "id", "left_semi").groupBy("id").agg(F.min("text").alias("text"))
    cells = wanted.mapInArrow(_cells(words), "id long, size long, p0 long, p1 long, cells binary")
    if mixed:
        cells = cells.join(nodes, ["id", "size", "p0", "p1"]).groupBy("node").agg(F.first("cells").alias("cells")).withColumnRenamed("node", "id")
    cells = cut(cells.select("id", "cells"), "cells")
    labels = link_classes(entries, cells, least)
    drop_cut(entries), drop_cut(cells), drop_cut(shared)
    # an id whose rows differ in text belongs to several groups: those groups are one class
    reps = full.select("id", "size", "p0", "p1").join(groups.select("size", "p0", "p1", "node"), ["size", "p0", "p1"]).select("id", "node")
    placed = cut(reps.join(labels.select(F.col("id").alias("node"), "class"), "node", "left").select("id", F.coalesce("class", "node").alias("class")).distinct(), "placed")
    several = placed.groupBy("id").agg(F.min("class").alias("u"), F.max("class").alias("v")).filter("u <> v")
    if not several.isEmpty():
        merged = connected_components(placed.join(several.select("id"), "id", "left_semi").join(several.select("id", "u"), "id").select("u", F.col("class").alias("v")))
        placed = placed.join(merged.select(F.col("node").alias("class"), "component"), "class", "left").select("id", F.coalesce("component", "class").alias("class")).distinct()
    if mixed:  # classes of numbered nodes get the smallest of their ids
        placed = placed.join(placed.groupBy("class").agg(F.min("id").alias("smallest")), "class").select("id", F.col("smallest").alias("class")).distinct()
    out = signed.select("id", "size", "p0", "p1").join(placed, "id", "left")
    turn = F.row_number().over(Window.partitionBy("id").orderBy("size", "p0", "p1"))
    out = out.withColumn("class_id", F.coalesce("class", "id")).withColumn("turn", turn)
    kept = F.col("id").isNull() | ((F.col("class_id") == F.col("id")) & (F.col("turn") == 1))
    return out.select(F.col("id").alias(id_col), "class_id", kept.alias("kept"))


def keep_first(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs, all columns, that stay: one of each class, and those with a null id."""
    found = cut(near_duplicates(docs, **options).filter("doc_id is not null"), "kept")
    stay = found.filter("kept").select(F.col("doc_id").alias("_kept_id"))
    out = docs.join(stay.hint("merge"), F.col("doc_id").cast("long") == F.col("_kept_id"), "left_semi")
    again = found.groupBy("doc_id").agg(F.count("*").alias("n")).filter("n > 1").select(F.col("doc_id").alias("_again_id"))
    if not again.isEmpty():
        same = F.col("doc_id").cast("long") == F.col("_again_id")
        out = out.join(again, same, "left_anti").union(out.join(again, same, "left_semi").dropDuplicates(["doc_id"]))
    return out.union(docs.filter("doc_id is null"))
