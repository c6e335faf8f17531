"""SentencePiece encoding and decoding by suffix-array matching.

A batch's distinct stretches (a run of word marks and the characters up to the next mark; no piece spans two of
them) are joined to one text.  Its suffixes are sorted to the depth of the longest piece, every piece of the
vocabulary is binary-searched for the range of suffixes that begin with it, and each occurrence becomes an edge from
its start to its end.  Edges are sorted by where they end and relaxed from left to right.

The vocabulary is one of merges, so the relaxation is not over sums of scores: the last piece of a prefix's encoding is
the one edge whose predecessor may stand beside it.  Two pieces may stand side by side if no merge across their
border would have come first; that is read off the pieces' own merge trees (`Vocabulary.compatible`).  The result is the
merge encoding itself, which the tests hold against the sentencepiece library.  Characters that no piece has become byte pieces.

Edge cases: null texts have null ids and a null text; an empty text has no ids; the character U+2581 reads as a space,
as in the library; lone surrogates cannot be encoded as UTF-8 and become U+FFFD; repeated rows are each answered; an id that the
vocabulary lacks, or a null one, decodes to U+FFFD.  Stretches have no limit: a text without spaces is one."""

from __future__ import annotations

import heapq
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
STRETCH = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
FAR = np.int64(1 << 40)


class Vocabulary:
    """Pieces and their merge order, with the tables that the relaxation looks up."""

    def __init__(self, pieces: list[str], scores: list[float], plain: list[bool], byte_ids: list[int]):
        """plain: pieces that text can match (no control, unknown or byte pieces)."""
        self.pieces, self.byte_ids = pieces, np.array(byte_ids, np.int64)
        self.ids = {p: i for i, p in enumerate(pieces) if plain[i]}
        order = sorted(self.ids.values(), key=lambda i: (-scores[i], i))
        self.rank = np.full(len(pieces), FAR)
        self.rank[order] = np.arange(len(order))
        self.unknown = len(pieces)
        self.depth = max(map(len, self.ids), default=1)
        self.ready = False

    @classmethod
    def read(cls, path: str = MODEL) -> "Vocabulary":
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        every = range(sp.get_piece_size())
        plain = [not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i)) for i in every]
        return cls([sp.id_to_piece(i) for i in every], [sp.get_score(i) for i in every], plain, [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)])

    def merged(self, text: str) -> tuple[list[str], list[tuple[str, str]]]:
        """The merge encoding of a text one merge at a time, the best pair first and of equal ones the leftmost, and the merges
        made.  Pairs wait in a heap, so n characters take n log n."""
        parts, made = list(text), []
        n = len(parts)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        rank, ids = self.rank, self.ids

        def pair(i: int, j: int):
            both = parts[i] + parts[j]
            if both in ids:
                heapq.heappush(heap, (int(rank[ids[both]]), i, both))

        heap: list[tuple[int, int, str]] = []
        for i in range(n - 1):
            pair(i, i + 1)
        while heap:
            _, i, both = heapq.heappop(heap)
            j = after[i]
            if not parts[i] or j >= n or parts[i] + parts[j] != both:
                continue  # one of the two was taken into another part since
            made.append((parts[i], parts[j]))
            parts[i], parts[j] = both, ""
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
                pair(i, after[i])
            if before[i] >= 0:
                pair(before[i], i)
        return [p for p in parts if p], made

    def prepare(self) -> "Vocabulary":
        """Build what matching needs; done once in each process."""
        if self.ready:
            return self
        ids, n = self.ids, len(self.pieces)
        split: dict[str, tuple[str, str]] = {}
        self.usable = np.zeros(n + 1, bool)
        for p, i in ids.items():
            if MARK in p[1:]:
                continue  # runs of marks are encoded by `merged`
            parts, made = self.merged(p)
            if parts == [p]:
                self.usable[i] = True
                if made:
                    split[p] = made[-1]

        def spines(side: int) -> tuple[np.ndarray, np.ndarray]:
            rows = []
            for p in self.pieces:
                chain, above = [], FAR
                q = p if p in ids and self.usable[ids[p]] else None
                while q is not None:
                    i = ids.get(q, -1)
                    if i < 0:
                        break
                    chain.append((i, above))
                    above = self.rank[i]
                    q = split[q][side] if q in split else None
                rows.append(chain)
            deep = max(map(len, rows), default=1)
            node, top = np.full((n + 1, deep), -1), np.full((n + 1, deep), FAR)
            for r, chain in enumerate(rows):
                for c, (i, above) in enumerate(chain):
                    node[r, c], top[r, c] = i, above
            return node, top

        self.right, self.left = spines(1), spines(0)
        keys, ranks = [], []
        for p, i in ids.items():
            for k in range(1, len(p)):
                a, b = ids.get(p[:k]), ids.get(p[k:])
                if a is not None and b is not None:
                    keys.append(a * (1 << 20) + b)
                    ranks.append(self.rank[i])
        order = np.argsort(keys)
        self.join_key, self.join_rank = np.array(keys, np.int64)[order], np.array(ranks, np.int64)[order]
        self.known_key, self.known = np.full(1 << 21, -1, np.int64), np.zeros(1 << 21, bool)
        self.size = np.array([*map(len, self.pieces), 1])
        usable = [(p, i) for p, i in ids.items() if self.usable[i]]
        self.match_id = np.array([i for _, i in usable], np.int64)
        self.match_size = self.size[self.match_id]
        self.match_code = np.zeros((len(usable), self.depth), np.uint32)
        for r, (p, _) in enumerate(usable):
            self.match_code[r, : len(p)] = np.frombuffer(p.encode("utf-32-le"), np.uint32)
        self.bytes_of = [p.encode() for p in self.pieces]
        for b, i in enumerate(self.byte_ids):
            self.bytes_of[i] = bytes([b])
        self.ready = True
        return self

    def compatible(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """May piece b follow piece a?  Not if some part on a's right edge and some part on b's left edge would have
        merged while both were there: later than either was made, before either was taken into a larger part."""
        ok = np.ones(len(a), bool)
        for i in range(self.right[0].shape[1]):
            x, x_end = self.right[0][a, i], self.right[1][a, i]
            some = np.flatnonzero(x >= 0)
            if not len(some):
                break
            for j in range(self.left[0].shape[1]):
                y, y_end = self.left[0][b[some], j], self.left[1][b[some], j]
                pair = np.flatnonzero(y >= 0)
                if not len(pair):
                    break
                at = some[pair]
                key = x[at] * (1 << 20) + y[pair]
                found = np.minimum(np.searchsorted(self.join_key, key), len(self.join_key) - 1)
                hit = self.join_key[found] == key
                at, found, pair = at[hit], found[hit], pair[hit]
                rank = lambda p: np.where(self.size[p] > 1, self.rank[p], -1)  # noqa: E731  single characters are there from the start
                when = np.maximum(self.join_rank[found], np.maximum(rank(x[at]), rank(y[pair])))
                ok[at[(when < x_end[at]) & (when <= y_end[pair])]] = False
        return ok

    def meeting(self, begin: np.ndarray, piece: np.ndarray, stop: np.ndarray, last: np.ndarray, chunk: int = 1 << 16) -> np.ndarray:
        """Keys, each once, of all (piece that ends, piece that begins) at one place among the edges and the ends already known."""
        known = np.flatnonzero(piece != self.unknown)
        begin, piece, stop = begin[known], piece[known], stop[known]
        done = np.unique(begin)
        done = done[last[done] >= 0]
        done = done[last[done] != self.unknown]
        end = np.concatenate((stop, done))
        ending = np.concatenate((piece, last[done]))
        order = np.argsort(end, kind="stable")
        end, ending = end[order], ending[order]
        lo, hi = np.searchsorted(end, begin, "left"), np.searchsorted(end, begin, "right")
        keys = np.zeros(0, np.int64)
        for a in range(0, len(begin), chunk):
            many = (hi - lo)[a : a + chunk]
            rows = np.repeat(lo[a : a + chunk] - (np.cumsum(many) - many), many) + np.arange(many.sum())
            keys = np.union1d(keys, (ending[rows] << 20) + np.repeat(piece[a : a + chunk], many))
        return keys

    def allowed(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """`compatible`, remembered in a direct-mapped table."""
        key = a * (1 << 20) + b
        slot = ((key * 0x9E3779B97F4A7C1) >> 20) & (len(self.known) - 1)
        new = np.flatnonzero(self.known_key[slot] != key)
        if not len(new):
            return self.known[slot]
        out = self.known[slot]
        fresh, inverse = np.unique(key[new], return_inverse=True)
        answer = self.compatible(fresh >> 20, fresh & ((1 << 20) - 1))
        out[new] = answer[inverse]
        put = ((fresh * 0x9E3779B97F4A7C1) >> 20) & (len(self.known) - 1)
        self.known_key[put] = fresh
        self.known[put] = answer
        # two fresh keys may share a slot; the last writer's key and answer must belong together
        lost = self.known_key[put] != fresh
        if lost.any():
            last = {int(s): i for i, s in enumerate(put)}
            for s, i in last.items():
                self.known_key[s], self.known[s] = fresh[i], answer[i]
        return out


def occurrences(code: np.ndarray, vocab: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """(start, piece) of every occurrence of every usable piece in the joined text; 0 separates stretches."""
    letters = np.unique(code)
    dense = np.searchsorted(letters, code).astype(np.uint64)  # 0 stays 0: the separator is the smallest
    bits = max(1, int(len(letters)).bit_length())
    per = min(vocab.depth, 64 // bits)
    width = -(-vocab.depth // per)
    padded = np.concatenate((dense, np.zeros(per * width, np.uint64)))
    keys, n = [], len(code)
    for w in range(width):
        key = np.zeros(n, np.uint64)
        for c in range(per):
            key = (key << np.uint64(bits)) | padded[w * per + c : w * per + c + n]
        keys.append(key)
    suffixes = np.lexsort(keys[::-1])
    keys = [k[suffixes] for k in keys]
    # pieces all of whose characters occur
    pc = np.searchsorted(letters, vocab.match_code)
    there = (letters[np.minimum(pc, len(letters) - 1)] == vocab.match_code).all(axis=1)
    pieces, size = vocab.match_id[there], vocab.match_size[there]
    pc = np.pad(pc[there], ((0, 0), (0, per * width - vocab.depth))).astype(np.uint64)
    beyond = np.arange(per * width)[None, :] >= size[:, None]
    full = np.uint64((1 << bits) - 1)
    lo, hi = np.zeros(len(pieces), np.int64), np.full(len(pieces), n)
    for w in range(width):
        low, high = np.zeros(len(pieces), np.uint64), np.zeros(len(pieces), np.uint64)
        for c in range(w * per, (w + 1) * per):
            low = (low << np.uint64(bits)) | np.where(beyond[:, c], np.uint64(0), pc[:, c])
            high = (high << np.uint64(bits)) | np.where(beyond[:, c], full, pc[:, c])
        if w == 0:
            lo, hi = np.searchsorted(keys[0], low, "left"), np.searchsorted(keys[0], high, "right")
            continue
        go = np.flatnonzero((size > w * per) & (hi > lo))
        if len(go):
            lo[go], hi[go] = _bisect(keys[w], low[go], lo[go], hi[go], False), _bisect(keys[w], high[go], lo[go], hi[go], True)
    many = hi - lo
    rows = np.repeat(lo - np.concatenate(([0], np.cumsum(many)[:-1])), many) + np.arange(many.sum())
    return suffixes[rows], np.repeat(pieces, many)


def _bisect(keys, value, lo, hi, right):
    """Binary search of each value within its own range."""
    lo, hi = lo.copy(), hi.copy()
    while (open_ := lo < hi).any():
        mid = (lo + hi) // 2
        k = keys[np.minimum(mid, len(keys) - 1)]
        up = open_ & ((k <= value) if right else (k < value))
        lo, hi = np.where(up, mid + 1, lo), np.where(open_ & ~up, mid, hi)
    return lo


def encode_stretches(stretches: list[str], vocab: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """(ids one after the other, how many each stretch has).  Linear in the characters but for sorting, however long a stretch is."""
    vocab.prepare()
    joined = "\0".join(stretches) + "\0"
    code = np.frombuffer(joined.encode("utf-32-le"), np.uint32).copy()
    end = np.cumsum([len(s) + 1 for s in stretches]) - 1
    size = np.array([len(s) for s in stretches])
    start = end - size
    inner = np.ones(len(code), bool)
    inner[end] = False
    code[inner & (code == 0)] = 0x110000  # a real NUL is a character that no piece has
    begin, piece = occurrences(code, vocab)
    bare = inner.copy()
    bare[begin[vocab.size[piece] == 1]] = False  # characters without a piece of their own
    begin, piece = np.concatenate((begin, np.flatnonzero(bare))), np.concatenate((piece, np.full(bare.sum(), vocab.unknown)))
    stop = begin + vocab.size[piece]
    base = np.repeat(start, size + 1)[begin]
    last = np.full(len(code) + 1, -1, np.int64)
    _relax(begin, piece, stop, stop - base, begin == base, last, vocab)
    for s in [i for i, x in enumerate(stretches) if x.startswith(MARK * 2)]:
        _merge_marks(stretches[s], start[s], last, vocab)
    found, owner = _read_back(start, end, last, vocab)
    # unknown characters become bytes
    where = np.flatnonzero(found == vocab.unknown)
    if len(where):
        count = np.bincount(owner, minlength=len(stretches))
        first_of = np.concatenate(([0], np.cumsum(count)))[:-1]
        spent = np.cumsum(vocab.size[found]) - vocab.size[found]
        place = start[owner[where]] + spent[where] - spent[first_of[owner[where]]]
        raw = [joined[i].encode("utf-8", "replace") for i in place.tolist()]
        times = np.ones(len(found), np.int64)
        times[where] = [len(r) for r in raw]
        wide = np.repeat(found, times)
        wide[np.repeat(found == vocab.unknown, times)] = vocab.byte_ids[np.frombuffer(b"".join(raw), np.uint8)]
        found, owner = wide, np.repeat(owner, times)
    return found, np.bincount(owner, minlength=len(stretches))


FEW = 48  # with fewer edges (or stretches) than this a step costs less one by one than as arrays


def _relax(begin, piece, stop, offset, first, last, vocab):
    """Set last[e], the last piece of the prefix that ends at e, edge by edge in order of offset within the stretch.

    The edges of one offset are taken at once, in all stretches, while they are many; the few that go on in long
    stretches follow one by one, with the answers to `allowed` gathered beforehand for every pair of edges that meet."""
    deep = int(offset.max(initial=0))
    order = np.argsort(offset.astype(np.uint16) if deep < 1 << 16 else offset, kind="stable")
    begin, piece, stop, first = begin[order], piece[order], stop[order], first[order]
    cuts = np.searchsorted(offset[order], np.arange(1, deep + 2))
    thin = np.flatnonzero(np.diff(cuts) < FEW)
    wide = int(thin[0]) if len(thin) else deep
    for lo, hi in zip(cuts[:wide], cuts[1 : wide + 1]):
        prev, own = last[begin[lo:hi]], piece[lo:hi]
        # a prefix has one last piece; a border beside an unknown character is always allowed
        free = first[lo:hi] | (own == vocab.unknown) & (prev >= 0) | (prev == vocab.unknown)
        ask = np.flatnonzero(~free & (prev >= 0))
        good = free
        good[ask] = vocab.allowed(prev[ask], own[ask])
        last[stop[lo:hi][good]] = own[good]
    if wide == deep:
        return
    lo, unknown = cuts[wide], vocab.unknown
    b, p, e, f = begin[lo:], piece[lo:], stop[lo:], first[lo:]
    pairs = vocab.meeting(b, p, e, last)
    known = dict(zip(pairs.tolist(), vocab.compatible(pairs >> 20, pairs & ((1 << 20) - 1)).tolist()))
    at = np.unique(np.concatenate((b, e)))  # the places that are left, numbered, as plain lists are quicker to index
    state = last[at].tolist()
    for x, own, y, head in zip(np.searchsorted(at, b).tolist(), p.tolist(), np.searchsorted(at, e).tolist(), f.tolist()):
        if not head:
            prev = state[x]
            if prev < 0 or own != unknown and prev != unknown and not known[(prev << 20) + own]:
                continue
        state[y] = own
    last[at] = state


def _read_back(start, end, last, vocab):
    """(pieces, their stretches), read from the ends of all stretches at once, then one by one where few are left."""
    at, live, found, owner = end.copy(), np.flatnonzero(end > start), [], []
    turn = []
    while len(live) >= FEW:
        got = last[at[live]]
        if (got < 0).any():
            raise AssertionError("a prefix without an encoding")
        found.append(got)
        owner.append(live)
        turn.append(len(live))
        at[live] -= vocab.size[got]
        live = live[at[live] > start[live]]
    step = np.repeat(-np.arange(len(turn)), turn)
    size = vocab.size.tolist() if len(live) else []
    tails = []
    for s in live.tolist():
        lo = int(start[s])
        own, x = last[lo : at[s] + 1].tolist(), int(at[s]) - lo
        line = []
        while x > 0:
            if own[x] < 0:
                raise AssertionError("a prefix without an encoding")
            line.append(own[x])
            x -= size[own[x]]
        found.append(np.array(line, np.int64))
        owner.append(np.full(len(line), s))
        tails.append(np.arange(-len(turn), -len(turn) - len(line), -1))
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    found, owner, step = np.concatenate(found), np.concatenate(owner), np.concatenate([step, *tails])
    order = np.lexsort((step, owner))
    return found[order], owner[order]


def _merge_marks(text, start, last, vocab):
    """A stretch that begins with several marks: scores of runs of marks don't grow with their length, so the border rule
    does not hold for them and the stretch is merged, best pair first."""
    at = start
    for p in vocab.merged(text)[0]:
        at += len(p)
        last[at] = vocab.ids.get(p, vocab.unknown)


def prefixed(text: str) -> str:
    return MARK + text.replace(" ", MARK) if text else ""


class Codec:
    def __init__(self, vocab: Vocabulary):
        self.vocab = vocab

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each text; every distinct stretch of the call is matched once."""
        number: dict[str, int] = {}
        rows = []
        for t in texts:
            t = t.encode("utf-8", "replace").decode() if not t.isascii() else t
            rows.append(np.array([number.setdefault(s, len(number)) for s in STRETCH.findall(prefixed(t))], np.int64))
        if not number:
            return [np.zeros(0, np.int32) for _ in texts]
        flat, count = encode_stretches(list(number), self.vocab)
        first = np.concatenate(([0], np.cumsum(count)))[:-1]
        out = []
        for r in rows:
            n = count[r]
            out.append(flat[np.repeat(first[r] - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())].astype(np.int32) if len(r) else np.zeros(0, np.int32))
        return out

    def decode(self, ids) -> str:
        table = self.vocab.prepare().bytes_of
        n, lost = len(table), "\ufffd".encode()
        return b"".join([table[i] if i is not None and 0 <= i < n else lost for i in ids]).decode("utf-8", "replace").replace(MARK, " ")[1:]


_codecs: dict[str, Codec] = {}


def _codec(path: str, vocab: tuple) -> Codec:
    """One codec for each model in a Python worker; its tables are built once."""
    if path not in _codecs:
        _codecs[path] = Codec(Vocabulary(*vocab))
    return _codecs[path]


def _parts(path: str) -> tuple:
    v = Vocabulary.read(path)
    plain = [p in v.ids and v.ids[p] == i for i, p in enumerate(v.pieces)]
    return v.pieces, [-float(r) for r in v.rank], plain, v.byte_ids.tolist()


def encode(docs: DataFrame, id_col: str = "doc_id", text: str = "text", model: str = MODEL, batch_chars: int = 4_000_000) -> DataFrame:
    """id, ids (array of int, null for a null text), round_trip (decoding the ids gives the text again)."""
    vocab = docs.sparkSession.sparkContext.broadcast(_parts(model))  # bounded: the vocabulary

    def run(batches):
        codec = _codec(model, vocab.value)
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            first, held = 0, 0
            sizes = [len(t.as_py() or "") for t in texts] + [batch_chars]
            for i, n in enumerate(sizes):
                if i > first and held + n > batch_chars or i == len(texts) > first:
                    own = texts.slice(first, i - first).to_pylist()
                    got = codec.encode([t or "" for t in own])
                    same = [None if t is None else codec.decode(g.tolist()) == t.replace(MARK, " ") for t, g in zip(own, got)]
                    offsets = np.concatenate(([0], np.cumsum([len(g) for g in got])))
                    lists = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(got), pa.int32()), mask=pa.array([t is None for t in own]))
                    yield pa.RecordBatch.from_arrays([ids.slice(first, i - first), lists, pa.array(same, pa.bool_())], ["id", "ids", "round_trip"])
                    first, held = i, 0
                held += n

    rows = docs.select(F.col(id_col).alias("id"), F.col(text).alias("text"))
    return rows.mapInArrow(run, f"id {dict(rows.dtypes)['id']}, ids array<int>, round_trip boolean").withColumnRenamed("id", id_col)


def decode(tokens: DataFrame, id_col: str = "doc_id", ids: str = "ids", model: str = MODEL) -> DataFrame:
    """id, text of arrays of ids; null for null."""
    vocab = tokens.sparkSession.sparkContext.broadcast(_parts(model))

    def run(batches):
        codec = _codec(model, vocab.value)
        for batch in batches:
            out = [None if x is None else codec.decode(x) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string())], ["id", "text"])

    rows = tokens.select(F.col(id_col).alias("id"), F.col(ids).alias("ids"))
    return rows.mapInArrow(run, f"id {dict(rows.dtypes)['id']}, text string").withColumnRenamed("id", id_col)
