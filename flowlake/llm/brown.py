"""Language-model scores by Brown class-based bigrams (operator 10).

Words are counted over all training texts (a shuffle by word hash; the counts grow with the corpus). Classes come by
exchange in two levels. The SEEDS most frequent words move in turn, each to the class that raises the mutual
information of neighbouring classes most, until few moves are left. Then every other word used twice or more, however
many there are, makes its move against the classes so found: its neighbours' classes are counted over all training
texts, and it goes to the class that gives them, and it, the highest likelihood. Words used once show what unknown
words are like: both share one rare class. Class transitions are then counted anew over all texts. A text's probability
is the product of class-transition and word-emission probabilities, both smoothed, so they sum to one (unknown words
count as one word).

Counting transitions and scoring look words up in a table shipped to workers (HEAD words, the seeds and the end at
most). Where more words are used twice or more, the others' classes and counts stay in a table of Spark: each text's
words are joined with it by their hashes, and come to the text as a list. The counts of words used once come by a join
on their hashes, summed per text. Words are known by 64-bit hashes.

Nulls count as empty texts: one end token. With no training text N = 0, V = 0 and every token is unknown. Repeated rows
count, and are answered, as often as they stand; extra columns are left out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U, WHITE, bound_batches, cut, hashed_words, mix, pieces, release, table

END = 0x7E57E57E57E57E57
#: Words looked up in the workers (16 bytes each), beside the seeds; the rest is joined.
HEAD = 1 << 19
#: Words whose classes are found by moves in turn, uses of any other word that has a class of its own choice, and classes.
SEEDS = 1000
LEAST_USES = 2
CLASSES = 48
#: Classes as symbols: the exchange's, the rare one, the end.
RARE = CLASSES
STOP = CLASSES + 1
SYMBOLS = CLASSES + 2
PASSES = 4
#: Weight of the class's own frequency in a transition, in counts.
SMOOTH = 20.0
#: Bytes of texts held as tokens at a time, and tokens gathered before they are summed.
CHUNK = 1 << 20
GATHER = 1 << 21


def held_out(doc_id: F.Column) -> F.Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 7 == 2, F.lit(False))


def tokens(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Of every token of texts its row and hash; each text ends with END."""
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    start, _, h = hashed_words(b" ".join(raw) + b" ", WHITE)
    row = np.searchsorted(np.cumsum([len(x) + 1 for x in raw]), start, side="right")
    place = np.cumsum(np.bincount(row, minlength=len(raw)))
    return np.insert(row, place, np.arange(len(raw))), np.insert(h, place, U(END))


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[np.ndarray] = []

    def summed() -> pa.RecordBatch:
        w, n = np.unique(np.concatenate(held), return_counts=True)
        held.clear()
        return pa.RecordBatch.from_arrays([pa.array(w.view(np.int64)), pa.array(n)], names=["w", "c"])

    for b in (p for batch in batches for p in pieces(batch, [0], CHUNK)):
        held.append(tokens(b.column(0).to_pylist())[1])
        if sum(map(len, held)) >= GATHER:
            yield summed()
    if held:
        yield summed()
    release()


class Lookup:
    """Open-addressing table from 64-bit hashes to places, probed for whole arrays."""

    def __init__(self, keys: np.ndarray):
        bits = max(4, int(2 * len(keys)).bit_length())
        self.mask = U((1 << bits) - 1)
        self.keys = np.zeros(1 << bits, dtype=U)
        self.at = np.full(1 << bits, -1, dtype=np.int32)
        left, slot = np.arange(len(keys)), mix(keys) & self.mask
        while len(left):
            free = self.at[slot[left]] < 0
            self.at[slot[left[free]]] = left[free]  # of several the last one stays
            placed = self.at[slot[left]] == left
            self.keys[slot[left[placed]]] = keys[left[placed]]
            left = left[~placed]
            slot[left] = (slot[left] + U(1)) & self.mask

    def find(self, h: np.ndarray) -> np.ndarray:
        out = np.full(len(h), -1, dtype=np.int32)
        left, slot = np.arange(len(h)), mix(h) & self.mask
        while len(left):
            at = self.at[slot[left]]
            hit = (at >= 0) & (self.keys[slot[left]] == h[left])
            out[left[hit]] = at[hit]
            left = left[(at >= 0) & ~hit]
            slot[left] = (slot[left] + U(1)) & self.mask
        return out


def exchange(pairs: np.ndarray, symbols: int, movable: int, classes: int, passes: int = PASSES) -> np.ndarray:
    """Class of each symbol from a [symbols, symbols] matrix of neighbour counts; the first movable ones may move.

    Symbols not movable keep classes of their own, after the others.
    """
    own = np.arange(symbols)
    cls = np.where(own < movable, own % classes, classes + own - movable)
    k = classes + symbols - movable
    right = np.zeros((symbols, k))  # counts of a symbol before each class
    left = np.zeros((symbols, k))  # counts of a symbol behind each class
    for c in range(k):
        members = cls == c
        right[:, c] = pairs[:, members].sum(axis=1)
        left[:, c] = pairs[members].sum(axis=0)
    n = np.zeros((k, k))
    for c in range(k):
        n[c] = right[cls == c].sum(axis=0)
    xlogx = lambda x: x * np.log(np.maximum(x, 1e-300))
    total_right, total_left = pairs.sum(axis=1), pairs.sum(axis=0)
    for _ in range(passes):
        moved = 0
        for s in range(movable):
            a = cls[s]
            r, le, self_n = right[s], left[s], pairs[s, s]
            # Take s out of its class.
            n[a] -= r
            n[:, a] -= le
            n[a, a] += self_n
            r0, l0 = r.copy(), le.copy()
            r0[a] -= self_n
            l0[a] -= self_n
            out_n, in_n = n.sum(axis=1), n.sum(axis=0)
            # What putting it into class c adds to the sum of n log n, less what the margins gain.
            c = np.arange(classes)
            rows = xlogx(n[:classes] + r0).sum(axis=1) - xlogx(n[:classes]).sum(axis=1)
            cols = xlogx(n[:, :classes] + l0[:, None]).sum(axis=0) - xlogx(n[:, :classes]).sum(axis=0)
            d = n[c, c]
            diagonal = xlogx(d + r0[:classes] + l0[:classes] + self_n) - xlogx(d + r0[:classes]) - xlogx(d + l0[:classes]) + xlogx(d)
            # The removed symbol still counts in its neighbours' margins.
            o, i = out_n[:classes], in_n[:classes]
            margin = xlogx(o + total_right[s]) - xlogx(o) + xlogx(i + total_left[s]) - xlogx(i)
            gain = rows + cols + diagonal - margin
            b = int(gain.argmax())
            if gain[b] <= gain[a] + 1e-9:
                b = a
            n[b] += r0
            n[:, b] += l0
            n[b, b] += self_n
            if b != a:
                moved += 1
                cls[s] = b
                right[:, a] -= pairs[:, s]
                right[:, b] += pairs[:, s]
                left[:, a] -= pairs[s]
                left[:, b] += pairs[s]
        if moved <= movable // 100:
            break
    return cls


class Table:
    """The table's words with the symbol of each (the last: of any other word)."""

    def __init__(self, words: np.ndarray, symbol: np.ndarray, symbols: int):
        self.words, self.symbol, self.symbols = words, np.append(symbol, symbols - 2).astype(np.int16), symbols


_FOUND: dict[str, Lookup] = {}


def _lookup(words: np.ndarray) -> Lookup:
    key = f"{len(words)}-{int(words.sum(dtype=U))}"
    if key not in _FOUND:
        _FOUND.clear()
        _FOUND[key] = Lookup(words)
    return _FOUND[key]


def _beyond(batches: Iterator[pa.RecordBatch], broadcast) -> Iterator[pa.RecordBatch]:
    """(key, w): the distinct words of each text (text, key) that the table lacks."""
    find = _lookup(broadcast.value.words).find
    for b in (p for batch in batches for p in pieces(batch, [0], CHUNK)):
        row, h = tokens(b.column(0).to_pylist())
        lacks = find(h) < 0
        row, h = row[lacks], h[lacks]
        order = np.lexsort((h, row))
        row, h = row[order], h[order]
        new = np.append(True, (row[1:] != row[:-1]) | (h[1:] != h[:-1]))[: len(h)]
        yield pa.RecordBatch.from_arrays([b.column(1).take(pa.array(row[new])), pa.array(h[new].view(np.int64))], names=["key", "w"])
    release()


def attach(rows: DataFrame, broadcast, far: DataFrame) -> DataFrame:
    """rows (doc_id, text, ...) with a list of those words of far (w, c, cls) that the text holds, as last column.

    Rows that share a key share a list, which then holds the words of all of them: lists may hold more than a text has.
    """
    keyed = rows.withColumn("key", F.xxhash64("doc_id", "text"))
    words = keyed.select("text", "key").mapInArrow(lambda it: _beyond(it, broadcast), "key long, w long")
    lists = words.join(far.hint("merge"), "w").groupBy("key").agg(F.collect_set(F.struct("w", "c", "cls")).alias("far"))
    return keyed.join(lists.hint("merge"), "key", "left").select(*rows.columns, "far")


def _attached(h: np.ndarray, place: np.ndarray, lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of tokens that the table lacks and lists hold: where they are, their counts and classes."""
    flat = lists.flatten()
    w, c, cls = (pc.struct_field(flat, k).to_numpy(zero_copy_only=False) for k in ("w", "c", "cls"))
    if not len(w):
        return np.empty(0, dtype=np.int64), c, cls
    w, first = np.unique(w.view(U), return_index=True)
    lacks = np.flatnonzero(place < 0)
    at = np.minimum(np.searchsorted(w, h[lacks]), len(w) - 1)
    hit = w[at] == h[lacks]
    at = first[at[hit]]
    return lacks[hit], c[at], cls[at]


def _neighbours(batches: Iterator[pa.RecordBatch], broadcast) -> Iterator[pa.RecordBatch]:
    """Counts of neighbouring symbols of a partition's texts (text or text, far); each text begins behind an end."""
    t: Table = broadcast.value
    find = _lookup(t.words).find
    dense = np.zeros(t.symbols * t.symbols, dtype=np.int64)
    for b in (p for batch in batches for p in pieces(batch, [0], CHUNK)):
        h = tokens(b.column(0).to_pylist())[1]
        place = find(h)
        s = t.symbol[place].astype(np.int64)
        if b.num_columns > 1:
            at, _, cls = _attached(h, place, b.column(1))
            s[at] = cls
        before = np.concatenate(([t.symbols - 1], s[:-1]))
        dense += np.bincount(before * t.symbols + s, minlength=len(dense))
    some = np.flatnonzero(dense)
    yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(dense[some])], names=["pair", "n"])
    release()


def _contexts(batches: Iterator[pa.RecordBatch], broadcast, beyond: bool) -> Iterator[pa.RecordBatch]:
    """(w, seen): for words of the table, and beyond it, the classes before and behind, as 32-bit numbers slot * 2**24 + count."""
    t: Table = broadcast.value
    find = _lookup(t.words).find
    held: list[np.ndarray] = []
    held_w: list[np.ndarray] = []
    held_slot: list[np.ndarray] = []

    def summed(keys: np.ndarray, words: np.ndarray) -> pa.RecordBatch:
        key, n = np.unique(keys, return_counts=True)
        place = key // (2 * SYMBOLS)
        first = np.flatnonzero(np.append(True, place[1:] != place[:-1])) if len(place) else np.empty(0, dtype=np.int64)
        data = (((key % (2 * SYMBOLS)) << 24) + n).astype(np.uint32)
        ends = (4 * np.append(first, len(key))).astype(np.int32)
        seen = pa.Array.from_buffers(pa.binary(), len(first), [None, pa.py_buffer(ends), pa.py_buffer(data)])
        return pa.RecordBatch.from_arrays([pa.array(words[place[first]].view(np.int64)), seen], names=["w", "seen"])

    def flush(least: int) -> Iterator[pa.RecordBatch]:
        if sum(map(len, held)) >= least:
            yield summed(np.concatenate(held), t.words)
            held.clear()
        if sum(map(len, held_w)) >= least:
            words, at = np.unique(np.concatenate(held_w), return_inverse=True)
            yield summed(at * 2 * SYMBOLS + np.concatenate(held_slot), words)
            held_w.clear()
            held_slot.clear()

    for b in (p for batch in batches for p in pieces(batch, [0], CHUNK)):
        h = tokens(b.column(0).to_pylist())[1]
        place = find(h).astype(np.int64)
        s = t.symbol[place]
        before, behind = np.concatenate(([STOP], s[:-1])), np.append(s[1:], STOP)
        some = (place >= 0) & (s == RARE)
        held += [place[some] * 2 * SYMBOLS + before[some], place[some] * 2 * SYMBOLS + SYMBOLS + behind[some]]
        if beyond:
            some = place < 0
            held_w += [h[some], h[some]]
            held_slot += [before[some], SYMBOLS + behind[some]]
        yield from flush(GATHER)
    yield from flush(1)
    release()


def _choose(batches: Iterator[pa.RecordBatch], pairs: np.ndarray) -> Iterator[pa.RecordBatch]:
    """(w, cls) of rows (w, seen) sorted by w: the class of the highest likelihood given the neighbours' classes."""
    n = pairs + 0.5
    before, behind = np.log(n[:, :CLASSES]), np.log(n[:CLASSES].T)
    size = np.log(n.sum(axis=1))[:CLASSES] + np.log(n.sum(axis=0))[:CLASSES]
    carried: tuple[int, np.ndarray] | None = None

    def chosen(words: np.ndarray, seen: np.ndarray) -> pa.RecordBatch:
        left, right = seen[:, :SYMBOLS], seen[:, SYMBOLS:]
        gain = left @ before + right @ behind - left.sum(axis=1, keepdims=True) * size
        return pa.RecordBatch.from_arrays([pa.array(words), pa.array(gain.argmax(axis=1).astype(np.int32))], names=["w", "cls"])

    for batch in batches:
        for at in range(0, batch.num_rows, 4096):
            b = batch.slice(at, 4096)
            words, owner = np.unique(b.column(0).to_numpy(), return_inverse=True)
            data = b.column(1).to_pylist()
            entries = np.frombuffer(b"".join(data), dtype=np.uint32)
            owner = np.repeat(owner, [len(x) // 4 for x in data])
            seen = np.bincount(owner * 2 * SYMBOLS + (entries >> 24), weights=entries & 0xFFFFFF, minlength=len(words) * 2 * SYMBOLS).reshape(len(words), -1)
            if carried is not None:
                if carried[0] == words[0]:
                    seen[0] += carried[1]
                else:
                    yield chosen(np.array([carried[0]]), carried[1][None])
            carried = int(words[-1]), seen[-1].copy()
            if len(words) > 1:
                yield chosen(words[:-1], seen[:-1])
    if carried is not None:
        yield chosen(np.array([carried[0]]), carried[1][None])
    release()


class Near:
    """What workers need to score: the table's words, counts and classes (the last: of any other word), and probabilities in log10."""

    def __init__(self, words: np.ndarray, c: np.ndarray, cls: np.ndarray, step: np.ndarray, lost: np.ndarray, base_lost: float):
        self.words, self.c, self.cls, self.step, self.lost, self.base_lost = words, c, cls, step, lost, base_lost


class Model:
    """Counts, classes and probabilities. The table's words are here; far (w, c, cls) has the others used LEAST_USES times or more, if any."""

    def __init__(self, counts: DataFrame):
        # N, V; HEAD rows of counts, the seeds and the end: bounded.
        all_ = counts.agg(F.count(F.lit(1)).alias("v"), F.sum("c").alias("n")).first()
        self.v, self.n = int(all_.v), int(all_.n or 0)
        # Frequent enough: from the smallest bucket of counts on with which no more than HEAD words come.
        bucket = F.floor(F.log2(F.col("c").cast("double")) * 64)
        sizes = counts.groupBy(bucket.alias("b")).agg(F.count(F.lit(1)).alias("n"), F.min("c").alias("c")).orderBy(F.desc("b")).collect()
        least, room = 1 << 62, HEAD
        for r in sizes:
            if r.n > room:
                break
            room -= r.n
            least = int(r.c)
        #: Is a word (w, c) in the table.
        self.near = (F.col("c") >= least) | (F.col("w") == END)
        if HEAD - room <= SEEDS < self.v:
            last = counts.where(F.col("w") != END).orderBy(F.desc("c"), "w").limit(SEEDS).collect()[-1]  # a few rows
            self.near |= (F.col("c") > last.c) | ((F.col("c") == last.c) & (F.col("w") <= last.w))
        head = counts.where(self.near).toArrow()
        w, c = (head.column(k).combine_chunks().to_numpy() for k in ("w", "c"))
        order = np.lexsort((w, -c))
        self.near_words, self.c = w[order].view(U), c[order]
        self.is_end = self.near_words == U(END)
        self.seeds = np.flatnonzero(~self.is_end)[:SEEDS]
        self.far: DataFrame | None = None
        self.far_v = counts.where(~self.near & (F.col("c") >= LEAST_USES)).count() if least > LEAST_USES else 0

    def fit(self, pairs: np.ndarray, cls: np.ndarray) -> None:
        """Probabilities from counts of neighbouring classes and the class of each word of the table."""
        follows = pairs.sum(axis=0)
        p = (follows + 1) / (follows.sum() + SYMBOLS)
        self.step = np.log10((pairs + SMOOTH * p) / (pairs.sum(axis=1, keepdims=True) + SMOOTH))
        self.near_cls = np.append(cls, RARE).astype(np.int8)
        own = cls < CLASSES
        self.total = np.bincount(cls[own], weights=self.c[own], minlength=CLASSES)
        if self.far is not None:
            for r in self.far.groupBy("cls").agg(F.sum("c").alias("c")).collect():  # CLASSES rows
                self.total[r.cls] += r.c
        # Rare words share their class's probability by uses and one more; one such share is left to the unknown.
        ends = int(self.is_end.sum())
        self.rare_n = self.n - int(self.total.sum()) - int(self.c[self.is_end].sum())
        self.rare_v = self.v - int(own.sum()) - self.far_v - ends
        # Of a class: what its words' uses, and one more of a rare word, are divided by.
        self.lost = np.log10(np.append(np.maximum(self.total, 1), [self.rare_n + self.rare_v + 1, 1]))
        self.base_lost = np.log10(self.n + self.v + 1)

    def shipped(self) -> Near:
        return Near(self.near_words, self.c, self.near_cls, self.step, self.lost, self.base_lost)

    def _listed(self, column: str) -> np.ndarray:
        return np.empty(0, dtype=np.int64) if self.far is None else self.far.orderBy("w").select(column).toPandas()[column].to_numpy(np.int64)

    @property
    def words(self) -> np.ndarray:
        """The words of the table and of far. To look at small models: collects far, as cls does; training and scoring use neither."""
        return np.append(self.near_words, self._listed("w").view(U))

    @property
    def cls(self) -> np.ndarray:
        """The classes of words, and of any other."""
        return np.concatenate((self.near_cls[:-1], self._listed("cls"), [RARE]))


def _score(batches: Iterator[pa.RecordBatch], broadcast) -> Iterator[pa.RecordBatch]:
    """Per text one row of what the table knows (w null), and one row for each other distinct word with its uses."""
    m: Near = broadcast.value
    find = _lookup(m.words).find
    names = ["k", "doc_id", "held_out", "w", "whole", "n", "known", "base", "score"]
    for b in (p for batch in batches for p in pieces(batch, [3], CHUNK)):
        n = b.num_rows
        ids = b.column(2).to_numpy(zero_copy_only=False)
        row, h = tokens(b.column(3).to_pylist())
        place = find(h)
        cls = np.where(h == U(END), STOP, m.cls[place].astype(np.int64))
        c = np.where(place >= 0, m.c[np.maximum(place, 0)] if len(m.c) else 0, 0).astype(np.float64)
        known = place >= 0
        if b.num_columns > 4:
            at, uses, own = _attached(h, place, b.column(4))
            c[at], cls[at], known[at] = uses, own, True
        emit = np.where(cls == STOP, 0.0, np.log10(c + (cls == RARE) + (cls == STOP)) - m.lost[cls])
        lp = m.step[np.concatenate(([STOP], cls[:-1])), cls] + emit
        per = lambda w: np.bincount(row, weights=w, minlength=n)
        yield pa.RecordBatch.from_arrays(
            [pa.array(ids), b.column(0), b.column(1), pa.array(mix(ids.view(U)).view(np.int64)), pa.array(np.ones(n, bool)), pa.array(np.bincount(row, minlength=n)), pa.array(per(known).astype(np.int64)), pa.array(per(np.log10(c + 1.0) - m.base_lost)), pa.array(per(lp))],
            names=names,
        )
        far = ~known
        if far.any():
            order = np.lexsort((h[far], row[far]))
            r, x = row[far][order], h[far][order]
            at = np.flatnonzero(np.append(True, (r[1:] != r[:-1]) | (x[1:] != x[:-1])))
            uses, z = np.diff(np.append(at, len(x))), len(at)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids[r[at]]), pa.nulls(z, pa.int64()), pa.nulls(z, pa.bool_()), pa.array(x[at].view(np.int64)), pa.array(np.zeros(z, bool)), pa.array(uses), pa.array(np.zeros(z, np.int64)), pa.array(np.zeros(z)), pa.array(np.zeros(z))],
                names=names,
            )
    release()


def count(train: DataFrame) -> DataFrame:
    """(w, c): hash and count of every distinct token of texts."""
    return train.select(F.col("text").cast("string")).mapInArrow(_count, "w long, c long").groupBy("w").agg(F.sum("c").alias("c"))


def neighbours(texts: DataFrame, t: Table, far: DataFrame | None = None) -> np.ndarray:
    """[symbols, symbols] counts of neighbouring symbols of texts (text, doc_id); far (w, c, cls): symbols of words that the table lacks."""
    shipped = texts.sparkSession.sparkContext.broadcast(t)  # HEAD words, the seeds and the end at most
    rows = texts.select("text") if far is None else attach(texts, shipped, far).select("text", "far")
    got = rows.mapInArrow(lambda it: _neighbours(it, shipped), "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).toPandas()  # symbols squared at most
    out = np.zeros(t.symbols**2)
    out[got["pair"].to_numpy(dtype=np.int64)] = got["n"]
    shipped.destroy()
    return out.reshape(t.symbols, t.symbols)


def train(docs: DataFrame) -> tuple[Model, DataFrame]:
    bound_batches(docs.sparkSession)
    counts = cut(count(docs))
    m, texts = Model(counts), docs.select(F.col("text").cast("string"), F.col("doc_id").cast("long"))
    # The seeds' classes, by moves in turn.
    k = len(m.seeds)
    symbol = np.full(len(m.near_words), k, dtype=np.int64)
    symbol[m.seeds] = np.arange(k)
    symbol[m.is_end] = k + 1
    among = neighbours(texts, Table(m.near_words, symbol, k + 2))
    found = exchange(among, k + 2, k, CLASSES)
    cls = np.full(len(m.near_words), RARE, dtype=np.int64)
    cls[m.seeds] = found[:k]
    cls[m.is_end] = STOP
    # The move of every other word.
    pairs = np.zeros((SYMBOLS, SYMBOLS))
    np.add.at(pairs, (found[:, None], found[None, :]), among)
    may = np.flatnonzero((cls == RARE) & (m.c >= LEAST_USES))
    if len(may) or m.far_v:
        beyond = m.far_v > 0
        shipped = docs.sparkSession.sparkContext.broadcast(Table(m.near_words, cls, SYMBOLS))
        seen = texts.select("text").mapInArrow(lambda it: _contexts(it, shipped, beyond), "w long, seen binary").repartition("w").sortWithinPartitions("w")
        chosen = seen.mapInArrow(lambda it: _choose(it, pairs), "w long, cls int")
        if beyond:
            own = cut(chosen.join(counts.where(F.col("c") >= LEAST_USES).hint("merge"), "w").select("w", "c", "cls"))
            m.far, chosen = own.where(~m.near), own.where(m.near).select("w", "cls")
        moved = chosen.toArrow()  # the table's rows at most
        to = np.full(len(m.near_words), RARE, dtype=np.int64)
        to[Lookup(m.near_words).find(moved.column("w").to_numpy().view(U))] = moved.column("cls").to_numpy()
        cls[may] = to[may]
        shipped.destroy()
        release()
    m.fit(neighbours(texts, Table(m.near_words, cls, SYMBOLS), m.far), cls)
    return m, counts


def score(docs: DataFrame, model: Model, counts: DataFrame) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every document."""
    bound_batches(docs.sparkSession)
    shipped = docs.sparkSession.sparkContext.broadcast(model.shipped())
    rows = docs.select(F.col("doc_id").cast("long"), held_out(F.col("doc_id")).alias("held_out"), F.expr("monotonically_increasing_id()").alias("k"), F.col("text").cast("string"))
    if model.far is not None:
        rows = attach(rows, shipped, model.far)
    parts = rows.mapInArrow(lambda it: _score(it, shipped), "k long, doc_id long, held_out boolean, w long, whole boolean, n long, known long, base double, score double")
    if model.v > len(model.near_words) + model.far_v:
        rest = counts.where(~model.near & (F.col("c") < LEAST_USES) if model.far_v else ~model.near).select(F.col("w").alias("_w"), "c")
        parts = parts.join(rest.hint("merge"), (F.col("w") == F.col("_w")) & ~F.col("whole"), "left")
        more = F.when(~F.col("whole") & F.col("c").isNotNull(), F.log10(F.col("c") + 1.0) * F.col("n")).otherwise(0.0)
        known = F.when(~F.col("whole") & F.col("c").isNotNull(), F.col("n")).otherwise(0)
    else:
        more, known = F.lit(0.0), F.lit(0)
    out = parts.groupBy("k").agg(
        F.max("doc_id").alias("doc_id"), F.max("held_out").alias("held_out"), F.sum(F.when(F.col("whole"), F.col("n"))).alias("n_tokens"),
        F.sum(F.col("known") + known).cast("long").alias("n_known"), F.sum(F.col("base") + more).alias("base_score"), F.sum(F.col("score") + more).alias("score"),
    )
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(model.n).cast("long").alias("train_tokens"), "base_score", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model, counts = train(docs.where(~held_out(F.col("doc_id"))))
    return score(docs, model, counts)
