"""Near-duplicate documents by DartMinHash signatures (operator 8).

A document is a multiset of shingles of five words (letters and digits, A-Z as a-z); a shingle's weight is its count.
Every shingle hash is the seed of a Poisson process of darts over (weight, rank). A document meets the darts that lie
under its weights up to a rank that lets about K log K + 2 K of them through; each coordinate of the signature keeps
its earliest dart, so two signatures agree in a coordinate with the probability of the weighted Jaccard similarity.
Bands of coordinates bring candidates together; each candidate pair is verified on the whole shingle multisets.

Texts with equal words are one class from the start. Then, in two steps, both linear in the rows they move:

* In a band's bucket all members are compared with its most central member (the one whose buckets are largest), so a
  large group of copies of one text joins it at once.
* A bucket whose members, its centre aside, still lie in several components is open. A text can link with another one
  only through shingles that some other text of the open buckets has. The weight of these bounds its similarity with
  any of them, and a pair's similarity by the weights of both, exactly; texts that the bound rules out, with any of their
  bucket, leave. What is left of a bucket comes together, in pairs of bounded blocks, and pairs that no bound and no
  signature rules out are verified there: no pairs are shuffled. The members of a bucket's largest component are compared
  with the others only, not with one another. Of a bucket with more than SPLIT others, these are first divided by further
  bands, which joins most of their components; then all of its blocks are compared, whatever its size, as long as it holds
  several components.

Signatures rule a pair out where fewer than AGREE of K coordinates agree (probability 4e-5 at similarity 0.8).

A null text counts as empty. Texts without a word are equal if their strings are. A text of one to four words is one
shingle. Rows are told apart by a digest of their values, not by doc_id, so each text of a doc_id is signed and verified.
In classes() rows of equal doc_id then fall into one component, and a class of null ids alone has a null component.
keep_first drops rows by their class only: rows of one doc_id, or without one, stay if their texts differ; the first of a class
is the one of the smallest doc_id (nulls last), then of the smallest digest. Extra columns are left out (keep_first keeps them).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U, WORDS, bound_batches, components, cut, hashed_words, mix, pieces, release, table

SHINGLE = 5
SIMILAR = 0.8
K = 64
BANDS = 16
DARTS = int(K * np.log(K) + 2 * K)
#: Smallest rank band; below it ranks aren't divided.
LOW = -3
#: Bytes of the texts that a worker holds as shingles at a time.
CHUNK = 1 << 20
#: Coordinates that must agree before texts are compared.
AGREE = 39
#: Members of a bucket, outside its largest component, that are first divided by further bands, and how often at most.
SPLIT = 8192
DEPTH = 3
#: Members and bytes of a block.
BLOCK = 1024
BLOCK_BYTES = 4 << 20
_STEPS = np.array([pow(0x9E3779B97F4A7C15, k, 1 << 64) for k in range(1, SHINGLE + 1)], dtype=U)


def shingles(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes and their counts."""
    return np.unique(shingle_hashes(text), return_counts=True)


def shingle_hashes(text: str | None) -> np.ndarray:
    _, _, h = hashed_words((text or "").encode("utf-8", "surrogatepass"), WORDS)
    if not len(h):
        return h
    if len(h) < SHINGLE:
        return mix(np.atleast_1d((h * _STEPS[: len(h)]).sum(dtype=U) + U(len(h))))
    n = len(h) - SHINGLE + 1
    out = np.zeros(n, dtype=U)
    for k in range(SHINGLE):
        out += h[k : k + n] * _STEPS[k]
    return mix(out)


def _unit(h: np.ndarray) -> np.ndarray:
    return (h >> U(11)).astype(np.float64) * (1.0 / (1 << 53))


def _poisson(u: np.ndarray, mean: float) -> np.ndarray:
    """Counts by inverse distribution, of a mean that all cells share."""
    top = int(mean + 12 * np.sqrt(mean) + 12)
    p = np.exp(-mean + np.arange(top) * np.log(mean) - np.cumsum(np.log(np.maximum(1, np.arange(top)))))
    return np.searchsorted(np.cumsum(p), u, side="right")


def _thrown(items: np.ndarray, weights: np.ndarray, owner: np.ndarray, reach: np.ndarray, done: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Darts under the weights of the elements, of ranks from done to reach of their sets: slot (set * K + coordinate), rank, name.

    The plane is cut into rank bands [0, 2**LOW), [2**LOW, 2**(LOW+1)), ... and weight bands [2**v - 1, 2**(v+1) - 1);
    an element's cell of it holds a Poisson number of darts, all drawn by hash, alike in every set that meets the cell.
    """
    slots, ranks, names = [], [], []
    lo, r, furthest, highest = 0.0, LOW, reach.max(), weights.max()
    far, near = reach[owner], done[owner]
    while lo < furthest:
        hi = 2.0**r
        in_band = (far > lo) & (near < hi)
        v = 0
        while 2**v - 1 < highest:
            at = np.flatnonzero(in_band & (weights > 2**v - 1)) if v or not in_band.all() else np.arange(len(items))
            cell = mix(items[at] + U(((v + 1) * 1_000_003 + (r - LOW + 1) * 7_368_787) & (2**64 - 1)))
            u, mean = _unit(cell), (hi - lo) * 2**v
            some = u >= np.exp(-mean)
            at, cell = at[some], cell[some]
            count = _poisson(u[some], mean)
            nth = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
            at, cell = np.repeat(at, count), np.repeat(cell, count)
            name = mix(cell + (nth + 1).astype(U) * U(0xA24BAED4963EE407))
            rank = lo + _unit(mix(name ^ U(0xD1B54A32D192ED03))) * (hi - lo)
            ok = (rank < far[at]) & (rank >= near[at])
            at, name, rank = at[ok], name[ok], rank[ok]
            weight = 2**v - 1 + _unit(mix(name ^ U(0x9FB21C651E98DF25))) * 2**v
            ok = weight < weights[at]
            at, name, rank = at[ok], name[ok], rank[ok]
            slots.append(owner[at] * K + (mix(name ^ U(0x8CB92BA72F3D8DD7)) % U(K)).astype(np.int64))
            ranks.append(rank)
            names.append(name)
            v += 1
        lo, r = hi, r + 1
    return np.concatenate(slots), np.concatenate(ranks), np.concatenate(names)


def signatures(items: np.ndarray, weights: np.ndarray, owner: np.ndarray, sets: int) -> np.ndarray:
    """[sets, K] coordinates of weighted sets: element hashes, weights and the set each belongs to (none may be empty)."""
    best = np.full(sets * K, np.inf)
    out = np.zeros(sets * K, dtype=U)
    reach, done = DARTS / np.bincount(owner, weights=weights, minlength=sets), np.full(sets, -1.0)
    while len(items):
        slot, rank, name = _thrown(items, weights, owner, reach, done)
        order = np.lexsort((rank, slot))
        slot, rank, name = slot[order], rank[order], name[order]
        first = np.append(True, slot[1:] != slot[:-1])[: len(slot)]
        slot, rank, name = slot[first], rank[first], name[first]
        sooner = rank < best[slot]
        best[slot[sooner]], out[slot[sooner]] = rank[sooner], name[sooner]
        # Sets with a coordinate that no dart has reached are thrown on, twice as far.
        open_ = ~np.isfinite(best.reshape(sets, K)).all(axis=1)
        left = open_[owner]
        items, weights, owner = items[left], weights[left], owner[left]
        done, reach = reach, reach * 2
    return out.reshape(sets, K)


def bands(sigs: np.ndarray) -> np.ndarray:
    """[sets, BANDS] band keys of [sets, K] signatures."""
    rows = sigs.reshape(len(sigs), BANDS, -1)
    h = np.broadcast_to(np.arange(1, BANDS + 1, dtype=U) * U(0xE7037ED1A0B428DB), rows.shape[:2])
    for k in range(rows.shape[2]):
        h = mix(h + rows[:, :, k])
    return h.view(np.int64)


def packed(sigs: np.ndarray) -> np.ndarray:
    """[sets, K / 8] longs: the last byte of every coordinate."""
    return np.ascontiguousarray((sigs & U(255)).astype(np.uint8)).view(np.int64)


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for b in pieces(batch, [1], CHUNK, 500):
            keys, sets, full = [], [], []
            for i, t in enumerate(b.column(1).to_pylist()):
                t = t or ""
                h = shingle_hashes(t)
                if len(h):
                    keys.append(hashlib.blake2b(h.tobytes(), digest_size=16).digest())
                    sets.append(np.unique(h, return_counts=True))
                    full.append(i)
                else:
                    keys.append(hashlib.blake2b(t.encode("utf-8", "surrogatepass"), digest_size=16, key=b"no words").digest())
            found: list = [None] * len(keys)
            short: list = [None] * len(keys)
            weight: list = [0] * len(keys)
            if sets:
                owner = np.repeat(np.arange(len(sets)), [len(x) for x, _ in sets])
                got = signatures(np.concatenate([x for x, _ in sets]), np.concatenate([c for _, c in sets]).astype(float), owner, len(sets))
                for i, x, y, (_, c) in zip(full, bands(got), packed(got), sets, strict=True):
                    found[i], short[i], weight[i] = x, y, int(c.sum())
            longs = pa.list_(pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(keys, pa.binary()), pa.array(found, longs), pa.array(short, longs), pa.array(weight, pa.int64())], names=["row", "doc_id", "key", "bands", "sig", "weight"])
    release()


def similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard of two multisets (sorted items, counts)."""
    at = np.searchsorted(a[0], b[0])
    hit = (at < len(a[0])) & (a[0][np.minimum(at, len(a[0]) - 1)] == b[0])
    low = np.minimum(a[1][at[hit]], b[1][hit]).sum()
    return float(low / (a[1].sum() + b[1].sum() - low))


def _verify(batches: Iterator[pa.RecordBatch], least: float) -> Iterator[pa.RecordBatch]:
    before, last = None, None
    for piece in (p for batch in batches for p in pieces(batch, [2, 3], CHUNK)):
        a, b, ta, tb = (c.to_pylist() for c in piece.columns)
        good = []
        for i, (y, z) in enumerate(zip(ta, tb, strict=True)):
            if b[i] != before:
                before, last = b[i], shingles(z)
            if similarity(shingles(y), last) >= least:
                good.append(i)
        yield pa.RecordBatch.from_arrays([pa.array([a[i] for i in good], pa.int64()), pa.array([b[i] for i in good], pa.int64())], names=["a", "b"])
    release()


def verified(pairs: DataFrame, texts: DataFrame, least: float) -> DataFrame:
    """Pairs (a, b) of ids whose texts (id, text) are similar. b may be the same for very many pairs: the joins can split it."""
    full = pairs.join(texts.select(F.col("id").alias("a"), F.col("text").alias("ta")).hint("merge"), "a")
    full = full.join(texts.select(F.col("id").alias("b"), F.col("text").alias("tb")).hint("merge"), "b").select("a", "b", "ta", "tb")
    return full.mapInArrow(lambda it: _verify(it, least), "a long, b long")


def _row(columns: list[str]) -> F.Column:
    """Digest of a row's values; nulls, which the hash passes over, count by their places."""
    return F.xxhash64(*columns, *[F.col(c).isNull() for c in columns])


def agreeing(a: F.Column, b: F.Column) -> F.Column:
    """Number of coordinates in which two packed signatures agree, in plain integer arithmetic."""
    out = F.lit(0)
    for i in range(K // 8):
        x = F.get(a, F.lit(i)).bitwiseXOR(F.get(b, F.lit(i)))
        for k in (4, 2, 1):
            x = x.bitwiseOR(F.shiftrightunsigned(x, k))
        out = out + 8 - F.bit_count(x.bitwiseAND(F.lit(0x0101010101010101)))
    return out


def _shingle_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for b in pieces(batch, [1], CHUNK):
            sets = [shingles(t) for t in b.column(1).to_pylist()]
            ids = np.repeat(b.column(0).to_numpy(), [len(x) for x, _ in sets])
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(np.concatenate([x for x, _ in sets]).view(np.int64)), pa.array(np.concatenate([c for _, c in sets]).astype(np.int64))], names=["id", "h", "c"])
    release()


def lone_weight(texts: DataFrame) -> DataFrame:
    """(id, lone): weight of the shingles that no other of the texts (id, text) has."""
    rows = texts.mapInArrow(_shingle_rows, "id long, h long, c long")
    alone = rows.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("id"), F.sum("c").alias("c")).where("n = 1")
    return alone.groupBy("id").agg(F.sum("c").alias("lone"))


def _compare(rows: list[tuple], least: float) -> list[tuple[int, int]]:
    """Links between different components among the members of one or two blocks: (id, component, band, weight, shared, sig, text, side) each."""
    rows.sort(key=lambda r: (r[7], r[0]))
    ids, comp, place, weight, shared = (np.array([r[k] for r in rows]) for k in range(5))
    sig = np.array([r[5] for r in rows], dtype=np.int64).view(np.uint8).reshape(len(rows), K)
    side = np.array([r[7] for r in rows])
    both, n, out, sets, parent = (side > 0).any(), len(rows), [], {}, {}

    def root(c: int) -> int:
        while parent.get(c, c) != c:
            parent[c] = parent.get(parent[c], parent[c])
            c = parent[c]
        return c

    def items(i: int) -> tuple[np.ndarray, np.ndarray]:
        if i not in sets:
            sets[i] = shingles(rows[i][6])
        return sets[i]

    for x in range(n):
        if both and side[x]:
            break  # of two blocks only pairs across
        y = np.flatnonzero(side > 0) if both else np.arange(x + 1, n)
        low = np.minimum(shared[x], shared[y])
        y = y[(comp[y] != comp[x]) & ((weight[x] + weight[y]) * least <= low * (1 + least) + 1e-9)]
        if not len(y):
            continue
        same = sig[y] == sig[x]
        first = same.reshape(len(y), BANDS, -1).all(axis=2).argmax(axis=1)
        y = y[(same.sum(axis=1) >= AGREE) & (first == place[x])]  # a pair is looked at in its first common band
        for z in y.tolist():
            a, b = root(int(comp[x])), root(int(comp[z]))
            if a != b and similarity(items(x), items(z)) >= least:
                parent[a] = b
                out.append((int(ids[x]), int(ids[z])))
    return out


def _blocks(batches: Iterator[pa.RecordBatch], least: float) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (key, i, j): each run of them is compared; a run holds two blocks at most."""
    at, run = None, []

    def done() -> pa.RecordBatch:
        found = _compare(run, least)
        return pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["a", "b"])

    for batch in batches:
        for p in pieces(batch, [9], CHUNK):
            for r in zip(*[c.to_pylist() for c in p.columns], strict=True):
                if r[:3] != at:
                    if len(run) > 1:
                        yield done()
                    at, run = r[:3], []
                run.append(r[3:])
    if len(run) > 1:
        yield done()
    release()


def _still_open(members: DataFrame) -> DataFrame:
    """Members (key, comp, ...) of the buckets that hold several components."""
    several = members.groupBy("key").agg((F.min("comp") < F.max("comp")).alias("more"), F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes")).where("more").drop("more")
    return members.join(several.hint("merge"), "key")


def _sized(members: DataFrame) -> DataFrame:
    """_still_open, where n and bytes count what is outside the bucket's largest component, as outside tells; rest_n and rest_bytes count that component."""
    per = members.groupBy("key", "comp").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes"))
    several = per.groupBy("key").agg(F.max(F.struct("n", "bytes", "comp")).alias("top"), F.count(F.lit(1)).alias("comps"), F.sum("n").alias("n"), F.sum("bytes").alias("bytes")).where("comps > 1")
    several = several.select("key", F.col("top.comp").alias("top"), (F.col("n") - F.col("top.n")).alias("n"), (F.col("bytes") - F.col("top.bytes")).alias("bytes"), F.col("top.n").alias("rest_n"), F.col("top.bytes").alias("rest_bytes"))
    return members.join(several.hint("merge"), "key").withColumn("outside", F.col("comp") != F.col("top")).drop("top")


def cross_links(members: DataFrame, texts: DataFrame, least: float) -> DataFrame:
    """Verified links (a, b) between components, of members (key, place, id, comp, sig, weight, size) that share a bucket."""
    ids = members.select("id").distinct()
    own = cut(texts.join(ids.hint("merge"), "id", "left_semi"))
    lone = lone_weight(own)
    members = members.join(lone.hint("merge"), "id", "left").withColumn("shared", F.col("weight") - F.coalesce("lone", F.lit(0))).drop("lone")
    # What is shared bounds the similarity with the lightest member of a bucket, and so with every other.
    lightest = members.groupBy("key").agg(F.min("weight").alias("lightest"))
    members = members.join(lightest.hint("merge"), "key").where((F.col("shared") >= F.lit(least) * F.col("weight")) & ((F.col("weight") + F.col("lightest")) * least <= F.col("shared") * (1 + least) + 1e-9)).drop("lightest")
    now, early = cut(_sized(members)), None
    if now.where(F.col("n") > SPLIT).limit(1).count():
        early = cut(_in_blocks(_divided(now), own, least))
        labels = cut(now.select("id", "comp").distinct())
        ends = early.join(labels.select(F.col("id").alias("a"), F.col("comp").alias("ca")).hint("merge"), "a")
        ends = ends.join(labels.select(F.col("id").alias("b"), F.col("comp").alias("cb")).hint("merge"), "b")
        one = components(ends.select(F.col("ca").alias("a"), F.col("cb").alias("b"))).select(F.col("id").alias("comp"), "component")
        now = now.join(one.hint("merge"), "comp", "left").withColumn("comp", F.coalesce("component", "comp")).select(*members.columns)
        now = cut(_sized(now))
    links = _in_blocks(now, own, least)
    return links if early is None else early.unionByName(links)


def _divided(now: DataFrame) -> DataFrame:
    """Members outside the largest component of the buckets with more than SPLIT of them, divided by their later bands until no part is
    larger. This only finds links early: a part that stays large, and a pair that meets in no later band, is left to the blocks of the whole bucket."""
    now, small = now.withColumn("last", F.col("place")).where((F.col("n") > SPLIT) & F.col("outside")).drop("n", "bytes"), None
    for _ in range(DEPTH):
        # By every later band (32 bits of the packed signature): a pair meets wherever it agrees once more.
        later = F.explode(F.sequence(F.col("last") + 1, F.lit(BANDS - 1)))
        half = F.get("sig", (F.col("last") / 2).cast("int"))
        value = F.when(F.col("last") % 2 == 0, half.bitwiseAND(F.lit(0xFFFFFFFF))).otherwise(F.shiftrightunsigned(half, 32))
        parts = now.where(F.col("last") < BANDS - 1).select(*[c for c in now.columns if c not in ("last", "n", "bytes")], later.alias("last"))
        now = cut(_still_open(parts.withColumn("key", F.xxhash64("key", "last", value))))
        part = now.where(F.col("n") <= SPLIT)
        small = part if small is None else small.unionByName(part)
        now = now.where(F.col("n") > SPLIT)
        if not now.limit(1).count():
            break
    return small.withColumns({"rest_n": F.lit(0), "rest_bytes": F.lit(0)})


def _in_blocks(now: DataFrame, own: DataFrame, least: float) -> DataFrame:
    """Links (a, b) between components in every pair of a bucket's blocks but those of its largest component (not outside): a member of
    block b goes to (b, j) for all such j, so a row is moved once a block."""
    blocks = lambda n, size: F.greatest(F.ceil(n / BLOCK), F.ceil(size / BLOCK_BYTES)).cast("int")
    one = blocks(F.col("n") + F.col("rest_n"), F.col("bytes") + F.col("rest_bytes")) == 1
    now = now.withColumn("nb", F.when(one, 1).otherwise(blocks(F.col("n"), F.col("bytes")))).withColumn("rest_nb", F.when(one, 0).otherwise(blocks(F.col("rest_n"), F.col("rest_bytes")))).withColumn("outside", F.col("outside") | one)
    h = F.xxhash64("id", F.lit(5))
    own_block = now.withColumn("b", F.when(F.col("outside"), F.pmod(h, F.col("nb"))).otherwise(F.col("nb") + F.pmod(h, F.greatest(F.col("rest_nb"), F.lit(1)))).cast("int"))
    others = F.when(F.col("outside"), F.col("nb") + F.col("rest_nb")).otherwise(F.col("nb"))
    placed = own_block.withColumn("o", F.explode(F.sequence(F.lit(0), others - 1))).withColumn("i", F.least("b", "o")).withColumn("j", F.greatest("b", "o"))
    full = placed.join(own.hint("merge"), "id").select("key", "i", "j", "id", "comp", "place", "weight", "shared", "sig", "text", F.when(F.col("i") == F.col("j"), 0).otherwise((F.col("b") == F.col("j")).cast("int")).alias("side"))
    parts = max(full.sparkSession.sparkContext.defaultParallelism, int(full.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return full.repartition(parts, "key", "i", "j").sortWithinPartitions("key", "i", "j").mapInArrow(lambda it: _blocks(it, least), "a long, b long")


def row_classes(d: DataFrame, least: float) -> DataFrame:
    """(row, doc_id, component) of every row of d (row, text, doc_id); component is the smallest row of the class by text."""
    bound_batches(d.sparkSession)
    signed = cut(d.select("row", "text", "doc_id").mapInArrow(_sign, "row long, doc_id long, key binary, bands array<long>, sig array<long>, weight long"))
    # One row stands for all with the same words.
    heads = cut(signed.groupBy("key").agg(F.min("row").alias("rep")))
    own = cut(signed.join(heads.hint("merge"), "key").select("row", "doc_id", "rep", F.when(F.col("row") == F.col("rep"), F.col("bands")).alias("bands"), "sig", "weight"))
    reps = own.where("bands is not null").select(F.col("rep").alias("id"), "bands", "sig", "weight").dropDuplicates(["id"])
    placed = reps.select("id", F.posexplode("bands").alias("place", "key"))
    buckets = cut(placed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"))
    # A member's buckets, with their sizes: their sum tells how central it is.
    shared = placed.join(buckets.hint("merge"), "key").groupBy("id").agg(F.sum("n").alias("score"), F.collect_list(F.struct("place", "key")).alias("at"))  # BANDS at most
    members = cut(reps.drop("bands").join(shared.hint("merge"), "id").select("id", "sig", "weight", "score", F.explode("at").alias("e")).select("e.key", "e.place", "id", "sig", "weight", "score"))
    centres = members.groupBy("key").agg(F.max(F.struct("score", (-F.col("id").cast("decimal(20,0)")).alias("m"), "id", "sig")).alias("top")).select("key", F.col("top.id").alias("b"), F.col("top.sig").alias("bs"))
    members = cut(members.join(centres.hint("merge"), "key"))
    stars = cut(members.where((F.col("id") != F.col("b")) & (agreeing(F.col("sig"), F.col("bs")) >= AGREE)).select(F.col("id").alias("a"), "b").distinct())
    ids = members.select("id").distinct()
    texts = cut(d.select(F.col("row").alias("id"), "text").join(ids.hint("merge"), "id", "left_semi").dropDuplicates(["id"]))
    links = cut(verified(stars, texts, least))
    comp = components(links)
    rest = members.where("id <> b").join(comp.hint("merge"), "id", "left").select("key", "place", "id", F.coalesce("component", "id").alias("comp"), "sig", "weight")
    # About six bytes a word, to bound blocks.
    rest = cut(_still_open(rest.withColumn("size", F.col("weight") * 6)).drop("n", "bytes"))
    if rest.limit(1).count():
        more = cut(cross_links(rest, texts, least))
        if more.limit(1).count():
            comp = components(links.unionByName(more))
    out = own.select("row", "doc_id", "rep").join(comp.select(F.col("id").alias("rep"), "component").hint("merge"), "rep", "left")
    return out.select("row", "doc_id", F.coalesce("component", "rep").alias("component"))


def classes(docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """(doc_id, component_id) of every row of docs (doc_id, text); component_id is the smallest doc_id of the class."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    found = cut(row_classes(d.withColumn("row", _row(["doc_id", "text"])), least))
    smallest = found.groupBy("component").agg(F.min("doc_id").alias("m"))
    named = cut(found.join(smallest.hint("merge"), "component").select("doc_id", "m"))
    # Texts of one doc_id may lie in several classes: these are one.
    pairs = named.where("doc_id is not null").distinct()
    least_of = pairs.groupBy("doc_id").agg(F.min("m").alias("b"), F.count(F.lit(1)).alias("n")).where("n > 1")
    edges = cut(pairs.join(least_of.hint("merge"), "doc_id").where("m <> b").select(F.col("m").alias("a"), "b"))
    if not edges.limit(1).count():
        return named.select("doc_id", F.col("m").alias("component_id"))
    one = components(edges).select(F.col("id").alias("m"), "component")
    return named.join(one.hint("merge"), "m", "left").select("doc_id", F.coalesce("component", "m").alias("component_id"))


def keep_first(docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """documents without the rows of a class but for its first; all columns stay."""
    d = docs.withColumn("_row", _row(docs.columns))
    found = cut(row_classes(d.select(F.col("_row").alias("row"), F.col("text").cast("string").alias("text"), F.col("doc_id").cast("long").alias("doc_id")), least))
    order = F.struct(F.col("doc_id").isNull().alias("no"), "doc_id", "row")
    firsts = found.groupBy("component").agg(F.min(order).alias("first")).select(F.col("first.row").alias("_row"))
    # Rows alike in all columns are one.
    return d.join(firsts.hint("merge"), "_row", "left_semi").dropDuplicates(["_row"]).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents")).select("doc_id", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))
