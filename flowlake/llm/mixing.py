"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree (operator 5).

Every source's documents are laid, in an order drawn by hash, on a line of words, and the line is cut into blocks of
equal words. A source's target is a number of its blocks (as often as the target holds the whole line, all of them,
then a rest) and the words of a last one. These counts are split among output shards by a tree: each node draws how
many blocks of each source go left, without replacement, so that shards get exact quotas that add up. A source's blocks
stand in an order permuted anew for every run through the line; shards draw their quotas from that order, one after
the other, so their blocks are disjoint. What the mix takes of a document is what the drawn blocks hold of it. A
shard is shuffled by hash within itself.

The order of blocks is a keyed permutation of any number of places (a swap-or-not network), computed for a block
alone. No step holds a source together: places on a line come from sums of groups and of groups of groups. Only one
row per source reaches the driver (MAX_SOURCES bounds them; more raise an error). The words of a block grow with the
table where blocks would be more than MAX_BLOCKS, so that the tree's draws stay exact.

A null text has size 0; a null source is a source of its own, the last. Documents of size 0 are never taken. Rows of
equal doc_id stand as rows of their own; empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import table

WEIGHTS = (5.0, 2.0, 1.0)
SHARE = 1.5
MOST = 2.0
MAX_SOURCES = 1_000_000
#: Words of a block of the mix, and rows of a group of documents that are summed together.
BLOCK_WORDS = 4096
#: Blocks of the whole mix, about; the tree's draws are bounded by 10**9.
MAX_BLOCKS = 1 << 28
#: Rounds of the permutation.
ROUNDS = 24
GROUP_ROWS = 512
SHARDS = 8
SEED = 20240607


def targets(sizes: np.ndarray, weights: np.ndarray, share: float = SHARE, most: float = MOST) -> np.ndarray:
    """Words of each source: the budget by weight, none above most times its size, the excess dealt again by weight."""
    sizes, weights = np.asarray(sizes, float), np.asarray(weights, float)
    out, free, left = np.zeros(len(sizes)), sizes > 0, share * sizes.sum()
    while free.any():
        level = left / weights[free].sum()
        over = free & (level * weights >= most * sizes)
        if not over.any():
            out[free] = level * weights[free]
            break
        out[over] = most * sizes[over]
        left -= out[over].sum()
        free &= ~over
    return out


def split_tree(blocks: np.ndarray, shards: int, seed: int) -> np.ndarray:
    """[shards, sources] block quotas: at each node a multivariate-hypergeometric draw gives the left half its share."""
    out = np.zeros((shards, len(blocks)), dtype=np.int64)

    def visit(lo: int, hi: int, have: np.ndarray) -> None:
        if hi - lo == 1:
            out[lo] = have
            return
        mid = (lo + hi) // 2
        total = int(have.sum())
        take = total * (mid - lo) // (hi - lo)
        rng = np.random.default_rng([seed, lo, hi])
        left = rng.multivariate_hypergeometric(have, take, method="marginals") if len(have) and total else have * 0
        visit(lo, mid, left)
        visit(mid, hi, have - left)

    visit(0, shards, np.asarray(blocks, dtype=np.int64))
    return out


def word_count(text: str) -> F.Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def plan(sized: DataFrame) -> DataFrame:
    """One row per source (_id, _s, _total, _target, _rows), its line in blocks (_words each, _full whole ones) and its draws.

    The draws are _times whole lines, then _rest whole blocks and _tail words of the next one; _ends are the shards' ends
    in the order of draws.
    """
    totals = sized.groupBy("source").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(totals) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    totals.sort(key=lambda r: (r.source is None, (r.source or "").encode("utf-32-be")))
    weights = np.array([WEIGHTS[i % len(WEIGHTS)] for i in range(len(totals))])
    sizes = np.array([int(r["size"]) for r in totals], dtype=np.int64)
    goal = targets(sizes, weights)
    words = max(BLOCK_WORDS, -(-int(goal.sum()) // MAX_BLOCKS))
    full, whole = sizes // words, -(-sizes // words)
    wanted = np.round(goal).astype(np.int64)
    times = np.where(sizes > 0, wanted // np.maximum(sizes, 1), 0)
    left = wanted - times * sizes
    rest, tail = left // words, left % words
    draws = times * whole + rest + (tail > 0)
    ends = np.cumsum(split_tree(draws, SHARDS, SEED), axis=0)
    rows = [(i, r.source, int(sizes[i]), float(goal[i]), int(r.n), words, int(full[i]), int(times[i]), int(rest[i]), int(tail[i]), [int(x) for x in ends[:, i]]) for i, r in enumerate(totals)]
    schema = "_id int, _s string, _total long, _target double, _rows long, _words long, _full long, _times long, _rest long, _tail long, _ends array<long>"
    return sized.sparkSession.createDataFrame(rows, schema)


def permuted(place: F.Column, n: F.Column, *key: F.Column) -> F.Column:
    """Where a keyed permutation of 0 .. n - 1 puts a place: rounds in which a place and its mirror about a key change or not."""

    def turn(x: F.Column, r: F.Column) -> F.Column:
        mirror = F.pmod(F.pmod(F.xxhash64(*key, r), n) - x, n)
        return F.when(F.xxhash64(*key, r, F.greatest(x, mirror)).bitwiseAND(F.lit(1)) == 1, mirror).otherwise(x)

    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), place.cast("long"), turn)


def mix(docs: DataFrame, keep: list[str], whole: bool) -> DataFrame:
    """Columns keep of docs in a struct _row, with _size, _total, _target, _taken, and _draws: for every taking a struct(shard, place).

    With whole a document is taken where the block with its middle is drawn; else in part, as blocks hold it.
    """
    row = F.struct(*keep).alias("_row") if keep else F.struct(F.lit(0)).alias("_row")
    # Rows of one doc_id, or of none, are told apart by their texts.
    u = F.xxhash64(F.col("doc_id"), F.xxhash64("text"), F.lit(SEED))
    sized = docs.select(row, F.col("source").cast("string").alias("_source"), word_count("text").alias("_size"), u.alias("_u"))
    p = plan(sized.select(F.col("_source").alias("source"), F.col("_size").alias("size")))
    d = sized.join(F.broadcast(p), F.col("_source").eqNullSafe(F.col("_s"))).drop("_s", "_source")  # MAX_SOURCES rows at most
    # Groups of about GROUP_ROWS documents and supers of about GROUP_ROWS groups, drawn by hash.
    groups = F.greatest(F.lit(1), F.expr(f"cast(ceil(_rows / {GROUP_ROWS}) as bigint)"))
    d = d.withColumn("_group", F.pmod("_u", groups))
    sums = d.groupBy("_id", "_group").agg(F.sum("_size").alias("_n")).withColumn("_super", F.expr(f"_group div {GROUP_ROWS}"))
    supers = sums.groupBy("_id", "_super").agg(F.sum("_n").alias("_n"))
    before = F.sum("_n").over(W.partitionBy("_id").orderBy("_super").rowsBetween(W.unboundedPreceding, -1))
    supers = supers.select("_id", "_super", F.coalesce(before, F.lit(0)).alias("_super_at"))
    inside = F.sum("_n").over(W.partitionBy("_id", "_super").orderBy("_group").rowsBetween(W.unboundedPreceding, -1))
    starts = sums.withColumn("_in", F.coalesce(inside, F.lit(0))).join(supers, ["_id", "_super"]).select("_id", "_group", (F.col("_in") + F.col("_super_at")).alias("_start"))
    own = F.sum("_size").over(W.partitionBy("_id", "_group").orderBy(F.xxhash64("_u", F.lit(SEED + 1)), "_u", "_size").rowsBetween(W.unboundedPreceding, -1))
    d = d.withColumn("_own", F.coalesce(own, F.lit(0))).join(starts, ["_id", "_group"])
    size, full, words, times = F.col("_size"), F.col("_full"), F.col("_words"), F.col("_times")
    d = d.withColumn("_at", F.col("_start") + F.col("_own"))
    mid = F.expr("(_at + _size div 2) div _words")
    # The short block at the line's end, if any, stands last in every order.
    place = lambda b, run: F.when(b < full, permuted(b, F.greatest(full, F.lit(1)), F.col("_id"), run, F.lit(SEED))).otherwise(full)

    def rest_of(b: F.Column) -> F.Column:
        """Words that the rest takes of a block's part of the document."""
        at = place(b, times)
        lo, hi = F.greatest(F.col("_at"), b * words), F.least(F.col("_at") + size, (b + 1) * words)
        return F.when(at < F.col("_rest"), hi - lo).when(at == F.col("_rest"), F.greatest(F.lit(0), F.least(hi, b * words + F.col("_tail")) - lo)).otherwise(0)

    if whole:
        half = F.col("_at") + F.expr("_size div 2") - mid * words
        at = place(mid, times)
        part = F.when((at < F.col("_rest")) | ((at == F.col("_rest")) & (half < F.col("_tail"))), size).otherwise(0)
    else:
        blocks = F.sequence(F.expr("_at div _words"), F.expr("(_at + _size - 1) div _words"))
        part = F.aggregate(blocks, F.lit(0).cast("long"), lambda acc, b: acc + rest_of(b))
    any_rest = (F.col("_rest") > 0) | (F.col("_tail") > 0)
    d = d.withColumn("_part", F.when((size > 0) & any_rest, part).otherwise(0).cast("long"))

    def draw(k: int) -> F.Column:
        order = F.lit(k) * (full + (F.col("_total") > full * words).cast("long")) + place(mid, F.lit(k).cast("long"))
        shard = F.least(F.size(F.filter(F.col("_ends"), lambda e: e <= order)), F.lit(SHARDS - 1))
        return F.struct(shard.alias("shard"), F.xxhash64("_u", F.lit(SEED + 2 + k)).alias("place"))

    taken = F.slice(F.array(*[draw(k) for k in range(int(MOST))]), F.lit(1), F.when(size > 0, (times + (F.col("_part") > 0).cast("long")).cast("int")).otherwise(0))
    return d.select("_row", "_size", "_total", "_target", (size * times + F.col("_part")).cast("long").alias("_taken"), taken.alias("_draws"))


def sample(docs: DataFrame) -> DataFrame:
    """(doc_id, size, source_size, target, taken, shards) of every document."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.col("text").cast("string").alias("text"))
    shards = F.transform("_draws", lambda x: x["shard"])
    return mix(d, ["doc_id"], whole=False).select("_row.doc_id", F.col("_size").alias("size"), F.col("_total").alias("source_size"), F.col("_target").alias("target"), F.col("_taken").alias("taken"), shards.alias("shards"))


def resample(docs: DataFrame) -> DataFrame:
    """documents as the mix takes them, whole: rows left out or repeated, dealt by shard and shuffled within; all columns stay."""
    out = mix(docs, docs.columns, whole=True).select("_row", F.explode("_draws").alias("_draw"))
    parts = F.pmod(F.col("_draw.place"), F.lit(64))  # a shard's files: a shard is never one task
    return out.repartition("_draw.shard", parts).sortWithinPartitions("_draw.shard", "_draw.place").select("_row.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample(table(spark, sf_dir, "documents"))
