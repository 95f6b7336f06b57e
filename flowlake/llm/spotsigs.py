"""Document fingerprints by spot signatures, DataFrame functions only (operator 2).

A signature is a common word (the anchor) with the chain of the content words that follow it. A document's
fingerprint is its set of signature hashes. Documents are compared by the Jaccard likeness of their sets;
pairs are searched within neighbouring partitions of set length, where a likeness of t is possible at all,
and through the rarest signatures of each set only.

Nulls count as empty texts. A text without any chain falls back to the hashes of its words, so equal
texts have equal fingerprints and near ones near fingerprints; the likeness of two empty sets is 1. Repeated
rows stand as rows of their own; extra columns are left out.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, table

# The anchors, common words of the four languages.
ANCHORS = (
    "a an the is are was were be been to of in on at by for with and or that this it as from "
    "le la les un une de du des et est en que qui dans pour par sur au aux pas "
    "der die das den dem ein eine und ist im zu von mit auf für nicht sich auch "
    "el los las una y es del por con para no se lo su al"
).split()
#: Content words in a chain.
CHAIN = 2
#: Mean number of documents in a block of neighbouring ids.
BLOCK_DOCS = 256
#: Stretches of ids of about as many documents each; blocks are of equal width within one.
STRETCHES = 512


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), "[^\\p{L}\\p{N}]+"), lambda w: w != "")


def add_signatures(df: DataFrame, text: str, out: str, chain: int = CHAIN) -> DataFrame:
    """df with the sorted distinct signature hashes of a text column as out.

    The k-th anchor at position p has p - k content words before it, so its chain starts at index p - k of
    the content words: each is found by index, in one pass.
    """
    w, p, c = f"_{out}_w", f"_{out}_p", f"_{out}_c"
    df = df.withColumn(w, words(F.coalesce(F.col(text), F.lit(""))))
    is_anchor = lambda x: x.isin(*ANCHORS)  # noqa: E731  a hash set in the plan
    df = df.withColumn(p, F.filter(F.transform(F.col(w), lambda x, i: F.when(is_anchor(x), i)), lambda i: i.isNotNull()))
    df = df.withColumn(c, F.filter(F.col(w), lambda x: ~is_anchor(x)))
    chains = F.transform(
        F.col(p),
        lambda i, k: F.when(i - k + (chain - 1) < F.size(F.col(c)), F.xxhash64(F.get(F.col(w), i), *[F.get(F.col(c), i - k + j) for j in range(chain)])),
    )
    df = df.withColumn(out, F.array_sort(F.array_distinct(F.filter(chains, lambda h: h.isNotNull()))))
    whole = F.array_sort(F.array_distinct(F.transform(F.col(w), lambda x: F.xxhash64(x))))
    return df.withColumn(out, F.when(F.size(out) > 0, F.col(out)).otherwise(whole)).drop(w, p, c)


def likeness(a: str, b: str) -> Column:
    """Jaccard likeness of two arrays of distinct values."""
    both = F.size(F.array_intersect(a, b))
    total = F.size(a) + F.size(b) - both
    return F.when(total == 0, F.lit(1.0)).otherwise(both / total)


def printed(sigs: str) -> Column:
    return F.array_join(F.transform(F.col(sigs), lambda h: F.lower(F.hex(h))), ",")


def blocked(docs: DataFrame) -> DataFrame:
    """docs with _stretch and _block, both ascending with doc_id (null: -1): stretches by quantiles, blocks of equal width in each.

    All steps are monotone in doc_id, also in double precision, so any 64-bit ids do.
    """
    marks = [k / STRETCHES for k in range(STRETCHES)]
    stats = docs.agg(F.percentile_approx("doc_id", marks, 20_000).alias("q"), F.max("doc_id").alias("hi"), F.count("doc_id").alias("n")).first()
    lows = sorted(set(stats.q or [0]))
    highs = [*lows[1:], (stats.hi or 0) + 1]
    per = max(1, stats.n // BLOCK_DOCS // len(lows))
    widths = [max(1.0, (float(h) - float(lo)) / per) for lo, h in zip(lows, highs, strict=True)]
    # The stretch of an id by two short searches.
    step = 24
    heads = F.array(*[F.lit(x) for x in lows[::step]])
    inner = F.array(*[F.array(*[F.lit(x) for x in lows[k : k + step]]) for k in range(0, len(lows), step)])
    longs = lambda a: a.cast("array<long>")
    group = F.greatest(F.lit(0), F.size(F.filter(longs(heads), lambda x: x <= F.col("doc_id"))) - 1)
    docs = docs.withColumn("_g", group)
    at = F.greatest(F.lit(0), F.size(F.filter(F.get(inner.cast("array<array<long>>"), F.col("_g")), lambda x: x <= F.col("doc_id"))) - 1)
    docs = docs.withColumn("_stretch", F.when(F.col("doc_id").isNull(), -1).otherwise(F.col("_g") * step + at)).drop("_g")
    table_of = lambda values: F.get(F.array(*[F.lit(float(v)) for v in values]), F.col("_stretch"))
    inside = F.floor((F.col("doc_id").cast("double") - table_of(lows)) / table_of(widths))
    inside = F.least(F.lit(float(per)), F.greatest(F.lit(0.0), inside.cast("double"))).cast("long")
    return docs.withColumn("_block", F.when(F.col("_stretch") < 0, F.lit(-1).cast("long")).otherwise(F.col("_stretch") * F.lit(1 << 40) + inside))


def with_next(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text) with the signatures sigs, and _next: text and signatures of the next row by descending doc_id.

    After the last row comes the first; rows of one doc_id stand by text. Rows are dealt into blocks of neighbouring
    ids, so that a window sees one block only. The last row of a block takes the first row of the next block that has
    any: those heads, one row of a block, are found within stretches and joined where the window gives none.
    """
    docs = blocked(docs)
    # The first row of a block: of the largest doc_id (the complement turns the order round), then by text.
    first = F.min(F.struct(F.bitwise_not("doc_id").alias("o"), "text")).getField("text")
    heads = docs.groupBy("_block").agg(F.min("_stretch").alias("_stretch"), first.alias("text"))
    heads = cut(add_signatures(heads, "text", "sigs").select("_block", "_stretch", F.struct("text", "sigs").alias("_first")))
    over = W.orderBy(F.desc("_stretch"))  # STRETCHES rows and one
    ends = heads.groupBy("_stretch").agg(F.max("_block").alias("_top"))
    ends = ends.select("_stretch", F.coalesce(F.lead("_top").over(over), F.max("_top").over(W.partitionBy())).alias("_after_stretch"))
    inside = W.partitionBy("_stretch").orderBy(F.desc("_block"))
    chain = heads.select("_block", "_stretch", F.lead("_block").over(inside).alias("_after")).join(ends, "_stretch").select("_block", F.coalesce("_after", "_after_stretch").alias("_after"))
    follow = chain.join(heads.select(F.col("_block").alias("_after"), "_first"), "_after").select(F.col("_block").alias("_of"), "_first")

    rows = add_signatures(docs.repartition("_block"), "text", "sigs")
    w = W.partitionBy("_block").orderBy(F.desc_nulls_last("doc_id"), F.asc("text"))
    rows = rows.withColumn("_next", F.lead(F.struct("text", "sigs")).over(w))
    rows = rows.join(follow, F.col("_next").isNull() & (F.col("_block") == F.col("_of")), "left")
    return rows.withColumn("_next", F.coalesce("_next", "_first")).drop("_block", "_stretch", "_of", "_first")


def edited(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next) of every document."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    d = with_next(d)
    n = F.length("text")
    half = F.expr("cast(length(text) div 2 as int)")
    d = d.select("doc_id", n.cast("long").alias("n_chars"), "sigs", F.col("_next.sigs").alias("next_sigs"), F.concat(F.substring("text", F.lit(1), n - half), F.substring("_next.text", F.lit(1), half)).alias("edited"))
    d = add_signatures(d, "edited", "edited_sigs")
    return d.select(
        "doc_id",
        "n_chars",
        F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        printed("sigs").alias("fingerprint"),
        printed("edited_sigs").alias("edited_fingerprint"),
        likeness("sigs", "edited_sigs").alias("near_edited"),
        likeness("sigs", "next_sigs").alias("near_next"),
    )


def similar_pairs(docs: DataFrame, t: float = 0.8) -> DataFrame:
    """(a, b, likeness) of classes of equal fingerprints whose likeness is t or more, plus membership by fingerprint key.

    Partitions of set length: l in [t**-(k), t**-(k+1)); likeness t needs lengths within a factor t, so a set meets its
    own and the next partition only. In a partition two sets of likeness t share one of their first
    len - ceil(t * len) + 1 signatures in a common order (rarest first), so only those are joined.
    """
    d = add_signatures(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), "text", "sigs").drop("text")
    sets = cut(d.where(F.size("sigs") > 0).groupBy("sigs").agg(F.min("doc_id").alias("id")).select("id", "sigs", F.size("sigs").alias("n")))
    one = sets.select("id", "n", F.explode("sigs").alias("s"))
    seen = one.groupBy("s").agg(F.count(F.lit(1)).alias("f")).where("f > 1")
    order = one.join(seen, "s").groupBy("id", "n").agg(F.array_sort(F.collect_list(F.struct("f", "s"))).alias("o"))
    lost = F.col("n") - F.size("o")  # signatures of no other set come first
    keep = F.greatest(F.lit(0), F.col("n") - F.ceil(F.lit(t) * F.col("n")) + 1 - lost).cast("int")
    part = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(1 / t))).cast("int")
    probe = cut(order.select("id", "n", part.alias("part"), F.explode(F.slice("o", F.lit(1), F.greatest(F.lit(1), keep))).alias("e")).select("id", "n", "part", "e.s"))
    a = probe.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("part").alias("at"), "s")
    b = probe.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.explode(F.array(F.col("part"), F.col("part") - 1)).alias("at"), "s")
    pairs = a.join(b, ["at", "s"]).where((F.col("na") <= F.col("nb")) & (F.col("a") != F.col("b")) & (F.col("na") >= F.lit(t) * F.col("nb")) & ((F.col("na") < F.col("nb")) | (F.col("a") < F.col("b")))).select("a", "b").distinct()
    full = pairs.join(sets.select(F.col("id").alias("a"), F.col("sigs").alias("sa")), "a").join(sets.select(F.col("id").alias("b"), F.col("sigs").alias("sb")), "b")
    return full.select("a", "b", likeness("sa", "sb").alias("likeness")).where(F.col("likeness") >= t)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edited(table(spark, sf_dir, "documents"))
