"""Secret scan with a battery of randomness tests, DataFrame functions only (operator 6).

Base spans follow three patterns (assigned values, access keys, long hex runs). The method adds runs of key characters
that look drawn at random: for the encoding inferred from its characters (hex, base 36, letters of both cases, base 64)
a battery gives every run p-values under the hypothesis of uniform, independent draws: a chi-squared test of alphabet
uniformity, a runs test (above or below the alphabet's middle), a test of serial correlation, and one of neighbours of
one kind (digits, small letters, capitals, signs). The smallest weighted one is the run's p-value. A Benjamini-Hochberg
step over the runs of a text, weighted by length (a longer run shows more, so it needs a smaller p to be rejected),
rejects randomness at level FDR; the runs that stay are secrets. Runs of letters of one case are no encoding of keys.

Nulls count as empty texts (no spans). Spans count code points, ends are exclusive; equal spans of several kinds
all stay. Repeated rows give repeated results; extra columns are left out.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# The contract's patterns. Runs of the last two are whole whatever the bound, so it stands in the pattern.
ASSIGN = "(?i:(password|passwd|secret|token|api_?key))[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = "AKIA[A-Z0-9]{16,}"
HEX = "[0-9a-f]{24,}"
KINDS = ["assign", "access", "hex", "random"]
#: Runs that the battery judges: 20 or more key characters, with a digit and a letter or letters of both cases.
RUN = "(?<![A-Za-z0-9+/_-])(?=[A-Za-z0-9+/_-]{20})(?:(?=[A-Za-z+/_-]*+[0-9])(?=[0-9+/_-]*+[A-Za-z])|(?=[a-z+/_-]*+[A-Z])(?=[A-Z+/_-]*+[a-z]))[A-Za-z0-9+/_-]{20,}"
#: Level at which randomness is rejected, for runs of FROM characters; it falls with 1 / length.
FDR = 0.03
FROM = 20
#: Shares of the level that the tests get: uniformity, runs, serial correlation, neighbours of one kind. Runs of words and numbers
#: fail the last one above all.
SHARES = {"uniform": 0.1, "runs": 0.1, "serial": 0.1, "alike": 0.7}
#: Spans in a part of an array that grows by copies.
PART = 256


def _parts(n: Column, size: int) -> Column:
    """Numbers of the parts of n > 0 things."""
    return F.sequence(F.lit(0), ((n - 1) / size).cast("int"))


def _spans(text: Column, pattern: str, kind: int, group: Column | None = None, least: int = 0) -> Column:
    """array<struct<start, kind, stop>> of the matches of a pattern (one at least); those whose group is shorter than least are dropped.

    The pieces between matches and the matches themselves come from the same leftmost search, so running sums of their
    lengths are the positions. They are summed part by part, so that no array of all spans is copied for each.
    """
    gaps = F.transform(F.split(text, pattern, -1), lambda x: F.length(x))
    hits = F.transform(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda x: F.length(x))
    pair = F.zip_with(F.slice(gaps, F.lit(1), F.size(hits)), hits, lambda g, h: F.struct(g.alias("g"), h.alias("h")))

    def step(acc: Column, x: Column) -> Column:
        start, stop = acc["at"] + x["g"], acc["at"] + x["g"] + x["h"]
        return F.struct(stop.alias("at"), F.concat(acc["out"], F.array(F.struct(start.alias("start"), F.lit(kind).alias("kind"), stop.alias("stop")))).alias("out"))

    def part(pairs: Column) -> Column:
        def grow(acc: Column, k: Column) -> Column:
            seed = F.struct(acc["at"].alias("at"), _none().alias("out"))
            return F.aggregate(F.slice(pairs, k * PART + 1, F.lit(PART)), seed, step, lambda got: F.struct(got["at"].alias("at"), F.concat(acc["out"], F.array(got["out"])).alias("out")))

        first = F.struct(F.lit(0).alias("at"), F.array().cast("array<array<struct<start:int,kind:int,stop:int>>>").alias("out"))
        return F.aggregate(_parts(F.size(pairs), PART), first, grow, lambda acc: F.flatten(acc["out"]))

    # The pairs are named by a lambda, so that they are made once.
    grown = F.get(F.transform(F.array(pair), part), F.lit(0))
    if group is not None:
        sizes = F.transform(group, lambda x: F.length(x))
        both = F.zip_with(grown, sizes, lambda s, n: F.struct(s.alias("s"), n.alias("n")))
        grown = F.transform(F.filter(both, lambda x: x["n"] >= least), lambda x: x["s"])
    return grown


def _none() -> Column:
    return F.array().cast("array<struct<start:int,kind:int,stop:int>>")


def upper_tail(z: Column) -> Column:
    """Chance that a standard normal is over z (a logistic approximation, within 0.0002)."""
    return 1 / (1 + F.exp(F.least(F.lit(300.0), 1.5976 * z + 0.07056 * z * z * z)))


def let(value: Column, body) -> Column:
    """body(value), the value named by a lambda and so computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def battery(run: Column) -> Column:
    """struct(uniform, runs, serial, alike): p-values of the tests of a run of two or more characters."""
    code = F.when(run.rlike("^([0-9a-f]+|[0-9A-F]+)$"), 16).when(run.rlike("^([A-Z0-9]+|[a-z0-9]+)$"), 36).when(run.rlike("^[A-Za-z]+$"), 52).otherwise(64)
    return let(F.struct(F.length(run).cast("double").alias("n"), code.alias("size"), F.transform(F.split(run, ""), lambda c: F.ascii(c)).alias("chars")), _placed)


def _placed(x: Column) -> Column:
    # Place of a character in its alphabet: digits, capitals, small letters, signs.
    n, size = x["n"], x["size"]
    from_ = F.when(size == 52, 10).otherwise(0)
    place = lambda c: F.when(c.between(48, 57), c - 48).when(c.between(97, 122), F.when(size < 52, c - 87).otherwise(c - 61 - from_)).when(c.between(65, 90), c - 55 - from_).when(c.isin(43, 45), 62).otherwise(63).cast("double")
    kind = lambda c: F.when(c.between(48, 57), 0).when(c.between(97, 122), 1).when(c.between(65, 90), 2).otherwise(3)
    return let(F.struct(n.alias("n"), size.cast("double").alias("size"), F.transform(x["chars"], place).alias("at"), F.transform(x["chars"], kind).alias("kinds")), _summed)


def _summed(x: Column) -> Column:
    at, size, n = x["at"], x["size"], x["n"]
    ahead = lambda a: F.slice(a, F.lit(2), F.size(a))
    pairs = F.zip_with(ahead(at), F.slice(at, F.lit(1), F.size(at) - 1), lambda a, b: F.struct(a.alias("a"), b.alias("b")))
    same = F.zip_with(ahead(x["kinds"]), F.slice(x["kinds"], F.lit(1), F.size(at) - 1), lambda a, b: F.when(a == b, 1.0).otherwise(0.0))
    total = lambda a, f: F.aggregate(a, F.lit(0.0), lambda acc, v: acc + f(v))
    high = lambda v: v * 2 >= size
    return let(
        F.struct(
            n.alias("n"), size.alias("size"), at.alias("at"), pairs.alias("pairs"),
            total(F.array_distinct(at), lambda p: F.pow(F.size(F.filter(at, lambda q: q == p)).cast("double"), F.lit(2.0))).alias("squares"),
            total(at, lambda v: F.when(high(v), 1.0).otherwise(0.0)).alias("up"),
            (total(pairs, lambda p: F.when(high(p["a"]) != high(p["b"]), 1.0).otherwise(0.0)) + 1).alias("changes"),
            (total(at, lambda v: v) / n).alias("mid"), total(same, lambda v: v).alias("same"),
        ),
        _p_values,
    )


def _p_values(x: Column) -> Column:
    n, size, mid, up = x["n"], x["size"], x["mid"], x["up"]
    free = size - 1
    uniform = upper_tail((F.pow((x["squares"] * size / n - n) / free, F.lit(1 / 3)) - (1 - 2 / (9 * free))) / F.sqrt(2 / (9 * free)))
    # Runs above and below the middle.
    down = n - up
    mean = 2 * up * down / n + 1
    spread = F.sqrt(F.greatest(F.lit(1e-9), (mean - 1) * (mean - 2) / (n - 1)))
    runs = F.when((up == 0) | (down == 0), 0.0).otherwise(2 * upper_tail(F.abs(x["changes"] - mean) / spread))
    # Correlation of neighbours.
    var = F.aggregate(x["at"], F.lit(0.0), lambda a, p: a + (p - mid) * (p - mid))
    cov = F.aggregate(x["pairs"], F.lit(0.0), lambda a, s: a + (s["a"] - mid) * (s["b"] - mid))
    serial = F.when(var <= 0, 0.0).otherwise(2 * upper_tail(F.abs(cov / var) * F.sqrt(n)))
    # Neighbours of one kind: words stay in small letters, numbers in digits.
    share = F.when(size == 16, (10**2 + 6**2) / 16**2).when(size == 36, (10**2 + 26**2) / 36**2).when(size == 52, 0.5).otherwise((10**2 + 26**2 + 26**2 + 2**2) / 64**2)
    alike = upper_tail((x["same"] - share * (n - 1)) / F.sqrt(share * (1 - share) * (n - 1)))
    return F.struct(uniform.alias("uniform"), runs.alias("runs"), serial.alias("serial"), alike.alias("alike"))


def chance(run: Column) -> Column:
    """The battery's p-value of a run: the least of its tests, by their shares of the level."""
    return let(battery(run), lambda p: F.least(F.lit(1.0), *[p[k] / w for k, w in SHARES.items()]))


def spans(docs: DataFrame) -> DataFrame:
    """(_row, _text, _base, _all): rows of docs as structs, their texts, and sorted arrays of struct(start, kind, stop), kinds by place in KINDS."""
    t = F.col("_text")
    d = docs.select(F.struct(*docs.columns).alias("_row"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("_text"))
    d = d.withColumn("_a", F.when(t.rlike(ASSIGN), _spans(t, ASSIGN, 0, F.regexp_extract_all(t, F.lit(ASSIGN), F.lit(2)), 6)).otherwise(_none()))
    d = d.withColumn("_k", F.when(t.contains("AKIA") & t.rlike(ACCESS), _spans(t, ACCESS, 1)).otherwise(_none()))
    d = d.withColumn("_h", F.when(t.rlike(HEX), _spans(t, HEX, 2)).otherwise(_none()))
    d = d.withColumn("_r", F.when(t.rlike(RUN), _spans(t, RUN, 3)).otherwise(_none()))
    # By p-value times length: the weighted order of the false-discovery step.
    tried = F.transform(F.col("_r"), lambda s: F.struct((let(F.substring(t, s["start"] + 1, s["stop"] - s["start"]), chance) * (s["stop"] - s["start"]) / FROM).alias("q"), s.alias("s")))
    d = d.withColumn("_r", F.when(F.size("_r") > 0, F.array_sort(tried)).otherwise(F.array().cast("array<struct<q:double,s:struct<start:int,kind:int,stop:int>>>")))
    rejected = F.aggregate(F.transform(F.col("_r"), lambda x, i: F.when(x["q"] * F.size("_r") <= FDR * (i + 1), i + 1).otherwise(0)), F.lit(0), lambda a, x: F.greatest(a, x))
    d = d.withColumn("_f", F.transform(F.slice("_r", rejected + 1, F.size("_r") + 1), lambda x: x["s"]))
    base = F.concat("_a", "_k", "_h")
    # A run inside a base span adds nothing.
    d = d.withColumn("_base", F.when(F.size(base) > 0, F.array_sort(base)).otherwise(base))
    new = F.filter(F.col("_f"), lambda s: ~F.exists(F.col("_base"), lambda b: (b["start"] <= s["start"]) & (b["stop"] >= s["stop"])))
    d = d.withColumn("_all", F.when(F.size("_f") > 0, F.array_sort(F.concat(F.col("_base"), new))).otherwise(F.col("_base")))
    return d.select("_row", "_text", "_base", "_all")


def printed(column: str) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(F.col(column), lambda s: F.concat(F.get(names, s["kind"]), F.lit(":"), s["start"], F.lit(":"), s["stop"])), ",")


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) of every document."""
    d = spans(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
    count = lambda k: F.size(F.filter("_base", lambda s: s["kind"] == k)).cast("long")
    return d.select("_row.doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(printed("_base").cast("binary"), 256).alias("base_sha256"), printed("_all").alias("spans"))


def _without(text: Column, found: Column, mark: str) -> Column:
    """The text with found (sorted, not empty) replaced; a part of the spans at a time looks at its own stretch of the text only."""

    def step(stretch: Column, base: Column):
        return lambda acc, s: F.struct(
            F.greatest(acc["at"], s["stop"]).alias("at"),
            F.when(s["start"] < acc["at"], acc["out"]).otherwise(F.concat(acc["out"], F.substring(stretch, acc["at"] - base + 1, s["start"] - acc["at"]), F.lit(mark))).alias("out"),
        )

    def grow(acc: Column, k: Column) -> Column:
        some = F.slice(found, k * 64 + 1, F.lit(64))
        stretch = F.substring(text, acc["at"] + 1, F.greatest(acc["at"], F.array_max(F.transform(some, lambda s: s["stop"]))) - acc["at"])
        seed = F.struct(acc["at"].alias("at"), F.lit("").alias("out"))
        return F.get(F.transform(F.array(stretch), lambda x: F.aggregate(some, seed, step(x, acc["at"]), lambda got: F.struct(got["at"].alias("at"), F.concat(acc["out"], F.array(got["out"])).alias("out")))), F.lit(0))

    first = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))
    return F.aggregate(_parts(F.size(found), 64), first, grow, lambda acc: F.concat(F.array_join(acc["out"], ""), F.substring(text, acc["at"] + 1, F.lit(2147483647))))


def redact(docs: DataFrame, mark: str = "<secret>") -> DataFrame:
    """documents with every span (overlapping ones as one) replaced by the mark, and n_chars counted anew where text changed."""
    d = spans(docs).withColumn("_new", F.when(F.size("_all") > 0, _without(F.col("_text"), F.col("_all"), mark)))
    own = {c: F.col("_row").getField(c) for c in docs.columns}
    out = own | {"text": F.coalesce(F.col("_new"), own["text"])}
    if "n_chars" in own:
        out["n_chars"] = F.when(F.col("_new").isNotNull(), F.length("_new").cast("long")).otherwise(own["n_chars"])
    return d.select(*[out[c].alias(c) for c in docs.columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
