"""Fields and request points derived from the given tables."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: One step of the trace, in microseconds: 150 steps in 30 days.
TRACE_STEP = 17_280_000_000
_HASH = {"x": (1103515245, 12345, 214013, 2531011), "y": (22695477, 1, 1103515245, 12345), "z": (69069, 1, 22695477, 1)}
STEPS = 7


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def side(spark: SparkSession, sf_dir: str) -> int:
    """Grid side of the tally field, by the number of its source rows."""
    n = table(spark, sf_dir, "lineitem").count()
    return 8 if n < 20_000 else 16 if n < 200_000 else 32


def fraction(key: Column, axis: str) -> Column:
    """A coordinate in [0, 1) by two rounds of a 31-bit congruential step on the key."""
    a, b, a2, b2 = _HASH[axis]
    m31 = F.lit(1 << 31)
    low = ((key % m31) * a + b) % m31
    turned = (F.floor(low / 32768) + (low % 32768) * 65536) % m31
    return ((turned * a2 + b2) % m31).cast("double") / float(1 << 31)


def uniform_points(df: DataFrame, key: str, extent: float, keep: tuple[str, ...] = ()) -> DataFrame:
    k = F.col(key).cast("long")
    return df.select(k.alias("pid"), *keep, *[(fraction(k, a) * float(extent)).alias(a) for a in "xyz"])


def skewed_points(spark: SparkSession, sf_dir: str, extent: int = 1024, centre: float = 160.0) -> DataFrame:
    """Events around one centre at distances by their value."""
    e = table(spark, sf_dir, "events").select(F.col("event_id").cast("long").alias("pid"), "value")
    return e.select("pid", *[F.pmod(centre + F.col("value") * (2 * fraction(F.col("pid"), a) - 1), F.lit(float(extent))).alias(a) for a in "xyz"])


def trace_step(ts: Column) -> Column:
    start = F.lit("2024-01-01 00:00:00").cast("timestamp_ntz")
    return F.floor(F.timestamp_diff("MICROSECOND", start, ts) / F.lit(TRACE_STEP)).cast("int")


def trace_points(spark: SparkSession, sf_dir: str, extent: int) -> DataFrame:
    e = table(spark, sf_dir, "events").select(F.col("event_id").cast("long").alias("event_id"), trace_step(F.col("ts")).alias("step"))
    return uniform_points(e, "event_id", extent, ("step",)).withColumn("seq", F.col("pid"))


def lattice_points(spark: SparkSession, count: int, extent: float) -> DataFrame:
    """The first points of a row-major lattice that fills the box."""
    m = 1
    while m**3 < count:
        m += 1
    p = spark.range(count).withColumnRenamed("id", "pid")
    return p.select("pid", *[(c.cast("double") * (extent / m)).alias(a) for a, c in (("x", F.expr(f"pid div {m * m}")), ("y", F.expr(f"(pid div {m}) % {m}")), ("z", F.col("pid") % m))])


def order_points(spark: SparkSession, sf_dir: str, g_extent: float) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderkey", (F.year("o_orderdate") - 1995).alias("step"))
    return uniform_points(o, "o_orderkey", g_extent, ("step",))


def tally_voxels(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """Dense field (step, x, y, z, u, v, w, p) of sums over line items; empty voxels are 0."""
    li = table(spark, sf_dir, "lineitem").select(
        (F.year("l_shipdate") - 1995).alias("step"), (F.col("l_orderkey") % n).cast("int").alias("x"), (F.col("l_partkey") % n).cast("int").alias("y"), ((F.col("l_suppkey") * 7 + F.col("l_linenumber")) % n).cast("int").alias("z"),
        "l_quantity", F.round(F.col("l_discount") * 100).alias("d"), F.round(F.col("l_tax") * 100).alias("t"),
    )
    have = li.groupBy("step", "x", "y", "z").agg(F.sum("l_quantity").alias("u"), F.sum("d").alias("v"), F.sum("t").alias("w"), F.count(F.lit(1)).cast("double").alias("p"))
    every = spark.range(STEPS * n**3).select(F.expr(f"cast(id div {n**3} as int)").alias("step"), F.expr(f"cast((id div {n * n}) % {n} as int)").alias("x"), F.expr(f"cast((id div {n}) % {n} as int)").alias("y"), F.expr(f"cast(id % {n} as int)").alias("z"))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0.0)).alias(c)
    return every.join(have, ["step", "x", "y", "z"], "left").select("step", "x", "y", "z", *map(zero, "uvwp"))


def modes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """124 divergence-free plane waves from the first vectors: kx, ky, kz, ax, ay, az, phi, omega."""
    e = table(spark, sf_dir, "embeddings").where("vec_id < 125 and vec_id <> 62")
    c = [F.get("embedding", i).cast("double") for i in range(6)]
    e = e.select(F.expr("cast(vec_id % 5 - 2 as double)").alias("kx"), F.expr("cast((vec_id div 5) % 5 - 2 as double)").alias("ky"), F.expr("cast((vec_id div 25) % 5 - 2 as double)").alias("kz"), *[x.alias(f"e{i}") for i, x in enumerate(c)])
    dot = F.expr("(e0 * kx + e1 * ky + e2 * kz) / (kx * kx + ky * ky + kz * kz)")
    e = e.withColumn("along", dot)
    return e.select("kx", "ky", "kz", F.expr("e0 - along * kx").alias("ax"), F.expr("e1 - along * ky").alias("ay"), F.expr("e2 - along * kz").alias("az"), F.expr("2 * pi() * e3").alias("phi"), F.expr("2 * pi() * e4").alias("omega"))


def mode_field(points: DataFrame, m: DataFrame, t: float | Column = 0.0, gain: Column | None = None) -> DataFrame:
    """u, v, w of the waves at points (columns x, y, z in [0, 2 pi)); gain damps waves. 124 waves: a broadcast of fixed size."""
    phase = F.cos(F.col("kx") * F.col("x") + F.col("ky") * F.col("y") + F.col("kz") * F.col("z") + F.col("phi") + F.col("omega") * t)
    g = F.lit(1.0) if gain is None else gain
    keys = points.columns
    return points.join(F.broadcast(m), F.lit(True)).groupBy(*keys).agg(*[F.sum(F.col(f"a{a}") * g * phase).alias(o) for a, o in zip("xyz", "uvw", strict=True)])


def mode_values(m: DataFrame) -> Callable[[np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """Function of places [n, 3] that gives the waves' values [n, 3] and slopes [n, component, axis] at time 0. 124 waves: a fixed size."""
    rows = np.array([[float(v) for v in r] for r in m.select("kx", "ky", "kz", "ax", "ay", "az", "phi").collect()]).reshape(-1, 7)
    k, a, phi = rows[:, :3], rows[:, 3:6], rows[:, 6]
    both = a[:, :, None] * k[:, None, :]

    def at(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        phase = x @ k.T + phi
        return np.cos(phase) @ a, -np.tensordot(np.sin(phase), both, axes=(1, 0))

    return at
