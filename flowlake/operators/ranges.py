"""Boxes and balls as intervals of the curve, and plans to read them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.addressing import morton3, unmorton3


def box_atoms(spark: SparkSession, lo: tuple[int, int, int], hi: tuple[int, int, int]) -> DataFrame:
    """Codes of the atoms of a box of atom coordinates, ends inclusive."""
    sides = [b - a + 1 for a, b in zip(lo, hi, strict=True)]
    ids = spark.range(sides[0] * sides[1] * sides[2])
    x, y, z = F.expr(f"id div {sides[1] * sides[2]}") + lo[0], F.expr(f"(id div {sides[2]}) % {sides[1]}") + lo[1], F.col("id") % sides[2] + lo[2]
    return ids.select(morton3(x, y, z).alias("atom"))


def convex_atoms(spark: SparkSession, levels: int, side: int, inside: Column) -> DataFrame:
    """Codes of the atoms for which a test over x, y, z (lowest corner in atoms) holds."""
    a = spark.range(8**levels).select(F.col("id").alias("atom"), unmorton3(F.col("id")).alias("c"))
    return a.select("atom", F.col("c.x").alias("x"), F.col("c.y").alias("y"), F.col("c.z").alias("z")).where(inside).select("atom")


def near_ball(centre: tuple[int, int, int], radius: int) -> Column:
    """Atoms whose place lies within a radius of a place."""
    return sum((F.col(a) - c) * (F.col(a) - c) for a, c in zip("xyz", centre, strict=True)) <= radius * radius


def cover(atoms: DataFrame, chunk_bits: int = 12) -> DataFrame:
    """(lo, hi, n_atoms): maximal runs of codes. Islands are found per aligned chunk of codes, then stitched, so no window holds all."""
    w = W.partitionBy("chunk").orderBy("atom")
    d = atoms.withColumn("chunk", F.shiftright("atom", chunk_bits))
    runs = d.withColumn("island", F.col("atom") - F.row_number().over(w)).groupBy("chunk", "island").agg(F.min("atom").alias("lo"), F.max("atom").alias("hi"))
    order = W.orderBy("lo")  # runs only
    starts = runs.withColumn("new", (F.coalesce(F.col("lo") - F.lag("hi").over(order), F.lit(2)) > 1).cast("int"))
    return starts.withColumn("g", F.sum("new").over(order)).groupBy("g").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select("lo", "hi", (F.col("hi") - F.col("lo") + 1).alias("n_atoms"))


def schedule(runs: DataFrame, seek: float, read: float) -> DataFrame:
    """(lo, hi, n_atoms, gap_atoms): runs joined where reading the gap costs less than a seek; gaps are independent, so this is least."""
    order = W.orderBy("lo")
    d = runs.withColumn("gap", F.col("lo") - F.lag("hi").over(order) - 1)
    d = d.withColumn("new", F.when(F.col("gap").isNull() | (F.col("gap") * read >= seek), 1).otherwise(0)).withColumn("g", F.sum("new").over(order))
    return d.groupBy("g").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("n_atoms").alias("own")).select("lo", "hi", (F.col("hi") - F.col("lo") + 1).alias("n_atoms"), (F.col("hi") - F.col("lo") + 1 - F.col("own")).alias("gap_atoms"))


def scan(atoms: DataFrame, runs: DataFrame, most: int = 100) -> DataFrame:
    """Atoms in any run: pushed down as ranges while they are few, else a range join."""
    few = runs.limit(most + 1).collect()
    if len(few) > most:
        return atoms.join(F.broadcast(runs.select("lo", "hi")), F.col("atom").between(F.col("lo"), F.col("hi")), "left_semi")
    keep = F.lit(False)
    for r in few:
        keep = keep | F.col("atom").between(r.lo, r.hi)
    return atoms.where(keep)


def crop(stored: DataFrame, lo: tuple[int, int, int], hi: tuple[int, int, int], atom: int, halo: int) -> DataFrame:
    """(step, x, y, z, u) of a voxel box, cut out of atom arrays by offset."""
    s = atom + 2 * halo
    own = stored.select("step", unmorton3(F.col("atom")).alias("a"), F.posexplode("u").alias("cell", "u"))
    local = {"x": F.expr(f"cast(cell div {s * s} as int)"), "y": F.expr(f"cast((cell div {s}) % {s} as int)"), "z": F.expr(f"cast(cell % {s} as int)")}
    inside = [v.between(halo, halo + atom - 1) for v in local.values()]
    own = own.where(inside[0] & inside[1] & inside[2])
    out = own.select("step", *[(F.col(f"a.{k}") * atom + v - halo).cast("int").alias(k) for k, v in local.items()], F.col("u").cast("double").alias("u"))
    return out.where(" and ".join(f"{k} between {a} and {b}" for k, a, b in zip("xyz", lo, hi, strict=True)))
