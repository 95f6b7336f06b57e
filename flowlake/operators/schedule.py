"""Orders of requests, and what each order costs in atom loads."""

from __future__ import annotations

from collections import OrderedDict

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.addressing import morton3
from ..plans.grid import GridSpec

#: Requests of a stretch of the arrival order.
STRETCH = 4096
DISCIPLINES = ("arrival", "row_major", "col_major", "morton")


def keys(discipline: str) -> list[Column]:
    """Sort keys of a discipline over located points; ties by pid."""
    by = {"arrival": ["seq"], "row_major": ["ix", "iy", "iz"], "col_major": ["iz", "iy", "ix"], "morton": ["code"]}[discipline]
    return [F.col(c) for c in [*by, "pid"]]


def order(located: DataFrame, discipline: str = "morton", partitions: int | None = None) -> DataFrame:
    """Requests dealt by step and key ranges and sorted within: the physical schedule; only points move."""
    k = [F.col("step"), *keys(discipline)]
    dealt = located.repartitionByRange(partitions, *k) if partitions else located.repartitionByRange(*k)
    return dealt.sortWithinPartitions(*k)


def loads(located: DataFrame, discipline: str, stream: list[str]) -> DataFrame:
    """Per stream (a node's or step's requests): requests, changes of atom (loads with room for one), distinct atoms.

    Along the curve an atom's requests are neighbours, so its loads are its distinct atoms and nothing is ordered. Any other
    order is cut into stretches (planes of the leading axis, or STRETCH requests): windows see one stretch, then one row a
    stretch for the changes between them.
    """
    atoms = located.groupBy(*stream, "atom").agg(F.count(F.lit(1)).alias("n"))
    totals = atoms.groupBy(*stream).agg(F.sum("n").alias("n_requests"), F.count(F.lit(1)).alias("distinct_atoms"))
    if discipline == "morton":
        return totals.select(*stream, "n_requests", F.col("distinct_atoms").alias("loads"), "distinct_atoms")
    stretch = {"arrival": F.expr(f"seq div {STRETCH}"), "row_major": F.col("ix"), "col_major": F.col("iz")}[discipline]
    within = W.partitionBy(*stream, "_s").orderBy(*keys(discipline))
    differs = lambda w, before, now: ~F.lag(before).over(w).eqNullSafe(F.col(now))
    follows = lambda w: F.lag(F.lit(1)).over(w).isNotNull()
    rows = located.withColumn("_s", stretch).withColumn("_new", (differs(within, "atom", "atom") & follows(within)).cast("long"))
    at = F.struct(*keys(discipline))
    ends = rows.groupBy(*stream, "_s").agg(F.sum("_new").alias("_in"), F.min_by("atom", at).alias("_first"), F.max_by("atom", at).alias("_last"))
    between = W.partitionBy(*stream).orderBy("_s")
    ends = ends.withColumn("_edge", (differs(between, "_last", "_first") | ~follows(between)).cast("long"))
    changes = ends.groupBy(*stream).agg(F.sum(F.col("_in") + F.col("_edge")).alias("loads"))
    return totals.join(changes, stream).select(*stream, "n_requests", "loads", "distinct_atoms")


def lru_loads(located: DataFrame, discipline: str, stream: str, capacities: tuple[int, ...]) -> DataFrame:
    """Loads of each stream with room for C atoms, least recently used out first. Equal neighbours are one access; streams are bounded batches of a step."""
    w = W.partitionBy(stream).orderBy(*keys(discipline))
    seq = located.withColumn("_k", F.row_number().over(w)).withColumn("_p", F.lag("atom").over(w)).where(~F.col("_p").eqNullSafe(F.col("atom"))).select(F.col(stream).alias("stream"), "_k", "atom")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        atoms = pdf.sort_values("_k")["atom"].tolist()
        out = []
        for c in capacities:
            kept: OrderedDict[int, None] = OrderedDict()
            misses = 0
            for a in atoms:
                if a in kept:
                    kept.move_to_end(a)
                    continue
                misses += 1
                kept[a] = None
                if len(kept) > c:
                    kept.popitem(last=False)
            out.append((int(pdf["stream"].iloc[0]), c, misses))
        return pd.DataFrame(out, columns=["stream", "capacity", "loads"])

    got = seq.groupBy("stream").applyInPandas(run, "stream long, capacity int, loads long")
    return got.groupBy("capacity").agg(F.sum("loads").alias("loads")).select(F.lit(discipline).alias("discipline"), "capacity", "loads")


def boxes_by_centre(boxes: DataFrame, g: GridSpec) -> DataFrame:
    """Region queries (x0..z1, inclusive voxels) with the code of their centre, the key of their schedule."""
    mid = [F.expr(f"cast(({a}0 + {a}1) div 2 as int)") for a in "xyz"]
    return boxes.withColumn("centre_code", morton3(*mid)).withColumn("centre_atom", F.shiftright("centre_code", 3 * g.atom_bits))


def block_switches(located: DataFrame, discipline: str, bits: tuple[int, ...] = (3, 5, 6)) -> DataFrame:
    """Changes of the cube of side 2**k voxels along each step's order: 8 and 32 for the caches, 64 for the atom."""
    w = W.partitionBy("step").orderBy(*keys(discipline))
    cols = {k: F.shiftright("code", 3 * k) for k in bits}
    d = located.select("*", *[(~F.lag(c).over(w).eqNullSafe(c)).cast("long").alias(f"s{k}") for k, c in cols.items()])
    sums = d.agg(*[F.sum(f"s{k}").alias(f"s{k}") for k in bits])
    return sums.select(F.lit(discipline).alias("discipline"), F.explode(F.array(*[F.struct(F.lit(1 << k).alias("side"), F.col(f"s{k}").alias("switches")) for k in bits])).alias("e")).select("discipline", "e.side", "e.switches")


def expected_distinct(n: Column, atoms: int) -> Column:
    """Expected number of distinct atoms of n uniform requests."""
    return F.lit(float(atoms)) * (1 - F.pow(F.lit(1 - 1 / atoms), n.cast("double")))


def halo_overhead(atom: Column, halo: Column) -> Column:
    """Stored over own voxels, less one."""
    return F.pow(1 + 2 * halo.cast("double") / atom, F.lit(3.0)) - 1
