"""From raw slabs to bordered atoms on disk, and batches that read only what they touch."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from ..operators import interpolate as I
from ..plans.grid import locate
from ..plans.lineage import scratch
from ..sources import store
from ..sources import tables as T
from . import addressing as AD
from . import sql as S
from .fields import rounded, tally_grid
from .registry import ORACLES, query


def ingested(spark, d, layout: str = "C"):
    """Path and grid of the tally field's store: slabs, their atoms, files in curve order."""
    n = T.side(spark, d)
    g, where = tally_grid(n), scratch(spark)
    store.write_slabs(T.tally_voxels(spark, d, n), f"{where}/slabs", n, g.atom, layout)
    store.write(store.cut_slabs(spark.read.parquet(f"{where}/slabs"), g, layout), f"{where}/atoms", store.partition_levels(g))
    return f"{where}/atoms", g


@query("ingest_atoms", ORACLES["atoms_build"])
def ingest_atoms(spark, d):
    """Atoms cut from slabs hold the cells that the join of voxels gives them."""
    path, g = ingested(spark, d, "F")
    return AD.summed(store.read(spark, path))


@query("interp_from_store", ORACLES["interp_lag6"])
def interp_from_store(spark, d):
    path, g = ingested(spark, d)
    points = T.order_points(spark, d, g.n)
    atoms = store.read_batch(spark, path, locate(points, g).select("step", "atom"), g)
    return rounded(I.lagrange(points, atoms, g, 6), *"uvwp")


@query("grad_from_store", ORACLES["grad_tensor"])
def grad_from_store(spark, d):
    path, g = ingested(spark, d)
    points = T.order_points(spark, d, g.n)
    atoms = store.read_batch(spark, path, locate(points, g).select("step", "atom"), g)
    return rounded(I.gradient(points, atoms, g, 6).drop("step"), *I.GRADIENT)


@query("store_sorted_stats", f"WITH {S.SIDE}, a AS (SELECT s // 2 AS span, c AS atom FROM (SELECT unnest(range(0, 7)) AS s) CROSS JOIN (SELECT unnest(range(0, (({S.N} // 4) ** 3)::BIGINT)) AS c)) SELECT span::INT AS span, (atom // 8)::INT AS vpid, count(DISTINCT atom) AS atoms, min(atom) AS lo, max(atom) AS hi, 0::BIGINT AS overlaps FROM a GROUP BY 1, 2")
def store_sorted_stats(spark, d):
    """Atoms of every folder, their ends, and how many of its files share a range of codes with the file before: none."""
    from pyspark.sql import Window as W

    path, _ = ingested(spark, d)
    files = store.file_ranges(store.read(spark, path))
    over = W.partitionBy("span", "vpid").orderBy("lo", "hi")
    overlaps = files.withColumn("o", (F.lag("hi").over(over) > F.col("lo")).cast("long")).groupBy("span", "vpid").agg(F.coalesce(F.sum("o"), F.lit(0)).alias("overlaps"))
    ends = store.read(spark, path).groupBy("span", "vpid").agg(F.countDistinct("atom").alias("atoms"), F.min("atom").alias("lo"), F.max("atom").alias("hi"))
    return ends.join(overlaps, ["span", "vpid"])


@query("store_rewrite", f"WITH {S.VOXELS} SELECT step, round(sum(CASE WHEN step // 2 = 1 THEN 2 * u ELSE u END), 4) + 0.0 AS sum_u FROM voxels GROUP BY step")
def store_rewrite(spark, d):
    """One span written anew with twice its values: the other folders stay as they are."""
    path, g = ingested(spark, d)
    fresh = scratch(spark)
    store.read(spark, path).where("span = 1").select("step", "span", "atom", F.transform("u", lambda x: (2 * x).cast("float")).alias("u"), "v", "w", "p").write.parquet(fresh)
    store.rewrite(spark, path, spark.read.parquet(fresh), g)
    return AD.own_sum(store.read(spark, path), g)


@query("ingest_rate")
def ingest_rate(spark, d):
    """Megabytes of raw slabs turned into stored atoms a second, by layout."""
    n, rows = T.side(spark, d), []
    g = tally_grid(n)
    voxels = T.tally_voxels(spark, d, n)
    for layout in "CF":
        where = scratch(spark)
        store.write_slabs(voxels, f"{where}/slabs", n, g.atom, layout)
        began = time.perf_counter()
        store.write(store.cut_slabs(spark.read.parquet(f"{where}/slabs"), g, layout), f"{where}/atoms", store.partition_levels(g))
        seconds = time.perf_counter() - began
        mb = T.STEPS * n**3 * 16 / 1e6
        rows.append((layout, mb, seconds, mb / seconds))
    return spark.createDataFrame(rows, "layout string, mb double, seconds double, mb_per_second double")
