"""Atoms: cubes of voxels stored whole, with a border copied from their neighbours."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.addressing import morton3, unmorton3
from ..plans.grid import GridSpec


def _targets(axis: str, g: GridSpec, halo: int) -> Column:
    """(atom, place in it) of every atom along an axis that stores the voxel; the border may wrap onto itself."""
    x = F.col(axis)
    first, last = F.ceil((x - (g.atom + halo - 1)) / g.atom), F.floor((x + halo) / g.atom)
    return F.transform(F.sequence(first.cast("int"), last.cast("int")), lambda a: F.struct(F.pmod(a, F.lit(g.n // g.atom)).alias("a"), (x - a * g.atom + halo).alias("l")))


def spread(voxels: DataFrame, g: GridSpec, halo: int | None = None, halo_at: str = "atom") -> DataFrame:
    """Every stored copy of every voxel: step, atom, place (x-major) and the values.

    halo_at 'partition' keeps border copies only where atom and voxel belong to different partitions.
    """
    h = g.halo if halo is None else halo
    out = voxels
    for a in "xyz":
        out = out.withColumn(f"_{a}", F.explode(_targets(a, g, h)))
    s = g.atom + 2 * h
    cell = ((F.col("_x.l") * s + F.col("_y.l")) * s + F.col("_z.l")).cast("int")
    out = out.withColumn("cell", cell)
    if halo_at == "partition":
        per = g.partition // g.atom
        inside = lambda a: F.col(f"_{a}.l").between(h, h + g.atom - 1)
        same = lambda a: F.expr(f"cast({a} div {g.partition} as int) = cast(_{a}.a div {per} as int)")
        own = inside("x") & inside("y") & inside("z")
        out = out.where(own | ~(same("x") & same("y") & same("z")))
    return out.select("step", morton3(F.col("_x.a"), F.col("_y.a"), F.col("_z.a")).alias("atom"), "cell", "u", "v", "w", "p")


def build(voxels: DataFrame, g: GridSpec, halo: int | None = None) -> DataFrame:
    """One row per (step, atom): arrays of float values in place order. For small grids; ingest cuts slabs instead."""
    cells = F.array_sort(F.collect_list(F.struct("cell", *[F.col(c).cast("float").alias(c) for c in "uvwp"])))
    rows = spread(voxels, g, halo).groupBy("step", "atom").agg(cells.alias("c"))
    return rows.select("step", F.expr(f"cast(step div {g.span} as int)").alias("span"), "atom", *[F.col(f"c.{f}").alias(f) for f in "uvwp"])


def values(atoms: DataFrame, keys: DataFrame, g: GridSpec) -> DataFrame:
    """Stored values of voxels (step, x, y, z): one atom per key, found by its code, opened by the low bits."""
    local = lambda a: F.expr(f"cast({a} % {g.atom} + {g.halo} as int)")
    at = ((local("x") * g.side + local("y")) * g.side + local("z")).alias("at")
    code = morton3(*[F.expr(f"cast({a} div {g.atom} as int)") for a in "xyz"])
    k = keys.select("*", code.alias("atom"), at)
    return k.join(atoms, ["step", "atom"]).select(*keys.columns, *[F.get(f, F.col("at")).cast("double").alias(f) for f in "uvwp"])


def voxels(atoms: DataFrame, g: GridSpec, fields: str = "uvwp") -> DataFrame:
    """The own voxels (step, x, y, z, fields) of atoms, borders left out."""
    s = g.side
    cells = atoms.select("step", unmorton3(F.col("atom")).alias("_o"), F.posexplode(F.arrays_zip(*fields)).alias("_k", "_v"))
    local = {a: F.expr(f"cast({e} as int)") - g.halo for a, e in (("x", f"_k div {s * s}"), ("y", f"(_k div {s}) % {s}"), ("z", f"_k % {s}"))}
    own = [c.between(0, g.atom - 1) for c in local.values()]
    at = [(F.col(f"_o.{a}") * g.atom + c).cast("int").alias(a) for a, c in local.items()]
    return cells.where(own[0] & own[1] & own[2]).select("step", *at, *[F.col(f"_v.{f}").cast("double").alias(f) for f in fields])
