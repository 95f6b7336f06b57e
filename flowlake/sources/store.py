"""Atoms on disk, raw arrays in, and what of both can be skipped."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.grid import GridSpec


def write(atoms: DataFrame, path: str, partition_levels: int, mode: str = "overwrite") -> None:
    """Files in curve order, foldered by span and partition: the order and the files' least and greatest codes are the index."""
    d = atoms.withColumn("vpid", F.shiftright("atom", 3 * partition_levels).cast("int"))
    d.repartitionByRange("span", "vpid", "atom").sortWithinPartitions("span", "vpid", "atom", "step").write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("span", "vpid").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def file_ranges(stored: DataFrame) -> DataFrame:
    """(file, lo, hi) of atom codes."""
    return stored.groupBy("span", "vpid", F.input_file_name().alias("file")).agg(F.min("atom").alias("lo"), F.max("atom").alias("hi"))


def write_slabs(voxels: DataFrame, path: str, n: int, thick: int, layout: str = "C") -> None:
    """Raw slabs: float32 arrays [z, y, x, field] (C) or the reverse order (F), one file per step and Z-slab, as binary rows."""

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        a = np.zeros((n, n, thick, 4), dtype=np.float32)
        a[pdf.x, pdf.y, pdf.z % thick] = pdf[list("uvwp")].to_numpy()
        raw = a.tobytes(order=layout)
        return pd.DataFrame({"step": [pdf.step.iloc[0]], "slab": [pdf.z.iloc[0] // thick], "raw": [raw]})

    d = voxels.withColumn("slab", F.expr(f"cast(z div {thick} as int)"))
    d.groupBy("step", "slab").applyInPandas(pack, "step int, slab int, raw binary").write.mode("overwrite").parquet(path)


def slab_voxels(slabs: DataFrame, n: int, thick: int, layout: str = "C") -> DataFrame:
    """Voxels of raw slabs; one task row is one slab."""

    def unpack(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            for r in pdf.itertuples(index=False):
                a = np.frombuffer(r.raw, dtype=np.float32).reshape((n, n, thick, 4), order=layout)
                x, y, z = (g.ravel() for g in np.meshgrid(np.arange(n), np.arange(n), np.arange(thick), indexing="ij"))
                v = a[x, y, z].astype(float)
                yield pd.DataFrame({"step": r.step, "x": x, "y": y, "z": z + r.slab * thick, **{f: v[:, i] for i, f in enumerate("uvwp")}})

    return slabs.mapInPandas(unpack, "step int, x int, y int, z int, u double, v double, w double, p double")


def _code(x: int, y: int, z: int) -> int:
    return sum(((x >> b & 1) << 2 | (y >> b & 1) << 1 | (z >> b & 1)) << 3 * b for b in range(16))


def cut_slabs(slabs: DataFrame, g: GridSpec, layout: str = "C") -> DataFrame:
    """Bordered atoms (step, span, atom, u, v, w, p) of raw slabs one atom thick.

    A slab goes whole to its layer of atoms, its outer planes to the layers beside it; a task then holds one layer with
    its border, wraps it round in the plane, and cuts its atoms from the array. No voxel becomes a row.
    """
    n, t, h, layers = g.n, g.atom, g.halo, g.n // g.atom

    def deal(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            for r in pdf.itertuples(index=False):
                a = np.frombuffer(r.raw, dtype=np.float32).reshape((n, n, t, 4), order=layout)
                parts = [(r.slab, 0, a)] + ([((r.slab + 1) % layers, -1, a[:, :, t - h :]), ((r.slab - 1) % layers, 1, a[:, :, :h])] if h else [])
                for layer, part, x in parts:
                    yield pd.DataFrame({"step": [r.step], "layer": [layer], "part": [part], "raw": [x.tobytes()]})

    def layer_atoms(pdf: pd.DataFrame) -> pd.DataFrame:
        raws = {int(r.part): np.frombuffer(r.raw, dtype=np.float32).reshape((n, n, -1, 4)) for r in pdf.itertuples(index=False)}
        a = np.pad(np.concatenate([raws[k] for k in sorted(raws)], axis=2), ((h, h), (h, h), (0, 0), (0, 0)), mode="wrap")
        step, layer, s, rows = int(pdf.step.iloc[0]), int(pdf.layer.iloc[0]), g.side, []
        for x in range(layers):
            for y in range(layers):
                block = a[x * t : x * t + s, y * t : y * t + s]
                rows.append((step, step // g.span, _code(x, y, layer), *[block[..., f].ravel() for f in range(4)]))
        return pd.DataFrame(rows, columns=["step", "span", "atom", *"uvwp"])

    pieces = slabs.mapInPandas(deal, "step int, layer int, part int, raw binary")
    return pieces.groupBy("step", "layer").applyInPandas(layer_atoms, "step int, span int, atom long, u array<float>, v array<float>, w array<float>, p array<float>")


def partition_levels(g: GridSpec) -> int:
    """Octal digits of an atom's code inside its partition."""
    return ((g.partition or g.n) // g.atom).bit_length() - 1


#: Atom codes that a batch's read names one by one; a batch that touches more reads the range of its codes.
NAMED = 4096


def read_batch(spark: SparkSession, path: str, located: DataFrame, g: GridSpec) -> DataFrame:
    """The stored atoms that a located batch (step, atom) touches: folders of its spans and partitions, row groups by step and code."""
    k = 3 * partition_levels(g)
    folders = located.where("atom is not null").select(F.expr(f"cast(step div {g.span} as int)").alias("span"), F.shiftright("atom", k).cast("int").alias("vpid"), "step").distinct()
    steps = sorted({r.step for r in folders.select("step").distinct().collect()})  # at most the stored steps
    vpids = sorted({r.vpid for r in folders.select("vpid").distinct().collect()})  # at most the directory
    spans = sorted({s // g.span for s in steps})
    some = located.where("atom is not null").select("atom").distinct().limit(NAMED + 1).collect()
    stored = read(spark, path).where(F.col("span").isin(spans) & F.col("vpid").isin(vpids) & F.col("step").isin(steps))
    if len(some) <= NAMED:
        codes = sorted(r.atom for r in some) or [-1]
        return stored.where(F.col("atom").between(codes[0], codes[-1]) & F.col("atom").isin(codes))
    ends = located.agg(F.min("atom").alias("lo"), F.max("atom").alias("hi")).first()
    return stored.where(F.col("atom").between(ends.lo, ends.hi))


def rewrite(spark: SparkSession, path: str, atoms: DataFrame, g: GridSpec) -> None:
    """Replace the folders (span, partition) that atoms belong to; all others stay."""
    write(atoms, path, partition_levels(g))


def bulk(df: DataFrame, path: str, by: list[str]) -> None:
    """Plain append by folder; running it again replaces the same folders only."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*by).parquet(path)
