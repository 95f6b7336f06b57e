"""Local filters of stored fields."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.grid import GridSpec


def kernel(width: int, kind: str = "box") -> list[float]:
    """Weights of offsets -r..r of an odd width; the Gaussian has the box's variance."""
    r = width // 2
    if kind == "box":
        return [1.0 / width] * width
    s2 = (width * width - 1) / 12
    w = [math.exp(-k * k / (2 * s2)) for k in range(-r, r + 1)]
    return [x / sum(w) for x in w]


def local(voxels: DataFrame, n: int, width: int, kind: str = "box", fields: str = "uvw") -> DataFrame:
    """The field (step, x, y, z, ...) filtered along each axis in turn: width rows a voxel and axis, summed by an equi-join key."""
    w, r = kernel(width, kind), width // 2
    offsets = F.explode(F.array(*[F.struct(F.lit(k - r).alias("o"), F.lit(c).alias("c")) for k, c in enumerate(w)]))
    out = voxels.select("step", "x", "y", "z", *fields)
    for a in "xyz":
        keys = [F.pmod(F.col(a) + F.col("_o.o"), F.lit(n)).cast("int").alias(a) if b == a else F.col(b) for b in "xyz"]
        out = out.withColumn("_o", offsets).select("step", *keys, *[(F.col(f) * F.col("_o.c")).alias(f) for f in fields])
        out = out.groupBy("step", "x", "y", "z").agg(*[F.sum(f).alias(f) for f in fields])
    return out


def smoothed(cubes: np.ndarray, width: int, kind: str = "box") -> np.ndarray:
    """[atoms, s, s, s] filtered along each axis in turn; sides lose width - 1 places. A box is a difference of running sums."""
    for axis in (1, 2, 3):
        keep = cubes.shape[axis] - width + 1
        part = lambda a, k: np.take(a, range(k, k + keep), axis=axis)  # noqa: B023, E731  used within this turn
        if kind == "box":
            sums = np.concatenate([np.zeros_like(part(cubes, 0)[(slice(None),) * axis + (slice(0, 1),)]), np.cumsum(cubes, axis=axis)], axis=axis)
            cubes = (part(sums, width) - part(sums, 0)) / width
        else:
            cubes = sum(c * part(cubes, k) for k, c in enumerate(kernel(width, kind)))
    return cubes


def in_atoms(atoms: DataFrame, g: GridSpec, width: int, kind: str = "box", fields: str = "uvwp") -> tuple[DataFrame, GridSpec]:
    """Atoms (step, atom, fields) of the filtered field, and their grid: the border pays for the filter and is thinner by its reach.

    The border holds all that a voxel of the atom asks for, so nothing is shuffled; what is left of it serves a kernel."""
    if width % 2 == 0 or width // 2 > g.halo:
        raise ValueError(f"an odd width of at most {2 * g.halo + 1} fits a border of {g.halo}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(i, 16) for b in batches for i in range(0, b.num_rows, 16)):  # few atoms at a time: arrays are large
            out = [batch.column("step"), batch.column("atom")]
            for f in fields:
                cubes = batch.column(f).flatten().to_numpy(zero_copy_only=False).astype(float).reshape((-1,) + (g.side,) * 3)
                flat = smoothed(cubes, width, kind).reshape(batch.num_rows, -1)
                ends = np.arange(batch.num_rows + 1, dtype=np.int32) * flat.shape[1]
                out.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(flat.ravel())))
            yield pa.RecordBatch.from_arrays(out, names=["step", "atom", *fields])

    schema = "step int, atom long, " + ", ".join(f"{f} array<double>" for f in fields)
    rows = atoms.select(F.col("step").cast("int").alias("step"), F.col("atom").cast("long").alias("atom"), *fields)
    return rows.mapInArrow(run, schema), replace(g, halo=g.halo - width // 2)


def spectral_gain(width: int, n: int) -> F.Column:
    """Factor of a wave under a box of width voxels in every direction, on the grid: the exact transform of the local box."""
    h = 2 * math.pi / n
    out = F.lit(1.0)
    for a in ("kx", "ky", "kz"):
        half = F.col(a) * h / 2
        out = out * F.when(F.col(a) == 0, 1.0).otherwise(F.sin(width * half) / (width * F.sin(half)))
    return out


def sharp_gain(cutoff: float) -> F.Column:
    """The all-space reference: waves up to a length pass."""
    return F.when(F.sqrt(F.col("kx") * F.col("kx") + F.col("ky") * F.col("ky") + F.col("kz") * F.col("kz")) <= cutoff, 1.0).otherwise(0.0)
