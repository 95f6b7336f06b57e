"""The grid: sides, borders, and where a position lies."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.addressing import morton3


@dataclass(frozen=True)
class GridSpec:
    """Sides in voxels (powers of two but for the halo), steps kept together, and the box's length."""

    n: int
    atom: int
    halo: int = 4
    partition: int = 0
    span: int = 8
    extent: float = 0.0

    def __post_init__(self) -> None:
        for name, side in (("n", self.n), ("atom", self.atom), ("partition", self.partition or self.n)):
            if side < 1 or side & (side - 1):
                raise ValueError(f"{name} = {side} is no power of two")
        if self.n > 1 << 16:
            raise ValueError(f"n = {self.n} is over {1 << 16}, the most that an address holds")
        if not self.atom <= (self.partition or self.n) <= self.n or not 0 <= self.halo <= self.atom or self.span < 1:
            raise ValueError("atom <= partition <= n, 0 <= halo <= atom and span >= 1 must hold")

    @property
    def h(self) -> float:
        return (self.extent or self.n) / self.n

    @property
    def side(self) -> int:
        """Stored side of an atom."""
        return self.atom + 2 * self.halo

    @property
    def atom_bits(self) -> int:
        return self.atom.bit_length() - 1

    @property
    def levels(self) -> int:
        """Octal digits of an atom's code."""
        return (self.n // self.atom).bit_length() - 1


def kernel_fits(order: int, g: GridSpec) -> bool:
    """A kernel of this width stays in one bordered atom wherever its centre lies."""
    return order <= 2 * g.halo


def cell(x: Column, g: GridSpec) -> tuple[Column, Column]:
    """Voxel below a coordinate in the periodic box, and the fraction to the next."""
    s = F.pmod(x, F.lit(float(g.extent or g.n))) / F.lit(g.h)
    i = F.floor(s)
    return F.pmod(i, F.lit(g.n)).cast("int"), s - i


def locate(points: DataFrame, g: GridSpec) -> DataFrame:
    """points with voxel ix, iy, iz, fractions fx, fy, fz, voxel code and atom code."""
    for a in "xyz":
        i, f = cell(F.col(a), g)
        points = points.withColumn(f"i{a}", i).withColumn(f"f{a}", f)
    code = morton3(F.col("ix"), F.col("iy"), F.col("iz"))
    return points.withColumn("code", code).withColumn("atom", F.shiftright("code", 3 * g.atom_bits))
