"""Bit-interleaved addresses as native column expressions: nothing here leaves generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Bits of an axis: sides up to 65 536, sixteen times the largest grid foreseen.
AXIS_BITS = 16
# Masks that spread the bits of an axis to every third place, and to every second.
_SPREAD3 = ((32, 0x1F00000000FFFF), (16, 0x1F0000FF0000FF), (8, 0x100F00F00F00F00F), (4, 0x10C30C30C30C30C3), (2, 0x1249249249249249))
_SPREAD2 = ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555))


def _long(v: int) -> Column:
    return F.lit(v).cast("long")


def _spread(c: Column, steps) -> Column:
    """The copy shifted by s and the number itself share no bits, so times 2**s + 1 is both: the expression names its
    operand once, and plans over addresses stay small."""
    c = c.cast("long")
    for shift, mask in steps:
        if shift <= AXIS_BITS:
            c = (c * _long((1 << shift) + 1)).bitwiseAND(_long(mask))
    return c


def _spread2(c: Column) -> Column:
    """In a plane the copies overlap before the mask, so they are joined bit by bit."""
    c = c.cast("long")
    for shift, mask in _SPREAD2:
        c = c.bitwiseOR(F.shiftleft(c, shift)).bitwiseAND(_long(mask))
    return c


def _gather(c: Column, steps, last: int) -> Column:
    c = c.bitwiseAND(_long(steps[-1][1]))
    masks = [m for _, m in steps[:-1]][::-1] + [last]
    for (shift, _), mask in zip(steps[::-1], masks, strict=True):
        c = c.bitwiseOR(F.shiftrightunsigned(c, shift)).bitwiseAND(_long(mask))
    return c


def morton3(x: Column, y: Column, z: Column) -> Column:
    """x on the highest bit of each triple, z on the lowest."""
    return F.shiftleft(_spread(x, _SPREAD3), 2).bitwiseOR(F.shiftleft(_spread(y, _SPREAD3), 1)).bitwiseOR(_spread(z, _SPREAD3))


def morton2(x: Column, z: Column) -> Column:
    """z on the higher bit of each pair, x on the lower."""
    return F.shiftleft(_spread2(z), 1).bitwiseOR(_spread2(x))


def unmorton3(code: Column) -> Column:
    get = lambda by: _gather(F.shiftrightunsigned(code, by), _SPREAD3, 0x1FFFFF)
    return F.struct(get(2).alias("x"), get(1).alias("y"), get(0).alias("z"))


def row_major(x: Column, y: Column, z: Column, n: int) -> Column:
    return (x.cast("long") * n + y) * n + z


def col_major(x: Column, y: Column, z: Column, n: int) -> Column:
    return (z.cast("long") * n + y) * n + x


def prefix(atom: Column, k: int) -> Column:
    """Logical cube of side 2**k atoms."""
    return F.shiftright(atom, 3 * k)


def split(code: Column, atom_bits: int, partition_bits: int) -> Column:
    """Node partition (high), atom in the partition (mid), voxel in the atom (low); bits are per axis."""
    atom = F.shiftright(code, 3 * atom_bits)
    mid = partition_bits - atom_bits
    return F.struct(F.shiftright(atom, 3 * mid).alias("hi"), atom.bitwiseAND(_long((1 << 3 * mid) - 1)).alias("mid"), code.bitwiseAND(_long((1 << 3 * atom_bits) - 1)).alias("lo"))
