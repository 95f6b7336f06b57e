"""Interpolation and differentiation at points, beside the data or as a stencil join."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import contract, gather, nodes, weights
from ..plans.grid import GridSpec, kernel_fits, locate
from ..plans.lineage import cut

#: Points joined to one copy of an atom; an atom that is asked for more often is joined more than once.
CHUNK = 20_000
#: A batch of at most so many points is sent to the atoms (about 64 bytes each); larger ones are joined by exchange.
BROADCAST_POINTS = 200_000
GRADIENT = [f"a{i}{j}" for i in (1, 2, 3) for j in (1, 2, 3)]


def _eval(batches: Iterator[pa.RecordBatch], g: GridSpec, order: int, what: str) -> Iterator[pa.RecordBatch]:
    """Rows of (step, pts, fields): an atom with the points that ask for it."""
    for batch in (b.slice(i, 16) for b in batches for i in range(0, b.num_rows, 16)):  # few atoms at a time: arrays are large
        steps, pts = batch.column("step").to_numpy(zero_copy_only=False), batch.column("pts")
        flat, ends = pts.flatten(), np.concatenate([[0], np.cumsum(np.diff(pts.offsets.to_numpy()))])
        cols = {c: flat.field(c).to_numpy(zero_copy_only=False) for c in ("pid", "ix", "iy", "iz", "fx", "fy", "fz")}
        cubes = {f: batch.column(f).flatten().to_numpy(zero_copy_only=False).reshape((-1,) + (g.side,) * 3) for f in ("uvwp" if what == "value" else "uvw")}
        for k, step in enumerate(steps):
            p = {c: v[ends[k] : ends[k + 1]] for c, v in cols.items()}
            base = np.stack([p[f"i{a}"] % g.atom + g.halo for a in "xyz"], axis=1)
            fr = [p[f"f{a}"] for a in "xyz"]
            if order == 1:
                base = np.stack([b + (f >= 0.5) for b, f in zip(base.T, fr, strict=True)], axis=1)
            w0 = [weights(f, order) for f in fr]
            out = {"pid": p["pid"], "step": np.full(len(base), step, dtype=np.int32)}
            if what == "value":
                for f in "uvwp":
                    out[f] = contract(gather(cubes[f][k].astype(float), base, order), *w0)
            else:
                deriv = 1 if what == "gradient" else 2
                w1 = [weights(f, order, deriv) / g.h**deriv for f in fr]
                for i, f in enumerate("uvw", 1):
                    block = gather(cubes[f][k].astype(float), base, order)
                    parts = [contract(block, *[w1[a] if a == j else w0[a] for a in range(3)]) for j in range(3)]
                    if what == "gradient":
                        out |= {f"a{i}{j}": x for j, x in enumerate(parts, 1)}
                    else:
                        out[f"lap_{f}"] = sum(parts)
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in out.values()], names=list(out))


def _beside(points: DataFrame, atoms: DataFrame, g: GridSpec, order: int, what: str, columns: list[str]) -> DataFrame:
    """Points grouped by atom (in chunks) meet each atom once; the kernel runs where the atom is.

    A batch of up to BROADCAST_POINTS goes to the atoms, which then aren't moved. Located points are stored once: they
    are read more than once, and their address expressions stay out of later plans. A point whose step isn't stored, or
    without a position, gets nulls."""
    if not kernel_fits(order, g):
        raise ValueError(f"order {order} needs a border of {order // 2}; use the stencil join")
    asked = cut(locate(points, g))
    p = asked.withColumn("chunk", F.pmod(F.xxhash64("pid"), F.lit(1 << 20)))
    load = p.groupBy("step", "atom").agg(F.ceil(F.count(F.lit(1)) / CHUNK).alias("chunks"))
    p = p.join(load, ["step", "atom"]).withColumn("chunk", F.col("chunk") % F.col("chunks"))
    grouped = p.groupBy("step", "atom", "chunk").agg(F.collect_list(F.struct("pid", "ix", "iy", "iz", "fx", "fy", "fz")).alias("pts"))
    fields = "uvwp" if what == "value" else "uvw"
    if asked.limit(BROADCAST_POINTS + 1).count() <= BROADCAST_POINTS:
        grouped = F.broadcast(grouped)
    joined = atoms.select("step", "atom", *fields).join(grouped, ["step", "atom"]).select("step", "pts", *fields)
    got = joined.mapInArrow(lambda it: _eval(it, g, order, what), "pid long, step int, " + ", ".join(f"{c} double" for c in columns))
    return asked.select("pid", F.col("step").cast("int").alias("step")).join(got, ["pid", "step"], "left")


def lagrange(points: DataFrame, atoms: DataFrame, g: GridSpec, order: int = 6) -> DataFrame:
    """(pid, step, u, v, w, p) at points (pid, step, x, y, z); order 1 takes the nearest voxel."""
    return _beside(points, atoms, g, order, "value", list("uvwp"))


def gradient(points: DataFrame, atoms: DataFrame, g: GridSpec, order: int = 6) -> DataFrame:
    """(pid, step, a11 .. a33): row is the component, column the axis."""
    return _beside(points, atoms, g, order, "gradient", GRADIENT)


def laplacian(points: DataFrame, atoms: DataFrame, g: GridSpec, order: int = 6) -> DataFrame:
    return _beside(points, atoms, g, order, "laplacian", ["lap_u", "lap_v", "lap_w"])


#: Side of a brick: voxels held together without a border (a megabyte for four fields).
BRICK = 32
#: Points whose neighbourhoods are gathered at a time: they stay in a core's cache.
GATHER = 512


def _partial(batches: Iterator[pa.RecordBatch], g: GridSpec, side: int, order: int) -> Iterator[pa.RecordBatch]:
    """Rows of (step, bx, by, bz, pts, cells): what a brick's voxels add to the points whose stencils meet it."""
    s = nodes(order).astype(int)
    for batch in (b.slice(i, 1) for b in batches for i in range(b.num_rows)):
        step, corner = batch.column("step")[0].as_py(), [batch.column(f"b{a}")[0].as_py() * side for a in "xyz"]
        pts, cells = batch.column("pts").flatten(), batch.column("cells").flatten()
        at = cells.field("cell").to_numpy(zero_copy_only=False)
        cubes = np.zeros((5, side**3))
        cubes[4, at] = 1.0  # voxels that exist
        for k, f in enumerate("uvwp"):
            np.add.at(cubes[k], at, cells.field(f).fill_null(0.0).to_numpy(zero_copy_only=False))
        cubes = cubes.reshape(5, side, side, side)
        p = {c: pts.field(c).to_numpy(zero_copy_only=False) for c in ("pid", *[f"{k}{a}" for k in "if" for a in "xyz"])}
        for lo in range(0, len(p["pid"]), GATHER):
            part, index, w = slice(lo, lo + GATHER), [], []
            for a, c in zip("xyz", corner, strict=True):
                i = (p[f"i{a}"][part, None] + s) % g.n - c
                inside = (i >= 0) & (i < side)
                index.append(np.where(inside, i, 0))
                w.append((weights(p[f"f{a}"][part], order) * inside, inside.astype(float)))
            i, j, k = index
            around = [c[i[:, :, None, None], j[:, None, :, None], k[:, None, None, :]] for c in (cubes[:4] if len(at) == side**3 else cubes)]
            some = np.full(len(i), True) if len(around) == 4 else contract(around[4], *[x for _, x in w]) > 0
            out = [contract(block, *[x for x, _ in w])[some] for block in around[:4]]
            yield pa.RecordBatch.from_arrays([pa.array(p["pid"][part][some]), pa.array(np.full(some.sum(), step, dtype=np.int32)), *map(pa.array, out)], names=["pid", "step", *"uvwp"])


def lagrange_stencil(points: DataFrame, voxels: DataFrame, g: GridSpec, order: int = 6) -> DataFrame:
    """The way without borders, in double precision: voxels lie in bricks, a point goes to every brick that its order**3 voxels
    meet (one to eight where a brick is as wide as the kernel), and the bricks' shares of its sum are added."""
    side = min(BRICK, g.n)
    cells = F.collect_list(F.struct(F.expr(f"cast((x % {side} * {side} + y % {side}) * {side} + z % {side} as int)").alias("cell"), *[F.col(f).cast("double").alias(f) for f in "uvwp"]))  # side**3 at most
    bricks = voxels.groupBy(F.col("step").cast("int").alias("step"), *[F.expr(f"cast({a} div {side} as int)").alias(f"b{a}") for a in "xyz"]).agg(cells.alias("cells"))
    p = locate(points, g).select("pid", F.col("step").cast("int").alias("step"), *[f"{k}{a}" for k in "if" for a in "xyz"])
    for a in "xyz":
        met = F.array(*[F.floor(F.pmod(F.col(f"i{a}") + int(s), F.lit(g.n)) / side).cast("int") for s in nodes(order)])
        p = p.withColumn(f"b{a}", F.explode(F.array_distinct(met)))
    keys = ["step", "bx", "by", "bz"]
    p = cut(p.where("fx is not null and fy is not null and fz is not null").withColumn("chunk", F.pmod(F.xxhash64("pid"), F.lit(1 << 20))))
    load = p.groupBy(*keys).agg(F.ceil(F.count(F.lit(1)) / CHUNK).alias("chunks"))
    p = p.join(load, keys).withColumn("chunk", F.col("chunk") % F.col("chunks"))
    pts = F.collect_list(F.struct("pid", *[f"{k}{a}" for k in "if" for a in "xyz"]))  # about CHUNK
    joined = p.groupBy(*keys, "chunk").agg(pts.alias("pts")).join(bricks, keys).select(*keys, "pts", "cells")
    got = joined.mapInArrow(lambda it: _partial(it, g, side, order), "pid long, step int, u double, v double, w double, p double")
    return got.groupBy("pid", "step").agg(*[F.sum(f).alias(f) for f in "uvwp"])


def _errors(batches: Iterator[pa.RecordBatch], g: GridSpec, orders: list[int], exact: Callable) -> Iterator[pa.RecordBatch]:
    """Rows of (pts, u, v, w): sums of squares over an atom's points, one row for each kernel and for values and gradients."""
    for batch in (b.slice(i, 1) for b in batches for i in range(b.num_rows)):
        flat = batch.column("pts").flatten()
        cols = {c: flat.field(c).to_numpy(zero_copy_only=False) for c in ("ix", "iy", "iz", "fx", "fy", "fz")}
        cubes = [batch.column(f).flatten().to_numpy(zero_copy_only=False).reshape((g.side,) * 3).astype(float) for f in "uvw"]
        sums: dict[tuple[str, int], np.ndarray] = {}
        for lo in range(0, len(flat), GATHER):
            p = {c: v[lo : lo + GATHER] for c, v in cols.items()}
            fr = [p[f"f{a}"] for a in "xyz"]
            base = np.stack([p[f"i{a}"] % g.atom + g.halo for a in "xyz"], axis=1)
            values, slopes = exact(np.stack([(p[f"i{a}"] + p[f"f{a}"]) * g.h for a in "xyz"], axis=1))
            for q in orders:
                w0, w1 = [weights(f, q) for f in fr], [weights(f, q, 1) / g.h for f in fr]
                for i, cube in enumerate(cubes):
                    block = gather(cube, base, q)
                    for what, want, got in (("value", values[:, i], contract(block, *w0)), *[("gradient", slopes[:, i, j], contract(block, *[w1[a] if a == j else w0[a] for a in range(3)])) for j in range(3)]):
                        sums[what, q] = sums.get((what, q), 0.0) + np.array([((got - want) ** 2).sum(), (want**2).sum()])
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in sums]), pa.array([q for _, q in sums], pa.int32()), *[pa.array([v[k] for v in sums.values()], pa.float64()) for k in (0, 1)]], names=["what", "kernel", "e", "b"])


def errors(points: DataFrame, atoms: DataFrame, g: GridSpec, orders: list[int], exact: Callable) -> DataFrame:
    """(what, kernel, rel_rms) of interpolated values and gradients at all points (pid, step, x, y, z) against exact(places) -> (values
    [n, 3], slopes [n, component, axis]). Squares are summed where the atom is: no point's values are stored, and points move once."""
    if not all(kernel_fits(q, g) for q in orders):
        raise ValueError("a kernel is wider than the border")
    p = locate(points, g).select("step", "atom", "ix", "iy", "iz", "fx", "fy", "fz", F.pmod(F.xxhash64("pid"), F.lit(1 << 20)).alias("chunk"))
    load = p.groupBy("step", "atom").agg(F.ceil(F.count(F.lit(1)) / CHUNK).alias("chunks"))
    p = p.join(F.broadcast(load) if load.limit(100_001).count() <= 100_000 else load, ["step", "atom"]).withColumn("chunk", F.col("chunk") % F.col("chunks"))
    grouped = p.groupBy("step", "atom", "chunk").agg(F.collect_list(F.struct("ix", "iy", "iz", "fx", "fy", "fz")).alias("pts"))
    joined = atoms.select("step", "atom", *"uvw").join(grouped, ["step", "atom"]).select("pts", *"uvw")
    got = joined.mapInArrow(lambda it: _errors(it, g, orders, exact), "what string, kernel int, e double, b double")
    return got.groupBy("what", "kernel").agg(F.sqrt(F.sum("e") / F.sum("b")).alias("rel_rms"))
