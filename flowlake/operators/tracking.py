"""Particles advanced through stored steps, in either direction of time."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator
from dataclasses import replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import contract, gather, weights
from ..plans.grid import GridSpec, locate
from ..plans.lineage import cut, scratch
from .interpolate import lagrange


def euler(dt: float, extent: float) -> Callable[[DataFrame], DataFrame]:
    return lambda p: p.withColumns({a: F.pmod(F.col(a) + dt * F.col(v), F.lit(float(extent))) for a, v in zip("xyz", "uvw", strict=True)} | {f"p{v}": F.col(v) for v in "uvw"})


def ab2(dt: float, extent: float) -> Callable[[DataFrame], DataFrame]:
    """Two-step scheme with the velocity before (columns pu, pv, pw; null: a first-order step)."""
    move = lambda v: dt * (1.5 * F.col(v) - 0.5 * F.coalesce(F.col(f"p{v}"), F.col(v)))
    return lambda p: p.withColumns({a: F.pmod(F.col(a) + move(v), F.lit(float(extent))) for a, v in zip("xyz", "uvw", strict=True)} | {f"p{v}": F.col(v) for v in "uvw"})


def inertial(dt: float, extent: float, lag: float) -> Callable[[DataFrame], DataFrame]:
    """Particles with mass: the own velocity relaxes to the flow's within a lag (columns pu, pv, pw)."""
    own = lambda v: F.coalesce(F.col(f"p{v}"), F.lit(0.0)) + dt / lag * (F.col(v) - F.coalesce(F.col(f"p{v}"), F.lit(0.0)))
    return lambda p: p.withColumns({f"_{v}": own(v) for v in "uvw"}).withColumns({a: F.pmod(F.col(a) + dt * F.col(f"_{v}"), F.lit(float(extent))) for a, v in zip("xyz", "uvw", strict=True)} | {f"p{v}": F.col(f"_{v}") for v in "uvw"}).drop("_u", "_v", "_w")


def track(start: DataFrame, atoms: DataFrame, g: GridSpec, steps: int, advance: Callable[[DataFrame], DataFrame], order: int = 6, direction: int = 1, period: int | None = None, velocity: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """(pid, step, x, y, z) of start points (pid, step, x, y, z) and of every step after (direction -1: before).

    Each step is one batch; its result goes through the checkpoint folder, so that plans stay those of one step. With a
    period the stored steps are run through again and again; without, positions after the last stored step are null. velocity replaces the interpolation of stored atoms.
    """
    stored = (lambda s: s) if period is None else (lambda s: F.pmod(s, F.lit(period)))
    now = start.select("pid", "step", "x", "y", "z", *[F.lit(None).cast("double").alias(f"p{v}") for v in "uvw"])
    out = now.select("pid", "step", "x", "y", "z")
    for _ in range(steps):
        asked = now.select("pid", stored(F.col("step")).alias("step"), "x", "y", "z")
        vel = (velocity(asked) if velocity else lagrange(asked, atoms, g, order)).drop("p", "step")
        now = advance(now.join(vel, "pid")).select("pid", (F.col("step") + direction).alias("step"), "x", "y", "z", "pu", "pv", "pw")
        now = cut(now)  # it is read three times by the next step
        out = out.unionByName(now.select("pid", "step", "x", "y", "z"))
    return out


def sweep(start: DataFrame, atoms: DataFrame, g: GridSpec, steps: int, dts: list[float], order: int = 6) -> DataFrame:
    """All parameters in one pass: points are tagged by parameter, each batch carries all."""
    rows = start.sparkSession.createDataFrame([(i, float(d)) for i, d in enumerate(dts)], "param int, dt double")
    k = len(dts)
    p = start.join(F.broadcast(rows), F.lit(True))
    now = p.select((F.col("pid") * k + F.col("param")).alias("pid"), "step", "x", "y", "z", "dt")
    for _ in range(steps):
        now = cut(now)
        vel = lagrange(now, atoms, g, order).drop("p")
        now = now.join(vel, ["pid", "step"]).select("pid", (F.col("step") + 1).alias("step"), *[F.pmod(F.col(a) + F.col("dt") * F.col(v), F.lit(float(g.extent or g.n))).alias(a) for a, v in zip("xyz", "uvw", strict=True)], "dt")
    return now.select(F.expr(f"pid div {k}").alias("pid"), F.expr(f"cast(pid % {k} as int)").alias("param"), "step", "x", "y", "z")


#: Particles that the client holds at a time. The driver's JVM holds several copies of what a message sends.
CLIENT_ROWS = 100_000


def client_pieces(start: DataFrame, atoms: DataFrame, g: GridSpec, steps: int, dt: float, counters: dict[str, int], order: int = 6) -> Iterator[pd.DataFrame]:
    """The loop at the client: each step's velocities come out, new positions go in. Gives the last positions, piece by piece.

    A step is one request, sent and answered in messages of about CLIENT_ROWS particles; the positions of the others wait in
    files of the client, so its memory does not grow with the particles. counters gets the round trips and the rows moved."""
    spark, where = start.sparkSession, scratch(start.sparkSession)
    pieces = max(1, -(-start.count() // CLIENT_ROWS))
    place = "pid long, step int, x double, y double, z double"

    def keep(df: DataFrame, name: str) -> None:
        df.withColumn("piece", F.pmod(F.xxhash64("pid"), F.lit(pieces)).cast("int")).write.partitionBy("piece").parquet(f"{where}/{name}")

    def fetch(name: str, schema: str, k: int) -> pd.DataFrame:
        return spark.read.schema(f"{schema}, piece int").parquet(f"{where}/{name}").where(F.col("piece") == k).drop("piece").toArrow().to_pandas()

    keep(start.select("pid", F.col("step").cast("int").alias("step"), "x", "y", "z"), "start")
    with tempfile.TemporaryDirectory(prefix="client-") as own:
        for k in range(pieces):
            fetch("start", place, k).to_parquet(f"{own}/{k}")
        moved = 0
        for s in range(steps):
            for k in range(pieces):
                now = pa.Table.from_pandas(pd.read_parquet(f"{own}/{k}"), preserve_index=False)
                spark.createDataFrame(now).write.parquet(f"{where}/ask{s}/piece={k}")
                moved += now.num_rows
            asked = spark.read.schema(f"{place}, piece int").parquet(f"{where}/ask{s}").drop("piece")
            keep(lagrange(asked, atoms, g, order).select("pid", "step", *"uvw"), f"answer{s}")
            for k in range(pieces):
                vel = fetch(f"answer{s}", "pid long, step int, u double, v double, w double", k)
                moved += len(vel)
                j = pd.read_parquet(f"{own}/{k}").merge(vel, on=["pid", "step"])
                new = {a: np.mod(j[a] + dt * j[v], float(g.extent or g.n)) for a, v in zip("xyz", "uvw", strict=True)}
                pd.DataFrame({"pid": j.pid, "step": (j.step + 1).astype("int32"), **new}).to_parquet(f"{own}/{k}")
        counters |= {"round_trips": 2 * steps, "rows_moved": moved}
        for k in range(pieces):
            yield pd.read_parquet(f"{own}/{k}")


def loop_client(start: DataFrame, atoms: DataFrame, g: GridSpec, steps: int, dt: float, order: int = 6) -> tuple[pd.DataFrame, dict[str, int]]:
    """All last positions of client_pieces in one frame, for sets that fit the client."""
    counters: dict[str, int] = {}
    return pd.concat(list(client_pieces(start, atoms, g, steps, dt, counters, order)), ignore_index=True), counters


def loop_mediator(start: DataFrame, atoms: DataFrame, g: GridSpec, steps: int, dt: float, order: int = 6) -> DataFrame:
    """The loop at the driver over distributed points: one batch a step, nothing leaves the cluster."""
    t = track(start, atoms, g, steps, euler(dt, g.extent or g.n), order)
    last = start.agg(F.max("step").alias("s"))
    return t.join(F.broadcast(last), F.col("step") == F.col("s") + steps).drop("s")


#: Particles of a region that one task advances, and how many are moved at a time.
PARTICLES = 50_000
TURN = 512
#: Bytes of a region's fields of all steps, in double precision.
REGION_BYTES = 32 << 20


def regions(atoms: DataFrame, g: GridSpec, steps: int) -> tuple[DataFrame, GridSpec]:
    """(step, region, u, v, w): atoms put together to the largest cubes, with the atoms' border around, whose fields of all steps
    stay under REGION_BYTES; and the grid whose atoms they are."""
    k = g.levels
    while k and steps * 24 * ((g.atom << k) + 2 * g.halo) ** 3 > REGION_BYTES:
        k -= 1
    wide = replace(g, atom=g.atom << k, partition=max(g.partition or g.n, g.atom << k))
    a = atoms.select(F.col("step").cast("int").alias("step"), F.shiftright("atom", 3 * k).alias("region"), "atom", *"uvw")
    if not k:
        return a.drop("atom"), wide

    def join(rows: pd.DataFrame) -> pd.DataFrame:
        cubes = np.zeros((3, wide.side, wide.side, wide.side), dtype=np.float32)
        for r in rows.itertuples(index=False):
            x, y, z = ((v % (1 << k)) * g.atom for v in corner(r.atom))
            for cube, f in zip(cubes, (r.u, r.v, r.w), strict=True):
                cube[x : x + g.side, y : y + g.side, z : z + g.side] = np.asarray(f).reshape((g.side,) * 3)
        return pd.DataFrame({"step": [rows["step"].iloc[0]], "region": [rows["region"].iloc[0]], **{f: [c.ravel()] for f, c in zip("uvw", cubes, strict=True)}})

    return cut(a.groupBy("step", "region").applyInPandas(join, "step int, region long, u array<float>, v array<float>, w array<float>")), wide


def corner(code: int) -> list[int]:
    """x, y, z of an atom's code."""
    return [sum(((code >> (3 * b + s)) & 1) << b for b in range(16)) for s in (2, 1, 0)]


def loop_database(start: DataFrame, atoms: DataFrame, g: GridSpec, steps: int, dt: float, order: int = 6, period: int | None = None, counters: dict[str, int] | None = None) -> DataFrame:
    """The loop beside the data: a task holds a region (atoms put together, of all steps) and advances its particles while they stay in it.

    A particle that leaves its region goes on in a next pass, at its new one; passes end when all have finished. Particles
    of a region come in parts of PARTICLES, so a hot one is several tasks. counters gets the passes and the rows that left.
    """
    extent = float(g.extent or g.n)
    goal = start.agg(F.max("step")).first()[0]
    if goal is None:
        return start.select("pid", "step", "x", "y", "z")
    goal += steps
    columns = ["pid", "step", "x", "y", "z"]
    held, g = regions(atoms, g, atoms.select("step").distinct().count())

    def run(pts: pd.DataFrame, cubes: pd.DataFrame) -> pd.DataFrame:
        if not len(pts):
            return pts[columns]
        here_is = np.array(corner(int(pts["atom"].iloc[0])))
        field = {int(r.step): [np.asarray(getattr(r, f), dtype=float).reshape((g.side,) * 3) for f in "uvw"] for r in cubes.itertuples(index=False)}
        step, at = pts["step"].to_numpy().copy(), np.mod(pts[list("xyz")].to_numpy(), extent)
        for lo in range(0, len(pts), TURN):
            live = np.arange(lo, min(lo + TURN, len(pts)))
            while len(live):
                s = at[live] / g.h
                low = np.floor(s).astype(int)
                here = (low % g.n // g.atom == here_is).all(axis=1) & (step[live] < goal)
                live, s, low = live[here], s[here], low[here]
                for k in np.unique(step[live]):
                    some = step[live] == k
                    cube = field.get(int(k) if period is None else int(k) % period)
                    if cube is None:
                        at[live[some]] = np.nan
                        continue
                    w = [weights(s[some, a] - low[some, a], order) for a in range(3)]
                    base = low[some] % g.n % g.atom + g.halo
                    vel = np.stack([contract(gather(c, base, order), *w) for c in cube], axis=1)
                    at[live[some]] = np.mod(at[live[some]] + dt * vel, extent)
                step[live] += 1
                lost = np.isnan(at[live]).any(axis=1)
                step[live[lost]] = goal
        return pd.DataFrame({"pid": pts["pid"].to_numpy(), "step": step, **{a: at[:, k] for k, a in enumerate("xyz")}})

    now, finished, passes, left = start.select(*columns), None, 0, 0
    while True:
        pts = locate(now, g).select(*columns, "atom")
        load = cut(pts.groupBy("atom").agg(F.ceil(F.count(F.lit(1)) / PARTICLES).cast("int").alias("parts")))
        pts = pts.join(load, "atom").withColumn("part", F.pmod(F.xxhash64("pid"), F.col("parts")).cast("int"))
        # Only regions with particles, once a part.
        copies = load.select("atom", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
        cubes = held.withColumnRenamed("region", "atom").join(F.broadcast(copies) if copies.count() <= 100_000 else copies, "atom")
        got = cut(pts.groupBy("atom", "part").cogroup(cubes.groupBy("atom", "part")).applyInPandas(run, "pid long, step int, x double, y double, z double"))
        done = got.where(F.col("step") >= goal)
        finished = done if finished is None else finished.unionByName(done)
        now = got.where(F.col("step") < goal)
        passes += 1
        rest = now.count()
        left += rest
        if not rest:
            break
    if counters is not None:
        counters |= {"round_trips": 1, "passes": passes, "rows_moved": left}
    return finished
