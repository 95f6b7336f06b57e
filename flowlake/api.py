"""What a user of the stored history calls: values, batches of a step, whole experiments."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import interpolate as I
from .operators import stats, tracking
from .plans.grid import GridSpec


def route_one(g: GridSpec, step: int, place: tuple[float, float, float], nodes: int) -> int:
    """The node that holds a place at a step, worked out without a directory's look-up; the same key places atoms."""
    size = float(g.extent or g.n)
    cells = [int((c % size) / g.h) // (g.partition or g.n) for c in place]
    bits = range((g.n // (g.partition or g.n)).bit_length() - 1)
    prefix = sum(((c >> b) & 1) << (3 * b + 2 - k) for k, c in enumerate(cells) for b in bits)
    return (step // g.span * (g.n // (g.partition or g.n)) ** 3 + prefix) % nodes


def publish(spark: SparkSession, atoms: DataFrame, g: GridSpec, points: DataFrame, step: int, order: int) -> None:
    """Views for SQL users: flow_velocity, flow_pressure and flow_gradient at points (pid, x, y, z) of a step."""
    get_velocity(atoms, g, step, order, points).createOrReplaceTempView("flow_velocity")
    get_pressure(atoms, g, step, order, points).createOrReplaceTempView("flow_pressure")
    get_velocity_gradient(atoms, g, step, order, points).createOrReplaceTempView("flow_gradient")


def _at(points: DataFrame, step: int) -> DataFrame:
    return points.withColumn("step", F.lit(step))


def get_values(atoms: DataFrame, g: GridSpec, step: int, order: int, points: DataFrame) -> DataFrame:
    return I.lagrange(_at(points, step), atoms, g, order)


def get_velocity(atoms: DataFrame, g: GridSpec, step: int, order: int, points: DataFrame) -> DataFrame:
    return get_values(atoms, g, step, order, points).select("pid", "step", "u", "v", "w")


def get_pressure(atoms: DataFrame, g: GridSpec, step: int, order: int, points: DataFrame) -> DataFrame:
    return get_values(atoms, g, step, order, points).select("pid", "step", "p")


def get_velocity_gradient(atoms: DataFrame, g: GridSpec, step: int, order: int, points: DataFrame) -> DataFrame:
    return I.gradient(_at(points, step), atoms, g, order)


def run_tracking(atoms: DataFrame, g: GridSpec, start: DataFrame, steps: int, dt: float, order: int = 6, backward: bool = False) -> DataFrame:
    s = -1 if backward else 1
    return tracking.track(start, atoms, g, steps, tracking.ab2(s * dt, g.extent or g.n), order, s)


def run_rq_pdf(atoms: DataFrame, g: GridSpec, points: DataFrame, order: int, bins: int, r_span: float, q_span: float) -> DataFrame:
    return stats.joint_pdf(stats.invariants(I.gradient(points, atoms, g, order)), bins, r_span, q_span)


def velocity_matrix(spark: SparkSession, atoms: DataFrame, g: GridSpec, step: int, order: int, points: np.ndarray) -> np.ndarray:
    """N x 3 positions in, N x 3 velocities out, in order; for batches that fit the client."""
    p = spark.createDataFrame(pd.DataFrame({"pid": np.arange(len(points)), **{a: points[:, k] for k, a in enumerate("xyz")}}))
    got = get_velocity(atoms, g, step, order, p).toPandas().set_index("pid").sort_index()
    return got.loc[np.arange(len(points)), ["u", "v", "w"]].to_numpy()


def level_cost(requests: DataFrame, steps: int) -> DataFrame:
    """Requests that an experiment sends, by the level of the interface it uses."""
    n = requests.agg(F.count(F.lit(1)).alias("n"))
    rows = F.array(*[F.struct(F.lit(k).alias("level"), c.cast("long").alias("requests")) for k, c in (("values", F.col("n") * steps), ("batch", F.lit(steps)), ("experiment", F.lit(1)))])
    return n.select(F.explode(rows).alias("e")).select("e.*")
