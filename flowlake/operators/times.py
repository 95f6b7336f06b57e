"""Between stored steps and across them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans.grid import GridSpec
from .interpolate import lagrange

#: Weights of the steps around a time, by kind: (offset, weight of the fraction t).
KINDS = {
    "linear": [(0, lambda t: 1 - t), (1, lambda t: t)],
    # The cubic through four steps that is smooth across steps (slopes by central differences).
    "cubic": [
        (-1, lambda t: ((2.0 - t) * t - 1.0) * t / 2),
        (0, lambda t: ((3.0 * t - 5.0) * t) * t / 2 + 1.0),
        (1, lambda t: ((4.0 - 3.0 * t) * t + 1.0) * t / 2),
        (2, lambda t: (t - 1.0) * t * t / 2),
    ],
}


def between(points: DataFrame, atoms: DataFrame, g: GridSpec, last: int, kind: str = "linear", order: int = 4) -> DataFrame:
    """(pid, u, v, w, p) at points (pid, step, ft, x, y, z): ft of the way from a step to the next; steps beyond the ends count as the ends."""
    each = F.array(*[F.struct(F.greatest(F.lit(0), F.least(F.lit(last), F.col("step") + o)).cast("int").alias("s"), w(F.col("ft")).alias("c")) for o, w in KINDS[kind]])
    asked = points.select("pid", F.explode(each).alias("e"), "x", "y", "z").select("pid", F.col("e.s").alias("step"), "x", "y", "z", "e.c")
    once = asked.groupBy("pid", "step", "x", "y", "z").agg(F.sum("c").alias("c"))
    got = lagrange(once, atoms, g, order).join(once.select("pid", "step", "c"), ["pid", "step"])
    return got.groupBy("pid").agg(*[F.sum(F.col("c") * F.col(f)).alias(f) for f in "uvwp"])


def derivative(voxels: DataFrame, field: str = "u", scheme: str = "central", dt: float = 1.0) -> DataFrame:
    """(step, x, y, z, d): difference quotient over stored steps, where the steps it needs are stored; one pass, by voxel."""
    w = W.partitionBy("x", "y", "z").orderBy("step")
    here = lambda by, c: F.lead(c, by).over(w) if by > 0 else F.lag(c, -by).over(w)

    def at(by: int) -> Column:
        return F.when(here(by, "step") == F.col("step") + by, here(by, field))

    quotient = (at(1) - at(-1)) / (2 * dt) if scheme == "central" else (at(1) - F.col(field)) / dt
    return voxels.select("step", "x", "y", "z", quotient.alias("d")).where("d is not null")


def lagged(voxels: DataFrame, lags: tuple[int, ...], field: str = "u") -> DataFrame:
    """(lag, n, moment): mean square of the change over a number of steps, all lags in one pass."""
    w = W.partitionBy("x", "y", "z").orderBy("step")
    changes = voxels.select(*[F.when(F.lead("step", k).over(w) == F.col("step") + k, F.lead(field, k).over(w) - F.col(field)).alias(f"d{k}") for k in lags])
    rows = F.array(*[F.struct(F.lit(k).alias("lag"), F.col(f"d{k}").alias("d")) for k in lags])
    return changes.select(F.explode(rows).alias("e")).where("e.d is not null").groupBy("e.lag").agg(F.count(F.lit(1)).alias("n"), F.avg(F.pow("e.d", F.lit(2.0))).alias("moment"))
