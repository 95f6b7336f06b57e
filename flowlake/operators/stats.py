"""Invariants, densities and differences of fields."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def invariants(grad: DataFrame) -> DataFrame:
    """q = -tr(A A) / 2 and r = -tr(A A A) / 3 of the gradient."""
    a = lambda i, j: F.col(f"a{i}{j}")
    r3 = (1, 2, 3)
    q = sum(a(i, j) * a(j, i) for i in r3 for j in r3) * -0.5
    r = sum(a(i, j) * a(j, k) * a(k, i) for i in r3 for j in r3 for k in r3) / -3.0
    return grad.select("pid", r.alias("r"), q.alias("q"))


def joint_pdf(rq: DataFrame, bins: int, r_span: float, q_span: float) -> DataFrame:
    """Counts and density over bins x bins cells of [-span, span); what lies outside falls into bins -1 and bins."""
    place = lambda c, span: F.greatest(F.lit(-1), F.least(F.lit(bins), F.floor((F.col(c) + span) / (2 * span / bins)))).cast("int")
    n = rq.select(place("r", r_span).alias("rbin"), place("q", q_span).alias("qbin")).groupBy("rbin", "qbin").agg(F.count(F.lit(1)).alias("n"))
    total = n.agg(F.sum("n").alias("total"))  # one row
    cell = (2 * r_span / bins) * (2 * q_span / bins)
    return n.join(F.broadcast(total), F.lit(True)).select("rbin", "qbin", "n", (F.col("n") / (F.col("total") * cell)).alias("pdf"))


def quadrants(rq: DataFrame) -> DataFrame:
    name = F.when((F.col("r") < 0) & (F.col("q") > 0), "stretching").when((F.col("r") >= 0) & (F.col("q") > 0), "compression").when(F.col("r") < 0, "strain_r_neg").otherwise("strain_r_pos")
    n = rq.groupBy(name.alias("quadrant")).agg(F.count(F.lit(1)).alias("n"))
    return n.join(F.broadcast(n.agg(F.sum("n").alias("total"))), F.lit(True)).select("quadrant", "n", (F.col("n") / F.col("total")).alias("share"))


def flow_scalars(grad: DataFrame) -> DataFrame:
    """Enstrophy, squared strain and divergence of the gradient."""
    a = lambda i, j: F.col(f"a{i}{j}")
    curl = [a(3, 2) - a(2, 3), a(1, 3) - a(3, 1), a(2, 1) - a(1, 2)]
    strain = sum(F.pow((a(i, j) + a(j, i)) / 2, F.lit(2.0)) for i in (1, 2, 3) for j in (1, 2, 3))
    return grad.select("pid", (sum(c * c for c in curl) / 2).alias("enstrophy"), strain.alias("strain2"), (a(1, 1) + a(2, 2) + a(3, 3)).alias("divergence"))


def flow_vectors(grad: DataFrame, viscosity: float) -> DataFrame:
    """Vorticity by component, and dissipation (twice the viscosity times the squared strain)."""
    a = lambda i, j: F.col(f"a{i}{j}")
    strain = sum(F.pow((a(i, j) + a(j, i)) / 2, F.lit(2.0)) for i in (1, 2, 3) for j in (1, 2, 3))
    return grad.select("pid", (a(3, 2) - a(2, 3)).alias("wx"), (a(1, 3) - a(3, 1)).alias("wy"), (a(2, 1) - a(1, 2)).alias("wz"), (2 * viscosity * strain).alias("dissipation"))


def normalised(rq: DataFrame, grad: DataFrame) -> DataFrame:
    """r and q in units of the mean squared strain (to the power 3/2 for r)."""
    mean = flow_scalars(grad).agg(F.avg("strain2").alias("s2"))  # one row
    return rq.join(F.broadcast(mean), F.lit(True)).select("pid", (F.col("r") / F.pow("s2", F.lit(1.5))).alias("r"), (F.col("q") / F.col("s2")).alias("q"))


def moments(values: DataFrame, by: list[str], field: str) -> DataFrame:
    """Size, mean, variance, skewness, kurtosis (over 3) and extremes of a field."""
    return values.groupBy(*by).agg(F.count(field).alias("n"), F.avg(field).alias("mean"), F.var_pop(field).alias("var"), F.skewness(field).alias("skewness"), F.kurtosis(field).alias("kurtosis"), F.min(field).alias("least"), F.max(field).alias("most"))


def histogram(values: DataFrame, by: list[str], field: str, bins: int, lo: float, hi: float) -> DataFrame:
    """Counts in bins of [lo, hi); what lies outside falls into bins -1 and bins."""
    place = F.greatest(F.lit(-1), F.least(F.lit(bins), F.floor((F.col(field) - lo) / ((hi - lo) / bins)))).cast("int")
    return values.groupBy(*by, place.alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def increments(voxels: DataFrame, n: int, r: int, powers: tuple[int, ...] = (1, 2, 3), axis: str = "x", field: str = "u") -> DataFrame:
    """Moments of the change of a field over r voxels along an axis: a join on the shifted key."""
    other = voxels.select("step", *[F.pmod(F.col(a) - r, F.lit(n)).cast("int").alias(a) if a == axis else F.col(a) for a in "xyz"], F.col(field).alias("u2"))
    d = voxels.join(other, ["step", "x", "y", "z"]).select((F.col("u2") - F.col(field)).alias("d"))
    row = F.explode(F.array(*[F.struct(F.lit(k).alias("order"), F.pow("d", F.lit(float(k))).alias("v")) for k in powers]))
    return d.select(row.alias("e")).groupBy("e.order").agg(F.count(F.lit(1)).alias("n"), F.avg("e.v").alias("moment")).select(F.lit(r).alias("r"), "order", "n", "moment")
