"""Interpolation, gradients, filters and statistics."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from ..operators import atoms as at
from ..operators import filters as FI
from ..operators import interpolate as I
from ..operators import stats as ST
from ..operators import times as TI
from ..operators.schedule import order as scheduled
from ..plans.grid import GridSpec, locate
from ..plans.lineage import cut
from ..sources import tables as T
from . import sql as S
from .registry import ORACLES, query

WAVE_N = 16


def tally_grid(n: int) -> GridSpec:
    return GridSpec(n, 4, 4, 8, 2)


def tally_atoms(spark, d):
    n = T.side(spark, d)
    return cut(at.build(T.tally_voxels(spark, d, n), tally_grid(n))), tally_grid(n)


def rounded(df, *columns, digits=6):
    return df.select(*[(F.round(c, digits) + 0.0).alias(c) if c in columns else F.col(c) for c in df.columns])


def flagship(spark, d):
    """Order-6 velocities at the orders' points, requested along the curve."""
    stored, g = tally_atoms(spark, d)
    points = scheduled(locate(T.order_points(spark, d, g.n), g)).select("pid", "step", "x", "y", "z")
    return rounded(I.lagrange(points, stored, g, 6), *"uvwp")


def _interp(order):
    def run(spark, d):
        stored, g = tally_atoms(spark, d)
        return rounded(I.lagrange(T.order_points(spark, d, g.n), stored, g, order), *"uvwp")

    return run


for _name, _order in (("interp_nearest", 1), ("interp_linear", 2), ("interp_lag4", 4), ("interp_lag6", 6), ("interp_lag8", 8)):
    query(_name, f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', _order)} {S.values()}")(_interp(_order))


@query("interp_stencil8", f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 8)} {S.values()}")
def interp_stencil8(spark, d):
    n = T.side(spark, d)
    return rounded(I.lagrange_stencil(T.order_points(spark, d, n), T.tally_voxels(spark, d, n), tally_grid(n), 8), *"uvwp")


_FT = "pid % 10 / 10.0"


@query("interp_time", f"WITH {S.VOXELS}, {S.order_points()}, twice AS (SELECT pid, step, x, y, z FROM pts UNION SELECT pid, least(step + 1, 6) AS step, x, y, z FROM pts), {S.stencil('twice', 4)}, val AS ({S.values(digits=None)}) SELECT pts.pid, " + ", ".join(f"round((1 - pts.{_FT}) * a.{f} + (pts.{_FT}) * b.{f}, 6) + 0.0 AS {f}" for f in "uvwp") + " FROM pts JOIN val a ON a.pid = pts.pid AND a.step = pts.step JOIN val b ON b.pid = pts.pid AND b.step = least(pts.step + 1, 6)")
def interp_time(spark, d):
    stored, g = tally_atoms(spark, d)
    p = T.order_points(spark, d, g.n).withColumn("ft", F.col("pid") % 10 / 10.0)
    return rounded(TI.between(p, stored, g, T.STEPS - 1), *"uvwp")


@query("time_derivative", f"WITH {S.VOXELS} SELECT a.step, a.x, a.y, a.z, (b.u - c.u) / 2 AS dudt FROM voxels a JOIN voxels b ON b.step = a.step + 1 AND b.x = a.x AND b.y = a.y AND b.z = a.z JOIN voxels c ON c.step = a.step - 1 AND c.x = a.x AND c.y = a.y AND c.z = a.z")
def time_derivative(spark, d):
    """Central difference over stored steps, where both neighbours are stored."""
    return TI.derivative(T.tally_voxels(spark, d, T.side(spark, d))).withColumnRenamed("d", "dudt")


def _grad_points(spark, d):
    stored, g = tally_atoms(spark, d)
    return I.gradient(T.order_points(spark, d, g.n), stored, g, 6)


_GRAD = f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 6, 1)}, gr AS ({S.grad()})"
_A = I.GRADIENT


@query("grad_tensor", f"{_GRAD} SELECT pid, {S.rounded(_A)} FROM gr")
def grad_tensor(spark, d):
    return rounded(_grad_points(spark, d).drop("step"), *_A)


_SUM2 = " + ".join(f"a{i}{j} * a{j}{i}" for i in (1, 2, 3) for j in (1, 2, 3))
_SUM3 = " + ".join(f"a{i}{j} * a{j}{k} * a{k}{i}" for i in (1, 2, 3) for j in (1, 2, 3) for k in (1, 2, 3))
_RQ = f"{_GRAD}, rq AS (SELECT pid, -({_SUM3}) / 3 AS r, -({_SUM2}) / 2 AS q FROM gr)"


@query("rq_invariants", f"{_RQ} SELECT pid, round(r, 2) + 0.0 AS r, round(q, 4) + 0.0 AS q FROM rq")
def rq_invariants(spark, d):
    rq = ST.invariants(_grad_points(spark, d))
    return rq.select("pid", (F.round("r", 2) + 0.0).alias("r"), (F.round("q", 4) + 0.0).alias("q"))


_BIN = lambda c, span: f"greatest(-1, least(40, floor(({c} + {span}) / {2 * span / 40})))::INT"


@query("rq_joint_pdf", f"{_RQ}, b AS (SELECT {_BIN('r', 200000)} AS rbin, {_BIN('q', 4000)} AS qbin, count(*) AS n FROM rq GROUP BY ALL) SELECT rbin, qbin, n, round(n / ((SELECT sum(n) FROM b) * {400000 / 40} * {8000 / 40}), 15) AS pdf FROM b")
def rq_joint_pdf(spark, d):
    pdf = ST.joint_pdf(ST.invariants(_grad_points(spark, d)), 40, 200000.0, 4000.0)
    return pdf.withColumn("pdf", F.round("pdf", 15))


@query("rq_quadrants", f"{_RQ} SELECT CASE WHEN r < 0 AND q > 0 THEN 'stretching' WHEN r >= 0 AND q > 0 THEN 'compression' WHEN r < 0 THEN 'strain_r_neg' ELSE 'strain_r_pos' END AS quadrant, count(*) AS n, round(count(*) / (SELECT count(*) FROM rq), 9) AS share FROM rq GROUP BY 1")
def rq_quadrants(spark, d):
    return ST.quadrants(ST.invariants(_grad_points(spark, d))).withColumn("share", F.round("share", 9))


@query("flow_scalars", f"{_GRAD} SELECT pid, round(((a32 - a23) ^ 2 + (a13 - a31) ^ 2 + (a21 - a12) ^ 2) / 2, 4) + 0.0 AS enstrophy, round(" + " + ".join(f"((a{i}{j} + a{j}{i}) / 2) ^ 2" for i in (1, 2, 3) for j in (1, 2, 3)) + ", 4) + 0.0 AS strain2, round(a11 + a22 + a33, 6) + 0.0 AS divergence FROM gr")
def flow_scalars(spark, d):
    s = ST.flow_scalars(_grad_points(spark, d))
    return s.select("pid", (F.round("enstrophy", 4) + 0.0).alias("enstrophy"), (F.round("strain2", 4) + 0.0).alias("strain2"), (F.round("divergence", 6) + 0.0).alias("divergence"))


_LAP = ", ".join(f"round(sum((dx * cy * cz + cx * dy * cz + cx * cy * dz) * {f}), 6) + 0.0 AS lap_{f}" for f in "uvw")


@query("laplacian", f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 6, 2)} SELECT pid, step, {_LAP} FROM st GROUP BY pid, step")
def laplacian(spark, d):
    stored, g = tally_atoms(spark, d)
    return rounded(I.laplacian(T.order_points(spark, d, g.n), stored, g, 6), "lap_u", "lap_v", "lap_w")


# Filters of the wave field.


def wave_voxels(spark, d, gain=None, n=WAVE_N, times=(0.0,)):
    """The waves on the grid, one step for each time."""
    m = T.modes(spark, d)
    h = 2 * math.pi / n
    steps = spark.createDataFrame([(k, float(t)) for k, t in enumerate(times)], "step int, t double")
    p = spark.range(n**3).join(F.broadcast(steps), F.lit(True)).select("step", "t", *[(c.cast("double") * h).alias(a) for a, c in (("x", F.expr(f"id div {n * n}")), ("y", F.expr(f"(id div {n}) % {n}")), ("z", F.col("id") % n))])
    f = T.mode_field(p, m, F.col("t"), gain)
    return f.select("step", *[F.round(F.col(a) / h).cast("int").alias(a) for a in "xyz"], "u", "v", "w")


def _local_sql(width: int, kind: str) -> str:
    w = FI.kernel(width, kind)
    r = width // 2
    offs = ", ".join(f"({k - r}, {c!r}::DOUBLE)" for k, c in enumerate(w))
    keys = " AND ".join(f"t.{a} = (q.{a} + o{a}.o + {WAVE_N}) % {WAVE_N}" for a in "xyz")
    return f"{S.MODES}, wave AS ({S.wave_grid(WAVE_N)}), o(o, c) AS (VALUES {offs}), filt AS (SELECT q.step, q.x, q.y, q.z, " + ", ".join(f"sum(ox.c * oy.c * oz.c * t.{f}) AS {f}" for f in "uvw") + f" FROM wave q CROSS JOIN o ox CROSS JOIN o oy CROSS JOIN o oz JOIN wave t ON {keys} GROUP BY q.step, q.x, q.y, q.z)"


_FIELDS = "step, x, y, z, round(u, 6) + 0.0 AS u, round(v, 6) + 0.0 AS v, round(w, 6) + 0.0 AS w"


@query("filter_box", f"WITH {_local_sql(3, 'box')} SELECT {_FIELDS} FROM filt")
def filter_box(spark, d):
    return rounded(FI.local(wave_voxels(spark, d), WAVE_N, 3), "u", "v", "w")


@query("filter_gauss", f"WITH {_local_sql(5, 'gauss')} SELECT {_FIELDS} FROM filt")
def filter_gauss(spark, d):
    return rounded(FI.local(wave_voxels(spark, d), WAVE_N, 5, "gauss"), "u", "v", "w")


_SHARP = "(CASE WHEN sqrt(kx * kx + ky * ky + kz * kz) <= 2.0 THEN 1.0 ELSE 0.0 END)"


@query("filter_spectral", f"WITH {S.MODES}, wave AS ({S.wave_grid(WAVE_N, _SHARP)}) SELECT {_FIELDS} FROM wave")
def filter_spectral(spark, d):
    """The all-space filter, known only because the field's waves are: a reference for small fields."""
    return rounded(wave_voxels(spark, d, FI.sharp_gain(2.0)), "u", "v", "w")


_DISC = " UNION ALL ".join(
    f"(WITH {_local_sql(k, 'box')}, sharp AS ({S.wave_grid(WAVE_N, _SHARP)}) SELECT {k}::INT AS width, round(sqrt(sum((f.u - s.u) ^ 2 + (f.v - s.v) ^ 2 + (f.w - s.w) ^ 2) / sum(s.u ^ 2 + s.v ^ 2 + s.w ^ 2)), 6) AS rel_rms FROM filt f JOIN sharp s USING (x, y, z))" for k in (3, 5, 7)
)


@query("filter_discrepancy", _DISC)
def filter_discrepancy(spark, d):
    """Relative rms between local boxes and the all-space cut."""
    sharp = wave_voxels(spark, d, FI.sharp_gain(2.0)).select("x", "y", "z", *[F.col(f).alias(f"s{f}") for f in "uvw"])
    field, out = wave_voxels(spark, d), None
    for k in (3, 5, 7):
        j = FI.local(field, WAVE_N, k).join(sharp, ["x", "y", "z"])
        diff = sum(F.pow(F.col(f) - F.col(f"s{f}"), F.lit(2.0)) for f in "uvw")
        base = sum(F.pow(F.col(f"s{f}"), F.lit(2.0)) for f in "uvw")
        row = j.agg(F.round(F.sqrt(F.sum(diff) / F.sum(base)), 6).alias("rel_rms")).select(F.lit(k).alias("width"), "rel_rms")
        out = row if out is None else out.unionByName(row)
    return out


def _box_sql(width: int, fields: str) -> str:
    """filt: the tally field under a box, one axis after the other."""
    r, out, src = width // 2, [f"o AS (SELECT unnest(range({-(width // 2)}, {width // 2 + 1})) AS o)"], "voxels"
    for a in "xyz":
        name = "filt" if a == "z" else f"along_{a}"
        on = " AND ".join(f"t.{b} = (q.{b} + o.o + {S.N}) % {S.N}" if b == a else f"t.{b} = q.{b}" for b in "xyz")
        sums = ", ".join(f"sum(t.{f}) / {2 * r + 1} AS {f}" for f in fields)
        out.append(f"{name} AS MATERIALIZED (SELECT q.step, q.x, q.y, q.z, {sums} FROM {src} q CROSS JOIN o JOIN {src} t ON t.step = q.step AND {on} GROUP BY q.step, q.x, q.y, q.z)")
        src = name
    return f"{S.VOXELS}, " + ", ".join(out)


@query("interp_filtered", f"WITH {_box_sql(3, 'uvwp')}, {S.order_points()}, {S.stencil('pts', 4, voxels='filt')} SELECT pid, step, " + ", ".join(f"round(sum(cx * cy * cz * {f}), 4) + 0.0 AS {f}" for f in "uvw") + " FROM st GROUP BY pid, step")
def interp_filtered(spark, d):
    n = T.side(spark, d)
    smooth = FI.local(T.tally_voxels(spark, d, n), n, 3, fields="uvwp")
    got = I.lagrange_stencil(T.order_points(spark, d, n), cut(smooth), tally_grid(n), 4)  # in double precision, like the SQL
    return rounded(got.drop("p"), *"uvw", digits=4)


@query("filter_box_atoms", f"WITH {_box_sql(3, 'uvw')} SELECT step::INT AS step, x::INT AS x, y::INT AS y, z::INT AS z, " + ", ".join(f"round({f}, 4) + 0.0 AS {f}" for f in "uvw") + " FROM filt")
def filter_box_atoms(spark, d):
    """The local box inside bordered atoms: their borders hold all it asks for."""
    stored, g = tally_atoms(spark, d)
    smooth, thin = FI.in_atoms(stored, g, 3, fields="uvw")
    return rounded(at.voxels(smooth, thin, "uvw"), *"uvw", digits=4)


@query("interp_filtered_atoms", ORACLES["interp_filtered"])
def interp_filtered_atoms(spark, d):
    """Order 4 in the box-filtered field, filter and kernel both within the border."""
    stored, g = tally_atoms(spark, d)
    smooth, thin = FI.in_atoms(stored, g, 3)
    return rounded(I.lagrange(T.order_points(spark, d, g.n), smooth, thin, 4).drop("p"), *"uvw", digits=4)


# Differences.


@query("structure_function", " UNION ALL ".join(f"(WITH {S.VOXELS}, df AS (SELECT b.u - a.u AS d FROM voxels a JOIN voxels b ON b.step = a.step AND b.x = (a.x + {r}) % {S.N} AND b.y = a.y AND b.z = a.z) SELECT {r}::INT AS r, k::INT AS \"order\", count(*) AS n, round(avg(d ** k), 4) + 0.0 AS moment FROM df CROSS JOIN (SELECT unnest([1, 2, 3]) AS k) GROUP BY k)" for r in (1, 2, 4)))
def structure_function(spark, d):
    n = T.side(spark, d)
    v = T.tally_voxels(spark, d, n)
    out = None
    for r in (1, 2, 4):
        x = ST.increments(v, n, r).withColumn("moment", F.round("moment", 4) + 0.0)
        out = x if out is None else out.unionByName(x)
    return out


@query("time_increment", f"WITH {S.VOXELS} SELECT lag::INT AS lag, count(*) AS n, round(avg((b.u - a.u) ^ 2), 6) + 0.0 AS moment FROM voxels a CROSS JOIN (SELECT unnest([1, 2, 3]) AS lag) JOIN voxels b ON b.step = a.step + lag AND b.x = a.x AND b.y = a.y AND b.z = a.z GROUP BY lag")
def time_increment(spark, d):
    m = TI.lagged(T.tally_voxels(spark, d, T.side(spark, d)), (1, 2, 3))
    return m.withColumn("moment", F.round("moment", 6) + 0.0)


@query("two_time_corr", f"WITH {S.VOXELS} SELECT a.step AS step, b.step AS other, round(corr(a.u, b.u), 6) + 0.0 AS r FROM voxels a JOIN voxels b ON b.step >= a.step AND b.x = a.x AND b.y = a.y AND b.z = a.z GROUP BY a.step, b.step")
def two_time_corr(spark, d):
    v = T.tally_voxels(spark, d, T.side(spark, d))
    o = v.select(F.col("step").alias("other"), "x", "y", "z", F.col("u").alias("u2"))
    j = v.join(o, ["x", "y", "z"]).where("other >= step")
    return j.groupBy("step", "other").agg((F.round(F.corr("u", "u2"), 6) + 0.0).alias("r"))


# Exactness of the wave field against the interpolation.


@query("wave_accuracy")
def wave_accuracy(spark, d):
    """Relative rms error of values and gradients on the wave field, by order and grid side."""
    pts = T.uniform_points(T.table(spark, d, "orders"), "o_orderkey", 2 * math.pi).withColumn("step", F.lit(0))
    exact, out = T.mode_values(T.modes(spark, d)), None
    for n in (16, 32):
        g = GridSpec(n, 8, 4, n, 1, 2 * math.pi)
        # 32-bit storage bounds the error from below
        stored = cut(at.build(wave_voxels(spark, d, n=n).withColumn("p", F.lit(0.0)), g))
        rows = I.errors(pts, stored, g, [2, 4, 6, 8], exact).select("what", F.lit(n).alias("n"), "kernel", "rel_rms")
        out = rows if out is None else out.unionByName(rows)
    return out
