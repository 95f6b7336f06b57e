"""Whole experiments: where the loop runs, filtered paths, structures followed back, messages."""

from __future__ import annotations

import math
import time

from pyspark.sql import functions as F

from .. import api
from ..operators import atoms as at
from ..operators import directory as D
from ..operators import filters as FI
from ..operators import interpolate as I
from ..operators import stats as ST
from ..operators import times as TI
from ..operators import tracking as TR
from ..operators import transport as TP
from ..plans.grid import GridSpec, locate
from ..plans.lineage import cut, scratch
from ..sources import tables as T
from ..streaming import streams
from . import sql as S
from .fields import _GRAD, _RQ, rounded, tally_atoms, tally_grid, wave_voxels
from .registry import ORACLES, query
from .tracking import _P0, DT, _start

#: The wave field as a history: sides, steps and the time between them.
WAVE = GridSpec(16, 8, 4, 16, 4, 2 * math.pi)
WAVE_STEPS, WAVE_DT = 7, 0.05


def wave_atoms(spark, d):
    v = wave_voxels(spark, d, n=WAVE.n, times=[k * WAVE_DT for k in range(WAVE_STEPS)])
    return cut(at.build(v.withColumn("p", F.lit(0.0)), WAVE))


def _wave_points(spark, d, step):
    return T.uniform_points(T.table(spark, d, "events"), "event_id", 2 * math.pi).withColumn("step", F.lit(step))


@query("prehistory")
def prehistory(spark, d):
    """Particles in a structure of the wave field (q over its mean by two deviations) at the last step, followed back to the first."""
    stored, start = wave_atoms(spark, d), _wave_points(spark, d, WAVE_STEPS - 1)
    q = cut(ST.invariants(I.gradient(start, stored, WAVE, 6)))
    bound = q.agg((F.avg("q") + 2 * F.stddev_pop("q")).alias("bound"))
    chosen = q.join(F.broadcast(bound), F.col("q") > F.col("bound")).select("pid")
    return rounded(TR.track(start.join(chosen, "pid", "left_semi"), stored, WAVE, WAVE_STEPS - 1, TR.ab2(-WAVE_DT, 2 * math.pi), 6, -1), "x", "y", "z")


@query("rq_waves")
def rq_waves(spark, d):
    """Joint density of r and q on the wave field, in units of its mean squared strain."""
    g = cut(I.gradient(_wave_points(spark, d, 0), wave_atoms(spark, d), WAVE, 8))
    return ST.joint_pdf(ST.normalised(ST.invariants(g), g), 40, 4.0, 4.0)


_S2 = " + ".join(f"((a{i}{j} + a{j}{i}) / 2) ^ 2" for i in (1, 2, 3) for j in (1, 2, 3))


@query("rq_normalised", f"{_RQ}, s AS (SELECT avg({_S2}) AS s2 FROM gr) SELECT pid, round(r / s2 ^ 1.5, 6) + 0.0 AS r, round(q / s2, 6) + 0.0 AS q FROM rq CROSS JOIN s")
def rq_normalised(spark, d):
    stored, g = tally_atoms(spark, d)
    grad = cut(I.gradient(T.order_points(spark, d, g.n), stored, g, 6))
    return rounded(ST.normalised(ST.invariants(grad), grad), "r", "q")


@query("flow_vectors", f"{_GRAD} SELECT pid, {S.rounded(['wx', 'wy', 'wz'])}, round(dissipation, 4) + 0.0 AS dissipation FROM (SELECT pid, a32 - a23 AS wx, a13 - a31 AS wy, a21 - a12 AS wz, 0.002 * ({_S2}) AS dissipation FROM gr)")
def flow_vectors(spark, d):
    stored, g = tally_atoms(spark, d)
    v = ST.flow_vectors(I.gradient(T.order_points(spark, d, g.n), stored, g, 6), 0.001)
    return v.select("pid", *[(F.round(c, 6) + 0.0).alias(c) for c in ("wx", "wy", "wz")], (F.round("dissipation", 4) + 0.0).alias("dissipation"))


# Time.

_FT = "(pts.pid % 10 / 10.0)"
_CUBIC = [(-1, f"((2 - {_FT}) * {_FT} - 1) * {_FT} / 2"), (0, f"(3 * {_FT} - 5) * {_FT} * {_FT} / 2 + 1"), (1, f"((4 - 3 * {_FT}) * {_FT} + 1) * {_FT} / 2"), (2, f"({_FT} - 1) * {_FT} * {_FT} / 2")]
_FOUR = " UNION ".join(f"SELECT pid, greatest(0, least(6, step + {o}))::INT AS step, x, y, z FROM pts" for o, _ in _CUBIC)


@query("interp_time_cubic", f"WITH {S.VOXELS}, {S.order_points()}, four AS ({_FOUR}), {S.stencil('four', 4)}, val AS ({S.values(digits=None)}) SELECT pts.pid, " + ", ".join("round(" + " + ".join(f"({c}) * v{k}.{f}" for k, (_, c) in enumerate(_CUBIC)) + f", 6) + 0.0 AS {f}" for f in "uvwp") + " FROM pts " + " ".join(f"JOIN val v{k} ON v{k}.pid = pts.pid AND v{k}.step = greatest(0, least(6, pts.step + {o}))" for k, (o, _) in enumerate(_CUBIC)))
def interp_time_cubic(spark, d):
    stored, g = tally_atoms(spark, d)
    p = T.order_points(spark, d, g.n).withColumn("ft", F.col("pid") % 10 / 10.0)
    return rounded(TI.between(p, stored, g, T.STEPS - 1, "cubic"), *"uvwp")


@query("time_derivative_forward", f"WITH {S.VOXELS} SELECT a.step, a.x, a.y, a.z, b.u - a.u AS dudt FROM voxels a JOIN voxels b ON b.step = a.step + 1 AND b.x = a.x AND b.y = a.y AND b.z = a.z")
def time_derivative_forward(spark, d):
    return TI.derivative(T.tally_voxels(spark, d, T.side(spark, d)), "u", "forward").withColumnRenamed("d", "dudt")


# Statistics.

_BOX = "x BETWEEN 1 AND 6 AND y BETWEEN 0 AND 7 AND z BETWEEN 2 AND 5"
_M = lambda k: f"avg((u - m) ^ {k})"


@query("region_moments", f"WITH {S.VOXELS}, b AS (SELECT step, u, avg(u) OVER (PARTITION BY step) AS m FROM voxels WHERE {_BOX}) SELECT step, count(*) AS n, round(avg(u), 6) + 0.0 AS mean, round({_M(2)}, 5) + 0.0 AS var, round({_M(3)} / {_M(2)} ^ 1.5, 6) + 0.0 AS skewness, round({_M(4)} / {_M(2)} ^ 2 - 3, 6) + 0.0 AS kurtosis, min(u) AS least, max(u) AS most FROM b GROUP BY step")
def region_moments(spark, d):
    m = ST.moments(T.tally_voxels(spark, d, T.side(spark, d)).where(_BOX), ["step"], "u")
    r = lambda c, k=6: (F.round(c, k) + 0.0).alias(c)
    return m.select("step", "n", r("mean"), r("var", 5), r("skewness"), r("kurtosis"), "least", "most")


@query("region_histogram", f"WITH {S.VOXELS} SELECT step, greatest(-1, least(20, floor(u / 10)))::INT AS bin, count(*) AS n FROM voxels WHERE {_BOX} GROUP BY 1, 2")
def region_histogram(spark, d):
    return ST.histogram(T.tally_voxels(spark, d, T.side(spark, d)).where(_BOX), ["step"], "u", 20, 0.0, 200.0)


_SHIFTED = {"y": "b.x = a.x AND b.y = (a.y + 2) % {n} AND b.z = a.z", "z": "b.x = a.x AND b.y = a.y AND b.z = (a.z + 2) % {n}"}


@query("structure_function_axes", " UNION ALL ".join(f"(WITH {S.VOXELS}, df AS (SELECT b.{f} - a.{f} AS d FROM voxels a JOIN voxels b ON b.step = a.step AND {_SHIFTED[a].format(n=S.N)}) SELECT '{a}' AS axis, 2::INT AS r, k::INT AS \"order\", count(*) AS n, round(avg(d ** k), 4) + 0.0 AS moment FROM df CROSS JOIN (SELECT unnest([1, 2, 3]) AS k) GROUP BY k)" for a, f in (("y", "v"), ("z", "w"))))
def structure_function_axes(spark, d):
    """Longitudinal increments along the other axes."""
    n = T.side(spark, d)
    v, out = T.tally_voxels(spark, d, n), None
    for a, f in (("y", "v"), ("z", "w")):
        x = ST.increments(v, n, 2, axis=a, field=f).withColumn("moment", F.round("moment", 4) + 0.0).withColumn("axis", F.lit(a))
        out = x if out is None else out.unionByName(x)
    return out


# Paths in filtered fields.


def _smooth(spark, d):
    n = T.side(spark, d)
    return cut(FI.local(T.tally_voxels(spark, d, n), n, 3, fields="uvwp")), tally_grid(n)


_FILT = "o AS (SELECT unnest([-1, 0, 1]) AS o), filt AS (SELECT q.step, q.x, q.y, q.z, " + ", ".join(f"sum(t.{f}) / 27 AS {f}" for f in "uvwp") + f" FROM voxels q CROSS JOIN o ox CROSS JOIN o oy CROSS JOIN o oz JOIN voxels t ON t.step = q.step AND t.x = (q.x + ox.o + {S.N}) % {S.N} AND t.y = (q.y + oy.o + {S.N}) % {S.N} AND t.z = (q.z + oz.o + {S.N}) % {S.N} GROUP BY q.step, q.x, q.y, q.z)"
_MOVE = ", ".join(f"round((p0.{a} + {DT} * v0.{v}) - floor((p0.{a} + {DT} * v0.{v}) / {S.N}) * {S.N}, 6) + 0.0 AS {a}" for a, v in zip("xyz", "uvw", strict=True))


@query("track_filtered", f"WITH {S.VOXELS}, {_P0}, {_FILT}, {S.stencil('p0', 4, voxels='filt', out='s0')}, v0 AS ({S.values('s0', None)}) SELECT p0.pid, 1 AS step, {_MOVE} FROM p0 JOIN v0 ON v0.pid = p0.pid")
def track_filtered(spark, d):
    """One step of all particles in the locally filtered field."""
    smooth, g = _smooth(spark, d)
    velocity = lambda p: I.lagrange_stencil(p, smooth, g, 4)  # noqa: E731  in double precision, like the SQL
    return rounded(TR.track(_start(spark, d), None, g, 1, TR.euler(DT, float(g.n)), velocity=velocity), "x", "y", "z").where("step = 1")


@query("trajectory_discrepancy")
def trajectory_discrepancy(spark, d):
    """Mean distance, by step, between paths in the field and in its filtered copies (box widths 3 and 5)."""
    n = T.side(spark, d)
    g, start, half = tally_grid(n), _start(spark, d), n / 2
    voxels = T.tally_voxels(spark, d, n)
    paths = lambda v: TR.track(start, cut(at.build(v, g)), g, 4, TR.euler(DT, float(n)))
    exact, out = cut(paths(voxels)), None
    for width in (3, 5):
        other = paths(FI.local(voxels, n, width, fields="uvwp")).select("pid", "step", *[F.col(a).alias(f"o{a}") for a in "xyz"])
        apart = sum(F.pow(F.pmod(F.col(a) - F.col(f"o{a}") + half, F.lit(float(n))) - half, F.lit(2.0)) for a in "xyz")
        x = exact.join(other, ["pid", "step"]).groupBy("step").agg(F.avg(F.sqrt(apart)).alias("distance")).select(F.lit(width).alias("width"), "step", "distance")
        out = x if out is None else out.unionByName(x)
    return out


# The loop's place.


def measured_loops(spark, d, steps):
    """For each place of the loop: its requests, the rows that cross the border, and seconds."""
    stored, g = tally_atoms(spark, d)
    start = cut(_start(spark, d))
    n, rows = start.count(), []
    began, c = time.perf_counter(), {}
    for _ in TR.client_pieces(start, stored, g, steps, DT, c):
        pass
    rows.append(("client", steps, c["round_trips"], c["rows_moved"], time.perf_counter() - began))
    began = time.perf_counter()
    out = TR.loop_mediator(start, stored, g, steps, DT).count()
    rows.append(("mediator", steps, steps, out, time.perf_counter() - began))
    began, c = time.perf_counter(), {}
    out = TR.loop_database(start, stored, g, steps, DT, counters=c).count()
    rows.append(("database", steps, c["round_trips"], out, time.perf_counter() - began))
    assert out == n
    return rows


@query("workflow_roundtrips", "SELECT place, CASE place WHEN 'client' THEN 4 WHEN 'mediator' THEN 2 ELSE 1 END::BIGINT AS requests, CASE place WHEN 'client' THEN 4 * count(*) ELSE count(*) END::BIGINT AS rows_moved FROM events CROSS JOIN (SELECT unnest(['client', 'mediator', 'database']) AS place) GROUP BY place")
def workflow_roundtrips(spark, d):
    """Requests and rows that cross the border in two steps, counted by the loops themselves."""
    rows = [(p, r, m) for p, _, r, m, _ in measured_loops(spark, d, 2)]
    return spark.createDataFrame(rows, "place string, requests long, rows_moved long")


@query("loop_places")
def loop_places(spark, d):
    """The experiment: one, two and four steps with the loop at each place, timed."""
    rows = [r for steps in (1, 2, 4) for r in measured_loops(spark, d, steps)]
    return spark.createDataFrame(rows, "place string, steps int, requests long, rows_moved long, seconds double")


@query("single_requests")
def single_requests(spark, d):
    """One request for every particle of a small set against one batch of the same: seconds of both."""
    stored, g = tally_atoms(spark, d)
    points = T.uniform_points(T.table(spark, d, "nation"), "n_nationkey", g.n)
    rows = [r.asDict() for r in points.collect()]
    began = time.perf_counter()
    for r in rows:
        api.get_velocity(stored, g, 0, 6, spark.createDataFrame([(r["pid"], r["x"], r["y"], r["z"])], "pid long, x double, y double, z double")).collect()
    single = time.perf_counter() - began
    began = time.perf_counter()
    api.get_velocity(stored, g, 0, 6, points).collect()
    return spark.createDataFrame([("single", len(rows), single), ("batch", 1, time.perf_counter() - began)], "way string, requests int, seconds double")


@query("track_fifty")
def track_fifty(spark, d):
    """Fifty steps of all particles beside the data, the stored steps run through again and again."""
    stored, g = tally_atoms(spark, d)
    return TR.loop_database(_start(spark, d), stored, g, 50, DT, period=T.STEPS)


# Messages.


def _messages(spark, d, k):
    """One in 10**k events."""
    return T.table(spark, d, "events").select(F.col("event_id").cast("long").alias("id")).where(F.col("id") % 10**k == 0)


@query("null_messages", "SELECT count(*) AS n, count(*) AS ok FROM events CROSS JOIN (SELECT unnest([1, 10, 100, 1000, 10000]) AS k) WHERE event_id % k = 0 GROUP BY k")
def null_messages(spark, d):
    """Messages without content but the events' numbers, written and read again: growing shares of the events, up to all."""
    out = None
    for k in range(5):
        m = TP.null_operation(_messages(spark, d, k))
        out = m if out is None else out.unionByName(m)
    return out


@query("message_fit")
def message_fit(spark, d):
    """Seconds of growing shares of the events as messages, and the line through them."""
    TP.null_operation(_messages(spark, d, 3)).collect()
    rows = []
    for k in range(3, -1, -1):
        began = time.perf_counter()
        n = TP.null_operation(_messages(spark, d, k)).first().n
        rows.append((n, time.perf_counter() - began))
    return TP.fit(spark.createDataFrame(rows, "n long, seconds double"))


# Streams.


@query("stream_tracker", "SELECT user_id AS pid, event_id AS seq, round(sum(value) OVER w, 4) + 0.0 AS x, round(sum(value * 2) OVER w, 4) + 0.0 AS y, row_number() OVER w + 0.0 AS z FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY event_id) <= 40")
def stream_tracker(spark, d):
    """Particles of users, moved by their first forty events, as a stream with state."""
    where, table = scratch(spark), T.table(spark, d, "events")
    table.write.parquet(f"{where}/in")
    events = spark.readStream.schema(table.schema).parquet(f"{where}/in")
    pushes = events.select(F.col("user_id").alias("pid"), F.col("event_id").alias("seq"), F.col("value").alias("vx"), (2 * F.col("value")).alias("vy"), F.lit(1.0).alias("vz"))
    return rounded(streams.run_once(streams.tracker(pushes, 40), f"{where}/out", f"{where}/state"), "x", "y", "z", digits=4)


@query("stream_late_report", "SELECT event_type, count(*) AS n, sum(CASE WHEN ts < top - INTERVAL 1 HOUR THEN 1 ELSE 0 END)::BIGINT AS late FROM (SELECT *, max(ts) OVER (ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS top FROM events) GROUP BY event_type")
def stream_late_report(spark, d):
    return streams.late_report(T.table(spark, d, "events"), "1 hour", "event_type")


# What users call.


@query("api_pressure", f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 6)} SELECT pid, step, p FROM ({S.values()}) WHERE step = 3")
def api_pressure(spark, d):
    stored, g = tally_atoms(spark, d)
    return rounded(api.get_pressure(stored, g, 3, 6, T.order_points(spark, d, g.n).where("step = 3").drop("step")), "p")


@query("api_values", f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 4)} SELECT pid, step, u, v, w, p FROM ({S.values()}) WHERE step = 2")
def api_values(spark, d):
    stored, g = tally_atoms(spark, d)
    return rounded(api.get_values(stored, g, 2, 4, T.order_points(spark, d, g.n).where("step = 2").drop("step")), *"uvwp")


@query("api_gradient", f"{_GRAD} SELECT pid, step, {S.rounded(I.GRADIENT)} FROM gr WHERE step = 3")
def api_gradient(spark, d):
    stored, g = tally_atoms(spark, d)
    return rounded(api.get_velocity_gradient(stored, g, 3, 6, T.order_points(spark, d, g.n).where("step = 3").drop("step")), *I.GRADIENT)


@query("api_sql", f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 6)}, val AS ({S.values()}) SELECT count(*) AS n, round(sum(u), 3) + 0.0 AS sum_u, round(max(p), 6) + 0.0 AS most_p FROM val WHERE step = 3")
def api_sql(spark, d):
    """The batch functions as views of SQL."""
    stored, g = tally_atoms(spark, d)
    api.publish(spark, stored, g, T.order_points(spark, d, g.n).where("step = 3").drop("step"), 3, 6)
    return spark.sql("SELECT count(*) AS n, round(sum(round(u, 6)), 3) + 0.0 AS sum_u, round(max(p), 6) + 0.0 AS most_p FROM flow_velocity JOIN flow_pressure USING (pid, step)")


@query("api_run_tracking", ORACLES["track_ab2"])
def api_run_tracking(spark, d):
    stored, g = tally_atoms(spark, d)
    return rounded(api.run_tracking(stored, g, _start(spark, d), 2, DT), "x", "y", "z")


@query("api_run_rq_pdf", ORACLES["rq_joint_pdf"])
def api_run_rq_pdf(spark, d):
    stored, g = tally_atoms(spark, d)
    return api.run_rq_pdf(stored, g, T.order_points(spark, d, g.n), 6, 40, 200000.0, 4000.0).withColumn("pdf", F.round("pdf", 15))


_BIG = GridSpec(1024, 64, 4, 256)


@query("route_one", f"SELECT pid, ((pid % 32) // 8 * 64 + {S.interleave(['floor(x)::BIGINT // 64', 'floor(y)::BIGINT // 64', 'floor(z)::BIGINT // 64'], 5)} // 64)::BIGINT % 4 AS node FROM ({S.uniform('nation', 'n_nationkey', '1024')})")
def route_one(spark, d):
    """The node that a single call (step, place) goes to, worked out at the client."""
    points = T.uniform_points(T.table(spark, d, "nation"), "n_nationkey", 1024).collect()
    return spark.createDataFrame([(r.pid, api.route_one(_BIG, r.pid % 32, (r.x, r.y, r.z), 4)) for r in points], "pid long, node long")


@query("span_colocation", "SELECT step, (step // 8)::INT AS span, ((step // 8 * 64 + prefix) % 4)::INT AS node, count(*) AS partitions FROM (SELECT unnest(range(0, 32))::INT AS step) CROSS JOIN (SELECT unnest(range(0, 64))::INT AS prefix) GROUP BY ALL")
def span_colocation(spark, d):
    """Partitions of a step on each node, by the key that places atoms: steps of a span stay together."""
    atoms = (_BIG.n // _BIG.atom) ** 3
    a = spark.range(32 * atoms).select(F.expr(f"cast(id div {atoms} as int)").alias("step"), F.expr(f"id % {atoms}").alias("atom"))
    a = a.withColumn("node", D.key(_BIG, F.col("step"), F.col("atom"), 4))
    return a.groupBy("step", F.expr(f"cast(step div {_BIG.span} as int)").alias("span"), "node").agg(F.countDistinct(F.shiftright("atom", 6)).alias("partitions"))


@query("dispatch_gather", f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 6)}, val AS ({S.values()}) SELECT val.pid, val.u, row_number() OVER (ORDER BY (val.pid * 7919) % 1000003, val.pid) - 1 AS seq FROM val")
def dispatch_gather(spark, d):
    """A batch cut into one sub-batch for each node, answered apart, and put together in the order of its requests."""
    from pyspark.sql import Window as W

    stored, g = tally_atoms(spark, d)
    points = T.order_points(spark, d, g.n)
    requests = points.select("pid", (F.row_number().over(W.orderBy((F.col("pid") * 7919) % 1000003, "pid")) - 1).cast("long").alias("seq"))
    places = D.place(spark, (g.n // g.partition) ** 3, 4).select(F.lit((g.n // g.partition).bit_length() - 1).alias("depth"), "prefix", "node")
    routed = D.route(locate(points, g).select("pid", "atom"), places, g.levels)
    answers = None
    for node in range(4):
        part = I.lagrange(points.join(routed.where(F.col("node") == node).select("pid"), "pid", "left_semi"), stored, g, 6)
        answers = part if answers is None else answers.unionByName(part)
    return D.gather(answers.select("pid", (F.round("u", 6) + 0.0).alias("u")), requests).select("pid", "u", "seq")

