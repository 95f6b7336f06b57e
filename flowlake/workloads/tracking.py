"""Particles, loop placement, ingest and messages."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import functions as F

from .. import api
from ..operators import tracking as TR
from ..operators import transport as TP
from ..plans.lineage import scratch
from ..sources import store as ST_
from ..sources import tables as T
from ..streaming import streams
from . import sql as S
from .fields import rounded, tally_atoms
from .registry import query

DT = 0.0035


def _start(spark, d, step=0):
    p = T.uniform_points(T.table(spark, d, "events"), "event_id", T.side(spark, d))
    return p.withColumn("step", F.lit(step)).select("pid", "step", "x", "y", "z")


_P0 = "p0 AS (" + S.uniform("events", "event_id", S.N, "0 AS step") + ")"


def _mod(e: str) -> str:
    return f"({e}) - floor(({e}) / {S.N}) * {S.N}"


def _advance(k: int, sign: int, two: bool = False) -> str:
    """CTEs from positions p{k} to p{k+1}: the velocity there, then a first- or second-order move."""
    vel = f"{S.stencil(f'p{k}', 6, out=f's{k}')}, v{k} AS ({S.values(f's{k}', None)})"
    move = lambda a, v: _mod(f"p{k}.{a} + {sign * DT} * (1.5 * v{k}.{v} - 0.5 * v{k - 1}.{v})") if two and k else _mod(f"p{k}.{a} + {sign * DT} * v{k}.{v}")
    before = f" JOIN v{k - 1} ON v{k - 1}.pid = p{k}.pid" if two and k else ""
    return f"{vel}, p{k + 1} AS (SELECT p{k}.pid, p{k}.step + {sign} AS step, {move('x', 'u')} AS x, {move('y', 'v')} AS y, {move('z', 'w')} AS z FROM p{k} JOIN v{k} ON v{k}.pid = p{k}.pid{before})"


_XYZ = S.rounded(["x", "y", "z"])
_ALL = f"SELECT pid, step, {_XYZ} FROM (SELECT pid, step, x, y, z FROM p0 UNION ALL SELECT pid, step, x, y, z FROM p1 UNION ALL SELECT pid, step, x, y, z FROM p2)"


def _track(spark, d, scheme, direction=1, start_step=0, steps=2, dt=DT):
    stored, g = tally_atoms(spark, d)
    return rounded(TR.track(_start(spark, d, start_step), stored, g, steps, scheme(direction * dt, float(g.n)), 6, direction), "x", "y", "z")


@query("track_euler", f"WITH {S.VOXELS}, {_P0}, {_advance(0, 1)}, {_advance(1, 1)} {_ALL}")
def track_euler(spark, d):
    return _track(spark, d, TR.euler)


@query("track_ab2", f"WITH {S.VOXELS}, {_P0}, {_advance(0, 1)}, {_advance(1, 1, True)} {_ALL}")
def track_ab2(spark, d):
    return _track(spark, d, TR.ab2)


_PB = "p0 AS (" + S.uniform("events", "event_id", S.N, "5 AS step") + ")"


@query("track_backward", f"WITH {S.VOXELS}, {_PB}, {_advance(0, -1)}, {_advance(1, -1, True)} {_ALL}")
def track_backward(spark, d):
    return _track(spark, d, TR.ab2, -1, 5)


_LAG = 0.05
_IN = f"WITH {S.VOXELS}, {_P0}, {S.stencil('p0', 6, out='s0')}, v0 AS ({S.values('s0', None)})"


@query("track_inertial", f"{_IN} SELECT p0.pid, 1 AS step, " + ", ".join(f"round({_mod(f'p0.{a} + {DT} * ({DT} / {_LAG} * {v})')}, 6) + 0.0 AS {a}" for a, v in zip("xyz", "uvw", strict=True)) + " FROM p0 JOIN v0 ON v0.pid = p0.pid")
def track_inertial(spark, d):
    """Particles with drag, starting at rest: one step."""
    return _track(spark, d, lambda dt, n: TR.inertial(dt, n, _LAG), steps=1).where("step = 1")


@query("track_sweep", f"{_IN}, k(param, dt) AS (VALUES (0, 0.001), (1, 0.0035), (2, 0.01)) SELECT p0.pid, param::INT AS param, 1 AS step, " + ", ".join(f"round({_mod(f'p0.{a} + dt * {v}')}, 6) + 0.0 AS {a}" for a, v in zip("xyz", "uvw", strict=True)) + " FROM p0 JOIN v0 ON v0.pid = p0.pid CROSS JOIN k")
def track_sweep(spark, d):
    stored, g = tally_atoms(spark, d)
    return rounded(TR.sweep(_start(spark, d), stored, g, 1, [0.001, 0.0035, 0.01]), "x", "y", "z")


@query("track_trace")
def track_trace(spark, d):
    """Six steps of all particles, the rows a plot of paths needs."""
    return _track(spark, d, TR.ab2, steps=6)


def _three_loops(spark, d):
    stored, g = tally_atoms(spark, d)
    start = _start(spark, d)
    where = scratch(spark)
    for k, piece in enumerate(TR.client_pieces(start, stored, g, 1, DT, {})):
        spark.createDataFrame(pa.Table.from_pandas(piece, preserve_index=False)).write.parquet(f"{where}/piece={k}")
    client = spark.read.schema("pid long, step int, x double, y double, z double").parquet(where)
    runs = {"client": client, "mediator": TR.loop_mediator(start, stored, g, 1, DT), "database": TR.loop_database(start, stored, g, 1, DT)}
    out = None
    for k, r in runs.items():
        r = rounded(r.select(F.lit(k).alias("place"), "pid", F.col("step").cast("int").alias("step"), "x", "y", "z"), "x", "y", "z")
        out = r if out is None else out.unionByName(r)
    return out


@query("workflow_equivalence", f"WITH {S.VOXELS}, {_P0}, {_advance(0, 1)} SELECT place, pid, step, {_XYZ} FROM p1 CROSS JOIN (SELECT unnest(['client', 'mediator', 'database']) AS place)")
def workflow_equivalence(spark, d):
    """One step of the whole table with the loop at the client, at the driver, and beside the data: the same positions. All positions pass through the client, in pieces: that is what its loop costs."""
    return _three_loops(spark, d)


# Ingest.


_VOX = f"WITH {S.VOXELS} SELECT step, x, y, z, u, v, w, p FROM voxels"


@query("ingest_slabs", _VOX)
def ingest_slabs(spark, d):
    n, where = T.side(spark, d), scratch(spark)
    ST_.write_slabs(T.tally_voxels(spark, d, n), where, n, 4)
    return ST_.slab_voxels(spark.read.parquet(where), n, 4)


@query("ingest_layouts", f"WITH {S.VOXELS} SELECT layout, step, count(*) AS n, sum(u)::DOUBLE AS sum_u, sum(u * x * y)::DOUBLE AS moment FROM voxels CROSS JOIN (SELECT unnest(['C', 'F']) AS layout) GROUP BY layout, step")
def ingest_layouts(spark, d):
    n, out = T.side(spark, d), None
    v = T.tally_voxels(spark, d, n)
    for layout in "CF":
        where = scratch(spark)
        ST_.write_slabs(v, where, n, 4, layout)
        s = ST_.slab_voxels(spark.read.parquet(where), n, 4, layout).groupBy("step").agg(F.count(F.lit(1)).alias("n"), F.sum("u").alias("sum_u"), F.sum(F.col("u") * F.col("x") * F.col("y")).alias("moment"))
        s = s.select(F.lit(layout).alias("layout"), "step", "n", "sum_u", "moment")
        out = s if out is None else out.unionByName(s)
    return out


@query("ingest_incremental", _VOX)
def ingest_incremental(spark, d):
    """Slab files through a stream in micro-batches equal the batch load."""
    n, where = T.side(spark, d), scratch(spark)
    ST_.write_slabs(T.tally_voxels(spark, d, n), f"{where}/slabs", n, 4)
    return streams.ingest(spark, f"{where}/slabs", f"{where}/voxels", f"{where}/state", n, 4)


# Messages.


def _bytes(form):
    def run(spark, d):
        e = T.table(spark, d, "events").select("event_id", F.col("event_type"), "value")
        return e.select((F.expr("cast(pow(2, floor(log2(event_id + 1))) as bigint)")).alias("n"), F.length(TP.body(e, ["event_id", "event_type", "value"], form)).alias("b")).groupBy("n").agg(F.count(F.lit(1)).alias("messages"), F.sum("b").alias("bytes"))

    return run


query("message_bytes_xml")(_bytes("xml"))
query("message_bytes_json")(_bytes("json"))


@query("batch_amortization", "SELECT b::BIGINT AS batch, count(*)::BIGINT AS requests, round(ceil(count(*) / b) * 6e-5 + count(*) * 1e-6, 9) AS cost FROM events CROSS JOIN (SELECT unnest([1, 10, 100, 1000, 10000, 100000]) AS b) GROUP BY b")
def batch_amortization(spark, d):
    n = T.table(spark, d, "events").agg(F.count(F.lit(1)).alias("requests"))
    r = n.select(F.explode(F.array(*[F.lit(10**k).cast("long") for k in range(6)])).alias("batch"), "requests")
    return TP.amortised(r, "batch", 6e-5, 1e-6).withColumn("cost", F.round("cost", 9))


@query("level_cost", "SELECT level, CASE level WHEN 'values' THEN count(*) * 10 WHEN 'batch' THEN 10 ELSE 1 END::BIGINT AS requests FROM events CROSS JOIN (SELECT unnest(['values', 'batch', 'experiment']) AS level) GROUP BY level")
def level_cost(spark, d):
    return api.level_cost(T.table(spark, d, "events"), 10)


@query("api_velocity", f"WITH {S.VOXELS}, {S.order_points()}, {S.stencil('pts', 6)} SELECT pid, u, v, w FROM ({S.values()}) WHERE step = 3")
def api_velocity(spark, d):
    stored, g = tally_atoms(spark, d)
    pts = T.order_points(spark, d, g.n).where("step = 3").drop("step")
    return rounded(api.get_velocity(stored, g, 3, 6, pts).drop("step"), "u", "v", "w")


_PM = "pts AS (" + S.uniform("nation", "n_nationkey", S.N, "0 AS step") + ")"


@query("api_matrix", f"WITH {S.VOXELS}, {_PM}, {S.stencil('pts', 6)} SELECT pid::INT AS i, u, v, w FROM ({S.values()})")
def api_matrix(spark, d):
    """A matrix of points in, a matrix of velocities out."""
    import numpy as np

    stored, g = tally_atoms(spark, d)
    points = T.uniform_points(T.table(spark, d, "nation"), "n_nationkey", g.n).orderBy("pid").toPandas()
    got = np.round(api.velocity_matrix(spark, stored, g, 0, 6, points[["x", "y", "z"]].to_numpy()), 6) + 0.0
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(got)], "i int, u double, v double, w double")
