"""Orders of requests and their loads."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators import schedule as SC
from ..plans.grid import GridSpec, locate
from ..sources import tables as T
from . import sql as S
from .registry import query

TRACE = GridSpec(256, 64, 4, 128)
BIG = GridSpec(1024, 64, 4, 256)
_SHORT = {"arrival": "arrival", "row_major": "rowmajor", "col_major": "colmajor", "morton": "morton"}
_ORDER = {"arrival": "seq, pid", "row_major": "ix, iy, iz, pid", "col_major": "iz, iy, ix, pid", "morton": "code, pid"}


def _located_sql(src: str, name: str = "l", side: int = 64) -> str:
    return f"{name}0 AS ({src}), {name}1 AS (SELECT *, floor(x)::BIGINT AS ix, floor(y)::BIGINT AS iy, floor(z)::BIGINT AS iz FROM {name}0), {name} AS (SELECT *, {S.interleave(['ix', 'iy', 'iz'], 11)} AS code, {S.interleave([f'ix // {side}', f'iy // {side}', f'iz // {side}'], 6)} AS atom FROM {name}1)"


_TRACE = _located_sql(S.TRACE(256))


def trace(spark, d):
    return locate(T.trace_points(spark, d, 256), TRACE)


def _make(disc):
    def run(spark, d):
        # The place of a request in the physical schedule: partitions and rows in order.
        s = SC.order(trace(spark, d), disc).withColumn("_at", F.monotonically_increasing_id())
        rank = F.row_number().over(W.partitionBy("step").orderBy("_at"))
        return s.select("step", "pid", "seq", "atom", "code", rank.alias("rank"))

    return run


for _disc, _short in _SHORT.items():
    query(f"sched_trace_{_short}", f"WITH {_TRACE} SELECT step, pid, seq, atom, code, row_number() OVER (PARTITION BY step ORDER BY {_ORDER[_disc]})::INT AS rank FROM l")(_make(_disc))


def _loads_sql(stream: str, src: str, disc: str, name: str = "l") -> str:
    return f"SELECT {stream}, count(*) AS n_requests, sum(CASE WHEN atom = prev THEN 0 ELSE 1 END)::BIGINT AS loads, count(DISTINCT atom) AS distinct_atoms FROM (SELECT *, lag(atom) OVER (PARTITION BY {stream} ORDER BY {_ORDER[disc]}) AS prev FROM {name}) GROUP BY {stream}"


@query("sched_trace_summary", f"WITH {_TRACE} " + " UNION ALL ".join(f"SELECT '{k}' AS discipline, sum(n_requests)::BIGINT AS n_requests, sum(loads)::BIGINT AS loads, sum(distinct_atoms)::BIGINT AS distinct_atoms FROM ({_loads_sql('step', '', k)})" for k in _ORDER))
def sched_trace_summary(spark, d):
    t = trace(spark, d)
    out = None
    for k in SC.DISCIPLINES:
        s = SC.loads(t, k, ["step"]).agg(*[F.sum(c).alias(c) for c in ("n_requests", "loads", "distinct_atoms")]).select(F.lit(k).alias("discipline"), "n_requests", "loads", "distinct_atoms")
        out = s if out is None else out.unionByName(s)
    return out


def _lru_sql(disc: str) -> str:
    """An access loads unless fewer than C other atoms were asked for since the last access of its own."""
    s = f"s AS (SELECT step, atom, row_number() OVER (PARTITION BY step ORDER BY {_ORDER[disc]}) AS k FROM l), b AS (SELECT *, lag(k) OVER (PARTITION BY step, atom ORDER BY k) AS last FROM s)"
    depth = "d AS (SELECT b.step, b.k, any_value(b.last) AS last, count(DISTINCT m.atom) AS others FROM b LEFT JOIN s m ON m.step = b.step AND m.k > b.last AND m.k < b.k GROUP BY b.step, b.k)"
    return f"(WITH {_TRACE}, {s}, {depth} SELECT '{disc}' AS discipline, capacity::INT AS capacity, sum(CASE WHEN last IS NULL OR others >= capacity THEN 1 ELSE 0 END)::BIGINT AS loads FROM d CROSS JOIN (SELECT unnest([1, 4, 16, 64]) AS capacity) GROUP BY capacity)"


@query("sched_lru_sweep", " UNION ALL ".join(map(_lru_sql, _ORDER)))
def sched_lru_sweep(spark, d):
    t = trace(spark, d)
    out = None
    for k in SC.DISCIPLINES:
        s = SC.lru_loads(t, k, "step", (1, 4, 16, 64))
        out = s if out is None else out.unionByName(s)
    return out


def _prefixes(spark, d, plane: bool):
    """Request sets of growing size: the first N events, N doubling."""
    p = T.uniform_points(T.table(spark, d, "events"), "event_id", 1024).withColumn("seq", F.col("pid"))
    if plane:
        p = p.withColumn("y", F.lit(512.0))
    sizes = [1 << k for k in range(8, 17)]
    return locate(p.withColumn("batch", F.explode(F.array(*map(F.lit, sizes)))).where("pid < batch"), BIG)


def _prefix_sql(plane: bool) -> str:
    src = S.uniform("events", "event_id", "1024", "event_id::BIGINT AS seq")
    if plane:
        src = f"SELECT pid, seq, x, 512.0::DOUBLE AS y, z FROM ({src})"
    return _located_sql(f"SELECT q.*, b.batch FROM ({src}) q CROSS JOIN (SELECT unnest([256, 512, 1024, 2048, 4096, 8192, 16384, 32768, 65536])::INT AS batch) b WHERE q.pid < b.batch")


def _sweep(plane):
    def run(spark, d):
        p = _prefixes(spark, d, plane)
        out = None
        for k in SC.DISCIPLINES:
            s = SC.loads(p, k, ["batch"]).select(F.lit(k).alias("discipline"), "batch", "n_requests", "loads", "distinct_atoms")
            out = s if out is None else out.unionByName(s)
        return out

    return run


for _name, _plane in (("sched_plane_sweep", True), ("sched_volume_sweep", False)):
    query(_name, f"WITH {_prefix_sql(_plane)} " + " UNION ALL ".join(f"SELECT '{k}' AS discipline, * FROM ({_loads_sql('batch', '', k)})" for k in _ORDER))(_sweep(_plane))


@query("occupancy_curve", f"WITH {_prefix_sql(False)} SELECT batch, count(*) AS n_requests, count(DISTINCT atom) AS distinct_atoms, round(4096 * (1 - (1 - 1 / 4096.0::DOUBLE) ** count(*)), 4) AS expected FROM l GROUP BY batch")
def occupancy_curve(spark, d):
    g = _prefixes(spark, d, False).groupBy("batch").agg(F.count(F.lit(1)).alias("n_requests"), F.countDistinct("atom").alias("distinct_atoms"))
    return g.withColumn("expected", F.round(SC.expected_distinct(F.col("n_requests"), 4096), 4))


@query("amortised_loads", f"WITH {_prefix_sql(False)} SELECT batch, count(*) AS n_requests, round(count(DISTINCT atom) / count(*), 6) AS loads_per_request, round(1 - count(DISTINCT atom) / count(*), 6) AS served_free FROM l GROUP BY batch")
def amortised_loads(spark, d):
    s = SC.loads(_prefixes(spark, d, False), "morton", ["batch"])
    return s.select("batch", "n_requests", F.round(F.col("loads") / F.col("n_requests"), 6).alias("loads_per_request"), F.round(1 - F.col("loads") / F.col("n_requests"), 6).alias("served_free"))


@query("sched_boxes_centre", f"SELECT n_nationkey::INT AS box, {S.interleave(['(n_nationkey * 40 + n_nationkey * 40 + 63) // 2', '(n_nationkey * 17 + n_nationkey * 17 + 31) // 2', '(n_nationkey * 9 + n_nationkey * 9 + 15) // 2'], 11)} AS centre_code FROM nation")
def sched_boxes_centre(spark, d):
    n = T.table(spark, d, "nation").select(F.col("n_nationkey").cast("int").alias("box"))
    k = F.col("box").cast("long")
    boxes = n.select("box", *[c.alias(a) for a, c in (("x0", k * 40), ("x1", k * 40 + 63), ("y0", k * 17), ("y1", k * 17 + 31), ("z0", k * 9), ("z1", k * 9 + 15))])
    return SC.boxes_by_centre(boxes, BIG).orderBy("centre_code").select("box", "centre_code")


@query("block_switches", f"WITH {_TRACE}, sides AS (SELECT unnest([8, 32, 64])::INT AS side) " + " UNION ALL ".join(f"SELECT '{k}' AS discipline, side, sum(CASE WHEN b = prev THEN 0 ELSE 1 END)::BIGINT AS switches FROM (SELECT side, code // (side::BIGINT ** 3)::BIGINT AS b, lag(code // (side::BIGINT ** 3)::BIGINT) OVER (PARTITION BY side, step ORDER BY {_ORDER[k]}) AS prev FROM l CROSS JOIN sides) GROUP BY side" for k in _ORDER))
def block_switches(spark, d):
    t, out = trace(spark, d), None
    for k in SC.DISCIPLINES:
        s = SC.block_switches(t, k)
        out = s if out is None else out.unionByName(s)
    return out


@query("scaling_grid", " UNION ALL ".join(f"(WITH {_located_sql(S.uniform('events', 'event_id', str(n)))} SELECT {n}::INT AS n, count(*) AS n_requests, count(DISTINCT atom) AS loads FROM l)" for n in (256, 512, 1024)))
def scaling_grid(spark, d):
    """The same requests on growing grids: loads follow the requests, not the grid."""
    out = None
    for n in (256, 512, 1024):
        p = locate(T.uniform_points(T.table(spark, d, "events"), "event_id", n), GridSpec(n, 64))
        s = p.agg(F.count(F.lit(1)).alias("n_requests"), F.countDistinct("atom").alias("loads")).select(F.lit(n).alias("n"), "n_requests", "loads")
        out = s if out is None else out.unionByName(s)
    return out


_SEEK, _RATE, _BYTES = 0.01, 50e6, 16


@query("atom_size_sweep", f"WITH {_located_sql(S.uniform('events', 'event_id', '1024'))}, k AS (SELECT unnest([16, 32, 64, 128, 256])::INT AS side) SELECT side, count(DISTINCT code // (side::BIGINT ** 3)::BIGINT) AS loads, round(count(DISTINCT code // (side::BIGINT ** 3)::BIGINT) * ({_SEEK} + (side + 8.0) ** 3 * {_BYTES} / {_RATE}), 4) AS seconds, round(count(*) * 512.0 / (count(DISTINCT code // (side::BIGINT ** 3)::BIGINT) * (side + 8.0) ** 3), 9) AS useful FROM l CROSS JOIN k GROUP BY side")
def atom_size_sweep(spark, d):
    """Seeks against bytes: small atoms are many, large ones mostly unused."""
    p = locate(T.uniform_points(T.table(spark, d, "events"), "event_id", 1024), BIG)
    e = p.select(F.explode(F.array(*[F.struct(F.lit(1 << k).alias("side"), F.shiftright("code", 3 * k).alias("a")) for k in range(4, 9)])).alias("e"))
    g = e.groupBy("e.side").agg(F.countDistinct("e.a").alias("loads"), F.count(F.lit(1)).alias("n"))
    vox = F.pow(F.col("side") + 8.0, F.lit(3.0))
    return g.select("side", "loads", F.round(F.col("loads") * (_SEEK + vox * _BYTES / _RATE), 4).alias("seconds"), F.round(F.col("n") * 512.0 / (F.col("loads") * vox), 9).alias("useful"))


@query("data_reduction", "SELECT q::INT AS kernel, count(*)::BIGINT AS results, (count(*) * q * q * q)::BIGINT AS values_read FROM events CROSS JOIN (SELECT unnest([2, 4, 6, 8]) AS q) GROUP BY q")
def data_reduction(spark, d):
    n = T.table(spark, d, "events").agg(F.count(F.lit(1)).alias("results"))
    return n.select(F.explode(F.array(*map(F.lit, (2, 4, 6, 8)))).alias("kernel"), "results").select("kernel", "results", (F.col("results") * F.col("kernel") * F.col("kernel") * F.col("kernel")).alias("values_read"))


@query("cost_model", f"WITH {_located_sql(S.uniform('events', 'event_id', '1024'))}, n AS (SELECT (atom // 1024)::INT AS node, count(*) AS points, count(DISTINCT atom) AS atoms FROM l GROUP BY 1) SELECT node, points, atoms, round(atoms * 0.01 + points * 216 * 1e-8, 6) AS seconds FROM n")
def cost_model(spark, d):
    """Seconds of a node: atoms read, and kernel work of order 6."""
    p = locate(T.uniform_points(T.table(spark, d, "events"), "event_id", 1024), BIG)
    n = p.groupBy(F.expr("cast(atom div 1024 as int)").alias("node")).agg(F.count(F.lit(1)).alias("points"), F.countDistinct("atom").alias("atoms"))
    return n.withColumn("seconds", F.round(F.col("atoms") * 0.01 + F.col("points") * 216 * 1e-8, 6))


def _ratio_sql(src: str, stream: str) -> str:
    parts = ", ".join(f"{k} AS ({_loads_sql(stream, '', k)})" for k in _ORDER)
    return f"WITH {src}, {parts} SELECT {stream}, morton.loads AS loads, " + ", ".join(f"round({k}.loads / morton.loads, 6) AS over_{k}" for k in ("arrival", "row_major", "col_major")) + " FROM morton " + " ".join(f"JOIN {k} USING ({stream})" for k in ("arrival", "row_major", "col_major"))


def _ratios(p, stream):
    out = SC.loads(p, "morton", [stream]).select(stream, "loads")
    for k in ("arrival", "row_major", "col_major"):
        other = SC.loads(p, k, [stream]).select(stream, F.col("loads").alias("o"))
        out = out.join(other, stream).withColumn(f"over_{k}", F.round(F.col("o") / F.col("loads"), 6)).drop("o")
    return out


@query("sched_speedup_trace", _ratio_sql(_TRACE, "step"))
def sched_speedup_trace(spark, d):
    """Atom loads of the other orders over those of the curve, by step."""
    return _ratios(trace(spark, d), "step")


@query("sched_speedup_volume", _ratio_sql(_prefix_sql(False), "batch"))
def sched_speedup_volume(spark, d):
    return _ratios(_prefixes(spark, d, False), "batch")


_CUBE = "m AS (SELECT min(i) AS m FROM (SELECT unnest(range(1, 2000)) AS i) WHERE i ** 3 >= (SELECT count(*) FROM events))"
_LATTICE = f"SELECT i::BIGINT AS pid, i::BIGINT AS seq, 0 AS step, (i // (m * m)) * (256.0::DOUBLE / m) AS x, ((i // m) % m) * (256.0::DOUBLE / m) AS y, (i % m) * (256.0::DOUBLE / m) AS z FROM (SELECT unnest(range(0, (SELECT count(*) FROM events))) AS i) CROSS JOIN (WITH {_CUBE} SELECT m FROM m)"


@query("sched_lattice", _ratio_sql(_located_sql(_LATTICE), "step"))
def sched_lattice(spark, d):
    """The trace's first step, particles on a lattice in row-major order: arrival and row-major orders load alike."""
    n = T.table(spark, d, "events").count()
    p = T.lattice_points(spark, n, 256.0).withColumn("step", F.lit(0)).withColumn("seq", F.col("pid"))
    return _ratios(locate(p, TRACE), "step")
