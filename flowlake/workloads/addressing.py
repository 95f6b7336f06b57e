"""Addresses, grids, atoms and ranges."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import addressing as A
from ..operators import atoms as at
from ..operators import ranges as R
from ..operators.schedule import halo_overhead
from ..plans.grid import GridSpec, kernel_fits, locate
from ..sources import tables as T
from . import sql as S
from .registry import query

BOX = GridSpec(1024, 64, 4, 256)


def _cells(spark, d, table="events", key="event_id", n=1024):
    p = T.uniform_points(T.table(spark, d, table), key, n)
    return p.select("pid", *[F.floor(a).cast("int").alias(a) for a in "xyz"])


_CELLS = "c AS (SELECT pid, floor(x)::INT AS x, floor(y)::INT AS y, floor(z)::INT AS z FROM (" + S.uniform("events", "event_id", "1024") + "))"


@query("addr_morton3", f"WITH {_CELLS} SELECT pid, {S.interleave(['x', 'y', 'z'])} AS code FROM c")
def addr_morton3(spark, d):
    return _cells(spark, d).select("pid", A.morton3(F.col("x"), F.col("y"), F.col("z")).alias("code"))


@query("addr_morton2", f"WITH {_CELLS} SELECT pid, {S.interleave(['z', 'x'])} AS code FROM c")
def addr_morton2(spark, d):
    return _cells(spark, d).select("pid", A.morton2(F.col("x"), F.col("z")).alias("code"))


@query("addr_roundtrip", f"WITH {_CELLS} SELECT pid, x::BIGINT AS x, y::BIGINT AS y, z::BIGINT AS z FROM c")
def addr_roundtrip(spark, d):
    c = _cells(spark, d).select("pid", A.unmorton3(A.morton3(F.col("x"), F.col("y"), F.col("z"))).alias("c"))
    return c.select("pid", "c.x", "c.y", "c.z")


@query("addr_split", f"WITH {_CELLS}, m AS (SELECT pid, {S.interleave(['x', 'y', 'z'])} AS code FROM c) SELECT pid, code // 16777216 AS hi, (code // 262144) % 64 AS mid, code % 262144 AS lo FROM m")
def addr_split(spark, d):
    s = A.split(A.morton3(F.col("x"), F.col("y"), F.col("z")), 6, 8)
    return _cells(spark, d).select("pid", s.alias("s")).select("pid", "s.hi", "s.mid", "s.lo")


@query("addr_linear", f"WITH {_CELLS} SELECT pid, x::BIGINT * 1048576 + y * 1024 + z AS row_key, z::BIGINT * 1048576 + y * 1024 + x AS col_key FROM c")
def addr_linear(spark, d):
    xyz = [F.col(a) for a in "xyz"]
    return _cells(spark, d).select("pid", A.row_major(*xyz, 1024).alias("row_key"), A.col_major(*xyz, 1024).alias("col_key"))


@query("addr_prefix", f"WITH {_CELLS}, a AS (SELECT {S.atom(['x', 'y', 'z'], 64)} AS atom FROM c), k AS (SELECT unnest(range(0, 5))::INT AS k) SELECT k, atom // (8 ^ k)::BIGINT AS prefix, count(*) AS n FROM a CROSS JOIN k GROUP BY ALL")
def addr_prefix(spark, d):
    a = locate(T.uniform_points(T.table(spark, d, "events"), "event_id", 1024), BOX).select("atom")
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("k"), A.prefix(F.col("atom"), k).alias("prefix")) for k in range(5)]))
    return a.select(each.alias("e")).groupBy("e.k", "e.prefix").agg(F.count(F.lit(1)).alias("n"))


@query("grid_locate", f"WITH {S.SIDE}, {S.order_points()} SELECT pid, floor(x)::INT AS ix, floor(y)::INT AS iy, floor(z)::INT AS iz, round(x - floor(x), 6) + 0.0 AS fx, {S.interleave(['floor(x)::BIGINT // 4', 'floor(y)::BIGINT // 4', 'floor(z)::BIGINT // 4'], 7)} AS atom FROM pts")
def grid_locate(spark, d):
    n = T.side(spark, d)
    p = locate(T.order_points(spark, d, n), GridSpec(n, 4))
    return p.select("pid", "ix", "iy", "iz", (F.round("fx", 6) + 0.0).alias("fx"), "atom")


_KERNELS, _HALOS = (2, 4, 6, 8, 10, 12), range(7)


@query("kernel_fits", f"WITH c AS (SELECT least({', '.join(f'floor({a})::INT % 64' for a in 'xyz')}) AS lo, greatest({', '.join(f'floor({a})::INT % 64' for a in 'xyz')}) AS hi FROM ({S.uniform('orders', 'o_orderkey', '1024')})) SELECT q AS kernel, h AS halo, q <= 2 * h AS fits, count(*) FILTER (lo - q // 2 + 1 >= -h AND hi + q // 2 < 64 + h) AS inside FROM c CROSS JOIN (SELECT unnest([2, 4, 6, 8, 10, 12])::INT AS q) CROSS JOIN (SELECT unnest(range(0, 7))::INT AS h) GROUP BY ALL")
def kernel_fits_(spark, d):
    """The rule, and the orders' points whose whole kernel lies in their stored atom."""
    p = locate(T.uniform_points(T.table(spark, d, "orders"), "o_orderkey", 1024), GridSpec(1024, 64))
    p = p.select(F.least(*[F.col(f"i{a}") % 64 for a in "xyz"]).alias("lo"), F.greatest(*[F.col(f"i{a}") % 64 for a in "xyz"]).alias("hi"))
    inside = lambda q, h: F.count_if((F.col("lo") - q // 2 + 1 >= -h) & (F.col("hi") + q // 2 < 64 + h))
    rows = [F.struct(F.lit(q).alias("kernel"), F.lit(h).alias("halo"), F.lit(kernel_fits(q, GridSpec(1024, 64, h))).alias("fits"), F.col(f"k{q}_{h}").alias("inside")) for q in _KERNELS for h in _HALOS]
    counts = p.agg(*[inside(q, h).alias(f"k{q}_{h}") for q in _KERNELS for h in _HALOS])
    return counts.select(F.explode(F.array(*rows)).alias("r")).select("r.*")


_G = lambda n: GridSpec(n, 4, 4, 8, 2)


def _copies(halo: int) -> str:
    """All places that voxels are stored at: every atom takes voxels up to halo beyond its ends, around the box."""
    side = 4 + 2 * halo
    axes = " ".join(f"CROSS JOIN l l{a}" for a in "xyz")
    wrap = lambda a: f"((a.{a} * 4 + l{a}.l - {halo} + {S.N}) % {S.N})::INT"
    return f"""{S.VOXELS}, l AS (SELECT unnest(range(0, {side}))::INT AS l), aa AS (SELECT unnest(range(0, {S.N} // 4))::INT AS i), a AS (SELECT p.i AS x, q.i AS y, r.i AS z FROM aa p CROSS JOIN aa q CROSS JOIN aa r),
    place AS (SELECT a.x AS ax, a.y AS ay, a.z AS az, lx.l AS lx, ly.l AS ly, lz.l AS lz, {wrap('x')} AS x, {wrap('y')} AS y, {wrap('z')} AS z FROM a {axes}),
    stored AS (SELECT v.step, {S.interleave(['ax', 'ay', 'az'], 6)} AS atom, v.u, v.x, v.y, v.z, ax, ay, az, lx, ly, lz FROM place JOIN voxels v USING (x, y, z))"""


_BUILD = "SELECT step, atom, count(*) AS n_cells, round(sum(u), 6) + 0.0 AS sum_u FROM stored GROUP BY ALL"


def summed(a):
    """Cells and their sum of every atom."""
    return a.select("step", "atom", F.size("u").cast("long").alias("n_cells"), (F.round(F.aggregate("u", F.lit(0.0), lambda s, x: s + x), 6) + 0.0).alias("sum_u"))


def own_sum(a, g):
    """Sum over the atoms' own voxels, by step."""
    top = (g.n - 1,) * 3
    return R.crop(a, (0, 0, 0), top, g.atom, g.halo).groupBy("step").agg((F.round(F.sum("u"), 4) + 0.0).alias("sum_u"))


def _built(spark, d, halo):
    n = T.side(spark, d)
    return summed(at.build(T.tally_voxels(spark, d, n), _G(n), halo))


@query("atoms_build", f"WITH {_copies(4)} {_BUILD}")
def atoms_build(spark, d):
    return _built(spark, d, 4)


@query("atoms_build_noborder", f"WITH {_copies(0)} {_BUILD}")
def atoms_build_noborder(spark, d):
    return _built(spark, d, 0)


_OUT = lambda a: f"(l{a} BETWEEN 2 AND 5)"


@query("halo_partition_only", f"WITH {_copies(2)} SELECT step, atom, count(*) AS n_cells, round(sum(u), 6) + 0.0 AS sum_u FROM stored WHERE ({_OUT('x')} AND {_OUT('y')} AND {_OUT('z')}) OR x // 8 <> ax // 2 OR y // 8 <> ay // 2 OR z // 8 <> az // 2 GROUP BY ALL")
def halo_partition_only(spark, d):
    n = T.side(spark, d)
    s = at.spread(T.tally_voxels(spark, d, n), _G(n), 2, "partition")
    return s.groupBy("step", "atom").agg(F.count(F.lit(1)).alias("n_cells"), (F.round(F.sum("u"), 6) + 0.0).alias("sum_u"))


@query("halo_overhead", f"WITH {_CELLS}, n AS (SELECT a AS atom_side, count(DISTINCT ((x // a) * 1024 + y // a) * 1024 + z // a) AS atoms FROM c CROSS JOIN (SELECT unnest([4, 8, 16, 32, 64, 128])::INT AS a) GROUP BY a) SELECT atom_side, h AS halo, atoms, (atoms * atom_side * atom_side * atom_side)::BIGINT AS base, (atoms * (atom_side + 2 * h) * (atom_side + 2 * h) * (atom_side + 2 * h))::BIGINT AS stored, round((atom_side + 2.0 * h) ** 3 / atom_side ** 3 - 1, 6) + 0.0 AS overhead FROM n CROSS JOIN (SELECT unnest(range(0, 5))::INT AS h)")
def halo_overhead_(spark, d):
    """Voxels of the atoms that hold events, without and with borders, by the atoms' side."""
    c = _cells(spark, d).select(F.explode(F.array(*[F.lit(a) for a in (4, 8, 16, 32, 64, 128)])).alias("atom_side"), *"xyz")
    n = c.groupBy("atom_side").agg(F.countDistinct(A.row_major(*[F.floor(F.col(a) / F.col("atom_side")) for a in "xyz"], 1024)).alias("atoms"))
    n = n.select("atom_side", F.explode(F.array(*[F.lit(h) for h in range(5)])).alias("halo"), "atoms")
    cube = lambda c: F.col("atoms") * c * c * c
    s = F.col("atom_side") + 2 * F.col("halo")
    return n.select("atom_side", "halo", "atoms", cube(F.col("atom_side")).alias("base"), cube(s).alias("stored"), (F.round(halo_overhead(F.col("atom_side"), F.col("halo")), 6) + 0.0).alias("overhead"))


_TOUCH = lambda a: f"((floor({a})::BIGINT - 2 + {S.N}) % {S.N}) // 4 AS {a}0, ((floor({a})::BIGINT + 3) % {S.N}) // 4 AS {a}1"


@query("atom_touch", f"WITH {S.SIDE}, {S.order_points()}, t AS (SELECT pid, {_TOUCH('x')}, {_TOUCH('y')}, {_TOUCH('z')} FROM pts) SELECT pid, (CASE WHEN x0 = x1 THEN 1 ELSE 2 END * CASE WHEN y0 = y1 THEN 1 ELSE 2 END * CASE WHEN z0 = z1 THEN 1 ELSE 2 END)::BIGINT AS atoms FROM t")
def atom_touch(spark, d):
    """Atoms of side 4 that a kernel of order 6 meets without a border: its corners' atoms."""
    n = T.side(spark, d)
    p = locate(T.order_points(spark, d, n), GridSpec(n, 4))
    ends = {a: F.array(*[F.expr(f"cast(pmod(i{a} + ({o}), {n}) div 4 as int)") for o in (-2, 3)]) for a in "xyz"}
    p = p.select("pid", *[F.explode(c).alias(a) if a == "x" else c.alias(a) for a, c in ends.items()])
    p = p.select("pid", "x", F.explode("y").alias("y"), "z").select("pid", "x", "y", F.explode("z").alias("z"))
    return p.groupBy("pid").agg(F.countDistinct("x", "y", "z").alias("atoms"))


@query("read_values", f"WITH {S.VOXELS}, {S.order_points()} SELECT pid, pts.step, u, v, w, p FROM pts JOIN voxels t ON t.step = pts.step AND t.x = floor(pts.x)::INT AND t.y = floor(pts.y)::INT AND t.z = floor(pts.z)::INT")
def read_values(spark, d):
    n = T.side(spark, d)
    keys = T.order_points(spark, d, n).select("pid", "step", *[F.floor(a).cast("int").alias(a) for a in "xyz"])
    return at.values(at.build(T.tally_voxels(spark, d, n), _G(n)), keys, _G(n)).drop("x", "y", "z")


# Ranges over 16**3 atoms.
_ATOMS16 = f"s AS (SELECT unnest(range(0, 16))::BIGINT AS i), atoms AS (SELECT a.i AS x, b.i AS y, c.i AS z, {S.interleave(['a.i', 'b.i', 'c.i'], 5)} AS atom FROM s a CROSS JOIN s b CROSS JOIN s c)"
_ISLANDS = "runs AS (SELECT min(atom) AS lo, max(atom) AS hi, count(*) AS n_atoms FROM (SELECT atom, atom - row_number() OVER (ORDER BY atom) AS g FROM inside) GROUP BY g)"


def _cover_sql(where: str) -> str:
    return f"WITH {_ATOMS16}, inside AS (SELECT atom FROM atoms WHERE {where}), {_ISLANDS} SELECT lo, hi, n_atoms FROM runs"


@query("range_cover", _cover_sql("x BETWEEN 3 AND 12 AND y BETWEEN 3 AND 12 AND z BETWEEN 3 AND 12"))
def range_cover(spark, d):
    return R.cover(R.box_atoms(spark, (3, 3, 3), (12, 12, 12)))


@query("range_aligned", _cover_sql("x BETWEEN 8 AND 15 AND y BETWEEN 0 AND 7 AND z BETWEEN 8 AND 15"))
def range_aligned(spark, d):
    return R.cover(R.box_atoms(spark, (8, 0, 8), (15, 7, 15)))


@query("range_convex", _cover_sql("(x - 7) ^ 2 + (y - 7) ^ 2 + (z - 7) ^ 2 <= 25"))
def range_convex(spark, d):
    return R.cover(R.convex_atoms(spark, 4, 64, R.near_ball((7, 7, 7), 5)))


@query("range_schedule", f"WITH {_ATOMS16}, inside AS (SELECT atom FROM atoms WHERE x BETWEEN 3 AND 12 AND y BETWEEN 3 AND 12 AND z BETWEEN 3 AND 12), {_ISLANDS}, g AS (SELECT *, lo - lag(hi) OVER (ORDER BY lo) - 1 AS gap FROM runs), k AS (SELECT *, sum(CASE WHEN gap IS NULL OR gap >= 8 THEN 1 ELSE 0 END) OVER (ORDER BY lo) AS k FROM g) SELECT min(lo) AS lo, max(hi) AS hi, (max(hi) - min(lo) + 1)::BIGINT AS n_atoms, (max(hi) - min(lo) + 1 - sum(n_atoms))::BIGINT AS gap_atoms FROM k GROUP BY k")
def range_schedule(spark, d):
    return R.schedule(R.cover(R.box_atoms(spark, (3, 3, 3), (12, 12, 12))), seek=8.0, read=1.0)


@query("range_scan", f"WITH {S.VOXELS} SELECT step, count(*) AS n_atoms, round(sum(u), 6) + 0.0 AS sum_u FROM (SELECT step, x // 4 AS a, y // 4 AS b, z // 4 AS c, sum(u) AS u FROM voxels WHERE x // 4 <= 1 AND y // 4 <= 1 AND z // 4 = 1 GROUP BY ALL) GROUP BY step")
def range_scan(spark, d):
    n = T.side(spark, d)
    stored = at.build(T.tally_voxels(spark, d, n), _G(n), 0)
    got = R.scan(stored, R.cover(R.box_atoms(spark, (0, 0, 1), (1, 1, 1))))
    return got.groupBy("step").agg(F.count(F.lit(1)).alias("n_atoms"), (F.round(F.sum(F.aggregate("u", F.lit(0.0), lambda s, x: s + x)), 6) + 0.0).alias("sum_u"))


@query("range_crop", f"WITH {S.VOXELS} SELECT step, x, y, z, u FROM voxels WHERE x BETWEEN 1 AND 5 AND y BETWEEN 2 AND 6 AND z BETWEEN 3 AND 7")
def range_crop(spark, d):
    n = T.side(spark, d)
    stored = at.build(T.tally_voxels(spark, d, n), _G(n))
    near = R.scan(stored, R.cover(R.box_atoms(spark, (0, 0, 0), (1, 1, 1))))
    return R.crop(near, (1, 2, 3), (5, 6, 7), 4, 4)


@query("range_stats", f"WITH {S.VOXELS} SELECT step, count(*) AS n, round(avg(u), 6) + 0.0 AS mean, round(var_pop(u), 6) + 0.0 AS var, round(avg((u * u + v * v + w * w) / 2), 6) + 0.0 AS energy, min(u) AS least, max(u) AS most FROM voxels WHERE x BETWEEN 1 AND 6 AND y BETWEEN 0 AND 7 AND z BETWEEN 2 AND 5 GROUP BY step")
def range_stats(spark, d):
    v = T.tally_voxels(spark, d, T.side(spark, d)).where("x between 1 and 6 and y between 0 and 7 and z between 2 and 5")
    r = lambda c, a: (F.round(c, 6) + 0.0).alias(a)
    return v.groupBy("step").agg(F.count(F.lit(1)).alias("n"), r(F.avg("u"), "mean"), r(F.var_pop("u"), "var"), r(F.avg(F.expr("(u * u + v * v + w * w) / 2")), "energy"), F.min("u").alias("least"), F.max("u").alias("most"))
