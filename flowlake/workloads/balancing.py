"""Region trees and load balance."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.addressing import morton2
from ..operators import balance as B
from ..plans.grid import GridSpec, locate
from ..sources import tables as T
from . import sql as S
from .registry import query

CAP3, CAP2 = 150, 500


def _points3(spark, d):
    return locate(T.skewed_points(spark, d), GridSpec(1024, 64, 4, 256)).select("pid", "atom")


def _points2(spark, d):
    p = T.skewed_points(spark, d)
    return p.select("pid", morton2(F.expr("cast(floor(x / 64) as int)"), F.expr("cast(floor(z / 64) as int)")).alias("atom"))


_A3 = f"a AS MATERIALIZED (SELECT pid, {S.interleave(['floor(x)::BIGINT // 64', 'floor(y)::BIGINT // 64', 'floor(z)::BIGINT // 64'], 5)} AS atom FROM ({S.skewed()}))"
_A2 = f"a AS MATERIALIZED (SELECT pid, {S.interleave(['floor(z)::BIGINT // 64', 'floor(x)::BIGINT // 64'], 5)} AS atom FROM ({S.skewed()}))"


def _tree_sql(dims: int, cap: int) -> str:
    b = 1 << dims
    levels = " UNION ALL ".join(f"SELECT {k}::INT AS level, atom // {b ** (4 - k)}::BIGINT AS prefix, count(*) AS points FROM a GROUP BY 2" for k in range(5))
    return f"{_A3 if dims == 3 else _A2}, t AS MATERIALIZED ({levels}), tree AS MATERIALIZED (SELECT t.level, t.prefix, t.points, ({b} ** (4 - t.level))::DOUBLE AS volume, t.points / ({b} ** (4 - t.level))::DOUBLE AS density, (t.points <= {cap} OR t.level = 4) AND (u.points IS NULL OR u.points > {cap}) AS is_leaf FROM t LEFT JOIN t u ON u.level = t.level - 1 AND u.prefix = t.prefix // {b})"


_TREE = "SELECT level, prefix, points, volume, density, is_leaf FROM tree"


@query("region_tree", f"WITH {_tree_sql(3, CAP3)} {_TREE}")
def region_tree(spark, d):
    return B.tree(_points3(spark, d), 4, CAP3, 3)


@query("region_tree2d", f"WITH {_tree_sql(2, CAP2)} {_TREE}")
def region_tree2d(spark, d):
    return B.tree(_points2(spark, d), 4, CAP2, 2)


@query("region_density", f"WITH {_tree_sql(3, CAP3)} SELECT level, prefix, points, density FROM tree WHERE is_leaf")
def region_density(spark, d):
    return B.tree(_points3(spark, d), 4, CAP3, 3).where("is_leaf").select("level", "prefix", "points", "density")


@query("region_assign", f"WITH {_tree_sql(3, CAP3)} SELECT pid, level, prefix FROM a JOIN (SELECT * FROM tree WHERE is_leaf) ON atom // (8 ** (4 - level))::BIGINT = prefix")
def region_assign(spark, d):
    p = _points3(spark, d)
    return B.assign(p, B.tree(p, 4, CAP3, 3), 4, 3).select("pid", "level", "prefix")


_HALF = "(atom // 128)::INT"


@query("lb_before", f"WITH {_A3}, n AS (SELECT (atom // 1024)::INT AS node, count(*) AS points, count(DISTINCT atom) AS atoms FROM a GROUP BY 1) SELECT node, points, atoms, round(points / sum(points) OVER (), 9) AS share FROM n")
def lb_before(spark, d):
    return B.node_loads(_points3(spark, d), F.expr("cast(atom div 1024 as int)")).withColumn("share", F.round("share", 9))


@query("lb_estimate", f"WITH {_A3}, n AS (SELECT (atom // 1024)::INT AS node, count(*) AS points, count(DISTINCT atom) AS atoms FROM a GROUP BY 1) SELECT node, round(points * 0.001 + atoms * 0.1, 6) AS seconds FROM n")
def lb_estimate(spark, d):
    loads = B.node_loads(_points3(spark, d), F.expr("cast(atom div 1024 as int)"))
    return B.estimate(loads, B.CostModel(request=0.001, atom=0.1)).withColumn("seconds", F.round("seconds", 6))


def _pair_gap(points):
    """Loads of the two halves of the plane: one row each."""
    n = {r.node: r.points for r in B.node_loads(points, F.expr("cast(atom div 128 as int)")).collect()}
    a, b = n.get(0, 0), n.get(1, 0)
    return (0, a - b) if a >= b else (1, b - a)


def _pair(spark, d, need, levels_from=0):
    p = _points2(spark, d)
    src, gap = _pair_gap(p)
    owner = F.when(F.col("level") == 0, -1).otherwise(F.expr("cast(floor(prefix / pow(2, 2 * level - 1)) as int)"))
    return p, src, B.plan_pair(B.tree(p, 4, CAP2, 2), owner, src, gap, need, levels_from)


def _pair_sql(need: str, levels_from: int = 0) -> str:
    return f"""{_tree_sql(2, CAP2)}, ld AS (SELECT count(*) FILTER (atom < 128) AS l0, count(*) FILTER (atom >= 128) AS l1 FROM a),
    g AS (SELECT CASE WHEN l0 >= l1 THEN 0 ELSE 1 END AS src, abs(l0 - l1) AS gap FROM ld),
    cand AS (SELECT tree.*, gap, points >= {need} AS fit FROM tree CROSS JOIN g WHERE level >= greatest(1, {levels_from}) AND floor(prefix / 2 ** (2 * level - 1)) = src),
    pick AS (SELECT level, prefix, points, volume, least(gap // 2, points)::BIGINT AS quota FROM cand ORDER BY fit DESC, CASE WHEN fit THEN volume END, CASE WHEN fit THEN -density END, points DESC, level, prefix LIMIT 1)"""


@query("lb_pair_pick", f"WITH {_pair_sql('gap // 2')} SELECT * FROM pick")
def lb_pair_pick(spark, d):
    return _pair(spark, d, "half_gap")[2]


@query("lb_pair_pick_gap", f"WITH {_pair_sql('gap')} SELECT * FROM pick")
def lb_pair_pick_gap(spark, d):
    return _pair(spark, d, "gap")[2]


@query("lb_split_children", f"WITH {_pair_sql('gap // 2', 2)} SELECT * FROM pick")
def lb_split_children(spark, d):
    """Only regions below the partitions' level: parts of a partition are copied."""
    return _pair(spark, d, "half_gap", 2)[2]


_ROUTED = f"r AS (SELECT a.pid, {_HALF} AS node, p.quota, g.src, row_number() OVER (PARTITION BY p.prefix ORDER BY a.pid) AS k FROM a CROSS JOIN g LEFT JOIN pick p ON a.atom // (4 ** (4 - p.level))::BIGINT = p.prefix), done AS (SELECT pid, CASE WHEN quota IS NOT NULL AND k <= quota THEN 1 - src ELSE node END::INT AS node FROM r)"


@query("lb_pair_after", f"WITH {_pair_sql('gap // 2')}, {_ROUTED} SELECT node, count(*) AS points FROM done GROUP BY node")
def lb_pair_after(spark, d):
    return lb_routes(spark, d).groupBy("node").agg(F.count(F.lit(1)).alias("points"))


@query("lb_routes", f"WITH {_pair_sql('gap // 2')}, {_ROUTED} SELECT pid, node FROM done")
def lb_routes(spark, d):
    p, src, plan = _pair(spark, d, "half_gap")
    return B.route(p.withColumn("node", F.expr("cast(atom div 128 as int)")), plan, 4, 1 - src, 2).select("pid", "node")


_NODE5 = "cast(least(4, (atom div 64) * 5 div 64) as int)"


def _regions(p):
    """Regions of the tree's levels 2 to 4 with their nodes: at most 4672, all go to the driver."""
    t = B.tree(p, 4, CAP3, 3).where("level >= 2").withColumn("node", F.expr("cast(least(4, (prefix div cast(pow(8, level - 2) as bigint)) * 5 div 64) as int)"))
    return [r.asDict() for r in t.orderBy("level", "prefix").collect()]


def _loads(p):
    return {k: 0 for k in range(5)} | {r.node: r.points for r in B.node_loads(p, F.expr(_NODE5)).collect()}


def _many(spark, d, model=None):
    """Five nodes: partition codes dealt in runs."""
    p = _points3(spark, d)
    loads = _loads(p)
    moves, after = B.plan_many(_regions(p), loads, model=model)
    return p, moves, loads, after


@query("lb_moves")
def lb_moves(spark, d):
    _, moves, _, _ = _many(spark, d)
    return spark.createDataFrame([tuple(m.values()) for m in moves], "round int, src int, dst int, level int, prefix long, points long, quota long, atoms long")


@query("lb_after")
def lb_after(spark, d):
    """Loads before, as planned, and of the requests as they are routed after the plan."""
    p, moves, before, after = _many(spark, d)
    routed = B.route_many(p, F.expr(_NODE5), moves, 4).groupBy("node").agg(F.count(F.lit(1)).alias("points_after"))
    plan = spark.createDataFrame([(k, before[k], after[k]) for k in before], "node int, points_before long, points_planned long")
    return plan.join(routed, "node", "left").select("node", "points_before", "points_planned", F.coalesce("points_after", F.lit(0)).alias("points_after"))


@query("lb_costs")
def lb_costs(spark, d):
    """Makespan before and after, copies and megabytes moved, by what a copy costs: dear copies are fewer and larger."""
    rows = []
    for name, model in (("free", B.CostModel(0.001)), ("by_atom", B.CostModel(0.001, copy_atom=0.001)), ("by_copy", B.CostModel(0.001, copy_atom=0.001, fixed_copy=0.05))):
        _, moves, before, after = _many(spark, d, model)
        atoms = sum(m["atoms"] for m in moves)
        rows.append((name, len(moves), atoms, atoms * 72**3 * 16 / 1e6, B.makespan(before, [], model), B.makespan(after, moves, model)))
    return spark.createDataFrame(rows, "model string, copies int, atoms long, megabytes double, seconds_before double, seconds_after double")


@query("lb_retained")
def lb_retained(spark, d):
    """Two batches (even and odd ids), replicas dropped after each or kept: what each has to copy."""
    p = _points3(spark, d)
    batches = []
    for k in (0, 1):
        part = p.where(F.col("pid") % 2 == k)
        batches.append(B.plan_many(_regions(part), _loads(part))[0])
    rows = [(retain, *x.values()) for retain in (False, True) for x in B.replay(batches, retain)]
    return spark.createDataFrame(rows, "retain boolean, batch int, moves int, reused int, atoms long")


_RUNS = "SELECT node, count(*) AS points, count(DISTINCT atom) AS atoms, count(DISTINCT atom) FILTER (new) AS runs FROM (SELECT (atom // 1024)::INT AS node, atom, coalesce(atom - lag(atom) OVER (PARTITION BY atom // 1024 ORDER BY atom) > 1, true) AS new FROM a) GROUP BY 1"


@query("lb_estimate_seeks", f"WITH {_A3}, n AS ({_RUNS}) SELECT node, round(points * 0.001 + atoms * 0.1 + runs * 0.01 + CASE node WHEN 1 THEN 2 * 0.5 + 12 * 0.02 WHEN 3 THEN 0.5 + 8 * 0.02 ELSE 0 END, 6) AS seconds FROM n")
def lb_estimate_seeks(spark, d):
    """The estimate with seeks between runs of atoms, and with three copies on their way."""
    p = _points3(spark, d).withColumn("node", F.expr("cast(atom div 1024 as int)"))
    gap = F.col("atom") - F.lag("atom").over(W.partitionBy("node").orderBy("atom"))
    atoms = p.groupBy("node", "atom").agg(F.count(F.lit(1)).alias("n")).withColumn("new", (F.coalesce(gap, F.lit(2)) > 1).cast("long"))
    loads = atoms.groupBy("node").agg(F.sum("n").alias("points"), F.count(F.lit(1)).alias("atoms"), F.sum("new").alias("runs"))
    copies = spark.createDataFrame([(1, 8), (1, 4), (3, 8)], "dst int, atoms long")
    model = B.CostModel(request=0.001, atom=0.1, seek=0.01, copy_atom=0.02, fixed_copy=0.5)
    return B.estimate(loads, model, copies).withColumn("seconds", F.round("seconds", 6))


@query("lb_salt", f"WITH {_tree_sql(3, CAP3)} SELECT prefix, points, ceil(points / 500)::BIGINT AS parts FROM tree WHERE level = 4 AND points > 500")
def lb_salt(spark, d):
    p = _points3(spark, d)
    t = B.tree(p, 4, CAP3, 3).where("level = 4 and points > 500").select(F.col("prefix").alias("atom"), "points")
    s = B.salt(p, t, 500, ["atom"]).groupBy("atom").agg(F.count(F.lit(1)).alias("points"), F.countDistinct("salt").alias("parts"))
    return s.where("points > 500").select(F.col("atom").alias("prefix"), "points", "parts")
