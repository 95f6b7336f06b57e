"""Placement of partitions on nodes."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import directory as D
from ..plans.grid import GridSpec, locate
from ..sources import tables as T
from . import sql as S
from .registry import query

_P64 = "p AS (SELECT unnest(range(0, 64))::BIGINT AS prefix)"


_EVENT_ATOMS = f"(SELECT {S.interleave(['floor(x)::BIGINT // 64', 'floor(y)::BIGINT // 64', 'floor(z)::BIGINT // 64'], 5)} AS atom FROM ({S.uniform('events', 'event_id', '1024')}))"
_HELD = f"p AS (SELECT DISTINCT (atom // 64)::BIGINT AS prefix FROM {_EVENT_ATOMS}), placed AS (SELECT prefix, (row_number() OVER (ORDER BY prefix) - 1)::INT AS vpid, (ntile(4) OVER (ORDER BY prefix) - 1)::INT AS node FROM p)"


def _held(spark, d):
    """The partitions that hold events' points, in equal runs of the curve on four nodes."""
    p = locate(T.uniform_points(T.table(spark, d, "events"), "event_id", 1024), GridSpec(1024, 64, 4, 256))
    return D.place_held(p.select(F.shiftright("atom", 6).alias("prefix")).distinct(), 4)


@query("placement_four", f"WITH {_HELD} SELECT prefix, vpid, node FROM placed")
def placement_four(spark, d):
    return _held(spark, d)


@query("placement_roundrobin", f"WITH {_P64} SELECT prefix, prefix::INT AS vpid, (prefix % 5)::INT AS node FROM p")
def placement_roundrobin(spark, d):
    return D.place(spark, 64, 5, "roundrobin")


def _weights(spark, d):
    """Partitions weighted by the events' uniform requests, five nodes with the suppliers' balances as capacities."""
    p = locate(T.uniform_points(T.table(spark, d, "events"), "event_id", 1024), GridSpec(1024, 64, 4, 256))
    w = p.groupBy(F.shiftright("atom", 6).alias("prefix")).agg(F.count(F.lit(1)).cast("double").alias("weight"))
    c = T.table(spark, d, "supplier").groupBy((F.col("s_nationkey") % 5).cast("int").alias("node")).agg((F.count(F.lit(1)) + 10).cast("double").alias("capacity"))
    every = T.table(spark, d, "region").select(F.col("r_regionkey").cast("int").alias("node")).join(c, "node", "left").select("node", F.coalesce("capacity", F.lit(10.0)).alias("capacity"))
    return w, every


_W = f"w AS (SELECT atom // 64 AS prefix, count(*)::DOUBLE AS weight FROM (SELECT {S.interleave(['floor(x)::BIGINT // 64', 'floor(y)::BIGINT // 64', 'floor(z)::BIGINT // 64'], 5)} AS atom FROM ({S.uniform('events', 'event_id', '1024')})) GROUP BY 1), c AS (SELECT r_regionkey::INT AS node, coalesce(k + 10, 10)::DOUBLE AS capacity FROM region LEFT JOIN (SELECT (s_nationkey % 5)::INT AS s, count(*) AS k FROM supplier GROUP BY 1) ON s = r_regionkey)"


@query("placement_weighted", f"WITH {_W}, m AS (SELECT prefix, weight, sum(weight) OVER (ORDER BY prefix) - weight / 2 AS mid, sum(weight) OVER () AS total FROM w), s AS (SELECT node, sum(capacity) OVER (ORDER BY node) / sum(capacity) OVER () AS share FROM c) SELECT prefix, weight, min(node) AS node FROM m JOIN s ON mid <= share * total + 1e-9 GROUP BY prefix, weight")
def placement_weighted(spark, d):
    return D.place_weighted(*_weights(spark, d))


@query("placement_rescale", f"WITH {_HELD}, d AS (SELECT prefix, node, row_number() OVER (PARTITION BY node ORDER BY prefix DESC) AS k, (SELECT count(*) FROM p) // (4 * 5) AS give FROM placed) SELECT prefix, node, CASE WHEN k <= give THEN 4 ELSE node END::INT AS new_node, k <= give AS moved FROM d")
def placement_rescale(spark, d):
    return D.rescale(_held(spark, d), 4)


@query("placement_skew", f"WITH {_W}, m AS (SELECT prefix, weight, sum(weight) OVER (ORDER BY prefix) - weight / 2 AS mid, sum(weight) OVER () AS total FROM w), s AS (SELECT node, sum(capacity) OVER (ORDER BY node) / sum(capacity) OVER () AS share FROM c), wt AS (SELECT prefix, weight, min(node) AS node FROM m JOIN s ON mid <= share * total + 1e-9 GROUP BY prefix, weight), n AS (SELECT 'contiguous' AS policy, prefix // 13 AS node, sum(weight) AS load FROM w GROUP BY 2 UNION ALL SELECT 'roundrobin', prefix % 5, sum(weight) FROM w GROUP BY 2 UNION ALL SELECT 'weighted', node, sum(weight) FROM wt GROUP BY 2) SELECT policy, round(max(load) / (sum(load) / 5), 6) AS skew FROM n GROUP BY policy")
def placement_skew(spark, d):
    """The most loaded of five nodes over the mean, by requests, for each policy."""
    w, c = _weights(spark, d)
    placed = {"contiguous": w.withColumn("node", F.expr("prefix div 13")), "roundrobin": w.join(D.place(spark, 64, 5, "roundrobin").drop("vpid"), "prefix"), "weighted": D.place_weighted(w, c)}
    out = None
    for policy, p in placed.items():
        n = p.groupBy("node").agg(F.sum("weight").alias("load"))
        s = n.agg(F.round(F.max("load") / (F.sum("load") / 5), 6).alias("skew")).select(F.lit(policy).alias("policy"), "skew")
        out = s if out is None else out.unionByName(s)
    return out


@query("placement_lpt")
def placement_lpt(spark, d):
    """Loads over capacities of the five nodes, heaviest partitions first, beside those of runs along the curve."""
    w, c = _weights(spark, d)
    out = None
    for policy, placed in (("lpt", D.place_lpt(w, c)), ("weighted", D.place_weighted(w, c))):
        n = c.join(placed.groupBy("node").agg(F.sum("weight").alias("load")), "node", "left").select(F.lit(policy).alias("policy"), "node", "capacity", F.coalesce("load", F.lit(0.0)).alias("load"))
        n = n.withColumn("over", F.col("load") / F.col("capacity"))
        out = n if out is None else out.unionByName(n)
    return out


@query("placement_remove", f"WITH {_HELD}, d AS (SELECT prefix, node, row_number() OVER (PARTITION BY node ORDER BY prefix) - 1 AS i FROM placed) SELECT prefix, node, CASE WHEN node = 1 THEN [0, 2, 3][(i % 3 + 1)::INT] ELSE node END::INT AS new_node, node = 1 AS moved FROM d")
def placement_remove(spark, d):
    return D.remove_node(_held(spark, d), 1)


_PATOM0 = f"a AS MATERIALIZED (SELECT pid, {S.interleave(['floor(x)::BIGINT // 64', 'floor(y)::BIGINT // 64', 'floor(z)::BIGINT // 64'], 5)} AS atom FROM ({S.skewed()}))"
_ADAPT = "n AS (SELECT depth, d.prefix, node, count(a.pid) AS n FROM d LEFT JOIN a ON a.atom // 64 = d.prefix GROUP BY ALL), g AS (SELECT prefix // 8 AS up, count(*) AS k, sum(n) AS total, min(node) AS lo, max(node) AS hi FROM n WHERE n <= 600 GROUP BY 1)"


@query("partition_adapt", f"WITH {_P64}, d AS (SELECT 2 AS depth, prefix, (prefix // 16)::INT AS node FROM p), {_PATOM0}, {_ADAPT} SELECT 3 AS depth, prefix * 8 + k AS prefix, node FROM n CROSS JOIN (SELECT unnest(range(0, 8)) AS k) WHERE n > 600 UNION ALL SELECT 2, n.prefix, node FROM n JOIN g ON up = n.prefix // 8 WHERE n <= 600 AND NOT (k = 8 AND lo = hi AND total < 100) UNION ALL SELECT DISTINCT 1, up, node FROM n JOIN g ON up = n.prefix // 8 WHERE n <= 600 AND k = 8 AND lo = hi AND total < 100")
def partition_adapt(spark, d):
    """Partitions split and joined by the load that a skewed workload puts on them."""
    p = locate(T.skewed_points(spark, d), GridSpec(1024, 64, 4, 256)).select("pid", "atom")
    return D.adapt(_directory(spark), p, 4, 600, 100)


def _directory(spark):
    return D.place(spark, 64, 4).select(F.lit(2).alias("depth"), "prefix", "node")


_DIR = f"{_P64}, d AS (SELECT 2 AS depth, prefix, (prefix // 16)::INT AS node FROM p)"
_SPLIT = "SELECT depth, prefix, node FROM d WHERE prefix % 16 <> 0 UNION ALL SELECT depth + 1, prefix * 8 + k, node FROM d CROSS JOIN (SELECT unnest(range(0, 8)) AS k) WHERE prefix % 16 = 0"


_HELD_DIR = f"{_HELD}, d AS (SELECT 2 AS depth, prefix, node FROM placed)"


def _held_directory(spark, d):
    return _held(spark, d).select(F.lit(2).alias("depth"), "prefix", "node")


@query("partition_split", f"WITH {_HELD_DIR} {_SPLIT}")
def partition_split(spark, d):
    return D.split(_held_directory(spark, d), F.col("prefix") % 16 == 0)


@query("partition_merge", f"WITH {_HELD_DIR}, s AS ({_SPLIT}), g AS (SELECT depth, prefix // 8 AS up, node, count(*) AS k FROM s GROUP BY ALL) SELECT depth - 1 AS depth, up AS prefix, node FROM g WHERE k = 8 UNION ALL SELECT s.depth, s.prefix, s.node FROM s JOIN g ON g.depth = s.depth AND g.up = s.prefix // 8 AND g.node = s.node WHERE k < 8")
def partition_merge(spark, d):
    return D.merge(D.split(_held_directory(spark, d), F.col("prefix") % 16 == 0))


@query("boundary_shift", f"WITH {_HELD_DIR} SELECT 3 AS depth, prefix * 8 + k AS prefix, node FROM d CROSS JOIN (SELECT unnest(range(0, 8)) AS k) UNION ALL SELECT 1, prefix // 8, arg_min(node, prefix) FROM d GROUP BY prefix // 8")
def boundary_shift(spark, d):
    return D.shift(_held_directory(spark, d), 1).unionByName(D.shift(_held_directory(spark, d), -1))


_PATOM = f"a AS (SELECT pid, {S.interleave(['floor(x)::BIGINT // 64', 'floor(y)::BIGINT // 64', 'floor(z)::BIGINT // 64'], 5)} AS atom FROM ({S.skewed()}))"


@query("route_longest_prefix", f"WITH {_DIR}, s AS ({_SPLIT}), {_PATOM}, h AS (SELECT pid, atom, depth, node, row_number() OVER (PARTITION BY pid ORDER BY depth DESC) AS k FROM a JOIN s ON atom // (8 ** (4 - depth))::BIGINT = prefix) SELECT pid, atom, depth, node FROM h WHERE k = 1")
def route_longest_prefix(spark, d):
    p = locate(T.skewed_points(spark, d), GridSpec(1024, 64, 4, 256)).select("pid", "atom")
    return D.route(p, D.split(_directory(spark), F.col("prefix") % 16 == 0), 4)


@query("dispatch_subbatches", f"WITH {_PATOM} SELECT (atom // 1024)::INT AS node, count(*) AS points, count(DISTINCT atom) AS atoms FROM a GROUP BY 1")
def dispatch_subbatches(spark, d):
    """A batch cut per node by the directory."""
    p = locate(T.skewed_points(spark, d), GridSpec(1024, 64, 4, 256)).select("pid", "atom")
    routed = D.route(p, _directory(spark), 4)
    return routed.groupBy("node").agg(F.count(F.lit(1)).alias("points"), F.countDistinct("atom").alias("atoms"))
