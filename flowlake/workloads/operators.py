"""Joins, aggregates, windows, streams and functions around the methods."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators import ranges as R
from ..plans.grid import GridSpec, locate
from ..sources import tables as T
from ..streaming import streams
from . import sql as S
from .registry import query
from .scheduling import _located_sql, trace
from ..plans.lineage import scratch

BIG = GridSpec(1024, 64, 4, 256)
_BIGL = _located_sql(S.uniform("events", "event_id", "1024"))
_TRACEL = _located_sql(S.TRACE(256))


def _big(spark, d):
    return locate(T.uniform_points(T.table(spark, d, "events"), "event_id", 1024), BIG)


@query("op_scan_all", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()))
def op_scan_all(spark, d):
    out = None
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        r = T.table(spark, d, t).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("name"), "n")
        out = r if out is None else out.unionByName(r)
    return out


@query("op_asof_step", f"SELECT event_id::BIGINT AS event_id, (((epoch_us(ts) - 1704067200000000) // {S.STEP_US}) // 10 * 10)::INT AS stored FROM events")
def op_asof_step(spark, d):
    """The latest stored step at or before a request's time, where every tenth is stored: equi-join on the bucket of ten."""
    e = T.table(spark, d, "events").select("event_id", T.trace_step(F.col("ts")).alias("step"))
    stored = spark.range(0, 160, 10).select(F.col("id").cast("int").alias("stored")).withColumn("bucket", F.expr("cast(stored div 10 as int)"))
    asked = e.withColumn("bucket", F.expr("cast(step div 10 as int)"))
    near = stored.unionByName(stored.withColumn("bucket", F.col("bucket") + 1))
    j = asked.join(F.broadcast(near), "bucket").where("stored <= step")  # stored steps: a directory
    return j.groupBy("event_id").agg(F.max("stored").alias("stored"))


@query("op_semi_touched", f"WITH {_BIGL}, s AS (SELECT unnest(range(0, 4096))::BIGINT AS atom) SELECT atom FROM s WHERE atom IN (SELECT atom FROM l)")
def op_semi_touched(spark, d):
    return spark.range(4096).withColumnRenamed("id", "atom").join(_big(spark, d).select("atom").distinct(), "atom", "left_semi")


@query("op_anti_missing", f"WITH {_BIGL}, s AS (SELECT unnest(range(0, 4096))::BIGINT AS atom) SELECT atom FROM s WHERE atom NOT IN (SELECT atom FROM l)")
def op_anti_missing(spark, d):
    return spark.range(4096).withColumnRenamed("id", "atom").join(_big(spark, d).select("atom").distinct(), "atom", "left_anti")


@query("op_range_join", f"WITH {_BIGL} SELECT pid, atom FROM l WHERE ix BETWEEN 192 AND 831 AND iy BETWEEN 192 AND 831 AND iz BETWEEN 192 AND 831")
def op_range_join(spark, d):
    runs = R.cover(R.box_atoms(spark, (3, 3, 3), (12, 12, 12)))
    return R.scan(_big(spark, d).select("pid", "atom"), runs, most=0)


@query("op_rollup_tree", f"WITH {_BIGL} SELECT atom // 512 AS a, (atom // 64) % 8 AS b, count(*) AS n FROM l GROUP BY ROLLUP (atom // 512, (atom // 64) % 8)")
def op_rollup_tree(spark, d):
    p = _big(spark, d).select(F.shiftright("atom", 9).alias("a"), (F.shiftright("atom", 6) % 8).alias("b"))
    return p.rollup("a", "b").agg(F.count(F.lit(1)).alias("n"))


@query("op_cube_loads", f"WITH {_TRACEL} SELECT (step // 50)::INT AS part, (atom // 8)::INT AS node, count(*) AS n, count(DISTINCT atom) AS atoms FROM l GROUP BY CUBE ((step // 50)::INT, (atom // 8)::INT)")
def op_cube_loads(spark, d):
    t = trace(spark, d).select(F.expr("cast(step div 50 as int)").alias("part"), F.expr("cast(atom div 8 as int)").alias("node"), "atom")
    return t.cube("part", "node").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("atom").alias("atoms"))


@query("op_grouping_sets", f"WITH {_TRACEL} SELECT (step // 50)::INT AS part, (atom // 8)::INT AS node, count(*) AS n FROM l GROUP BY GROUPING SETS (((step // 50)::INT), ((atom // 8)::INT), ())")
def op_grouping_sets(spark, d):
    t = trace(spark, d).select(F.expr("cast(step div 50 as int)").alias("part"), F.expr("cast(atom div 8 as int)").alias("node"))
    return t.groupingSets([[F.col("part")], [F.col("node")], []], F.col("part"), F.col("node")).agg(F.count(F.lit(1)).alias("n"))


@query("op_window_frames", "SELECT event_id::BIGINT AS event_id, row_number() OVER w AS k, rank() OVER (PARTITION BY user_id ORDER BY event_type) AS r, dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS dr, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) + 0.0 AS near, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS close, first_value(event_id) OVER w AS first_id, ntile(4) OVER w AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def op_window_frames(spark, d):
    w, t = W.partitionBy("user_id").orderBy("event_id"), W.partitionBy("user_id").orderBy("event_type")
    return T.table(spark, d, "events").select(
        F.col("event_id").cast("long").alias("event_id"), F.row_number().over(w).alias("k"), F.rank().over(t).alias("r"), F.dense_rank().over(t).alias("dr"), F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"),
        (F.round(F.sum("value").over(w.rowsBetween(-2, 0)), 6) + 0.0).alias("near"), F.count(F.lit(1)).over(w.rangeBetween(-500, 0)).alias("close"), F.first("event_id").over(w).alias("first_id"), F.ntile(4).over(w).alias("quarter"))


@query("op_topk_density", f"WITH a AS (SELECT {S.interleave(['floor(x)::BIGINT // 64', 'floor(y)::BIGINT // 64', 'floor(z)::BIGINT // 64'], 5)} AS atom FROM ({S.skewed()})), n AS (SELECT atom, count(*) AS points FROM a GROUP BY atom) SELECT node, atom, points FROM (SELECT (atom // 64)::INT AS node, atom, points, row_number() OVER (PARTITION BY atom // 64 ORDER BY points DESC, atom) AS k FROM n) WHERE k <= 3")
def op_topk_density(spark, d):
    n = locate(T.skewed_points(spark, d), BIG).groupBy("atom").agg(F.count(F.lit(1)).alias("points")).withColumn("node", F.expr("cast(atom div 64 as int)"))
    return n.withColumn("k", F.row_number().over(W.partitionBy("node").orderBy(F.desc("points"), "atom"))).where("k <= 3").select("node", "atom", "points")


@query("op_setops_replicas", f"WITH {_TRACEL}, a AS (SELECT DISTINCT atom FROM l WHERE step < 3), b AS (SELECT DISTINCT atom FROM l WHERE step BETWEEN 3 AND 5) SELECT 'both' AS part, atom FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'gone', atom FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'new', atom FROM (SELECT * FROM b EXCEPT SELECT * FROM a)")
def op_setops_replicas(spark, d):
    t = trace(spark, d)
    a, b = t.where("step < 3").select("atom").distinct(), t.where("step between 3 and 5").select("atom").distinct()
    tag = lambda df, k: df.select(F.lit(k).alias("part"), "atom")
    return tag(a.intersect(b), "both").unionByName(tag(a.exceptAll(b), "gone")).unionByName(tag(b.exceptAll(a), "new"))


@query("op_pivot_orders", f"WITH {_TRACEL} SELECT (step // 50)::INT AS part, " + ", ".join(f"count(*) FILTER ((atom // 16) = {k}) AS n{k}" for k in range(4)) + " FROM l GROUP BY 1")
def op_pivot_orders(spark, d):
    t = trace(spark, d).select(F.expr("cast(step div 50 as int)").alias("part"), F.concat(F.lit("n"), F.expr("cast(atom div 16 as string)")).alias("q"))
    return t.groupBy("part").pivot("q", ["n0", "n1", "n2", "n3"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_json_options", "SELECT event_id::BIGINT AS event_id, (props->>'k')::BIGINT AS k FROM events")
def op_json_options(spark, d):
    return T.table(spark, d, "events").select(F.col("event_id").cast("long").alias("event_id"), F.from_json("props", "k long")["k"].alias("k"))


@query("op_array_hof", "SELECT vec_id, round(list_sum(list_transform(embedding[1:8], lambda x: x::DOUBLE * x::DOUBLE)), 6) + 0.0 AS s, list_max(embedding[1:8])::DOUBLE AS most, len(list_filter(embedding, lambda x: x > 0))::INT AS positive FROM embeddings")
def op_array_hof(spark, d):
    e = T.table(spark, d, "embeddings")
    head = F.slice("embedding", 1, 8)
    return e.select("vec_id", (F.round(F.aggregate(F.transform(head, lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 6) + 0.0).alias("s"), F.array_max(head).cast("double").alias("most"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"))


@query("op_bits", "SELECT event_id::BIGINT AS event_id, bit_count(event_id::BIGINT)::INT AS ones, (event_id::BIGINT & 7) AS low, xor(event_id::BIGINT, 5) AS flipped, event_id::BIGINT >> 3 AS up FROM events")
def op_bits(spark, d):
    k = F.col("event_id").cast("long")
    return T.table(spark, d, "events").select(k.alias("event_id"), F.bit_count(k).alias("ones"), k.bitwiseAND(F.lit(7).cast("long")).alias("low"), k.bitwiseXOR(F.lit(5).cast("long")).alias("flipped"), F.shiftright(k, 3).alias("up"))


@query("op_dates", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, dayofyear(o_orderdate)::INT AS dy, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days FROM orders")
def op_dates(spark, d):
    o = F.col("o_orderdate")
    return T.table(spark, d, "orders").select("o_orderkey", F.year(o).alias("y"), F.month(o).alias("m"), F.dayofyear(o).alias("dy"), F.datediff(o.cast("date"), F.lit("1995-01-01").cast("date")).alias("days"))


_LATE = "(SELECT max(epoch_us(ts)) - 3600000000 FROM events)"


def _stream(spark, d, build):
    where = scratch(spark)
    s = build(_events_stream(spark, d, where))
    return streams.run_once(s, f"{where}/out", f"{where}/state")


def _events_stream(spark, d, where):
    T.table(spark, d, "events").write.parquet(f"{where}/in")
    return streams.requests(spark, f"{where}/in")


@query("op_tumbling", f"WITH b AS (SELECT epoch_us(ts) // {S.STEP_US} AS k, count(*) AS n, sum(value) AS total FROM events GROUP BY 1) SELECT k * {S.STEP_US // 1000000} AS start, n, round(total, 6) + 0.0 AS total FROM b WHERE (k + 1) * {S.STEP_US} <= {_LATE}")
def op_tumbling(spark, d):
    """Windows of one step, emitted once the watermark has passed them."""
    out = _stream(spark, d, lambda s: streams.batches(s, "17280 seconds"))
    return out.select(F.unix_seconds("start").alias("start"), "n", (F.round("total", 6) + 0.0).alias("total"))


@query("op_sliding", f"WITH b AS (SELECT k * {S.STEP_US // 2} AS s, value FROM (SELECT epoch_us(ts) // {S.STEP_US // 2} - j AS k, value FROM events CROSS JOIN (SELECT unnest([0, 1]) AS j))) SELECT s // 1000000 AS start, count(*) AS n, round(sum(value), 6) + 0.0 AS total FROM b WHERE s + {S.STEP_US} <= {_LATE} GROUP BY s")
def op_sliding(spark, d):
    out = _stream(spark, d, lambda s: streams.batches(s, "17280 seconds", "8640 seconds"))
    return out.select(F.unix_seconds("start").alias("start"), "n", (F.round("total", 6) + 0.0).alias("total"))


@query("op_session", f"WITH g AS (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 7200000000 THEN 0 ELSE 1 END AS new FROM events), k AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM g), s AS (SELECT user_id, min(t) AS a, max(t) + 7200000000 AS b, count(*) AS n FROM k GROUP BY user_id, k) SELECT user_id::BIGINT AS user_id, a // 1000000 AS start, n FROM s WHERE b <= {_LATE}")
def op_session(spark, d):
    """Bursts of a particle's requests."""
    out = _stream(spark, d, lambda s: streams.sessions(s, "2 hours"))
    return out.select(F.col("user_id").cast("long").alias("user_id"), F.unix_seconds("start").alias("start"), "n")


@query("op_approx_distinct", f"WITH {_BIGL} SELECT (atom // 1024)::INT AS node, count(DISTINCT atom) AS atoms, true AS near FROM l GROUP BY 1")
def op_approx_distinct(spark, d):
    """Distinct atoms of each node, and whether an estimate in fixed memory is within a tenth of them."""
    n = _big(spark, d).groupBy(F.expr("cast(atom div 1024 as int)").alias("node")).agg(F.countDistinct("atom").alias("atoms"), F.approx_count_distinct("atom", 0.02).alias("a"))
    return n.select("node", "atoms", (F.abs(F.col("a") - F.col("atoms")) <= 0.1 * F.col("atoms")).alias("near"))


_ENDS = ", ".join(f"least(arg_min({a}, pid), arg_max({a}, pid)) AS {a}0, greatest(arg_min({a}, pid), arg_max({a}, pid)) AS {a}1" for a in "xyz")
_BOXES = f"s AS (SELECT unnest(range(0, 16))::BIGINT AS i), pl AS (SELECT pid, user_id, {', '.join(f'floor({a})::BIGINT // 64 AS {a}' for a in 'xyz')} FROM ({S.uniform('events', 'event_id', '1024', 'user_id')})), boxes AS (SELECT user_id, {_ENDS} FROM pl GROUP BY user_id)"


@query("op_udtf_cover", f"WITH {_BOXES}, inside AS (SELECT user_id, {S.interleave(['a.i', 'b.i', 'c.i'], 5)} AS atom FROM boxes JOIN s a ON a.i BETWEEN x0 AND x1 JOIN s b ON b.i BETWEEN y0 AND y1 JOIN s c ON c.i BETWEEN z0 AND z1) SELECT user_id, min(atom) AS lo, max(atom) AS hi FROM (SELECT user_id, atom, atom - row_number() OVER (PARTITION BY user_id ORDER BY atom) AS g FROM inside) GROUP BY user_id, g")
def op_udtf_cover(spark, d):
    """The cover of every user's box, between the first and the last event's atom, as a table function of SQL."""
    from ..functions.sql_functions import register

    register(spark)
    p = T.uniform_points(T.table(spark, d, "events"), "event_id", 1024, ("user_id",)).select("pid", "user_id", *[F.floor(F.col(a) / 64).cast("int").alias(a) for a in "xyz"])
    ends = p.groupBy("user_id").agg(*[f(a, "pid").alias(f"{a}{k}") for a in "xyz" for k, f in enumerate((F.min_by, F.max_by))])
    ends.select("user_id", *[f(f"{a}0", f"{a}1").alias(f"{a}{k}") for a in "xyz" for k, f in enumerate((F.least, F.greatest))]).createOrReplaceTempView("user_boxes")
    return spark.sql("SELECT user_id, lo, hi FROM user_boxes, LATERAL curve_cover(x0, x1, y0, y1, z0, z1)")


@query("op_full_outer", f"WITH {_TRACEL}, a AS (SELECT atom, count(*) AS n FROM l WHERE step = 3 GROUP BY 1), b AS (SELECT atom, count(*) AS m FROM l WHERE step = 4 GROUP BY 1) SELECT coalesce(a.atom, b.atom) AS atom, coalesce(n, 0) AS before, coalesce(m, 0) AS after FROM a FULL JOIN b ON a.atom = b.atom")
def op_full_outer(spark, d):
    t = trace(spark, d)
    a = t.where("step = 3").groupBy("atom").agg(F.count(F.lit(1)).alias("before"))
    b = t.where("step = 4").groupBy("atom").agg(F.count(F.lit(1)).alias("after"))
    return a.join(b, "atom", "full").select("atom", F.coalesce("before", F.lit(0)).alias("before"), F.coalesce("after", F.lit(0)).alias("after"))
