"""Placement of partitions (virtual processors) on nodes; all relations here are directories: kilobytes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def place(spark: SparkSession, partitions: int, nodes: int, policy: str = "contiguous") -> DataFrame:
    """(prefix, vpid, node): equal runs of the curve per node, or dealt in turn."""
    p = spark.range(partitions).select(F.col("id").alias("prefix"), F.col("id").cast("int").alias("vpid"))
    if policy == "roundrobin":
        return p.withColumn("node", (F.col("prefix") % nodes).cast("int"))
    return p.withColumn("node", (F.ntile(nodes).over(W.orderBy("prefix")) - 1).cast("int"))


def place_held(prefixes: DataFrame, nodes: int) -> DataFrame:
    """(prefix, vpid, node) of the partitions given (prefix): equal runs of the curve per node."""
    order = W.orderBy("prefix")
    return prefixes.select("prefix", (F.row_number().over(order) - 1).alias("vpid"), (F.ntile(nodes).over(order) - 1).cast("int").alias("node"))


def place_weighted(weights: DataFrame, capacities: DataFrame) -> DataFrame:
    """weights (prefix, weight) cut along the curve where running load crosses running capacity (node, capacity); nodes may be any number and unequal."""
    run = W.orderBy("prefix").rowsBetween(W.unboundedPreceding, W.currentRow)
    w = weights.withColumn("mid", F.sum("weight").over(run) - F.col("weight") / 2)
    total = w.agg(F.sum("weight").alias("total"))
    c = capacities.withColumn("upto", F.sum("capacity").over(W.orderBy("node").rowsBetween(W.unboundedPreceding, W.currentRow)))
    c = c.withColumn("share", F.col("upto") / F.sum("capacity").over(W.partitionBy()))
    j = w.join(F.broadcast(total), F.lit(True)).join(F.broadcast(c), F.col("mid") <= F.col("share") * F.col("total") + 1e-9)
    return j.groupBy("prefix", "weight").agg(F.min("node").alias("node"))


def rescale(directory: DataFrame, nodes: int) -> DataFrame:
    """(prefix, node, new_node, moved) for one node more: each old node gives the last of its partitions, as many as the new one needs."""
    per = W.partitionBy("node").orderBy(F.desc("prefix"))
    total = F.count(F.lit(1)).over(W.partitionBy())
    d = directory.withColumn("rank", F.row_number().over(per)).withColumn("total", total)
    give = F.floor(F.col("total") / (nodes * (nodes + 1)))
    moved = F.col("rank") <= give
    return d.select("prefix", "node", F.when(moved, F.lit(nodes)).otherwise(F.col("node")).cast("int").alias("new_node"), moved.alias("moved"))


def place_lpt(weights: DataFrame, capacities: DataFrame) -> DataFrame:
    """(prefix, weight, node): the heaviest partition first, each to the node whose load over capacity stays least. The directory is planned on the driver."""
    share = {r.node: float(r.capacity) for r in capacities.collect()}
    loads, rows = dict.fromkeys(sorted(share), 0.0), []
    for r in weights.orderBy(F.desc("weight"), "prefix").collect():
        node = min(loads, key=lambda n: ((loads[n] + r.weight) / share[n], n))
        loads[node] += r.weight
        rows.append((r.prefix, float(r.weight), node))
    return weights.sparkSession.createDataFrame(rows, "prefix long, weight double, node int")


def remove_node(directory: DataFrame, node: int) -> DataFrame:
    """(prefix, node, new_node, moved): the partitions of a node that goes, dealt in turn to those that stay."""
    stay = directory.where(F.col("node") != node).select("node").distinct().withColumn("k", F.row_number().over(W.orderBy("node")) - 1)
    gone = directory.where(F.col("node") == node).withColumn("i", F.row_number().over(W.orderBy("prefix")) - 1)
    count = stay.agg(F.count(F.lit(1)).alias("m"))
    moved = gone.join(F.broadcast(count), F.lit(True)).withColumn("k", (F.col("i") % F.col("m")).cast("int")).join(F.broadcast(stay.withColumnRenamed("node", "new_node")), "k")
    rest = directory.where(F.col("node") != node).select("prefix", "node", F.col("node").alias("new_node"), F.lit(False).alias("moved"))
    return rest.unionByName(moved.select("prefix", "node", "new_node", F.lit(True).alias("moved")))


def adapt(directory: DataFrame, points: DataFrame, levels: int, hi: int, lo: int) -> DataFrame:
    """The directory (depth, prefix, node) after a workload (points: atom): partitions with more than hi requests become eight; eight siblings of one node with fewer than lo together become one."""
    counts = points.groupBy("atom").agg(F.count(F.lit(1)).alias("n")).withColumnRenamed("atom", "pid")
    held = route(counts.select("pid", F.col("pid").alias("atom")), directory, levels).withColumn("prefix", F.expr(f"shiftright(atom, 3 * ({levels} - depth))"))
    load = held.join(counts, "pid").groupBy("depth", "prefix").agg(F.sum("n").alias("n"))
    d = directory.join(load, ["depth", "prefix"], "left").select("depth", "prefix", "node", F.coalesce("n", F.lit(0)).alias("n"))
    hot = (F.col("n") > hi) & (F.col("depth") < levels)
    grown = split(d.select("depth", "prefix", "node", "n").where(hot), F.lit(True))
    cold = d.where(~hot).withColumn("up", F.shiftright("prefix", 3))
    groups = cold.groupBy("depth", "up").agg(F.count(F.lit(1)).alias("k"), F.min("node").alias("a"), F.max("node").alias("b"), F.sum("n").alias("total"))
    joined = (F.col("k") == 8) & (F.col("a") == F.col("b")) & (F.col("total") < lo) & (F.col("depth") > 0)
    cold = cold.join(groups, ["depth", "up"])
    merged = cold.where(joined).select((F.col("depth") - 1).alias("depth"), F.col("up").alias("prefix"), "node").distinct()
    return grown.unionByName(cold.where(~joined).select("depth", "prefix", "node")).unionByName(merged)


def key(spec, step: Column, atom: Column, nodes: int) -> Column:
    """Node of a step's atom: steps of a span stay together, partitions of a span are dealt in turn, spans go on where the last ended."""
    per = ((spec.partition or spec.n) // spec.atom).bit_length() - 1
    count = (spec.n // (spec.partition or spec.n)) ** 3
    return F.pmod(F.floor(step / spec.span) * count + F.shiftright(atom, 3 * per), F.lit(nodes)).cast("int")


def split(directory: DataFrame, hot: F.Column) -> DataFrame:
    """Partitions for which hot holds become eight, one depth below, on the same node."""
    grown = directory.where(hot).select((F.col("depth") + 1).alias("depth"), "node", (F.col("prefix") * 8).alias("p8"), F.explode(F.sequence(F.lit(0), F.lit(7))).alias("k")).select("depth", (F.col("p8") + F.col("k")).alias("prefix"), "node")
    return directory.where(~hot).select("depth", "prefix", "node").unionByName(grown)


def merge(directory: DataFrame) -> DataFrame:
    """Eight siblings of one node become their parent."""
    up = F.shiftright("prefix", 3)
    d = directory.select("depth", "prefix", "node", up.alias("up"))
    full = d.groupBy("depth", "up", "node").agg(F.count(F.lit(1)).alias("k"))
    d = d.join(full, ["depth", "up", "node"])
    return d.where("k < 8").select("depth", "prefix", "node").unionByName(d.where("k = 8").select((F.col("depth") - 1).alias("depth"), F.col("up").alias("prefix"), "node").distinct())


def shift(directory: DataFrame, levels: int) -> DataFrame:
    """All borders between high and middle bits moved: finer by levels, or coarser (node of the first child)."""
    if levels >= 0:
        k = 8**levels
        return directory.select((F.col("depth") + levels).alias("depth"), F.explode(F.sequence(F.col("prefix") * k, F.col("prefix") * k + (k - 1))).alias("prefix"), "node")
    up = F.shiftright("prefix", -3 * levels)
    return directory.groupBy((F.col("depth") + levels).alias("depth"), up.alias("prefix")).agg(F.min_by("node", "prefix").alias("node"))


#: Rows of a directory that is broadcast; a larger one is joined by exchange.
BROADCAST_ROWS = 1_000_000


def route(points: DataFrame, directory: DataFrame, levels: int) -> DataFrame:
    """points (pid, atom) with depth and node of the longest prefix that holds them; what no partition holds is left out.

    One left join for every depth in use; with a directory of up to BROADCAST_ROWS points aren't moved.
    """
    sizes = {r.depth: r.n for r in directory.groupBy("depth").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row per level
    depths = sorted(sizes, reverse=True)
    out = points.select("pid", "atom")
    for d in depths:
        part = directory.where(F.col("depth") == d).select(F.col("prefix").alias(f"_p{d}"), F.col("node").alias(f"_n{d}"))
        if sum(sizes.values()) <= BROADCAST_ROWS:
            part = F.broadcast(part)
        out = out.join(part, F.shiftright("atom", 3 * (levels - d)) == F.col(f"_p{d}"), "left")
    depth = F.coalesce(*[F.when(F.col(f"_n{d}").isNotNull(), F.lit(d)) for d in depths]) if depths else F.lit(None).cast("int")
    node = F.coalesce(*[F.col(f"_n{d}") for d in depths]) if depths else F.lit(None).cast("int")
    return out.select("pid", "atom", depth.alias("depth"), node.alias("node")).where("node is not null")


def gather(results: DataFrame, requests: DataFrame) -> DataFrame:
    """Results of sub-batches (pid, ...) in the order of the requests (pid, seq): ranged by seq and sorted within."""
    return requests.select("pid", "seq").join(results, "pid").repartitionByRange("seq").sortWithinPartitions("seq")
