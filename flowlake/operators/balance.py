"""Region tree of a batch, and load balance by moving as little data as will do."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


@dataclass(frozen=True)
class CostModel:
    """Seconds per request, per atom read, per seek (a run of atoms begun), per copied atom and per copied region."""

    request: float = 1.0
    atom: float = 0.0
    seek: float = 0.0
    copy_atom: float = 0.0
    fixed_copy: float = 0.0


def tree(points: DataFrame, levels: int, cap: int, dims: int = 3) -> DataFrame:
    """(level, prefix, points, volume, density, is_leaf) of the oct-tree (dims 3) or quad-tree (dims 2) over atom codes.

    Requests are first counted per atom; a rollup over the code's digits then gives every level in one shuffle. A leaf
    holds at most cap points while its parent holds more, or is an atom.
    """
    base = 1 << dims
    counts = points.groupBy("atom").agg(F.count(F.lit(1)).alias("n"))
    digits = [F.shiftright("atom", dims * (levels - 1 - k)).bitwiseAND(F.lit(base - 1).cast("long")).alias(f"d{k}") for k in range(levels)]
    names = [f"d{k}" for k in range(levels)]
    rolled = counts.select("n", *digits).rollup(*names).agg(F.sum("n").alias("points"), F.grouping_id().alias("gid"))
    level = F.lit(levels) - F.bit_count("gid")
    code = F.lit(0).cast("long")
    for d in names:
        code = F.when(F.col(d).isNull(), code).otherwise(code * base + F.col(d))
    nodes = rolled.select(level.cast("int").alias("level"), code.alias("prefix"), "points")
    parent = nodes.select((F.col("level") + 1).alias("level"), F.col("prefix").alias("up"), F.col("points").alias("up_points"))
    j = nodes.withColumn("up", F.shiftright("prefix", dims)).join(parent, ["level", "up"], "left")
    small = F.col("points") <= cap
    leaf = (small | (F.col("level") == levels)) & (F.col("up_points").isNull() | (F.col("up_points") > cap))
    volume = F.pow(F.lit(float(base)), (levels - F.col("level")).cast("double"))
    return j.select("level", "prefix", "points", volume.alias("volume"), (F.col("points") / volume).alias("density"), leaf.alias("is_leaf"))


def assign(points: DataFrame, regions: DataFrame, levels: int, dims: int = 3) -> DataFrame:
    """points (pid, atom) with the leaf that holds them. Leaves are at most the batch over cap times levels: broadcast behind that bound."""
    probes = F.explode(F.transform(F.sequence(F.lit(0), F.lit(levels)), lambda k: F.struct(k.alias("level"), F.expr("0L").alias("zero"))))
    p = points.select("pid", "atom", probes.alias("e")).select("pid", F.col("e.level").alias("level"), F.expr(f"shiftright(atom, {dims} * ({levels} - e.level))").alias("prefix"))
    return p.join(regions.where("is_leaf").select("level", "prefix"), ["level", "prefix"])


def node_loads(points: DataFrame, node: F.Column) -> DataFrame:
    """(node, points, atoms, share)"""
    n = points.groupBy(node.alias("node")).agg(F.count(F.lit(1)).alias("points"), F.countDistinct("atom").alias("atoms"))
    return n.select("node", "points", "atoms", (F.col("points") / F.sum("points").over(W.partitionBy())).alias("share"))


def estimate(loads: DataFrame, model: CostModel, copies: DataFrame | None = None) -> DataFrame:
    """(node, seconds) from requests, atoms and, if loads has them, runs of atoms; copies (dst, atoms) add what moving data takes."""
    seeks = F.col("runs") if "runs" in loads.columns else F.lit(0)
    own = loads.select("node", (F.col("points") * model.request + F.col("atoms") * model.atom + seeks * model.seek).alias("seconds"))
    if copies is None:
        return own
    cost = copies.groupBy(F.col("dst").alias("node")).agg((F.count(F.lit(1)) * model.fixed_copy + F.sum("atoms") * model.copy_atom).alias("more"))
    return own.join(cost, "node", "left").select("node", (F.col("seconds") + F.coalesce("more", F.lit(0.0))).alias("seconds"))


def makespan(loads: dict[int, int], moves: list[dict], model: CostModel) -> float:
    """Seconds until the last node has served its requests, copies that it gets included."""
    spent = {n: k * model.request for n, k in loads.items()}
    for m in moves:
        spent[m["dst"]] += model.fixed_copy + m["atoms"] * model.copy_atom
    return max(spent.values())


def plan_pair(regions: DataFrame, owner: F.Column, src: int, gap: int, need: str = "half_gap", levels_from: int = 0) -> DataFrame:
    """One region of the heavier node to copy: the smallest, then densest, that holds the points needed; else the largest load.

    (level, prefix, points, volume, quota): quota of its requests go to the copy.
    """
    least = gap // 2 if need == "half_gap" else gap
    own = regions.where((owner == src) & (F.col("level") >= levels_from))
    fit = F.col("points") >= least
    best = own.orderBy(F.desc(fit), F.when(fit, F.col("volume")), F.when(fit, -F.col("density")), F.desc("points"), "level", "prefix").limit(1)
    return best.select("level", "prefix", "points", "volume", F.least(F.lit(gap // 2).cast("long"), F.col("points")).alias("quota"))


def ranked(points: DataFrame, name: str, block: int = 1 << 16) -> DataFrame:
    """points with their place (1 first) by pid within each value of a column, found block by block of pids: no value is one task."""
    d = points.withColumn("_b", F.floor(F.col("pid") / block))
    sizes = d.groupBy(name, "_b").agg(F.count(F.lit(1)).alias("_n"))
    before = sizes.withColumn("_o", F.coalesce(F.sum("_n").over(W.partitionBy(name).orderBy("_b").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("_n")
    return d.withColumn("_r", F.row_number().over(W.partitionBy(name, "_b").orderBy("pid"))).join(before, [name, "_b"]).withColumn("rank", F.col("_r") + F.col("_o")).drop("_b", "_r", "_o")


def route(points: DataFrame, plan: DataFrame, levels: int, target: int, dims: int = 3) -> DataFrame:
    """points (pid, atom, node) with their node after the plan (one region): the first quota requests of the copied region, by pid, go to the copy."""
    one = F.broadcast(plan.select("level", "prefix", "quota").limit(1))  # a row
    p = points.join(one, F.expr(f"shiftright(atom, {dims} * ({levels} - level)) = prefix"), "left")
    inside = ranked(p.where("prefix is not null"), "prefix")
    moved = inside.select("pid", "atom", F.when(F.col("rank") <= F.col("quota"), F.lit(target)).otherwise(F.col("node")).cast("int").alias("node"))
    return p.where("prefix is null").select("pid", "atom", F.col("node").cast("int").alias("node")).unionByName(moved)


def quotas(moves: list[dict], counts: dict[int, tuple[int, int]], levels: int, dims: int = 3) -> list[tuple[int, int, int, int]]:
    """The moves' quotas dealt to atoms: (atom, first, last, dst) ranks of an atom's requests; counts: node and requests of each atom of the plan."""
    used = dict.fromkeys(counts, 0)
    out = []
    for m in moves:
        left, up = m["quota"], dims * (levels - m["level"])
        for atom in sorted(a for a, (node, _) in counts.items() if a >> up == m["prefix"] and node == m["src"]):
            take = min(left, counts[atom][1] - used[atom])
            if take:
                out.append((atom, used[atom] + 1, used[atom] + take, m["dst"]))
                used[atom] += take
                left -= take
            if not left:
                break
        if left:
            raise ValueError("a move promises requests that its region doesn't hold")
    return out


def route_many(points: DataFrame, node: F.Column, moves: list[dict], levels: int, dims: int = 3) -> DataFrame:
    """points (pid, atom) with their node after all moves: requests are ranked within atoms, and the moves' quotas are ranges of ranks.

    Only the counts of atoms inside moved regions reach the driver (at most the copied atoms).
    """
    spark = points.sparkSession
    p = points.select("pid", "atom", node.cast("int").alias("node"))
    if not moves:
        return p
    regions = F.broadcast(spark.createDataFrame([(m["level"], m["prefix"]) for m in moves], "level int, prefix long").distinct())
    counts = p.join(regions, F.expr(f"shiftright(atom, {dims} * ({levels} - level)) = prefix"), "left_semi").groupBy("atom").agg(F.min("node").alias("node"), F.count(F.lit(1)).alias("n"))
    dealt = quotas(moves, {r.atom: (r.node, r.n) for r in counts.collect()}, levels, dims)
    ranges = spark.createDataFrame(dealt, "atom long, first long, last long, dst int")
    inside = ranked(p.join(F.broadcast(ranges.select("atom").distinct()), "atom", "left_semi"), "atom")
    moved = inside.join(F.broadcast(ranges), ["atom"], "left").where(F.col("rank").between(F.col("first"), F.col("last"))).select("pid", "dst")
    return p.join(moved, "pid", "left").select("pid", "atom", F.coalesce("dst", "node").alias("node"))


def plan_many(regions: list[dict], loads: dict[int, int], eps: float = 0.05, rounds: int | None = None, dims: int = 3, model: CostModel | None = None) -> tuple[list[dict], dict[int, int]]:
    """Pairwise exchanges: the most loaded node over the mean gives to the least loaded under it, one region a round.

    regions: all regions of each node (dicts of node, level, prefix, points, volume, density), at most the tree's nodes.
    Exchanges go on, unless rounds bounds them, until a gap is below eps of the mean or the heaviest node has no region left.
    With a model a region is worth the seconds that its requests save less those that its copy takes, so dear copies make
    fewer and larger ones; exchanges that save nothing are not made.
    Requests that moved count for no other region: those around lose them, those inside are left to the moved one.
    Returns moves and loads after.
    """
    loads = dict(loads)
    left = {(r["level"], r["prefix"]): r["points"] for r in regions}
    mean, moves = sum(loads.values()) / len(loads), []
    for k in itertools.count() if rounds is None else range(rounds):
        src, dst = max(loads, key=lambda n: (loads[n], -n)), min(loads, key=lambda n: (loads[n], n))
        need = int(min(loads[src] - mean, mean - loads[dst]))
        if need <= eps * mean or need < 1:
            break
        own = [r for r in regions if r["node"] == src and left[(r["level"], r["prefix"])] > 0]
        fit = [r for r in own if left[(r["level"], r["prefix"])] >= need]
        if not own:
            break
        if model is not None:
            worth = lambda r: min(need, left[(r["level"], r["prefix"])]) * model.request - model.fixed_copy - r["volume"] * model.copy_atom
            best = max(own, key=lambda r: (worth(r), -r["volume"], -r["prefix"]))
            if worth(best) <= 0:
                break
            fit = [best]
        best = min(fit, key=lambda r: (r["volume"], -r["density"], r["prefix"])) if fit else max(own, key=lambda r: (left[(r["level"], r["prefix"])], -r["volume"], -r["prefix"]))
        key = (best["level"], best["prefix"])
        quota = min(need, left[key])
        for level, prefix in left:
            up = key[0] - level
            if up >= 0 and key[1] >> dims * up == prefix:
                left[level, prefix] -= quota
            elif up < 0 and prefix >> dims * -up == key[1]:
                left[level, prefix] = 0
        loads[src] -= quota
        loads[dst] += quota
        moves.append({"round": k, "src": src, "dst": dst, "level": best["level"], "prefix": best["prefix"], "points": best["points"], "quota": quota, "atoms": int(best["volume"])})
    return moves, loads


def replay(batches: list[list[dict]], retain: bool) -> list[dict]:
    """What a row of batches' moves copies: transient replicas go after their batch, retained ones are copied once.

    (batch, moves, reused, atoms): reused moves find their region, or one around it, at their target.
    """
    held: set[tuple[int, int, int]] = set()
    out = []
    for k, moves in enumerate(batches):
        reused = atoms = 0
        for m in moves:
            around = {(m["dst"], m["level"] - up, m["prefix"] >> 3 * up) for up in range(m["level"] + 1)}
            if held & around:
                reused += 1
            else:
                atoms += m["atoms"]
                held.add((m["dst"], m["level"], m["prefix"]))
        out.append({"batch": k, "moves": len(moves), "reused": reused, "atoms": atoms})
        if not retain:
            held.clear()
    return out


def salt(points: DataFrame, regions: DataFrame, limit: int, on: list[str]) -> DataFrame:
    """points with a salt: regions over a limit of points are spread over as many parts as keep each below it."""
    parts = regions.select(*on, F.greatest(F.lit(1), F.ceil(F.col("points") / limit)).alias("parts"))
    return points.join(parts, on, "left").withColumn("salt", F.pmod(F.xxhash64("pid"), F.coalesce("parts", F.lit(1)))).drop("parts")
