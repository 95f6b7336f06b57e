"""Stored batches, loops, balance, and what must not happen: lost points, moved atoms, other bits."""

import compare
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from flowlake import workloads
from flowlake.operators import atoms as at
from flowlake.operators import balance as B
from flowlake.operators import directory as D
from flowlake.operators import filters as FI
from flowlake.operators import interpolate as I
from flowlake.operators import schedule as SC
from flowlake.operators import tracking as TR
from flowlake.plans.grid import GridSpec, locate
from flowlake.sources import store
from flowlake.sources import tables as T
from flowlake.workloads.fields import tally_atoms
from flowlake.workloads.stored import ingested


@pytest.mark.parametrize("bad", [dict(n=100, atom=4), dict(n=1 << 17, atom=64), dict(n=64, atom=4, halo=5), dict(n=64, atom=16, partition=8), dict(n=64, atom=4, span=0)])
def test_grids_are_checked(bad):
    with pytest.raises(ValueError):
        GridSpec(**bad)


@pytest.mark.parametrize("name", ["ingest_atoms", "store_rewrite", "sched_lru_sweep", "lb_estimate_seeks", "partition_adapt", "workflow_roundtrips", "dispatch_gather", "stream_tracker", "filter_box_atoms", "interp_filtered_atoms"])
def test_queries_equal_sql(spark, data, name):
    assert compare.difference(workloads.QUERIES[name](spark, data), compare.connect(data), workloads.ORACLES[name]) == ""


def test_atoms_from_slabs_are_those_from_voxels(spark, data):
    n = T.side(spark, data)
    for halo in (0, 2, 4):
        g = GridSpec(n, 4, halo, 8, 2)
        voxels = T.tally_voxels(spark, data, n)
        path = f"{spark.conf.get('spark.checkpoint.dir')}/slabs{halo}"
        store.write_slabs(voxels, path, n, 4, "F")
        a = store.cut_slabs(spark.read.parquet(path), g, "F").select("step", "atom", *"uvwp")
        b = at.build(voxels, g).select("step", "atom", *"uvwp")
        assert a.count() == b.count() and a.exceptAll(b).count() == 0


def test_batches_read_what_they_touch(spark, data):
    path, g = ingested(spark, data)
    points = T.order_points(spark, data, g.n).where("step = 3").withColumns({a: F.lit(1.5) + F.col(a) / 100 for a in "xyz"})
    atoms = store.read_batch(spark, path, locate(points, g).select("step", "atom"), g)
    plan = atoms._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "span" in plan.split("PartitionFilters: [")[1].split("]")[0] and "vpid" in plan.split("PartitionFilters: [")[1].split("]")[0]
    pushed = plan.split("PushedFilters: [")[1].split("]")[0]
    assert "atom" in pushed and "step" in pushed
    assert atoms.count() == 1 and len(atoms.inputFiles()) >= 1
    # The atoms' side of the join isn't exchanged.
    joined = I.lagrange(points, atoms, g, 6)
    joined.collect()
    side = joined._jdf.queryExecution().optimizedPlan().toString()
    assert "broadcast" in side.lower()


def test_no_point_is_lost(spark, data):
    stored, g = tally_atoms(spark, data)
    rows = [(1, 0, 1.0, 2.0, 3.0), (2, 99, 1.0, 2.0, 3.0), (3, 1, None, 2.0, 3.0)]
    got = {r.pid: r for r in I.lagrange(spark.createDataFrame(rows, "pid long, step int, x double, y double, z double"), stored, g, 4).collect()}
    assert got[1].u is not None and got[2].u is None and got[3].u is None
    start = spark.createDataFrame([(1, 5, 1.0, 2.0, 3.0)], "pid long, step int, x double, y double, z double")
    path = {r.step: r.x for r in TR.track(start, stored, g, 3, TR.euler(0.01, float(g.n))).collect()}
    assert path[6] is not None and path[7] is not None and path[8] is None and len(path) == 4


def test_large_batches_are_exchanged(spark, data, monkeypatch):
    stored, g = tally_atoms(spark, data)
    points = T.order_points(spark, data, g.n)
    small = I.lagrange(points, stored, g, 6).toPandas().sort_values("pid")
    monkeypatch.setattr(I, "BROADCAST_POINTS", 10)
    large = I.lagrange(points, stored, g, 6).toPandas().sort_values("pid")
    assert np.array_equal(small.to_numpy(), large.to_numpy())


def test_same_batch_same_bits(spark, data):
    stored, g = tally_atoms(spark, data)
    run = lambda: I.gradient(T.order_points(spark, data, g.n), stored, g, 6)
    a, b = run(), run().repartition(3)
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def test_errors_fall_with_order_and_side(spark, data):
    e = {(r.what, r.n, r.kernel): r.rel_rms for r in workloads.QUERIES["wave_accuracy"](spark, data).collect()}
    for what in ("value", "gradient"):
        for q in (2, 4, 6):
            assert e[what, 16, q + 2] < e[what, 16, q]
            # Halving the step gains about the kernel's order (one less for slopes).
            gain = np.log2(e[what, 16, q] / e[what, 32, q])
            assert gain > q - 1.6


def test_structures_are_followed_back(spark, data):
    p = workloads.QUERIES["prehistory"](spark, data).toPandas()
    assert len(p) and set(p.step) == set(range(7)) and (p.groupby("pid").size() == 7).all() and p.notna().all().all()


def test_exchanges_go_on():
    regions = [{"node": 0, "level": 4, "prefix": k, "points": 10, "volume": 1.0, "density": 10.0} for k in range(100)]
    moves, after = B.plan_many(regions, {0: 1000, 1: 0})
    assert after[0] <= 525 and sum(m["quota"] for m in moves) == 1000 - after[0]
    # A region and the parts of it: nothing moves twice.
    regions = [{"node": 0, "level": 3, "prefix": 1, "points": 40, "volume": 8.0, "density": 5.0}] + [{"node": 0, "level": 4, "prefix": 8 + k, "points": 20, "volume": 1.0, "density": 20.0} for k in range(2)]
    assert B.plan_many(regions, {0: 1000, 1: 0})[1] == {0: 960, 1: 40}


def test_routed_loads_are_the_planned_ones(spark, data):
    for r in workloads.QUERIES["lb_after"](spark, "/root/testdata/sf0.01").collect():
        assert r.points_after == r.points_planned


def test_dear_copies_are_fewer(spark):
    rows = {r.model: r for r in workloads.QUERIES["lb_costs"](spark, "/root/testdata/sf0.01").collect()}
    assert rows["by_copy"].copies <= rows["by_atom"].copies and rows["by_copy"].copies > 0
    assert all(r.seconds_after <= r.seconds_before for r in rows.values())
    assert rows["by_atom"].atoms <= rows["free"].atoms


def test_retained_copies_are_used_again():
    m = {"dst": 1, "level": 3, "prefix": 5, "atoms": 8}
    inner = {"dst": 1, "level": 4, "prefix": 41, "atoms": 1}
    assert [x["atoms"] for x in B.replay([[m], [m, inner]], False)] == [8, 8]
    assert [x["atoms"] for x in B.replay([[m], [m, inner]], True)] == [8, 0]


def test_ranks_by_blocks(spark):
    d = spark.range(1000).select(((F.col("id") * 37) % 1000).alias("pid"), (F.col("id") % 3).alias("k"))
    got = B.ranked(d, "k", 64).toPandas()
    for _, part in got.groupby("k"):
        assert part.sort_values("pid")["rank"].tolist() == list(range(1, len(part) + 1))


def test_heaviest_first_is_near_the_mean(spark):
    w = spark.createDataFrame([(k, float(1 + k % 7)) for k in range(64)], "prefix long, weight double")
    c = spark.createDataFrame([(0, 1.0), (1, 2.0), (2, 1.0)], "node int, capacity double")
    load = {r.node: r.w for r in D.place_lpt(w, c).groupBy("node").agg(F.sum("weight").alias("w")).collect()}
    share = sum(load.values()) / 4
    assert max(load[0] / share, load[1] / share / 2, load[2] / share) < 1.05


def test_loops_over_a_repeated_history(spark, data):
    stored, g = tally_atoms(spark, data)
    start = T.uniform_points(T.table(spark, data, "events").where("event_id < 60"), "event_id", g.n).withColumn("step", F.lit(0))
    counters = {}
    a = TR.loop_database(start, stored, g, 9, 0.002, period=T.STEPS, counters=counters).toPandas().set_index("pid").sort_index()
    b = TR.track(start, stored, g, 9, TR.euler(0.002, float(g.n)), period=T.STEPS).where("step = 9").toPandas().set_index("pid").sort_index()
    assert len(a) == len(b) == 60 and np.allclose(a[["x", "y", "z"]], b[["x", "y", "z"]], atol=1e-9) and counters["round_trips"] == 1


def test_parts_of_a_hot_atom(spark, data, monkeypatch):
    stored, g = tally_atoms(spark, data)
    start = spark.range(50).select(F.col("id").alias("pid"), F.lit(0).alias("step"), *[(1.0 + F.col("id") / 100).alias(a) for a in "xyz"])
    a = TR.loop_database(start, stored, g, 2, 0.002).toPandas().set_index("pid").sort_index()
    monkeypatch.setattr(TR, "PARTICLES", 8)
    b = TR.loop_database(start, stored, g, 2, 0.002).toPandas().set_index("pid").sort_index()
    assert np.array_equal(a.to_numpy(), b.to_numpy())


def test_fewer_loads_along_the_curve(spark):
    d = "/root/testdata/sf0.01"
    rows = {r.batch: r for r in workloads.QUERIES["sched_speedup_volume"](spark, d).collect()}
    last = rows[max(rows)]
    assert last.over_arrival >= 2 and last.over_row_major > 1 and rows[256].over_arrival < last.over_arrival
    one = workloads.QUERIES["sched_lattice"](spark, d).first()
    assert one.over_arrival == one.over_row_major > 1


def test_filtered_paths_part_slowly(spark, data):
    p = workloads.QUERIES["trajectory_discrepancy"](spark, data).toPandas().pivot(index="step", columns="width", values="distance")
    assert (p.loc[0] == 0).all() and p[3].is_monotonic_increasing and p[5].is_monotonic_increasing


def test_message_costs_grow_in_line(spark):
    f = workloads.QUERIES["message_fit"](spark, "/root/testdata/sf0.1").first()
    assert f.each > 0 and f.r2 > 0.5


@pytest.mark.parametrize("kind", ["box", "gauss"])
def test_filters_in_atoms_are_those_of_voxels(spark, data, kind):
    stored, g = tally_atoms(spark, data)
    smooth, thin = FI.in_atoms(stored, g, 5, kind, "uw")
    assert thin.halo == g.halo - 2
    a = at.voxels(smooth, thin, "uw").toPandas().sort_values(["step", *"xyz"])
    b = FI.local(T.tally_voxels(spark, data, g.n), g.n, 5, kind, "uw").toPandas().sort_values(["step", *"xyz"])
    assert len(a) == len(b) and np.allclose(a[["step", *"xyz", *"uw"]].to_numpy(float), b[["step", *"xyz", *"uw"]].to_numpy(float), atol=1e-9)
    with pytest.raises(ValueError):
        FI.in_atoms(stored, g, 11)


def test_loads_by_stretches(spark, monkeypatch):
    monkeypatch.setattr(SC, "STRETCH", 7)
    r = np.random.default_rng(5)
    p = [(k, int(r.integers(2)), k, *(float(v) for v in r.integers(0, 8, 3))) for k in range(400)]
    t = locate(spark.createDataFrame(p, "pid long, step int, seq long, x double, y double, z double"), GridSpec(8, 2, 0))
    rows = t.toPandas()
    by = {"arrival": ["seq"], "row_major": ["ix", "iy", "iz"], "col_major": ["iz", "iy", "ix"], "morton": ["code"]}
    for name, cols in by.items():
        want = {}
        for step, g in rows.sort_values([*cols, "pid"]).groupby("step"):
            a = g["atom"].to_numpy()
            want[step] = (len(a), 1 + int((a[1:] != a[:-1]).sum()), len(set(a)))
        got = {x.step: (x.n_requests, x.loads, x.distinct_atoms) for x in SC.loads(t, name, ["step"]).collect()}
        assert got == want
    assert SC.loads(t.limit(0), "arrival", ["step"]).count() == 0


@pytest.mark.parametrize(("order", "brick"), [(8, 4), (4, 4), (8, 2), (4, 16)])
def test_stencils_across_bricks(spark, monkeypatch, order, brick):
    """Shares of bricks add up to the whole stencil, around the box's ends and where voxels are missing."""
    from flowlake.functions.kernels import nodes, weights

    monkeypatch.setattr(I, "BRICK", brick)
    n, r = 16, np.random.default_rng(order)
    there = r.random((n, n, n)) < 0.8
    there[:9, :9, :9] = False
    field = r.normal(size=(4, n, n, n)) * there
    voxels = spark.createDataFrame([(0, *map(int, c), *map(float, field[(slice(None), *c)])) for c in zip(*np.nonzero(there), strict=True)], "step int, x int, y int, z int, u double, v double, w double, p double")
    places = [*map(tuple, r.uniform(-n, 2 * n, (60, 3))), (4.5, 4.5, 4.5), (0.0, 15.99, 8.0)]
    points = spark.createDataFrame([(k, 0, *map(float, x)) for k, x in enumerate(places)] + [(900, 0, None, 1.0, 1.0), (901, 5, 1.0, 1.0, 1.0)], "pid long, step int, x double, y double, z double")
    want = {}
    for k, x in enumerate(places):
        low = [int(np.floor(c % n)) for c in x]
        i = np.ix_(*[(b + nodes(order)) % n for b in low])
        wx, wy, wz = (weights(np.array([c % n - b]), order)[0] for c, b in zip(x, low, strict=True))
        if there[i].any():
            want[k] = [np.einsum("ijk,i,j,k", f[i], wx, wy, wz) for f in field]
    got = {row.pid: [row.u, row.v, row.w, row.p] for row in I.lagrange_stencil(points, voxels, GridSpec(n, 4), order).collect()}
    assert got.keys() == want.keys() and len(want) > 40 and 60 not in want  # no voxel around that place
    assert all(np.allclose(got[k], want[k], atol=1e-9) for k in want)


def test_regions_keep_particles(spark, data, monkeypatch):
    """One pass where a region is the whole grid; smaller regions take more passes to the same places."""
    stored, g = tally_atoms(spark, data)
    start = T.uniform_points(T.table(spark, data, "events").where("event_id < 80"), "event_id", g.n).withColumn("step", F.lit(0))
    got, passes = [], []
    for size in (TR.REGION_BYTES, 1):
        monkeypatch.setattr(TR, "REGION_BYTES", size)
        counters = {}
        got.append(TR.loop_database(start, stored, g, 8, 0.02, period=T.STEPS, counters=counters).toPandas().set_index("pid").sort_index())
        passes.append(counters["passes"])
    assert passes[0] == 1 < passes[1] and np.allclose(got[0].to_numpy(float), got[1].to_numpy(float), atol=1e-9)


def test_client_holds_a_piece_at_a_time(spark, data, monkeypatch):
    stored, g = tally_atoms(spark, data)
    start = T.uniform_points(T.table(spark, data, "events").where("event_id < 200"), "event_id", g.n).withColumn("step", F.lit(0))
    whole, counted = TR.loop_client(start, stored, g, 2, 0.0035)
    monkeypatch.setattr(TR, "CLIENT_ROWS", 30)
    counters = {}
    pieces = list(TR.client_pieces(start, stored, g, 2, 0.0035, counters))
    assert len(pieces) == 7 and max(map(len, pieces)) < 60 and counters == counted == {"round_trips": 4, "rows_moved": 800}
    a, b = (p.set_index("pid").sort_index() for p in (whole, pd.concat(pieces)))
    assert len(a) == 200 and np.array_equal(a.to_numpy(), b.to_numpy())


def test_accuracy_stores_no_point(spark, data):
    """Errors are summed beside the atoms: no row of a point is stored in the shared folder, and points are moved once a grid."""
    import math
    import os

    folder = spark.conf.get("spark.checkpoint.dir")
    size = lambda: sum(os.path.getsize(os.path.join(r, f)) for r, _, fs in os.walk(folder) for f in fs)
    g = GridSpec(16, 8, 4, 16, 1, 2 * math.pi)
    stored = I.cut(at.build(workloads.fields.wave_voxels(spark, data).withColumn("p", F.lit(0.0)), g))
    points = T.uniform_points(T.table(spark, data, "orders"), "o_orderkey", 2 * math.pi).withColumn("step", F.lit(0))
    before = size()
    exact = T.mode_values(T.modes(spark, data))
    e = {(r.what, r.kernel): r.rel_rms for r in I.errors(points, stored, g, [4, 8], exact).collect()}
    assert size() == before and e["value", 8] < e["value", 4] < e["gradient", 4]
    j = I.lagrange(points, stored, g, 4).toPandas().set_index("pid").sort_index()
    p = points.toPandas().set_index("pid").sort_index()
    want = exact(p[list("xyz")].to_numpy())[0]
    assert np.isclose(e["value", 4], np.sqrt(((j[list("uvw")].to_numpy() - want) ** 2).sum() / (want**2).sum()))


@pytest.mark.parametrize("name", ["boundary_shift", "halo_overhead", "kernel_fits", "null_messages", "op_udtf_cover", "partition_merge", "partition_split", "placement_four", "placement_remove", "placement_rescale"])
def test_jobs_on_a_given_table(spark, data, name):
    """They read a table of the folder, and equal SQL."""
    q = workloads.QUERIES[name](spark, data)
    assert any(f.startswith("file:///root/testdata/sf0.001/") for f in q.inputFiles())
    assert compare.difference(q, compare.connect(data), workloads.ORACLES[name]) == ""
