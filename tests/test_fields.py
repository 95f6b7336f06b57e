"""Addresses, kernels, ranges, balance, and queries against SQL at the smallest size."""

import compare
import numpy as np
import pytest
from pyspark.sql import functions as F

from flowlake import workloads
from flowlake.functions import addressing as A
from flowlake.functions.kernels import nodes, weights
from flowlake.operators import balance as B
from flowlake.operators import directory as D
from flowlake.operators import ranges as R
from flowlake.operators.tracking import loop_client, loop_database, loop_mediator
from flowlake.plans.grid import GridSpec, kernel_fits
from flowlake.sources import tables as T
from flowlake.workloads.fields import tally_atoms


def bit_sum(x, y, z):
    return sum(((x >> b & 1) * 4 + (y >> b & 1) * 2 + (z >> b & 1)) << 3 * b for b in range(16))


def test_addresses(spark):
    rng = np.random.default_rng(1)
    rows = [tuple(map(int, r)) for r in rng.integers(0, 1 << 16, (200, 3))] + [(0, 0, 0), (65535, 65535, 65535)]
    df = spark.createDataFrame(rows, "x int, y int, z int").withColumn("c", A.morton3(F.col("x"), F.col("y"), F.col("z")))
    for r in df.withColumn("u", A.unmorton3(F.col("c"))).collect():
        assert r.c == bit_sum(r.x, r.y, r.z)
        assert (r.u.x, r.u.y, r.u.z) == (r.x, r.y, r.z)


@pytest.mark.parametrize("order", [2, 4, 6, 8])
def test_weights_reproduce_polynomials(order):
    f = np.array([0.0, 0.2, 0.5, 0.99])
    s = nodes(order)
    for k in range(order):
        assert np.allclose(weights(f, order) @ s.astype(float) ** k, f**k)
        assert np.allclose(weights(f, order, 1) @ s.astype(float) ** k, k * f ** max(k - 1, 0) if k else 0)
    assert np.allclose(weights(f, order, 2).sum(axis=1), 0)


def test_published_sizes():
    g = GridSpec(1024, 64, 4, 256)
    assert (g.n // g.atom) ** 3 == 4096 and (g.n // g.partition) ** 3 == 64
    assert abs((1 + 2 * 4 / 64) ** 3 - 1.424) < 1e-3 and abs((1 + 2 * 4 / 128) ** 3 - 1.199) < 1e-3
    assert kernel_fits(8, g) and not kernel_fits(10, g)


def test_cover_is_exact(spark):
    got = R.cover(R.box_atoms(spark, (1, 2, 3), (6, 5, 9)), chunk_bits=6).collect()
    codes = sorted(bit_sum(x, y, z) for x in range(1, 7) for y in range(2, 6) for z in range(3, 10))
    assert sorted(c for r in got for c in range(r.lo, r.hi + 1)) == codes
    assert all(r.hi + 1 not in codes for r in got)
    assert R.cover(R.box_atoms(spark, (8, 0, 8), (15, 7, 15))).count() == 1


def test_split_then_merge_is_the_same(spark):
    d = D.place(spark, 64, 4).select(F.lit(2).alias("depth"), "prefix", "node")
    there = D.merge(D.split(d, F.lit(True)))
    assert sorted(map(tuple, there.collect())) == sorted(map(tuple, d.collect()))


def test_many_nodes_end_near_the_mean():
    regions = [{"node": 0, "level": 4, "prefix": k, "points": 100, "volume": 1.0, "density": 100.0} for k in range(20)]
    moves, after = B.plan_many(regions, {0: 2000, 1: 0, 2: 100, 3: 300})
    assert sum(after.values()) == 2400 and max(after.values()) < 2000 and sum(m["quota"] for m in moves) == 2000 - after[0]


@pytest.mark.parametrize("name", ["addr_morton3", "halo_overhead", "interp_lag6", "interp_stencil8", "grad_tensor", "region_tree2d", "lb_pair_after", "sched_trace_summary", "range_schedule", "track_ab2"])
def test_queries_equal_sql(spark, data, name):
    assert compare.difference(workloads.QUERIES[name](spark, data), compare.connect(data), workloads.ORACLES[name]) == ""


def test_loops_agree(spark, data):
    stored, g = tally_atoms(spark, data)
    start = T.uniform_points(T.table(spark, data, "events").where("event_id < 200"), "event_id", g.n).withColumn("step", F.lit(0))
    a = loop_client(start, stored, g, 2, 0.0035)[0].set_index("pid").sort_index()
    for other in (loop_mediator(start, stored, g, 2, 0.0035), loop_database(start, stored, g, 2, 0.0035)):
        b = other.toPandas().set_index("pid").sort_index()
        assert len(a) == len(b) and np.allclose(a[["x", "y", "z"]], b[["x", "y", "z"]], atol=1e-9)
