"""Small cases of the round's findings: rows of a join, equal points, ranges that meet, pairs of all sets."""

import numpy as np
from pyspark.sql import functions as F

from setdist.operators import basic, relational
from setdist.plans import auto, frontier


def _points(spark, seed=0, sets=5, points=12, copies=1):
    pick = np.random.default_rng(seed)
    rows = [(s, 1000 * c + 50 * s + i, float(x), float(y)) for s in range(sets) for i, (x, y) in enumerate(pick.integers(0, 40, (points, 2)).tolist()) for c in range(copies)]
    return spark.createDataFrame(rows, "set_id long, pt_id long, c0 double, c1 double")


def test_rows_of_a_join_are_dealt_by_their_own_size(spark, monkeypatch):
    asked = []
    true = basic.partitions
    monkeypatch.setattr(basic, "partitions", lambda *a: asked.append(true(*a)) or asked[-1])
    x = _points(spark, points=40)
    for _ in range(3):  # each join multiplies Spark's estimate of the size
        x = x.join(_points(spark, points=40).select("pt_id").hint("merge"), "pt_id")
    a, b = x.filter("pt_id % 2 = 0"), x.filter("pt_id % 2 = 1")
    got = {(r["a_id"], r["gap"]) for r in relational.asof_nearest(a, b).collect()}
    left, right = ([(r["set_id"], r["pt_id"], r["c0"]) for r in t.collect()] for t in (a, b))
    assert got == {(p, min(abs(v - w) for t, _, w in right if t == s)) for s, p, v in left}
    assert max(asked) == 4


def test_equal_points_of_listed_pairs_are_compared_once(spark, monkeypatch):
    seen = []
    true = frontier.cells
    monkeypatch.setattr(frontier, "cells", lambda x, y, *rest: seen.append(x.count() + y.count()) or true(x, y, *rest))
    x = _points(spark, copies=7)
    pairs = spark.createDataFrame([(0, 1), (1, 0), (2, 3)], "x_set long, y_set long")
    for skip in (0, 3, 8, 15, 1000):
        want = {tuple(r) for r in basic.partial_directed(basic.nearest_by_force(x, x, pairs), skip).collect()}
        got = {tuple(r) for r in frontier.directed_pairs(x, pairs, skip).collect()}
        assert {(a, b, None if h is None else round(h, 9)) for a, b, h in got} == {(a, b, None if h is None else round(h, 9)) for a, b, h in want}
    assert max(seen) <= 3 * 2 * 12


def test_all_pairs_of_sets_in_array_steps(spark):
    x = _points(spark, seed=2, sets=7, points=9, copies=3)
    want = {(r["x_set"], r["y_set"]): r["h"] for r in basic.brute_directed(x, x, basic.all_pairs(x)).collect()}
    got = {(r["x_set"], r["y_set"]): r["h"] for r in auto.every_pair(x).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_ranges_that_meet_are_made_once(spark):
    x = _points(spark, seed=4, sets=9, points=2).withColumn("c0", F.col("c0") / 3)
    ends = {r["set_id"]: (r["lo"], r["hi"]) for r in x.groupBy("set_id").agg(F.min("c0").alias("lo"), F.max("c0").alias("hi")).collect()}
    want = sorted((a, b, round(max(p[0], q[0]), 2), round(min(p[1], q[1]), 2)) for a, p in ends.items() for b, q in ends.items() if a != b and p[0] <= q[1] and q[0] <= p[1])
    assert sorted(tuple(r) for r in relational.traj_time_overlap(x, x, 2.0, 2).collect()) == want


def test_paths_go_along_the_points_of_a_table(spark, sf_dir):
    import __spark_entry__ as entry

    x = spark.createDataFrame([(1, 5, 0.0, 0.0), (1, 6, 3.0, 4.0), (1, 2, 3.0, 14.0), (2, 1, 7.0, 7.0)], "set_id long, pt_id long, c0 double, c1 double")
    from setdist.sources.trajgen import along

    got = sorted(tuple(r) for r in along(x.filter("pt_id <> 2"), 6).collect())
    assert np.allclose([r[2:] for r in got[:6]], [(0.6 * i, 0.8 * i) for i in range(6)])
    assert got[6:] == [(2, i, 7.0, 7.0) for i in range(6)]
    users = spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id").distinct().count()
    assert entry.queries()["trajgen_paths"](spark, sf_dir).count() == 400 * users
