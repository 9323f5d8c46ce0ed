"""Cost experiments, polylines, block pairing and lines dealt by ranges, against plain arithmetic."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from setdist import experiments as E
from setdist.functions import arrays as A
from setdist.intask import polylines, searches
from setdist.intask.tree import Tree
from setdist.operators import basic, relational
from setdist.operators.pairwise import all_pairs_by_blocks, directed_polylines, pairwise
from setdist.sources.trajgen import path, trajgen


def frame(spark, sets):
    return spark.createDataFrame([(k, i, *map(float, p)) for k, x in sets.items() for i, p in enumerate(x)], "set_id long, pt_id long, c0 double, c1 double")


def test_shared_bounds_equal_the_single_ones():
    pick = np.random.default_rng(2)
    for flat_a, flat_b in ((0, 0), (0, 1), (1, 0), (1, 1)):
        a, b = pick.normal(size=(40, 2)), pick.normal(size=(30, 2))
        ah, bh = a + (1 - flat_a) * pick.random((40, 2)), b + (1 - flat_b) * pick.random((30, 2))
        low, high, gap = A.bounds2(a[:, None], ah[:, None], b, bh, True)
        for got, want in ((low, A.lb2), (high, A.ub2), (gap, A.gap2)):
            assert np.allclose(got, want(a[:, None], ah[:, None], b, bh))


def test_polylines_equal_dense_sampling(spark):
    pick, sets = np.random.default_rng(3), {}
    for k in range(12):
        sets[k] = pick.normal(size=(pick.integers(1, 9), 2))
    pairs = spark.createDataFrame([(a, b) for a in range(6) for b in range(6, 12)], "x_set long, y_set long")
    got = {(r["x_set"], r["y_set"]): r["h"] for r in directed_polylines(frame(spark, sets), pairs).collect()}
    assert len(got) == 36
    for (a, b), h in got.items():
        p, q = polylines.segments(sets[a])
        dense = np.vstack([p + (q - p) * s for s in np.linspace(0, 1, 1001)])
        want = polylines.to_segments(dense, *polylines.segments(sets[b])).min(1).max()
        assert want - 1e-7 <= h <= want + 0.01
    assert polylines.directed(np.zeros((0, 2)), sets[0]) is None


@pytest.mark.parametrize("limit", [40, 200_000])
def test_blocks_and_witnesses_equal_brute_force(spark, limit):
    pick = np.random.default_rng(4)
    sets = {k: pick.normal(size=(pick.integers(1, 20), 2)) for k in range(15)}
    want = {(a, b): float(np.sqrt(A.brute(x, y).max())) for a, x in sets.items() for b, y in sets.items() if a != b}
    points = frame(spark, sets)
    got = {(r["x_set"], r["y_set"]): r["h"] for r in all_pairs_by_blocks(points, limit=limit).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)
    with pytest.raises(ValueError):
        all_pairs_by_blocks(points, limit=20)
    for method in searches.METHODS:
        for r in pairwise(points, points, basic.listed_pairs(points, 12), method, witness=True).collect():
            x, y = sets[r["x_set"]], sets[r["y_set"]]
            assert abs(r["h"] - want[r["x_set"], r["y_set"]]) < 1e-9 and abs(np.linalg.norm(x[r["x_id"]] - y[r["y_id"]]) - r["h"]) < 1e-9


def test_variants_refuse_methods_they_do_not_run():
    a, b = Tree(np.zeros((3, 2))), Tree(np.ones((3, 2)))
    for variant in ("carry", "joint"):
        for method in ("scan", "df", "bf"):
            with pytest.raises(ValueError):
                searches.symmetric(a, b, method, variant)
        assert searches.symmetric(a, b, "inc", variant) == searches.symmetric(a, b, "scan", "two_pass")


def test_one_large_line_in_many_ranges(spark):
    pick = np.random.default_rng(5)
    x, y = np.round(pick.normal(size=3000) * 50), np.round(pick.normal(size=400) * 70, 1)
    line = lambda k, v: spark.createDataFrame([(k, i, float(p)) for i, p in enumerate(v)], "set_id long, pt_id long, c0 double")
    near = np.abs(x[:, None] - y[None]).min(1)
    both = line(1, x).unionByName(line(2, [5.0]))
    assert basic.directed_1d(both, line(1, y)).collect() == [(1, 1, float(near.max()))]
    gaps = {r["a_id"]: r["gap"] for r in relational.asof_nearest(both.filter("set_id = 1"), line(1, y)).collect()}
    assert len(gaps) == 3000 and np.allclose([gaps[i] for i in range(3000)], near)
    assert relational.asof_nearest(line(2, [5.0]), line(1, y)).collect() == [(0, None)]


def test_sweep_and_search_costs(spark):
    x = trajgen(spark, 12, 120)
    pairs = basic.listed_pairs(x, 10)
    rows = E.sweep(x, pairs, "x", (40, 80, 120), 120).collect()
    assert len(rows) == 10 * 3 * 5
    by = {}
    for r in rows:
        by.setdefault((r["size"], r["x_set"], r["y_set"]), set()).add(round(r["h"], 9))
    assert all(len(h) == 1 for h in by.values())
    full = {k: path(k, 120) for k in range(12)}
    for (size, a, b), h in by.items():
        if size == 120:
            assert abs(h.pop() - np.sqrt(A.brute(full[a], full[b]).max())) < 1e-6
    means = {(r["size"], r["method"]): r for r in E.means(E.sweep(x, pairs, "y", (40, 120), 120), "size", "method").collect()}
    assert means[120, "inc"]["nodes"] < means[120, "bf"]["nodes"] < means[120, "scan"]["nodes"] and means[120, "inc_gap"]["pq_cmps"] < means[120, "scan"]["pq_cmps"]
    found = E.search_costs(x.filter("set_id in (0, 7)"), x, ks=(1, 3, 11)).collect()
    assert len(found) == 2 * 5 * 3
    for r in found:
        d = sorted(max(np.sqrt(A.brute(full[r["query"]], full[k]).max()), np.sqrt(A.brute(full[k], full[r["query"]]).max())) for k in full if k != r["query"])
        assert abs(r["dist"] - d[r["k"] - 1]) < 1e-6 and r["k"] <= r["evaluated"] <= r["total"] == 11
    with pytest.raises(ValueError):
        E.search_costs(x, x, limit=10)


def test_overlap_quartiles(spark):
    pick = np.random.default_rng(6)
    x = frame(spark, {k: pick.normal(size=(12, 2)) + k * 0.5 for k in range(9)})
    rows = E.overlap_quartiles(x, basic.all_pairs(x), ("bf", "inc")).collect()
    assert sorted((r["quarter"], r["method"]) for r in rows) == [(q, m) for q in range(1, 5) for m in ("bf", "inc")] and sum(r["pairs"] for r in rows) == 2 * 72
    share = {r["quarter"]: r["overlap"] for r in rows}
    assert share[1] <= share[2] <= share[3] <= share[4]
    assert E.pruned_share(spark.createDataFrame([("a", 2, 10), ("a", 4, 10)], "m string, evaluated long, total long"), "m").select("m", F.round("pruned", 6)).collect() == [("a", 0.7)]
