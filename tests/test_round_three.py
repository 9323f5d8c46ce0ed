"""What the third round changed: shared work of searches, and others as they come."""

import numpy as np

from setdist import experiments as E
from setdist.functions import arrays as A
from setdist.intask import collection, searches
from setdist.intask.tree import Costs, Tree
from setdist import queries
from setdist.plans import search
from setdist.sources import points as P
from setdist.sources.trajgen import trajgen


def test_methods_of_a_pair_share_work_and_count_it_each():
    pick = np.random.default_rng(7)
    for n, m, fanout in ((1, 1, 6), (5, 4, 6), (70, 60, 6), (300, 200, 8)):  # the last has too many nodes for shared bounds
        q, y = (Tree(np.round(pick.normal(size=(k, 2)), 1), fanout) for k in (n, m))
        for mode in collection.MODES:
            for method, (dist, c) in collection.distances(q, y, mode, searches.METHODS).items():
                own = Costs()
                assert dist == collection.distance(q, y, mode, method, own)
                assert {k: v for k, v in c.row().items() if k != "millis"} == {k: v for k, v in own.row().items() if k != "millis"}
                assert c.millis > 0


def test_search_costs_in_a_bounded_number_of_tasks(spark):
    x = trajgen(spark, 40, 6)
    found = E.search_costs(x, x, ks=(1, 2))
    assert found.rdd.getNumPartitions() <= 8 * spark.sparkContext.defaultParallelism < 40 * 5
    assert found.count() == 40 * 5 * 2
    assert E.search_costs(x.filter("set_id < 1"), x.filter("set_id < 1")).count() == 0


def test_knn_join_by_blocks(spark, monkeypatch):
    pick = np.random.default_rng(8)
    sets = {k: np.round(pick.normal(size=(pick.integers(1, 9), 2)), 1) for k in range(90)}
    sets[90], sets[91] = sets[3], sets[3]  # equal sets: ties go by id
    points = spark.createDataFrame([(k, i, *map(float, p)) for k, x in sets.items() for i, p in enumerate(x)], "set_id long, pt_id long, c0 double, c1 double")
    apart = lambda a, b: np.sqrt(np.square(a[:, None, 0] - b[:, 0]) + np.square(a[:, None, 1] - b[:, 1]))
    for mode, limit, plain in (("sym", 200_000, 1_000_000), ("from", 300, 1_000_000), ("to", 300, 10)):  # one block, many, and trees
        monkeypatch.setattr(search, "FIRST", 4)
        monkeypatch.setattr(search, "PLAIN_PAIRS", plain)
        h = lambda d: {"from": d.min(1).max(), "to": d.min(0).max(), "sym": max(d.min(1).max(), d.min(0).max())}[mode]  # noqa: E731, B023
        got = {(r["q_id"], r["rank"]): (r["set_id"], r["dist"]) for r in search.traj_knn_join(points, points, mode, 3, limit=limit).collect()}
        assert len(got) == 92 * 3
        for q in sets:
            want = sorted((h(apart(sets[q], sets[k])), k) for k in sets if k != q)[:3]
            assert [got[q, n][1] for n in (1, 2, 3)] == [d for d, _ in want] or np.allclose([got[q, n][1] for n in (1, 2, 3)], [d for d, _ in want])
            if plain > 10:
                assert [got[q, n][0] for n in (1, 2, 3)] == [k for _, k in want]
    assert search.traj_knn_join(points.limit(0), points).collect() == []


def test_farthest_equals_all_pairs():
    pick = np.random.default_rng(9)
    for n, m, d in ((1, 1, 8), (3000, 2000, 8), (40, 700, 2), (700, 40, 3), (500, 500, 1)):
        x, y = (np.round(pick.normal(size=(k, d)), 2) for k in (n, m))
        assert np.isclose(A.farthest(x, y), A.brute(x, y).max(), rtol=1e-12, atol=0)
        assert np.isclose(A.farthest(x, x), 0)
        assert np.isclose(searches.directed(x, y, "cut"), searches.directed(x, y, "block"), rtol=1e-12)


def test_minute_paths_read_events(spark, sf_dir):
    assert [f.rsplit("/", 1)[1] for f in P.events_by_minute(spark, sf_dir).inputFiles()] == ["events.parquet"]
    rows = queries._minute_paths(spark, sf_dir, 20).groupBy("set_id").count().collect()
    assert sorted(r["set_id"] for r in rows) == list(range(60)) and {r["count"] for r in rows} == {20}
