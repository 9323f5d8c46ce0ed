"""What the fourth round changed: whole tables in the experiments, and plans for more rows."""

import numpy as np
from pyspark.sql import functions as F

from setdist import experiments as E
from setdist import queries
from setdist.functions import arrays as A
from setdist.intask import collection, searches
from setdist.intask.tree import Costs, Tree
from setdist.operators import basic
from setdist.plans import auto, frontier
from setdist.sources import points as P
from setdist.sources.trajgen import along


def test_search_costs_of_days_reads_all_of_them(spark, sf_dir, monkeypatch):
    given = []
    monkeypatch.setattr(queries.E, "search_costs", lambda q, x, **_: given.append((q, x)) or spark.createDataFrame([], f"method string, k int, evaluated long, total long, {queries.E.COSTS}"))
    queries.QUERIES["search_costs_days"](spark, sf_dir)
    (_, x), days = given[0], P.events_by_day(spark, sf_dir)
    assert x.count() == days.count() == P.table(spark, sf_dir, "events").count()
    assert days.groupBy("set_id").count().filter(F.col("count") < 4).count() > 0


def _counts(c):
    return {k: v for k, v in c.row().items() if k != "millis"}


def test_sets_compared_together_cost_what_they_cost_alone():
    pick = np.random.default_rng(11)
    for d in (1, 2, 3):
        q, *ys = (Tree(np.round(pick.normal(size=(k, d)), 1), 6) for k in (7, 1, 4, 4, 4, 60, 60, 400))
        for mode in collection.MODES:
            for y, found in zip(ys, collection.distances_to(q, ys, mode, searches.METHODS), strict=True):
                for method, (dist, c) in found.items():
                    own = Costs()
                    assert dist == collection.distance(q, y, mode, method, own) and _counts(c) == _counts(own) and c.millis > 0


def test_search_costs_equal_each_method_by_itself(spark):
    pick = np.random.default_rng(12)
    sets = {k: np.round(pick.normal(size=(pick.integers(1, 8), 2)), 1) for k in range(120)}
    points = spark.createDataFrame([(k, i, *map(float, p)) for k, x in sets.items() for i, p in enumerate(x)], "set_id long, pt_id long, c0 double, c1 double")
    many = E.search_costs(points.filter("set_id < 9"), points, ks=(1, 5, 20)).collect()
    few = E.search_costs(points.filter("set_id < 2"), points, ks=(1, 5, 20)).collect()
    show = lambda rows: {(r["query"], r["method"], r["k"]): tuple(v for k, v in r.asDict().items() if k != "millis") for r in rows}
    assert len(show(many)) == 9 * 5 * 3 and len(show(few)) == 2 * 5 * 3 and show(few).items() <= show(many).items()
    assert {f"{r['query']}": r["total"] for r in many} == {str(k): 119 for k in range(9)}
    for query in (0, 8):
        for method in searches.METHODS:
            c, rest = Costs(), {k: x for k, x in sets.items() if k != query}
            for n, (_, dist) in enumerate(collection.browse(sets[query], rest, "sym", method, c=c, fanout=6), 1):
                if n in (1, 5, 20):
                    assert show(many)[query, method, n] == (query, method, n, c.evaluated, 119, dist, *list(_counts(c).values()))


def test_whole_rows_of_distances_equal_brute_force(spark, monkeypatch):
    pick = np.random.default_rng(13)
    for scale, shift in ((1.0, 0.0), (1e-6, 3.0), (1e5, -1e7)):
        sets = {k: np.round(pick.normal(size=(pick.integers(1, 40), 2)), 1) * scale + shift for k in range(0, 60, 2)}
        sets[1], sets[3] = np.full((3, 2), shift), sets[4]  # equal points, and a set twice
        points = spark.createDataFrame([(k, i, *map(float, p)) for k, x in sets.items() for i, p in enumerate(x)], "set_id long, pt_id long, c0 double, c1 double")
        ids, rows = sorted(sets), pairwise_rows(auto.every_row(points, sorted(sets)))
        assert rows.keys() == sets.keys()
        for a in ids:
            for b, h in zip(ids, rows[a], strict=True):
                assert h is None if a == b else np.isclose(h, np.sqrt(A.brute(sets[a], sets[b]).max()), rtol=1e-12, atol=0)
    monkeypatch.setattr(auto, "MAX_ROWS_POINTS", 10)
    other = pairwise_rows(auto.every_row(points, ids))
    assert all(np.allclose([h or 0 for h in other[a]], [h or 0 for h in rows[a]]) and other[a].index(None) == ids.index(a) for a in ids)
    assert auto.every_row(points.limit(0), []).collect() == []


def pairwise_rows(rows):
    return {r["x_set"]: r["hs"] for r in rows.collect()}


def test_listed_pairs_are_the_first_of_all(spark):
    mixed = lambda a, b: int(np.fmod(a * 7919 + b * 104729, 1009))
    for ids in (range(70), range(0, 5000, 97), [3, 3 + 1009, 3 + 2018, 10**9], [-5, -1, 0, 4], [1]):
        points = spark.createDataFrame([(k, i) for k in ids for i in range(2)], "set_id long, pt_id long")
        want = sorted((mixed(a, b), a, b) for a in ids for b in ids if a != b)
        for count in (1, 12, 200, 10_000):
            got = [(r["x_set"], r["y_set"]) for r in basic.listed_pairs(points, count).collect()]
            assert sorted(got) == sorted((a, b) for _, a, b in want[:count])
    many = spark.range(0, 90_000).select(F.col("id").alias("set_id"))  # all pairs would be 8.1 billion
    assert [(r["x_set"], r["y_set"]) for r in basic.listed_pairs(many, 3).orderBy("x_set", "y_set").collect()] == [(0, 1009), (0, 2018), (0, 3027)]


def test_paths_along_sets_that_cross_batches(spark):
    pick = np.random.default_rng(14)
    sets = {f"s{k}": np.round(pick.normal(size=(pick.integers(1, 30), 2)), 1) for k in range(90)}
    points = spark.createDataFrame([(k, i, *map(float, p)) for k, x in sets.items() for i, p in enumerate(x)], "set_id string, pt_id long, c0 double, c1 double")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        rows = along(points, 9).collect()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert len(rows) == 90 * 9 and along(points.limit(0), 9).collect() == []
    got = {(r["set_id"], r["pt_id"]): (r["c0"], r["c1"]) for r in rows}
    for k, x in sets.items():
        x = x[np.lexsort((np.arange(len(x)), x[:, 0]))]
        so_far = np.r_[0.0, np.cumsum(np.linalg.norm(np.diff(x, axis=0), axis=1))]
        at = np.linspace(0, so_far[-1], 9)
        assert np.allclose([got[k, i] for i in range(9)], np.stack([np.interp(at, so_far, x[:, i]) for i in (0, 1)], 1))


def test_few_cells_left_give_what_many_do(spark, monkeypatch):
    pick = np.random.default_rng(15)
    rows = [(k, i, *map(float, p)) for k in (1, 2) for i, p in enumerate(np.round(pick.normal(size=(1500, 2)) + k, 2))]
    points = spark.createDataFrame(rows, "set_id long, pt_id long, c0 double, c1 double")
    pairs = spark.createDataFrame([(1, 2)], "x_set long, y_set long")
    got = []
    for most in (frontier.FEW_CELLS, -1):
        monkeypatch.setattr(frontier, "FEW_CELLS", most)
        got.append(frontier.directed_pairs(points, pairs).collect())
    x, y = (np.array([r[2:] for r in rows if r[0] == k]) for k in (1, 2))
    assert got[0] == got[1] and np.isclose(got[0][0]["h"], np.sqrt(A.brute(x, y).max()))
