"""The distributed plans against brute force, and the plans themselves."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from setdist.functions import arrays as A
from setdist.operators import basic, relational
from setdist.operators.pairwise import check_sizes, pairwise
from setdist.plans import auto, frontier, search
from setdist.sources import points as P
from setdist.sources.trajgen import path, trajgen
from setdist.streaming import live


def frame(spark, sets, d=2):
    rows = [(k, i, *map(float, p)) for k, s in sets.items() for i, p in enumerate(s)]
    return spark.createDataFrame(rows, "set_id long, pt_id long, " + ", ".join(f"c{i} double" for i in range(d)))


def walks(seed, n=6, size=150, d=2):
    pick = np.random.default_rng(seed)
    return {k: np.round(np.cumsum(pick.normal(size=(size, d)), 0) + pick.random(d) * 20, 3) for k in range(n)}


@pytest.mark.parametrize("d", [1, 2, 3])
@pytest.mark.parametrize("skip", [0, 2])
def test_frontier(spark, d, skip):
    sets = walks(d, 4, 130, d)
    sets[9] = np.tile(sets[0][:1], (50, 1))
    x = frame(spark, sets, d)
    pairs = basic.all_pairs(x)
    got = {(r["x_set"], r["y_set"]): r["h"] for r in frontier.directed_pairs(x, pairs, skip).collect()}
    assert len(got) == 20
    for (a, b), h in got.items():
        assert h == pytest.approx(math.sqrt(np.sort(A.brute(sets[a], sets[b]))[::-1][skip]), abs=1e-9)


def test_frontier_edges(spark):
    x, none = frame(spark, {1: [(0, 0)], 2: [(1, 1), (1, 1)]}), frame(spark, {})
    y = frame(spark, {1: [(3, 4)], 3: [(0, 0)]})
    assert [tuple(r) for r in frontier.directed(x, y, witness=True).collect()] == [(1, 5.0, 0, 0)]
    assert frontier.directed(x, none).collect() == [] and frontier.directed(none, y).collect() == []
    assert [r["h"] for r in frontier.directed(x, y, skip=1).collect()] == [None]
    far = frame(spark, {1: [(1e9, 1e9), (1e9 + 1, 1e9)]}), frame(spark, {1: [(1e9, 1e9 + 2)]})
    assert frontier.directed(*far).first()["h"] == pytest.approx(math.sqrt(5))


def test_a_sample_sets_the_first_bar(spark):
    sets = walks(81, 2, 600)
    x, y = frame(spark, {1: sets[0]}), frame(spark, {1: sets[1]})
    with_, without = (frontier.nn_join(x, y, 0, sample_from=n).agg(F.max("nn").alias("h"), F.count("*").alias("n")).first() for n in (1, 10**9))
    assert with_["h"] == without["h"] == pytest.approx(math.sqrt(A.brute(sets[0], sets[1]).max())) and with_["n"] <= without["n"]


def test_frontier_with_crowds(spark):
    sets = walks(71, 2, 60)
    sets = {k: np.vstack([v, np.tile(v[:1], (1700, 1))]) for k, v in sets.items()}
    x = frame(spark, sets)
    for skip in (0, 1):
        got = {(r["x_set"], r["y_set"]): r["h"] for r in frontier.directed_pairs(x, basic.all_pairs(x), skip).collect()}
        for (a, b), h in got.items():
            assert h == pytest.approx(math.sqrt(np.sort(A.brute(sets[a], sets[b]))[::-1][skip]), abs=1e-9)


def test_frontier_plan_joins_on_keys(spark):
    x = frame(spark, walks(5, 2, 60))
    plan = frontier.nn_join(x, x)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_knn_and_extremes(spark):
    sets = walks(11, 2, 90)
    x, y = frame(spark, {1: sets[0]}), frame(spark, {1: sets[1]})
    d = np.sqrt(((sets[0][:, None] - sets[1][None]) ** 2).sum(-1))
    got = {(r["x_id"], r["rank"]): r["nn"] for r in frontier.knn_join(x, y, 4).collect()}
    assert len(got) == 360
    for i, row in enumerate(np.sort(d, 1)[:, :4]):
        assert [got[i, k] for k in (1, 2, 3, 4)] == pytest.approx(row.tolist())
    for farthest in (False, True):
        want = np.sort(d.ravel())[:: -1 if farthest else 1][:7]
        assert [r["dist"] for r in frontier.extreme_pairs(x, y, 7, farthest).collect()] == pytest.approx(want.tolist())


def test_partitions_and_order_do_not_matter(spark):
    x = frame(spark, walks(21, 3, 80))
    pairs = basic.all_pairs(x)
    want = sorted((r["x_set"], r["y_set"], round(r["h"], 9)) for r in basic.brute_directed(x, x, pairs).collect())
    for n in (1, 8):
        again = x.orderBy(F.rand(n)).repartition(n)
        for method in ("auto", "frontier", "in_task", "scan"):
            assert sorted((r["x_set"], r["y_set"], round(r["h"], 9)) for r in auto.directed(again, pairs, method).collect()) == want


def test_symmetry_and_triangle(spark):
    x = frame(spark, walks(31, 4, 40))
    h = {(r["x_set"], r["y_set"]): r["h"] for r in pairwise(x, x, basic.all_pairs(x), variant="joint").collect()}
    assert all(h[a, b] == pytest.approx(h[b, a]) for a, b in h)
    assert all(h[a, c] <= h[a, b] + h[b, c] + 1e-9 for a, b in h for c in range(4) if c not in (a, b))


def test_sizes_are_checked(spark):
    x = frame(spark, {1: np.zeros((20, 2))})
    with pytest.raises(ValueError):
        check_sizes(x, 10)
    with pytest.raises(ValueError):
        pairwise(x, x, basic.all_pairs(x), limit=10)


def test_specs_and_resampling(spark):
    rows = spark.createDataFrame([(1, 1, 1.0, 2.0), (1, 2, float("nan"), 2.0), (None, 3, 1.0, 1.0), (1, 4, None, 1.0)], "k long, i long, a double, b double")
    assert [r["pt_id"] for r in P.PointSpec("k", "i", ["a", "b"]).apply(rows).collect()] == [1]
    with pytest.raises(Exception, match="NaN"):
        P.PointSpec("k", "i", ["a", "b"], bad="fail").apply(rows).collect()
    x = frame(spark, {1: np.arange(200).reshape(100, 2), 2: np.zeros((5, 2))})
    assert {r["set_id"]: r["n"] for r in P.resample(x, 30).groupBy("set_id").agg(F.count("*").alias("n")).collect()} == {1: 30, 2: 5}
    assert P.sets_with(x, 6).select("set_id").distinct().count() == 1


@pytest.mark.parametrize("mode", ["from", "to", "sym"])
def test_search(spark, mode):
    sets = {k: np.round(s + 30 * k, 3) for k, s in walks(41, 30, 25).items()}
    x = frame(spark, sets)
    want = []
    for k in range(1, 30):
        a, b = math.sqrt(A.brute(sets[0], sets[k]).max()), math.sqrt(A.brute(sets[k], sets[0]).max())
        want.append(({"from": a, "to": b, "sym": max(a, b)}[mode], k))
    q, rest = x.filter("set_id = 0"), x.filter("set_id <> 0")
    report = search.Report()
    got = search.traj_search(q, rest, mode, 4, report, batch=3).orderBy("rank").collect()
    assert [r["dist"] for r in got] == pytest.approx([d for d, _ in sorted(want)[:4]]) and report.evaluated < report.total == 29
    near = sorted(want)[6][0] + 1e-9
    assert {r["set_id"] for r in search.traj_range(q, rest, mode, near).collect()} == {k for _, k in sorted(want)[:7]}
    large = search.traj_search(q, rest.filter("set_id < 6"), mode, 2, limit=10).collect()
    assert [r["dist"] for r in large] == pytest.approx([d for d, k in sorted(want) if k < 6][:2])
    it = search.traj_iter(q, rest, mode)
    assert next(it)[0] == sorted(want)[0][1] and next(it)[0] == sorted(want)[1][1]
    assert search.traj_search(q.limit(0), rest, mode).collect() == [] and search.traj_search(q, rest.limit(0), mode).collect() == []
    joined = {r["set_id"] for r in search.traj_knn_join(q, x, mode, 3).collect()}
    assert joined == {k for _, k in sorted(want)[:3]}


def test_eps_and_box_joins(spark):
    sets = walks(51, 2, 60)
    x, y = frame(spark, {1: sets[0]}), frame(spark, {1: sets[1]})
    d = np.sqrt(A.brute(sets[0], sets[1]))
    eps = float(np.median(d))
    assert {r["pt_id"] for r in relational.within_eps_semi(x, y, eps).collect()} == set(np.flatnonzero(d <= eps).tolist())
    assert {r["pt_id"] for r in relational.beyond_eps_anti(x, y, eps).collect()} == set(np.flatnonzero(d > eps).tolist())


def test_generated_paths(spark):
    x = trajgen(spark, 70, 50, seed=3)
    rows = x.filter("set_id = 66").orderBy("pt_id").collect()
    assert x.count() == 3500 and np.allclose([(r["c0"], r["c1"]) for r in rows], path(66, 50, 3))
    assert np.allclose(path(5, 400)[0], path(5, 2000)[0]) and np.abs(np.diff(path(5, 400, kind="walk"), axis=0)).sum() > 0


def test_stream_equals_batch(spark, sf_dir, tmp_path):
    P.table(spark, sf_dir, "events").repartition(5).write.parquet(str(tmp_path / "events"))
    fixed = P.events(spark, sf_dir).filter("set_id = 0")
    stream = live.event_stream(spark, f"{tmp_path}/events")
    for mode, name in (("complete", "rh_c"), ("update", "rh_u")):
        rows = live.to_files(live.running_h(stream.drop("ts"), fixed), name, mode).groupBy("set_id").agg(F.max("h").alias("h"), F.max("n").alias("n")).collect()
        batch = {r["set_id"]: (r["h"], r["n"]) for r in live.with_nearest(P.events(spark, sf_dir), fixed).groupBy("set_id").agg(F.max("nn").alias("h"), F.count("*").alias("n")).collect()}
        assert {r["set_id"]: (r["h"], r["n"]) for r in rows} == batch
    found = []
    few = stream.filter("set_id < 2")
    query = live.search_each_batch(few, P.events(spark, sf_dir), 2, lambda n, r: found.extend(r.collect())).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert {(r["q_id"], r["rank"]) for r in found} == {(0, 1), (0, 2), (1, 1), (1, 2)} and all(r["set_id"] != r["q_id"] for r in found)


def test_sql_functions(spark):
    from setdist.sql import directed_sql, register

    sets = walks(61, 2, 30)
    register(spark, frame(spark, sets))
    assert spark.sql(directed_sql("0", "1")).first()["h"] == pytest.approx(math.sqrt(A.brute(sets[0], sets[1]).max()))
    assert spark.sql("select rect_lb(0D,0D,6D,8D, 0D,0D,7D,1D) as lb, rect_gap(0D,0D,1D,1D, 4D,5D,6D,6D) as gap").first() == (7.0, 5.0)
