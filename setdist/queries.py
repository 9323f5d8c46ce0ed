"""Every method, variant, measure, workload and operator as a query over the given tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setdist import oracles as O
from setdist.functions import boxes as B
from setdist.operators import basic, relational
from setdist import experiments as E
from setdist.operators.pairwise import all_pairs_by_blocks, cost_report, directed_polylines, pairwise, tree_nodes
from setdist.plans import auto, frontier, search
from setdist.runtime import Scratch
from setdist.sources import points as P
from setdist.sources.trajgen import along, trajgen
from setdist.streaming import live

QUERIES: dict = {}
SQL: dict = {}
#: Ordered pairs compared, and the query set of searches.
PAIRS, QUERY = 200, 0


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def rounded(df: DataFrame, *names: str) -> DataFrame:
    for n in names:
        df = df.withColumn(n, F.round(n, 6))
    return df


def _pairs(points: DataFrame, count: int = PAIRS) -> DataFrame:
    return basic.listed_pairs(points, count)


def _named(spark, rows, kind: str = "string") -> DataFrame:
    return spark.createDataFrame(rows, f"x_set {kind}, y_set {kind}")


def _one(points: DataFrame, key) -> DataFrame:
    return points.filter(F.col("set_id") == F.lit(key))


_EV, _LISTED = O.POINTS["events"], O.listed(PAIRS)
_FLAGS = [("AF", "RF"), ("RF", "NO")]
_FLAG_SQL = "SELECT * FROM (VALUES ('AF', 'RF'), ('RF', 'NO')) t(xs, ys)"
_SAME = "SELECT DISTINCT p.s AS xs, p.s AS ys FROM p JOIN q ON p.s = q.s"


# methods

@query("directed_bruteforce", O.directed(_EV, _LISTED))
def _(spark, sf):
    x = P.events(spark, sf)
    return rounded(basic.brute_directed(x, x, _pairs(x)), "h")


def _in_task(name: str, method: str, **options):
    def run(spark, sf):
        x = P.events(spark, sf)
        return rounded(pairwise(x, x, _pairs(x), method, **options), "h")

    query(name, O.directed(_EV, _LISTED))(run)


for _name, _method, _options in (
    ("directed_scan", "scan", {}), ("directed_df", "df", {}), ("directed_bf", "bf", {}), ("directed_bf_lazy", "bf", {"lazy": True}), ("directed_inc", "inc", {}), ("directed_inc_gap", "inc_gap", {}),
    ("directed_inc_inherit", "inc_gap", {"inherit": True}), ("directed_inc_x_first", "inc_gap", {"expand": "x_first"}), ("directed_inc_y_first", "inc_gap", {"expand": "y_first"}),
):
    _in_task(_name, _method, **_options)


@query("directed_frontier", O.directed(O.POINTS["lineitem_by_flag"], _FLAG_SQL))
def _(spark, sf):
    return rounded(frontier.directed_pairs(P.lineitem_by_flag(spark, sf), _named(spark, _FLAGS)), "h")


@query("directed_frontier_pairs", O.directed(_EV, _LISTED))
def _(spark, sf):
    x = P.events(spark, sf)
    return rounded(frontier.directed_pairs(x, _pairs(x)), "h")


@query("directed_auto", O.directed(O.POINTS["lineitem_by_supplier"], O.listed(10)))
def _(spark, sf):
    x = P.lineitem_by_supplier(spark, sf)
    return rounded(auto.directed(x, _pairs(x, 10)), "h")


@query("directed_1d", O.directed("SELECT s, p, c1 AS c0 FROM (" + O.POINTS["customers"] + ")", _SAME, 1, "SELECT s, p, c1 AS c0 FROM (" + O.POINTS["suppliers"] + ")"))
def _(spark, sf):
    line = lambda t: t.select("set_id", "pt_id", F.col("c1").alias("c0"))
    return rounded(basic.directed_1d(line(P.customers(spark, sf)), line(P.suppliers(spark, sf))), "h")


@query("directed_3d", O.directed(O.POINTS["lineitem_by_supplier"], O.listed(10), 3))
def _(spark, sf):
    x = P.lineitem_3d(spark, sf)
    return rounded(pairwise(x, x, _pairs(x, 10), "inc_gap"), "h")


def _embedded(name: str, d: int, method: str):
    """All 90 pairs of the ten labels."""
    metric = f"sqrt(list_sum(list_transform(range(1, {d + 1}), lambda i: (x.v[i] - y.v[i]) * (x.v[i] - y.v[i]))))"

    def run(spark, sf):
        x = P.embeddings(d)(spark, sf)
        return rounded(pairwise(x, x, _pairs(x, 90), method), "h")

    query(name, O.directed(O.POINTS["embeddings"], O.listed(90), metric=metric))(run)


_embedded("directed_embeddings64", 64, "block")
_embedded("directed_embeddings8", 8, "cut")
_embedded("directed_embeddings2", 2, "inc_gap")


def _both_ways(name: str, variant: str):
    def run(spark, sf):
        x = P.events(spark, sf)
        return rounded(pairwise(x, x, _pairs(x), "inc_gap", variant=variant), "h")

    query(name, O.symmetric(_EV, _LISTED))(run)


for _name in ("two_pass", "carry", "joint"):
    _both_ways(f"symmetric_{_name}", _name)


def _skipping(name: str, skip: int, method: str = "inc_gap"):
    def run(spark, sf):
        x = P.events(spark, sf)
        return rounded(pairwise(x, x, _pairs(x), method, skip=skip), "h")

    query(name, O.partial(_EV, _LISTED, f"{skip + 1}"))(run)


for _skip in (1, 3, 10):
    _skipping(f"partial_l{_skip}", _skip)
for _method in ("scan", "df", "bf", "inc"):
    _skipping(f"partial_l3_{_method}", 3, _method)


@query("partial_frontier_l3", O.partial(_EV, _LISTED, "4"))
def _(spark, sf):
    x = P.events(spark, sf)
    return rounded(frontier.directed_pairs(x, _pairs(x), skip=3), "h")


@query("partial_quantile", O.partial(_EV, _LISTED, "CAST(floor((1 - 0.9::DOUBLE) * n) AS BIGINT) + 1"))
def _(spark, sf):
    x = P.events(spark, sf)
    return rounded(basic.partial_directed(basic.nearest_by_force(x, x, _pairs(x)), quantile=0.9), "h")


@query("topk_discrepancies", O.nearest(_EV, _LISTED) + ", r AS (SELECT *, row_number() OVER (PARTITION BY xs, ys ORDER BY nn DESC, xp) AS r FROM nn) SELECT xs AS x_set, ys AS y_set, xp AS x_id, r AS rank, round(nn, 6) AS nn FROM r WHERE r <= 5")
def _(spark, sf):
    x = P.events(spark, sf)
    top = basic.top_discrepancies(basic.nearest_by_force(x, x, _pairs(x)), 5)
    return rounded(top.select("x_set", "y_set", "x_id", "rank", "nn"), "nn")


@query("directed_witness", O.grouped_nearest() + ", w AS (SELECT *, row_number() OVER (PARTITION BY s ORDER BY nn DESC, xp) AS r FROM nn) SELECT s AS set_id, round(nn, 6) AS h, xp AS x_id, yp AS y_id FROM w WHERE r = 1")
def _(spark, sf):
    return rounded(frontier.directed(P.customers(spark, sf), P.suppliers(spark, sf), witness=True), "h")


def _witness(name: str, method: str):
    def run(spark, sf):
        x = P.events(spark, sf)
        return rounded(pairwise(x, x, _pairs(x), method, witness=True), "h")

    query(name, O.nearest(_EV, _LISTED) + f", far AS (SELECT nn.xs, nn.xp, nn.ys, nn.nn, row_number() OVER (PARTITION BY xs, ys ORDER BY nn DESC, xp) AS r FROM nn), w AS (SELECT far.*, y.p AS yp, row_number() OVER (PARTITION BY far.xs, far.ys ORDER BY {O.dist()}, y.p) AS k FROM far JOIN p x ON x.s = far.xs AND x.p = far.xp JOIN q y ON y.s = far.ys WHERE r = 1) SELECT xs AS x_set, ys AS y_set, round(nn, 6) AS h, xp AS x_id, yp AS y_id FROM w WHERE k = 1")(run)


for _method in ("scan", "df", "bf", "inc", "inc_gap"):
    _witness(f"witness_{_method}", _method)


@query("directed_by_blocks", O.directed(O.POINTS["parts"], O.ALL))
def _(spark, sf):
    return rounded(all_pairs_by_blocks(P.parts(spark, sf)), "h")


@query("within_threshold", O.nearest(_EV, _LISTED) + " SELECT xs AS x_set, ys AS y_set, max(nn) <= 60 AS inside FROM nn GROUP BY 1, 2")
def _(spark, sf):
    x = P.events(spark, sf)
    return basic.within(x, _pairs(x), 60.0)


# bounds and cells

@query("set_boxes", f"WITH p AS ({_EV}) SELECT s AS set_id, round(lo0, 6) AS lo0, lo1, round(hi0, 6) AS hi0, hi1, n FROM ({O.BOXES})")
def _(spark, sf):
    return rounded(basic.set_boxes(P.events(spark, sf)), "lo0", "hi0").select("set_id", "lo0", "lo1", "hi0", "hi1", "n")


def _bounded(name: str, *names: str):
    def run(spark, sf):
        x = P.customers(spark, sf)
        return rounded(basic.bounds(x, basic.all_pairs(x)).select("x_set", "y_set", *names), *names)

    query(name, O.bounds(O.POINTS["customers"], O.ALL, list(names)))(run)


for _name in ("gap", "far", "lb", "ub", "ub_safe"):
    _bounded(f"rect_{_name}_pairs", _name)


@query("bounds_root", O.bounds(_EV, _LISTED, ["lb", "ub"]))
def _(spark, sf):
    x = P.events(spark, sf)
    return rounded(basic.bounds(x, _pairs(x)).select("x_set", "y_set", "lb", "ub"), "lb", "ub")


_CELL = "CAST(least(greatest(floor(({c} - {lo}) / {w} * 4), 0), 3) AS BIGINT)"
_X, _Y = _CELL.format(c="c0", lo=0, w=720), _CELL.format(c="c1", lo=0, w=500)


@query("cells_level", f"WITH p AS ({_EV}) SELECT s AS set_id, ({_X} & 1) | (({_Y} & 1) << 1) | (({_X} >> 1) << 2) | (({_Y} >> 1) << 3) AS cell, count(*) AS n, round(min(c1), 6) AS lo1, round(max(c1), 6) AS hi1 FROM p GROUP BY 1, 2")
def _(spark, sf):
    x = P.events(spark, sf).withColumn("cell", B.cell_id(B.columns("c", 2), [0.0, 0.0], [720.0, 500.0], 2))
    return rounded(x.groupBy("set_id", "cell").agg(F.count("*").alias("n"), F.min("c1").alias("lo1"), F.max("c1").alias("hi1")), "lo1", "hi1")


_CELLS_SQL = f"WITH p AS ({_EV}) SELECT s AS set_id, ({_X} & 1) | (({_Y} & 1) << 1) | (({_X} >> 1) << 2) | (({_Y} >> 1) << 3) AS cell, count(*) AS n, min(c0) AS lo0, max(c0) AS hi0, min(c1) AS lo1, max(c1) AS hi1 FROM p GROUP BY 1, 2"


def _stored(spark, sf) -> DataFrame:
    path = f"{Scratch(spark, 'stored').root}/cells"
    frontier.save_cells(P.events(spark, sf), path, [0.0, 0.0], [720.0, 500.0], [1, 2])
    return frontier.load_cells(spark, path, 2)


@query("cells_stored", f"SELECT set_id, cell, n, round(lo1, 6) AS lo1, round(hi1, 6) AS hi1 FROM ({_CELLS_SQL}) WHERE hi0 >= 100 AND lo0 <= 200 AND hi1 >= 20 AND lo1 <= 60")
def _(spark, sf):
    path = f"{Scratch(spark, 'stored').root}/cells"
    frontier.save_cells(P.events(spark, sf), path, [0.0, 0.0], [720.0, 500.0], [1, 2])
    return rounded(frontier.load_cells(spark, path, 2, [(100.0, 200.0), (20.0, 60.0)]).select("set_id", "cell", "n", "lo1", "hi1"), "lo1", "hi1")


@query("cells_to_set", O.cells_to_set(_EV, _CELLS_SQL.split(") SELECT", 1)[1], QUERY))
def _(spark, sf):
    one = basic.set_boxes(_one(P.events(spark, sf), QUERY))
    return rounded(basic.bounds_to_set(_stored(spark, sf), one, 2).select("set_id", "cell", "gap", "far", "lb", "ub"), "gap", "far", "lb", "ub")


@query("frontier_report")
def _(spark, sf):
    x, y, _ = frontier.grouped(P.lineitem_by_flag(spark, sf), _named(spark, _FLAGS))
    return frontier.level_report(x, y)


@query("bounds_by_depth")
def _(spark, sf):
    x = P.events(spark, sf)
    a, b, _ = frontier.grouped(x, _pairs(x))
    return rounded(frontier.bounds_by_level(a, b), "lb", "ub")


# search

def _searching(name: str, source: str, mode: str, k: int, least: int = 0):
    def run(spark, sf):
        every = getattr(P, source)(spark, sf)
        q = _one(every, QUERY)
        rest = P.sets_with(every.filter(F.col("set_id") != QUERY), least)
        return rounded(search.traj_search(q, rest, mode, k), "dist")

    query(name, O.search(O.POINTS[source], str(QUERY), mode, k, least))(run)


_searching("traj_search_sym", "events", "sym", 10)
_searching("traj_search_sym_50", "events", "sym", 50)
_searching("search_min_points", "events", "sym", 5, 60)
_searching("traj_search_from", "conversations", "from", 5)
_searching("traj_search_to", "events", "to", 10)
_searching("traj_search_from_events", "events", "from", 10)


@query("traj_search_orders", O.search(O.POINTS["orders"], "1", "to", 5))
def _(spark, sf):
    every = P.orders(spark, sf)
    return rounded(search.traj_search(_one(every, 1), every.filter("set_id <> 1"), "to", 5), "dist")


@query("traj_range", O.modes(_EV, str(QUERY)) + " SELECT s AS set_id, round(sym, 6) AS dist FROM m WHERE sym <= 150")
def _(spark, sf):
    every = P.events(spark, sf)
    return rounded(search.traj_range(_one(every, QUERY), every.filter(F.col("set_id") != QUERY), "sym", 150.0), "dist")


@query("traj_knn_join", f"WITH p AS ({O.POINTS['conversations']}), h AS (SELECT x.s AS xs, y.s AS ys, x.p, min({O.dist()}) AS nn FROM p x JOIN p y ON x.s <> y.s GROUP BY 1, 2, 3), d AS (SELECT xs, ys, max(nn) AS h FROM h GROUP BY 1, 2), m AS (SELECT a.xs AS q_id, a.ys AS set_id, greatest(a.h, b.h) AS dist FROM d a JOIN d b ON a.xs = b.ys AND a.ys = b.xs), r AS (SELECT *, row_number() OVER (PARTITION BY q_id ORDER BY dist, set_id) AS rank FROM m) SELECT q_id, rank, set_id, round(dist, 6) AS dist FROM r WHERE rank <= 3")
def _(spark, sf):
    every = P.conversations(spark, sf)
    return rounded(search.traj_knn_join(every, every, "sym", 3), "dist")


@query("search_pruning")
def _(spark, sf):
    every, rows = P.events(spark, sf), []
    for estimator, k in (("face", 1), ("face", 10), ("gap", 10), ("none", 10)):
        report = search.Report()
        search.traj_search(_one(every, QUERY), every.filter(F.col("set_id") != QUERY), "sym", k, report, estimator=estimator)
        rows.append((estimator, k, report.evaluated, report.abandoned, report.total))
    return spark.createDataFrame(rows, "estimator string, k int, evaluated long, abandoned long, total long")


# joins

_SERVED = O.grouped_nearest()


@query("nn_join", _SERVED + " SELECT s AS set_id, xp AS x_id, yp AS y_id, round(nn, 6) AS nn FROM nn")
def _(spark, sf):
    return rounded(frontier.nn_join(P.customers(spark, sf), P.suppliers(spark, sf)), "nn")


@query("knn_join", _SERVED + " SELECT s AS set_id, xp AS x_id, r AS rank, yp AS y_id, round(d, 6) AS nn FROM r WHERE r <= 3")
def _(spark, sf):
    return rounded(frontier.knn_join(P.customers(spark, sf), P.suppliers(spark, sf), 3), "nn")


@query("distance_semijoin", _SERVED + " SELECT s AS set_id, xp AS x_id, yp AS y_id, round(nn, 6) AS nn FROM nn")
def _(spark, sf):
    return rounded(relational.distance_semijoin(P.customers(spark, sf), P.suppliers(spark, sf)), "nn")


def _extreme(name: str, farthest: bool):
    order = "DESC" if farthest else "ASC"

    def run(spark, sf):
        return rounded(frontier.extreme_pairs(P.customers(spark, sf), P.suppliers(spark, sf), 5, farthest), "dist")

    query(name, f"WITH x AS ({O.POINTS['customers']}), y AS ({O.POINTS['suppliers']}) SELECT x.p AS x_id, y.p AS y_id, round({O.dist()}, 6) AS dist FROM x, y ORDER BY {O.dist()} {order}, x.p, y.p LIMIT 5")(run)


_extreme("closest_pair", False)
_extreme("farthest_pair", True)


def _eps(name: str, kind: str, f):
    def run(spark, sf):
        return f(P.customers(spark, sf), P.suppliers(spark, sf), 0.25).select("set_id", "pt_id")

    query(name, f"WITH x AS ({O.POINTS['customers']}), y AS ({O.POINTS['suppliers']}) SELECT x.s AS set_id, x.p AS pt_id FROM x WHERE {kind} (SELECT 1 FROM y WHERE y.s = x.s AND (x.c0 - y.c0) * (x.c0 - y.c0) + (x.c1 - y.c1) * (x.c1 - y.c1) <= 0.0625)")(run)


_eps("within_eps_semi", "EXISTS", relational.within_eps_semi)
_eps("beyond_eps_anti", "NOT EXISTS", relational.beyond_eps_anti)


@query("box_range_join", f"WITH p AS ({O.POINTS['customers']}), bx AS ({O.BOXES}) SELECT a.s AS a_id, b.s AS b_id FROM bx a JOIN bx b ON a.s < b.s WHERE pow(greatest(0, a.lo0 - b.hi0, b.lo0 - a.hi0), 2) + pow(greatest(0, a.lo1 - b.hi1, b.lo1 - a.hi1), 2) <= 6.25")
def _(spark, sf):
    return relational.boxes_meet(P.customers(spark, sf), 2.5, 4.0)


@query("traj_time_overlap", f"WITH p AS ({O.POINTS['orders']}), r AS (SELECT s, min(c0) AS lo, max(c0) AS hi FROM p GROUP BY 1) SELECT a.s AS a_set, b.s AS b_set, round(greatest(a.lo, b.lo), 6) AS lo, round(least(a.hi, b.hi), 6) AS hi FROM r a JOIN r b ON a.s <> b.s AND a.lo <= b.hi AND b.lo <= a.hi")
def _(spark, sf):
    x = P.orders(spark, sf)
    return relational.traj_time_overlap(x, x, 30.0, 6)


@query("asof_nearest_event", f"WITH p AS ({_EV}), k AS (SELECT p.*, event_type AS t FROM p JOIN events e ON e.event_id = p.p), a AS (SELECT * FROM k WHERE t = (SELECT min(event_type) FROM events)), b AS (SELECT * FROM k WHERE t = (SELECT max(event_type) FROM events)) SELECT a.p AS a_id, round(min(abs(a.c0 - b.c0)), 6) AS gap FROM a LEFT JOIN b ON a.s = b.s GROUP BY 1")
def _(spark, sf):
    kinds = P.table(spark, sf, "events").select(F.col("event_id").alias("pt_id"), F.col("event_type").alias("t"))
    x = P.events(spark, sf).join(kinds, "pt_id")
    ends = kinds.agg(F.min("t").alias("a"), F.max("t").alias("b"))
    side = lambda c: x.join(F.broadcast(ends.select(F.col(c).alias("t"))), "t", "left_semi")
    return rounded(relational.asof_nearest(side("a"), side("b")), "gap")


# workloads

@query("coverage_directed", f"WITH x AS ({O.POINTS['customers']}), y AS ({O.POINTS['suppliers']}), nn AS (SELECT x.p, min({O.dist()}) AS nn FROM x, y GROUP BY 1) SELECT round(max(nn), 6) AS h FROM nn")
def _(spark, sf):
    whole = lambda t: t.withColumn("set_id", F.lit(0))
    return rounded(frontier.directed(whole(P.customers(spark, sf)), whole(P.suppliers(spark, sf))).select("h"), "h")


_GEO = _SERVED + ", g AS (SELECT nn, n_nationkey AS nation, n_regionkey AS region FROM nn JOIN nation ON s = n_nationkey)"


def _served(spark, sf) -> DataFrame:
    nation = P.table(spark, sf, "nation").select(F.col("n_nationkey").alias("nation"), F.col("n_regionkey").alias("region"))
    near = frontier.nn_join(P.customers(spark, sf), P.suppliers(spark, sf))
    return near.join(nation, F.col("set_id") == F.col("nation")).select("nn", "nation", "region")


def _covering(name: str, sql: str, f):
    query(name, _GEO + sql)(lambda spark, sf: rounded(f(_served(spark, sf)), "h"))


_covering("coverage_by_nation", " SELECT nation, round(max(nn), 6) AS h, count(*) AS n FROM g GROUP BY 1", lambda g: g.groupBy("nation").agg(F.max("nn").alias("h"), F.count("*").alias("n")))
_covering("coverage_by_region", " SELECT region, round(max(nn), 6) AS h, count(*) AS n FROM g GROUP BY 1", lambda g: g.groupBy("region").agg(F.max("nn").alias("h"), F.count("*").alias("n")))
_covering("coverage_rollup", " SELECT region, nation, round(max(nn), 6) AS h, count(*) AS n FROM g GROUP BY ROLLUP (region, nation)", lambda g: relational.coverage(g, ["region", "nation"], "rollup"))
_covering("coverage_cube", " SELECT region, nation, round(max(nn), 6) AS h, count(*) AS n FROM g GROUP BY CUBE (region, nation)", lambda g: relational.coverage(g, ["region", "nation"], "cube"))
_covering("coverage_sets", " SELECT region, nation, round(max(nn), 6) AS h, count(*) AS n FROM g GROUP BY GROUPING SETS ((region), (nation), ())", lambda g: relational.coverage(g, ["region", "nation"]))


@query("route_replacement", O.nearest(O.POINTS["parts"], O.ALL) + ", d AS (SELECT xs, ys, max(nn) AS h FROM nn GROUP BY 1, 2) SELECT a.xs AS a, a.ys AS b, round(a.h, 6) AS h_ab, round(b.h, 6) AS h_ba, round(greatest(a.h, b.h), 6) AS h FROM d a JOIN d b ON a.xs = b.ys AND a.ys = b.xs WHERE a.xs < a.ys")
def _(spark, sf):
    x = P.parts(spark, sf)
    d = Scratch(spark, "routes").put(auto.every_pair(x), "directed")
    back = d.select(F.col("x_set").alias("b"), F.col("y_set").alias("a"), F.col("h").alias("h_ba"))
    both = d.select(F.col("x_set").alias("a"), F.col("y_set").alias("b"), F.col("h").alias("h_ab")).join(back, ["a", "b"]).filter("a < b")
    return rounded(both.withColumn("h", F.greatest("h_ab", "h_ba")), "h_ab", "h_ba", "h")


def _sweep_sql(source: str, sizes, fixed: int, count: int, vary: str, extra: str = "") -> str:
    parts, full = [], O.resampled(O.POINTS[source], fixed)
    for r in sizes:
        small = O.resampled(O.POINTS[source], r)
        x, y = (small, full) if vary == "x" else (full, small)
        parts.append(f"SELECT CAST({r} AS INT) AS size, *{extra} FROM ({O.directed(x, O.listed(count), other=y)})")
    return " UNION ALL ".join(parts)


def _resampled(name: str, vary: str):
    sizes = (100, 200, 300, 400, 500)

    def run(spark, sf):
        x = P.lineitem_by_supplier(spark, sf)
        return rounded(E.sweep(x, _pairs(x), vary, sizes, 500, ("inc_gap",)).select("size", "x_set", "y_set", "h"), "h")

    query(name, _sweep_sql("lineitem_by_supplier", sizes, 500, PAIRS, vary))(run)


def _costs(vary: str):
    """Costs of all methods at 400 to 2000 points of one side and 2000 of the other: on 200 pairs of generated paths, and
    on 20 of suppliers' lines, whose sets overlap wholly; there the distances are held against SQL too."""

    def paths(spark, sf):
        x = trajgen(spark, 60, E.FIXED)
        return E.means(E.sweep(x, _pairs(x), vary), "size", "method")

    def lines(spark, sf):
        x = P.lineitem(spark, sf)
        costs = E.sweep(x, _pairs(x, 20), vary)
        return rounded(costs.groupBy("size", "x_set", "y_set").agg(F.max("h").alias("h"), (F.max("h") - F.min("h") <= 1e-9 * F.max("h")).alias("methods_agree")), "h")

    def line_costs(spark, sf):
        x = P.lineitem(spark, sf)
        return E.means(E.sweep(x, _pairs(x, 20), vary), "size", "method")

    query(f"cost_sweep_{vary}")(paths)
    query(f"cost_sweep_{vary}_lines")(line_costs)
    query(f"sweep_{vary}_lines", _sweep_sql("lineitem", E.SIZES, E.FIXED, 20, vary, ", true AS methods_agree"))(lines)


for _name in ("x", "y"):
    _resampled(f"resample_sweep_{_name}", _name)
    _costs(_name)


# searches by method and number of results

def _day_sets(spark, sf) -> DataFrame:
    return P.sets_with(P.events_by_day(spark, sf), 4)


@query("search_costs_days")
def _(spark, sf):
    """Over all user-days, whatever their size; those of the first day are searched for."""
    x = P.events_by_day(spark, sf)
    found = E.search_costs(x.filter("set_id % 100 = 0"), x)
    return found.groupBy("method", "k").agg(F.count("*").alias("searches"), F.avg("evaluated").alias("evaluated"), F.avg(1 - F.col("evaluated") / F.col("total")).alias("pruned"), *[F.avg(c).alias(c) for c in ("nodes", "dists", "bound_evals", "pq_cmps", "millis")])


@query("search_days", f"""WITH p0 AS ({O.POINTS['events_by_day']}), p AS (SELECT * FROM p0 WHERE s IN (SELECT s FROM p0 GROUP BY s HAVING count(*) >= 4)),
f AS (SELECT q, s, max(nn) AS f FROM (SELECT x.s AS q, y.s, x.p, min({O.dist()}) AS nn FROM p x JOIN p y ON x.s % 100 = 0 AND y.s <> x.s GROUP BY 1, 2, 3) GROUP BY 1, 2),
t AS (SELECT q, s, max(nn) AS t FROM (SELECT x.s AS q, y.s, y.p, min({O.dist()}) AS nn FROM p x JOIN p y ON x.s % 100 = 0 AND y.s <> x.s GROUP BY 1, 2, 3) GROUP BY 1, 2),
r AS (SELECT q, greatest(f, t) AS d, row_number() OVER (PARTITION BY q ORDER BY greatest(f, t)) AS k FROM f JOIN t USING (q, s))
SELECT q AS query, CAST(k AS INT) AS k, round(d, 6) AS dist, true AS methods_agree FROM r WHERE k IN (1, 5, 10, 20, 50)""")
def _(spark, sf):
    x = _day_sets(spark, sf)
    found = E.search_costs(x.filter("set_id % 100 = 0"), x)
    return rounded(found.groupBy("query", "k").agg(F.max("dist").alias("dist"), (F.max("dist") - F.min("dist") <= 1e-9 * F.max("dist")).alias("methods_agree")), "dist")


def _minute_paths(spark, sf, size: int = E.FIXED) -> DataFrame:
    """60 paths, each through all events of a minute of the hour."""
    return Scratch(spark, "paths").put(along(P.events_by_minute(spark, sf), size), "paths")


@query("search_costs_paths")
def _(spark, sf):
    x = _minute_paths(spark, sf)
    return E.search_costs(x.filter("set_id % 30 = 0"), x)


@query("search_costs_users")
def _(spark, sf):
    x = P.sets_with(P.events(spark, sf), 60)
    return E.search_costs(x.filter("set_id % 50 = 7"), x)


@query("overlap_quartiles")
def _(spark, sf):
    x = P.orders(spark, sf)
    few = P.sets_with(x.filter("set_id % 20 = 0"), 2)
    return E.overlap_quartiles(few, _pairs(few))


def _every_pair(name: str, source: str):
    """Of sets that grow with the table, so the plan goes by their sizes."""

    def run(spark, sf):
        x = getattr(P, source)(spark, sf)
        return rounded(auto.directed(x, basic.all_pairs(x)), "h")

    query(name, O.directed(O.POINTS[source], O.ALL))(run)


_every_pair("toxic_vs_clean", "documents_by_toxic")
_every_pair("docs_by_lang", "documents_by_lang")
_every_pair("pages_vs_benchmark", "pages_and_items")


@query("conversation_shapes", O.directed(O.POINTS["conversations"], O.listed(200)))
def _(spark, sf):
    x = P.conversations(spark, sf)
    return rounded(pairwise(x, x, _pairs(x, 200)), "h")


@query("events_by_day_pairs", O.directed(O.POINTS["events_by_day"], "SELECT a.s AS xs, a.s + 1 AS ys FROM (SELECT DISTINCT s FROM p) a WHERE a.s + 1 IN (SELECT s FROM p)"))
def _(spark, sf):
    x = P.events_by_day(spark, sf)
    ids = x.select("set_id").distinct()
    pairs = ids.select(F.col("set_id").alias("x_set"), (F.col("set_id") + 1).alias("y_set")).join(ids.withColumnRenamed("set_id", "y_set"), "y_set", "left_semi")
    return rounded(basic.brute_directed(x, x, pairs), "h")


@query("overlap_effect")
def _(spark, sf):
    """Mean costs of each method on sets that overlap and on sets that lie apart."""
    out = None
    for kind, x in (("overlapping", P.events(spark, sf)), ("apart", P.customers(spark, sf)), ("roads", trajgen(spark, 12, 200))):
        one = cost_report(x, x, _pairs(x, 8)).select(F.lit(kind).alias("data"), "*")
        out = one if out is None else out.unionByName(one)
    return out


# relational operators around the methods

@query("points_events", f"SELECT s AS set_id, p AS pt_id, round(c0, 6) AS c0, c1 FROM ({_EV})")
def _(spark, sf):
    return rounded(P.events(spark, sf), "c0")


@query("points_lineitem", f"SELECT s AS set_id, p AS pt_id, c0, round(c1, 6) AS c1 FROM ({O.POINTS['lineitem']})")
def _(spark, sf):
    return rounded(P.lineitem(spark, sf), "c1")


@query("points_embeddings_slice", f"SELECT s AS set_id, p AS pt_id, round(v[1], 6) AS c0, round(v[2], 6) AS c1 FROM ({O.POINTS['embeddings']})")
def _(spark, sf):
    return rounded(P.embeddings(2)(spark, sf), "c0", "c1")


@query("sets_min_points", f"WITH p AS ({_EV}) SELECT s AS set_id, count(*) AS n FROM p GROUP BY 1 HAVING count(*) >= 60")
def _(spark, sf):
    return P.sets_with(P.events(spark, sf), 60).groupBy("set_id").agg(F.count("*").alias("n"))


@query("points_in_box", f"SELECT s AS set_id, p AS pt_id FROM ({_EV}) WHERE c0 BETWEEN 100 AND 300 AND c1 BETWEEN 20 AND 80")
def _(spark, sf):
    return P.events(spark, sf).filter("c0 between 100 and 300 and c1 between 20 and 80").select("set_id", "pt_id")


@query("distinct_points", f"WITH p AS ({O.POINTS['lineitem']}) SELECT s AS set_id, count(*) AS n, count(DISTINCT (c0, c1)) AS n_distinct FROM p GROUP BY 1")
def _(spark, sf):
    return P.lineitem(spark, sf).groupBy("set_id").agg(F.count("*").alias("n"), F.countDistinct("c0", "c1").alias("n_distinct"))


@query("traj_steps", f"WITH p AS ({_EV}) SELECT s AS set_id, p AS pt_id, round(sqrt(pow(c0 - lag(c0) OVER w, 2) + pow(c1 - lag(c1) OVER w, 2)), 6) AS step FROM p WINDOW w AS (PARTITION BY s ORDER BY c0, p)")
def _(spark, sf):
    return rounded(relational.traj_steps(P.events(spark, sf)), "step")


@query("moving_box", f"WITH p AS ({_EV}) SELECT s AS set_id, p AS pt_id, round(min(c0) OVER w, 6) AS lo0, min(c1) OVER w AS lo1, round(max(c0) OVER w, 6) AS hi0, max(c1) OVER w AS hi1 FROM p WINDOW w AS (PARTITION BY s ORDER BY c0, p ROWS BETWEEN 4 PRECEDING AND CURRENT ROW)")
def _(spark, sf):
    return rounded(relational.moving_box(P.events(spark, sf), 4), "lo0", "hi0")


@query("set_union_h", f"WITH p AS ({_EV}), nn AS (SELECT x.s, x.p, min({O.dist()}) AS nn FROM p x JOIN p y ON x.s IN (1, 2) AND y.s = 3 GROUP BY 1, 2) SELECT round(max(nn), 6) AS h FROM nn")
def _(spark, sf):
    x = P.events(spark, sf)
    both = _one(x, 1).unionByName(_one(x, 2)).withColumn("set_id", F.lit(0))
    return rounded(frontier.directed(both, _one(x, 3).withColumn("set_id", F.lit(0))).select("h"), "h")


def _set_op(name: str, word: str, f):
    def run(spark, sf):
        x = P.lineitem(spark, sf)
        side = lambda k: _one(x, k).select("c0", "c1")
        return rounded(f(side(1), side(2)), "c1")

    query(name, f"WITH p AS ({O.POINTS['lineitem']}) SELECT c0, round(c1, 6) AS c1 FROM (SELECT c0, c1 FROM p WHERE s = 1 {word} SELECT c0, c1 FROM p WHERE s = 2)")(run)


_set_op("set_intersect", "INTERSECT", lambda a, b: a.intersect(b))
_set_op("set_except", "EXCEPT ALL", lambda a, b: a.exceptAll(b))
_set_op("set_union", "UNION ALL", lambda a, b: a.unionByName(b))


@query("distance_matrix", O.nearest(_EV, O.ALL) + ", d AS (SELECT xs AS x_set, ys, round(max(nn), 6) AS h FROM nn GROUP BY 1, 2) SELECT * FROM (PIVOT d ON ys USING max(h) GROUP BY x_set)")
def _(spark, sf):
    x = P.events(spark, sf)
    # the columns of the result, so the driver names them all
    ids = [r["set_id"] for r in x.select("set_id").distinct().orderBy("set_id").collect()]
    return relational.distance_matrix(auto.every_row(x, ids), ids, 6)


@query("ranked_distances", O.nearest(_EV, O.listed(5)) + " SELECT xs AS x_set, ys AS y_set, xp AS x_id, rank() OVER w AS rnk, dense_rank() OVER w AS dense, ntile(4) OVER (PARTITION BY xs, ys ORDER BY nn DESC, xp) AS quarter, round(percent_rank() OVER w, 6) AS share FROM nn WINDOW w AS (PARTITION BY xs, ys ORDER BY nn DESC)")
def _(spark, sf):
    from pyspark.sql.window import Window

    x = P.events(spark, sf)
    w = Window.partitionBy("x_set", "y_set").orderBy(F.desc("nn"))
    near = basic.nearest_by_force(x, x, _pairs(x, 5))
    return rounded(near.select("x_set", "y_set", "x_id", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(w.orderBy(F.desc("nn"), "x_id")).alias("quarter"), F.percent_rank().over(w).alias("share")), "share")


@query("polylines_both_sides")
def _(spark, sf):
    x = P.conversations(spark, sf)
    return rounded(directed_polylines(x, _pairs(x)), "h")


@query("polyline_distance", O.to_polyline(_EV, O.listed(20)))
def _(spark, sf):
    x = P.events(spark, sf)
    a, b, keys = frontier.grouped(x, _pairs(x, 20))
    return rounded(relational.directed_to_polyline(a, b).join(keys, "set_id").select("x_set", "y_set", "h"), "h")


@query("directed_in_sql", f"WITH p AS ({_EV}), nn AS (SELECT x.p, min({O.dist()}) AS nn FROM p x JOIN p y ON x.s = 1 AND y.s = 2 GROUP BY 1) SELECT round(max(nn), 6) AS h FROM nn")
def _(spark, sf):
    from setdist.sql import directed_sql, register

    register(spark, P.events(spark, sf))
    return rounded(spark.sql(directed_sql("1", "2")), "h")


_FLAGGED = """SELECT concat(x_set, '-', y_set) AS g, 0 AS side, c0, c1 FROM listed JOIN points ON x_set = set_id
UNION ALL SELECT concat(x_set, '-', y_set), 1, c0, c1 FROM listed JOIN points ON y_set = set_id"""
_FLAGGED_SQL = O.nearest(_EV, O.listed(5)) + " SELECT concat(xs, '-', ys) AS g, round(max(nn), 6) AS h FROM nn GROUP BY 1"


@query("udtf_hausdorff", _FLAGGED_SQL)
def _(spark, sf):
    from setdist.functions.tables import register_tables

    register_tables(spark)
    P.events(spark, sf).createOrReplaceTempView("points")
    _pairs(P.events(spark, sf), 5).createOrReplaceTempView("listed")
    return rounded(spark.sql(f"SELECT * FROM hausdorff_rows(TABLE({_FLAGGED}) PARTITION BY g)"), "h")


@query("udaf_hausdorff", _FLAGGED_SQL)
def _(spark, sf):
    from setdist.functions.tables import h_of_flagged

    P.events(spark, sf).createOrReplaceTempView("points")
    _pairs(P.events(spark, sf), 5).createOrReplaceTempView("listed")
    return rounded(spark.sql(_FLAGGED).groupBy("g").agg(h_of_flagged(spark)("c0", "c1", "side").alias("h")), "h")


def _measured(metric: str):
    text = {"l1": "abs(x.c0 - y.c0) + abs(x.c1 - y.c1)", "linf": "greatest(abs(x.c0 - y.c0), abs(x.c1 - y.c1))", "sq_l2": "(x.c0 - y.c0) * (x.c0 - y.c0) + (x.c1 - y.c1) * (x.c1 - y.c1)"}[metric]

    def run(spark, sf):
        x = P.events(spark, sf)
        return rounded(basic.brute_directed(x, x, _pairs(x), metric), "h")

    query(f"directed_{metric}", O.directed(_EV, _LISTED, metric=text))(run)


for _name in ("l1", "linf", "sq_l2"):
    _measured(_name)


# measures and generated data: rows only

@query("cost_report")
def _(spark, sf):
    x = P.lineitem_by_supplier(spark, sf)
    return cost_report(x, x, _pairs(x, 20))


@query("tree_nodes")
def _(spark, sf):
    return tree_nodes(P.events(spark, sf))


@query("trajgen_paths")
def _(spark, sf):
    return along(P.events(spark, sf), 400)


@query("trajgen_costs")
def _(spark, sf):
    x = Scratch(spark, "paths").put(along(P.events(spark, sf), 400), "paths")
    return cost_report(x, x, _pairs(x, 12))


# streams: each is run over what is there, so the results are those of a batch

def _stream(spark, sf):
    return live.event_stream(spark, f"{sf}/events.parquet")


@query("stream_running_h", f"WITH p AS ({_EV}), nn AS (SELECT x.s, x.p, min({O.dist()}) AS nn FROM p x JOIN p y ON y.s = {QUERY} GROUP BY 1, 2) SELECT s AS set_id, round(max(nn), 6) AS h, count(*) AS n FROM nn GROUP BY 1")
def _(spark, sf):
    fixed = _one(P.events(spark, sf), QUERY)
    name = f"running_{uuid.uuid4().hex}"
    return rounded(live.to_files(live.running_h(_stream(spark, sf).drop("ts"), fixed), name, "complete"), "h")


@query("stream_stateful_h", f"WITH p AS ({_EV}), nn AS (SELECT x.s, x.p, min({O.dist()}) AS nn FROM p x JOIN p y ON y.s = {QUERY} GROUP BY 1, 2) SELECT s AS set_id, round(max(nn), 6) AS h, count(*) AS n FROM nn GROUP BY 1")
def _(spark, sf):
    key, store = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(key)
    spark.conf.set(key, store)
    try:
        rows = live.to_files(live.stateful_h(_stream(spark, sf).drop("ts"), _one(P.events(spark, sf), QUERY)), f"state_{uuid.uuid4().hex}", "update")
    finally:
        spark.conf.set(key, before)
    return rounded(rows.groupBy("set_id").agg(F.max("h").alias("h"), F.max("n").alias("n")), "h")


@query("stream_windowed_boxes", f"""WITH p AS ({_EV}), late AS (SELECT max(ts) - INTERVAL 1 DAY AS mark FROM p)
SELECT date_trunc('day', ts) AS start, date_trunc('day', ts) + INTERVAL 1 DAY AS "end", s AS set_id, round(min(c0), 6) AS lo0, round(max(c0), 6) AS hi0, min(c1) AS lo1, max(c1) AS hi1, count(*) AS n
FROM p, late GROUP BY 1, 2, 3, mark HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= mark""")
def _(spark, sf):
    rows = _stream_boxes(spark, sf)
    return rounded(rows.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end")}), "lo0", "hi0")


def _stream_boxes(spark, sf):
    return live.to_files(live.windowed_boxes(_stream(spark, sf)), f"boxes_{uuid.uuid4().hex}", "append")


@query("stream_sessions", f"""WITH p AS ({_EV}), late AS (SELECT max(ts) - INTERVAL 1 DAY AS mark FROM p),
n AS (SELECT *, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM p WINDOW w AS (PARTITION BY s ORDER BY ts)),
g AS (SELECT *, sum(new) OVER (PARTITION BY s ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM n)
SELECT min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS "end", s AS set_id, min(c1) AS lo1, max(c1) AS hi1, count(*) AS n FROM g, late GROUP BY s, k, mark HAVING max(ts) + INTERVAL 6 HOUR <= mark""")
def _(spark, sf):
    rows = _stream_sessions(spark, sf)
    return rows.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end")})


def _stream_sessions(spark, sf):
    return live.to_files(live.sessions(_stream(spark, sf)), f"sessions_{uuid.uuid4().hex}", "append")


@query("stream_once_each", "SELECT event_id AS pt_id FROM events")
def _(spark, sf):
    return live.to_files(live.once_each(_stream(spark, sf)).select("pt_id"), f"once_{uuid.uuid4().hex}", "append")
