"""Search for the sets most like a query: boxes of all sets, exact distances for few of them."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from setdist.functions import boxes as B
from setdist.intask.collection import MODES, distance, set_bound2
from setdist.intask.tree import Costs, Tree
from setdist.operators.basic import set_boxes
from setdist.operators.pairwise import MAX_GROUP_POINTS, check_sizes
from setdist.plans import frontier
from setdist.runtime import Scratch, ship_package
from setdist.sources.points import coords, dims

#: Pairs of points of two sets up to which all of them are the cheapest way.
PLAIN_PAIRS = 1_000_000
#: Sets that the join of many queries compares at once.
FIRST = 64


def mode_bound2(q: B.Box, s: B.Box, mode: str, estimator: str = "face") -> Column:
    """A squared lower bound of the mode's distance between two sets with tight boxes."""
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    if estimator == "none":
        return F.lit(0.0)
    if estimator == "gap":
        return B.rect_gap2(q, s)
    there, back = B.rect_lb2(q, s), B.rect_lb2(s, q)
    return {"from": there, "to": back}.get(mode, F.greatest(there, back))


@dataclass
class Report:
    """How many sets there are, how many were read, and how many of those a few points ruled out."""

    total: int = 0
    evaluated: int = 0
    abandoned: int = 0


def sampled_bound(q, points, mode: str, size: int = 16) -> float:
    """A lower bound of the mode's distance: the exact one of evenly chosen points of each side."""
    import numpy as np

    from setdist.functions import arrays as A

    some = lambda x: x[:: max(1, len(x) // size)]
    there = A.brute(some(q), points).max() if mode != "to" else 0.0
    back = A.brute(some(points), q).max() if mode != "from" else 0.0
    return float(np.sqrt(max(there, back)))


class Searcher:
    """One query against a collection. Boxes with lower bounds are written once. For the k best the next sets by bound
    are compared exactly, one set a task, and their k-th distance is the ceiling of one pass over all that are
    left under it, so the collection is read twice. Browsing without k takes batches of a fixed size. The
    query's points are held by the driver and the tasks; if it or a set has more than `limit` points, the
    frontier compares instead and nothing is held. method "auto" takes every pair of points of small sets, in
    array steps, and opens the trees of larger ones."""

    def __init__(self, query: DataFrame, data: DataFrame, mode: str = "sym", method: str = "auto", estimator: str = "face", batch: int = 64, limit: int = MAX_GROUP_POINTS):
        self.spark, self.d, self.mode, self.method, self.batch, self.data = data.sparkSession, dims(data), mode, method, batch, data
        ship_package(self.spark)
        self.report, self.known, names, self.ceiling = Report(), None, coords(self.d), float("inf")
        self.points = query.select("pt_id", *names)
        held = self.points.orderBy("pt_id", *names).limit(limit + 1).collect()
        if not held:
            return
        self.large = len(held) > limit or (data.groupBy("set_id").count().agg(F.max("count").alias("n")).first()["n"] or 0) > limit
        self.query = [] if self.large else [[float(r[c]) for c in names] for r in held]
        ends = self.points.agg(*B.box_aggregates(self.d)).first()
        q = ([F.lit(ends[f"lo{i}"]) for i in range(self.d)], [F.lit(ends[f"hi{i}"]) for i in range(self.d)])
        bound = mode_bound2(q, B.box("", self.d), mode, estimator)
        self.known = Scratch(self.spark, "search").put(set_boxes(data).select("set_id", F.sqrt(bound).alias("lb")), "bounds")

    def compared(self, some: DataFrame) -> DataFrame:
        """set_id, dist of the sets in `some` (set_id)."""
        rest = self.data.join(some, "set_id", "left_semi")
        if self.large:
            q = some.crossJoin(self.points).select("set_id", "pt_id", *coords(self.d))
            parts = ([frontier.directed(q, rest)] if self.mode != "to" else []) + ([frontier.directed(rest, q)] if self.mode != "from" else [])
            both = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
            return both.groupBy("set_id").agg(F.max("h").alias("dist"))
        key, names = self.data.schema["set_id"].dataType.simpleString(), coords(self.d)
        query, mode, method, ceiling = self.query, self.mode, self.method, self.ceiling

        def compare(rows):
            import numpy as np

            from setdist.functions import arrays as A

            points, q = rows.sort_values(["pt_id", *names])[names].to_numpy(float), np.array(query)
            if method == "auto" and len(points) * len(q) <= PLAIN_PAIRS:
                there = A.brute(q, points).max() if mode != "to" else 0.0
                back = A.brute(points, q).max() if mode != "from" else 0.0
                return pd.DataFrame({"set_id": [rows["set_id"].iloc[0]], "dist": [float(np.sqrt(max(there, back)))]})
            if ceiling < float("inf") and sampled_bound(q, points, mode) > ceiling * (1 + 1e-12):
                return pd.DataFrame({"set_id": [rows["set_id"].iloc[0]], "dist": [float("inf")]})
            return pd.DataFrame({"set_id": [rows["set_id"].iloc[0]], "dist": [distance(Tree(q), Tree(points), mode, "inc_gap" if method == "auto" else method, Costs())]})

        return rest.groupBy("set_id").applyInPandas(compare, f"set_id {key}, dist double")

    def exact(self, ids: list) -> list[tuple]:
        """(set_id, distance) of the named sets, as many as a step takes, less those over the ceiling."""
        key = self.data.schema["set_id"].dataType.simpleString()
        got = self.compared(F.broadcast(self.spark.createDataFrame([(i,) for i in ids], f"set_id {key}"))).collect()
        self.report.evaluated += len(got)
        found = [(r["set_id"], r["dist"]) for r in got if r["dist"] < float("inf")]
        self.report.abandoned += len(got) - len(found)
        return found

    def steps(self) -> Iterator[tuple[list[tuple], float]]:
        """Batches of exact results with the least bound not looked at yet (infinite at the end)."""
        if self.known is None:
            return
        self.report.total = self.known.count()
        last, size = None, self.batch
        while True:
            left = self.known if last is None else self.known.filter((F.col("lb") > last[1]) | ((F.col("lb") == last[1]) & (F.col("set_id") > F.lit(last[0]))))
            rows = left.orderBy("lb", "set_id").limit(size + 1).collect()
            if not rows:
                return
            now, rest = rows[:size], rows[size:]
            last = (now[-1]["set_id"], now[-1]["lb"])
            yield self.exact([r["set_id"] for r in now]), rest[0]["lb"] if rest else float("inf")
            if not rest:
                return

    def best(self, k: int) -> list[tuple]:
        """The k nearest as (set_id, distance), equals by set_id. Twice `batch` rows, or k, come to the driver."""
        if self.known is None:
            return []
        self.report.total = self.known.count()
        first = self.known.orderBy("lb", "set_id").limit(max(self.batch, k)).collect()
        found = self.exact([r["set_id"] for r in first]) if first else []
        found = sorted(((dist, i) for i, dist in found))[:k]
        self.ceiling = found[-1][0] if len(found) == k else float("inf")
        if len(first) == self.report.total:
            return [(i, dist) for dist, i in found]
        last = first[-1]
        after = (F.col("lb") > last["lb"]) | ((F.col("lb") == last["lb"]) & (F.col("set_id") > F.lit(last["set_id"])))
        rest = self.known.filter(after & (F.col("lb") <= self.ceiling * (1 + 1e-12))).select("set_id")
        got = Scratch(self.spark, "search").put(self.compared(rest), "rest")
        tally = got.agg(F.count("*").alias("n"), F.count(F.when(F.col("dist") == float("inf"), 1)).alias("gone")).first()
        self.report.evaluated += tally["n"]
        self.report.abandoned += tally["gone"]
        near = got.filter(F.col("dist") < float("inf")).orderBy("dist", "set_id").limit(k).collect()
        return [(i, dist) for dist, i in sorted([*found, *((r["dist"], r["set_id"]) for r in near)])[:k]]

    def browse(self) -> Iterator[tuple]:
        """(set_id, distance) in increasing distance, equals by set_id, each once it is certain."""
        held: list = []
        for found, least in self.steps():
            for i, dist in found:
                heapq.heappush(held, (dist, i))
            while held and held[0][0] < least:
                dist, i = heapq.heappop(held)
                yield i, dist
        while held:
            dist, i = heapq.heappop(held)
            yield i, dist


def traj_iter(query: DataFrame, data: DataFrame, mode: str = "sym", **options) -> Iterator[tuple]:
    return Searcher(query, data, mode, **options).browse()


def _result(data: DataFrame, rows: list[tuple]) -> DataFrame:
    key = data.schema["set_id"].dataType.simpleString()
    return data.sparkSession.createDataFrame([(n, i, dist) for n, (i, dist) in enumerate(rows, 1)], f"rank int, set_id {key}, dist double")


def traj_search(query: DataFrame, data: DataFrame, mode: str = "sym", k: int = 10, report: Report | None = None, **options) -> DataFrame:
    """rank, set_id, dist of the k sets at the least distance: from the query, to it, or both."""
    s = Searcher(query, data, mode, **options)
    rows = s.best(k)
    if report is not None:
        report.total, report.evaluated, report.abandoned = s.report.total, s.report.evaluated, s.report.abandoned
    return _result(data, rows)


def traj_range(query: DataFrame, data: DataFrame, mode: str = "sym", eps: float = 1.0, **options) -> DataFrame:
    """set_id, dist of all sets within eps. Bounds rule out sets, the rest are compared in their tasks."""
    s = Searcher(query, data, mode, **options)
    if s.known is None:
        return _result(data, []).select("set_id", "dist")
    return s.compared(s.known.filter(F.col("lb") <= eps).select("set_id")).filter(F.col("dist") <= eps)


class _Side:
    """Sets of a block in order of their ids: points, where each set begins and ends, boxes."""

    def __init__(self, rows: pd.DataFrame, names: list[str]):
        rows = rows.sort_values("set_id")
        ids, self.points = rows["set_id"].to_numpy(), rows[names].to_numpy(float)
        self.first = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]][: len(ids)])
        self.last, self.ids = np.r_[self.first[1:], len(ids)], ids[self.first]
        if len(ids):
            self.lo, self.hi = np.minimum.reduceat(self.points, self.first), np.maximum.reduceat(self.points, self.first)


def _to_sets(q: np.ndarray, side: _Side, some: np.ndarray, mode: str, method: str) -> np.ndarray:
    """Distances of one set to some of a block: every pair of points in array steps, trees where those are too many."""
    out, sizes, k = np.empty(len(some)), side.last[some] - side.first[some], 0
    while k < len(some):
        n = max(1, int(np.searchsorted(np.cumsum(sizes[k:]), PLAIN_PAIRS // len(q), side="right")))
        part, cut = some[k : k + n], sizes[k : k + n]
        if len(q) * cut.sum() > PLAIN_PAIRS:
            out[k] = distance(Tree(q), Tree(side.points[side.first[part[0]] : side.last[part[0]]]), mode, method, Costs())
        else:
            starts = np.cumsum(cut) - cut
            y = side.points[np.arange(cut.sum()) + np.repeat(side.first[part] - starts, cut)]
            d2 = np.square(q[:, :1] - y[:, 0])
            for i in range(1, q.shape[1]):
                d2 += np.square(q[:, i : i + 1] - y[:, i])
            there = np.minimum.reduceat(d2, starts, axis=1).max(0) if mode != "to" else 0.0
            back = np.maximum.reduceat(d2.min(0), starts) if mode != "from" else 0.0
            out[k : k + n] = np.sqrt(np.maximum(there, back))
        k += n
    return out


def _block_best(x: _Side, y: _Side, mode: str, k: int, method: str) -> list[tuple]:
    """q, set, dist of the k best of a block for each of its queries. Sets of the least bounds come first, and what
    is over the k-th distance so far is left out."""
    found = []
    for n, own in enumerate(x.ids.tolist()):
        q = x.points[x.first[n] : x.last[n]]
        lb = np.sqrt(set_bound2(x.lo[n], x.hi[n], y.lo, y.hi, mode)) * (1 - 1e-12)
        lb[y.ids == own] = np.inf
        order = np.flatnonzero(lb < np.inf)
        if len(order) > FIRST:
            order = order[np.argpartition(lb[order], FIRST)]
        at, dist = np.empty(0, np.int64), np.empty(0)
        while len(order):
            now, order = order[:FIRST], order[FIRST:]
            at, dist = np.r_[at, now], np.r_[dist, _to_sets(q, y, now, mode, method)]
            best = np.lexsort((at, dist))[:k]
            at, dist = at[best], dist[best]
            if len(at) == k:
                order = order[lb[order] <= dist[-1]]
                order = order[np.argsort(lb[order])] if len(order) > FIRST else order
        found += [(own, i, d) for i, d in zip(y.ids[at].tolist(), dist.tolist(), strict=True)]
    return found


def traj_knn_join(queries: DataFrame, data: DataFrame, mode: str = "sym", k: int = 3, method: str = "inc_gap", limit: int = MAX_GROUP_POINTS) -> DataFrame:
    """q_id, rank, set_id, dist: the k best sets for each query set, itself left out. Sets are dealt to blocks, a task
    takes the k best of a block of sets for a block of queries, and the best of all blocks are left. Blocks are as many
    as keep two of them under `limit` points, as far as single sets allow; their sizes are checked."""
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    spark, names = data.sparkSession, coords(dims(data))
    ship_package(spark)
    check_sizes(queries, limit)
    if data is not queries:
        check_sizes(data, limit)
    count = data.count()
    across = max(1, -(-4 * count // limit))
    down = max(-(-4 * (count if data is queries else queries.count()) // limit), -(-4 * spark.sparkContext.defaultParallelism // across))
    block = lambda n: F.pmod(F.xxhash64("set_id"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    x = queries.select(block(down).alias("_i"), every(across).alias("_j"), F.lit(0).alias("_side"), "set_id", *names)
    y = data.select(every(down).alias("_i"), block(across).alias("_j"), F.lit(1).alias("_side"), "set_id", *names)
    key = data.schema["set_id"].dataType.simpleString()

    def compare(rows: pd.DataFrame) -> pd.DataFrame:
        if len(rows) > 2 * limit:
            raise ValueError(f"two blocks have {len(rows)} points; raise the limit")
        a, b = (_Side(rows[rows["_side"] == n], names) for n in (0, 1))
        return pd.DataFrame(_block_best(a, b, mode, k, method) if len(a.ids) and len(b.ids) else [], columns=["q_id", "set_id", "dist"])

    best = x.unionByName(y).groupBy("_i", "_j").applyInPandas(compare, f"q_id {key}, set_id {key}, dist double")
    w = Window.partitionBy("q_id").orderBy("dist", "set_id")
    return best.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select("q_id", "rank", "set_id", "dist")
