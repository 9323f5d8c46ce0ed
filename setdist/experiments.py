"""The experiments on costs: sizes of X and of Y, the number of results of a search, overlap, pruning."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from setdist.functions import boxes as B
from setdist.intask import collection, searches
from setdist.intask.collection import BoxTree
from setdist.intask.tree import Costs, Tree
from setdist.operators.basic import box_pairs, set_boxes
from setdist.operators.pairwise import COSTS, pairwise
from setdist.runtime import Scratch, ship_package
from setdist.sources.points import coords, dims

SIZES, FIXED, KS = (400, 800, 1200, 1600, 2000), 2000, (1, 5, 10, 20, 50)
#: Fan-out of the experiments' trees, kept low as for trees in memory.
LOW_FANOUT = 6
#: Points of a collection that one task may search; larger ones go by plans.search.
MAX_COLLECTION = 8_000_000
#: Pairs of points that an array step compares, and sets whose costs are found together.
STEP_PAIRS, TOGETHER = 1 << 18, 512
#: Points of the sets whose trees a worker keeps.
KEPT_POINTS = 400_000
_NAMES = [c.split()[0] for c in COSTS.split(", ")]


def at_sizes(points: DataFrame, sizes=SIZES) -> DataFrame:
    """The sets at several resolutions, as sets of their own: set_id is `size/set`. One numbering serves all."""
    w = Window.partitionBy("set_id")
    ranked = points.withColumn("_r", F.row_number().over(w.orderBy("pt_id"))).withColumn("_n", F.count("*").over(w))
    each = ranked.withColumn("_size", F.explode(F.array(*map(F.lit, sizes))))
    step = lambda r: F.floor(r * F.col("_size").cast("long") / F.col("_n"))
    kept = each.filter((F.col("_n") <= F.col("_size")) | (step(F.col("_r")) > step(F.col("_r") - 1)))
    return kept.withColumn("set_id", F.concat_ws("/", F.col("_size").cast("string"), F.col("set_id").cast("string"))).drop("_r", "_n", "_size")


def sweep(points: DataFrame, pairs: DataFrame, vary: str = "x", sizes=SIZES, fixed: int = FIXED, methods=searches.METHODS, fanout: int = LOW_FANOUT) -> DataFrame:
    """size, method, x_set, y_set, h and the costs of each pair, with one side at each of `sizes` points and the
    other at `fixed`. All sizes of a method are one pass; the resampled sets are written once."""
    scratch = Scratch(points.sparkSession, "sweep")
    sized = scratch.put(at_sizes(points, sorted({*sizes, fixed})), "sized")
    name = lambda size, c: F.concat_ws("/", size.cast("string"), F.col(c).cast("string"))
    each = pairs.withColumn("size", F.explode(F.array(*map(F.lit, sizes))))
    x, y = (F.col("size"), F.lit(fixed)) if vary == "x" else (F.lit(fixed), F.col("size"))
    keyed = scratch.put(each.select("size", F.col("x_set").alias("xs"), F.col("y_set").alias("ys"), name(x, "x_set").alias("x_set"), name(y, "y_set").alias("y_set")), "pairs")
    out = None
    for m in methods:
        one = pairwise(sized, sized, keyed.select("x_set", "y_set"), m, fanout=fanout, costs=True)
        one = keyed.join(one, ["x_set", "y_set"]).select("size", F.lit(m).alias("method"), F.col("xs").alias("x_set"), F.col("ys").alias("y_set"), "h", *_NAMES)
        out = one if out is None else out.unionByName(one)
    return out


def means(costs: DataFrame, *by: str) -> DataFrame:
    """Of each group: pairs, the mean distance and the mean costs a pair."""
    return costs.groupBy(*by).agg(F.count("*").alias("pairs"), F.avg("h").alias("h"), *[F.avg(c).alias(c) for c in _NAMES])


#: The collection that a worker's last search was over, by the search's own name.
_held: dict[str, _Collection] = {}


class _Collection:
    """Sets by name with their boxes, and trees of some of them. `ids` and `points` are in order of set_id and pt_id."""

    def __init__(self, ids: np.ndarray, points: np.ndarray, fanout: int):
        self.points, self.fanout = points, fanout
        self.cuts = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]][: len(ids)])
        self.names = ids[self.cuts].tolist()
        self.at = {k: n for n, k in enumerate(self.names)}
        self.ends = np.r_[self.cuts[1:], len(ids)]
        if self.names:
            self.lo, self.hi = np.minimum.reduceat(self.points, self.cuts), np.maximum.reduceat(self.points, self.cuts)
        self.trees, self.kept = {}, 0

    def tree(self, at: int) -> Tree:
        if (got := self.trees.get(at)) is None:
            got = Tree(self.points[self.cuts[at] : self.ends[at]], self.fanout)
            if self.kept + got.n > KEPT_POINTS:
                self.trees, self.kept = {}, 0
            self.trees[at] = got
            self.kept += got.n
        return got

    def within(self, q: np.ndarray, some: np.ndarray, most: float, mode: str) -> np.ndarray:
        """Squared distances of q to some of the sets, in array steps; what is over `most` (squared) may be less than it is."""
        out = np.zeros(len(some))
        sizes = self.ends[some] - self.cuts[some]
        ends = np.cumsum(sizes)
        k = 0
        while k < len(some):
            n = max(1, int(np.searchsorted(ends, (ends[k - 1] if k else 0) + STEP_PAIRS // len(q), side="right")) - k)
            cut = sizes[k : k + n]
            starts = np.cumsum(cut) - cut
            y = self.points[np.arange(cut.sum()) + np.repeat(self.cuts[some[k : k + n]] - starts, cut)]
            if len(q) * len(y) > 2 * STEP_PAIRS:  # one large set
                there = searches.A.brute(q, y).max() if mode != "to" else 0.0
                out[k] = max(there, searches.A.brute(y, q).max() if mode != "from" and there <= most else 0.0)
            else:
                d2 = np.square(q[:, :1] - y[:, 0])
                for i in range(1, q.shape[1]):
                    d2 += np.square(q[:, i : i + 1] - y[:, i])
                there = np.minimum.reduceat(d2, starts, axis=1).max(0) if mode != "to" else 0.0
                out[k : k + n] = np.maximum(there, np.maximum.reduceat(d2.min(0), starts) if mode != "from" else 0.0)
            k += n
        return out


class _Search:
    """A query, the index over the other sets of the collection, and what their distances cost by each method, as far as asked for."""

    def __init__(self, held: _Collection, query, methods, mode: str, estimator: str):
        self.held, self.own, self.methods, self.mode, self.estimator = held, held.at[query], list(methods), mode, estimator
        self.others = np.delete(np.arange(len(held.names)), self.own)
        self.known: dict[int, tuple[list[float], np.ndarray]] = {}
        if len(self.others):
            self.q, self.index = held.tree(self.own), BoxTree(held.lo[self.others], held.hi[self.others], held.fanout)
            self.keys = collection.bounds_of(self.q, self.index, mode, estimator)

    def needed(self, k: int) -> np.ndarray:
        """Numbers of the sets that a search for the k best compares: those whose bound is not over the k-th distance."""
        n, held = self.index.n, self.held
        order = np.argsort(self.keys[:n], kind="stable")
        at, keys = self.index.ids[order], self.keys[order]
        best, looked, size, bar = np.empty(0), 0, max(64, 2 * k), np.inf
        while looked < n and keys[looked] <= bar:
            stop = min(n, looked + size, int(np.searchsorted(keys, bar, side="right")))
            found = held.within(held.points[held.cuts[self.own] : held.ends[self.own]], self.others[at[looked:stop]], bar * bar, self.mode)
            best = np.sort(np.r_[best, found])[:k]
            bar = np.sqrt(best[-1]) * (1 + 1e-9) if len(best) == k else np.inf
            looked, size = stop, 2 * size
        return at[: int(np.searchsorted(keys[:looked], bar, side="right"))]

    def compare(self, some: list[int]) -> None:
        some = [at for at in some if at not in self.known]
        for k in range(0, len(some), TOGETHER):
            part = some[k : k + TOGETHER]
            got = collection.distances_to(self.q, [self.held.tree(self.others[at]) for at in part], self.mode, self.methods)
            for at, found in zip(part, got, strict=True):
                self.known[at] = [found[m][0] for m in self.methods], np.array([[getattr(found[m][1], name) for name in _NAMES] for m in self.methods])

    def rows(self, name, ks) -> list[dict]:
        """The costs of all methods up to each of `ks`. Methods that find the same distances go through the index alike."""
        out, left = [], list(range(len(self.methods)))
        while left:
            c, lead, alike, spent, rows = Costs(), left[0], set(left), np.zeros((len(self.methods), len(_NAMES))), []

            def measure(at, lead=lead, alike=alike, spent=spent):
                self.compare([at])
                dists, costs = self.known[at]
                alike.difference_update([m for m in alike if dists[m] != dists[lead]])
                spent += costs
                return dists[lead]

            for n, (_, dist) in enumerate(collection.browse_index(self.q, self.index, measure, self.mode, self.estimator, c, self.keys), 1):
                if n in ks:
                    rows.append((n, c.evaluated, dist, spent + [getattr(c, x) for x in _NAMES]))
                if n >= max(ks):
                    break
            for m in [m for m in left if m in alike]:
                for n, evaluated, dist, costs in rows:
                    counts = {x: v if x == "millis" else int(v) for x, v in zip(_NAMES, costs[m].tolist(), strict=True)}
                    out.append({"query": name, "method": self.methods[m], "k": n, "evaluated": evaluated, "total": len(self.others), "dist": dist, **counts})
            left = [m for m in left if m not in alike]
        return out


def search_costs(queries: DataFrame, data: DataFrame, mode: str = "sym", ks=KS, methods=searches.METHODS, fanout: int = LOW_FANOUT, estimator: str = "face", limit: int = MAX_COLLECTION) -> DataFrame:
    """query, method, k, evaluated, total, dist (the k-th) and the costs up to the k-th result, of the incremental
    search with one queue. A task runs some queries and holds the whole collection, whose size is checked first; a set
    never is its own result. The methods of a query share its index, and the sets that the search will ask for are known
    from their bounds and the k-th distance, so they are compared together by all methods; what these share counts for each.
    Of fewer queries than tasks each set that is asked for is dealt by itself, and a query's costs are put together after."""
    spark, names, methods = data.sparkSession, coords(dims(data)), list(methods)
    ship_package(spark)
    if (n := data.count()) > limit:
        raise ValueError(f"the collection has {n} points and a task may hold {limit}; use plans.search.traj_search")
    kind = data.schema["set_id"].dataType.simpleString()
    # at most `limit` points, in order, and without the numbers that made the order
    table = data.select("set_id", "pt_id", *names).orderBy("set_id", "pt_id", *names).drop("pt_id").toArrow()
    ids = table.column("set_id").to_numpy()
    shared = spark.sparkContext.broadcast((ids, np.stack([table.column(c).to_numpy() for c in names], 1) if len(ids) else np.empty((0, len(names)))))
    del table, ids
    run_id = uuid.uuid4().hex

    def collected() -> _Collection:
        if run_id not in _held:
            _held.clear()
            _held[run_id] = _Collection(*shared.value, fanout)
        return _held[run_id]

    def searched(query) -> _Search:
        return _Search(collected(), query, methods, mode, estimator)

    columns = ["query", "method", "k", "evaluated", "total", "dist", *_NAMES]
    out_kinds = f"query {kind}, method string, k int, evaluated long, total long, dist double, {COSTS}"

    def run(batches):
        for batch in batches:
            rows = []
            for query in batch["query"]:
                one = searched(query)
                if len(one.others):
                    one.compare(one.needed(max(ks)).tolist())
                    rows += one.rows(query, ks)
            yield pd.DataFrame(rows, columns=columns)

    jobs = queries.select(F.col("set_id").alias("query")).distinct()
    count, tasks = jobs.count(), spark.sparkContext.defaultParallelism
    # one task has the ids of queries only, so that they are dealt evenly
    dealt = lambda rows, n: rows.coalesce(1).repartition(max(1, min(n, 8 * tasks)))
    if count >= tasks:
        return dealt(jobs, count).mapInPandas(run, out_kinds)

    def asked(batches):
        for batch in batches:
            for query in batch["query"]:
                one = searched(query)
                at = one.needed(max(ks)) if len(one.others) else np.empty(0, int)
                yield pd.DataFrame({"query": [query] * len(at), "at": at})

    def compared(batches):
        for batch in batches:
            for query, part in batch.groupby("query", sort=False):
                one = searched(query)
                for at in part["at"].tolist():
                    one.compare([at])
                    dists, costs = one.known.pop(at)
                    yield pd.DataFrame({"query": [query], "at": [at], "dists": [dists], "costs": [costs.ravel().tolist()]})

    def joined(rows: pd.DataFrame) -> pd.DataFrame:
        one = searched(rows["query"].iloc[0])
        one.known = {at: (list(dists), np.array(costs).reshape(len(methods), -1)) for at, dists, costs in zip(rows["at"], rows["dists"], rows["costs"], strict=True)}
        return pd.DataFrame(one.rows(rows["query"].iloc[0], ks), columns=columns)

    scratch = Scratch(spark, "searches")
    pairs = scratch.put(dealt(jobs, count).mapInPandas(asked, f"query {kind}, at long"), "asked")
    each = scratch.put(dealt(pairs, max(1, pairs.count())).mapInPandas(compared, f"query {kind}, at long, dists array<double>, costs array<double>"), "compared")
    return each.groupBy("query").applyInPandas(joined, out_kinds)


def overlap_quartiles(points: DataFrame, pairs: DataFrame, methods=searches.METHODS, fanout: int = LOW_FANOUT) -> DataFrame:
    """quarter, method, pairs, overlap and mean costs: pairs by the share of the joint box of both sets that their
    boxes have in common (1: the least), since the gain of the searches on X goes as sets get close."""
    scratch, d = Scratch(points.sparkSession, "overlap"), dims(points)
    a, b = B.box("a", d), B.box("b", d)
    common, joint = F.lit(1.0), F.lit(1.0)
    for i in range(d):
        common = common * F.greatest(F.lit(0.0), F.least(a[1][i], b[1][i]) - F.greatest(a[0][i], b[0][i]))
        joint = joint * F.greatest(F.lit(1e-300), F.greatest(a[1][i], b[1][i]) - F.least(a[0][i], b[0][i]))
    shares = box_pairs(set_boxes(points).drop("n"), pairs).select("x_set", "y_set", (common / joint).alias("overlap"))
    # as many rows as pairs are listed
    ranked = scratch.put(shares.withColumn("quarter", F.ntile(4).over(Window.orderBy("overlap", "x_set", "y_set"))), "quarters")
    out = None
    for m in methods:
        one = pairwise(points, points, pairs, m, fanout=fanout, costs=True).join(ranked, ["x_set", "y_set"]).withColumn("method", F.lit(m))
        one = one.groupBy("quarter", "method").agg(F.count("*").alias("pairs"), F.avg("overlap").alias("overlap"), F.avg("h").alias("h"), *[F.avg(c).alias(c) for c in _NAMES])
        out = one if out is None else out.unionByName(one)
    return out


def pruned_share(costs: DataFrame, *by: str) -> DataFrame:
    """Of searches: the mean share of sets whose distance was not taken."""
    return costs.groupBy(*by).agg(F.count("*").alias("searches"), F.avg(1 - F.col("evaluated") / F.greatest(F.col("total"), F.lit(1))).alias("pruned"))

