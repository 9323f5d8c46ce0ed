"""Listed pairs of sets, each compared in one task by a chosen search, with its costs."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setdist.intask import searches
from setdist.intask.tree import FANOUT, Costs, Tree
from setdist.runtime import Scratch, ship_package
from setdist.sources.points import coords, dims

#: Points of a set that one task may hold. Larger sets go by plans.frontier.
MAX_GROUP_POINTS = 200_000
#: Pairs of points that an array step compares, and blocks of sets a side that give the tasks of a plain comparison.
PLAIN_CELLS, PLAIN_BLOCKS = 1 << 20, 8
#: Points that a task holds which makes whole rows of distances, distances that it makes, and cells of its grid a coordinate.
MAX_ROWS_POINTS, ROW_CELLS, GRID = 4_000_000, 1 << 24, 32
COSTS = "nodes long, dists long, bound_evals long, pq_cmps long, sort_cmps long, pushes long, pops long, millis double"


def check_sizes(points: DataFrame, limit: int = MAX_GROUP_POINTS) -> None:
    most = points.groupBy("set_id").count().agg(F.max("count").alias("n")).first()["n"]
    if most is not None and most > limit:
        raise ValueError(f"a set has {most} points and a task may hold {limit}; use plans.frontier.directed")


def _sorted(rows: pd.DataFrame, names: list[str]) -> np.ndarray:
    return rows.sort_values(["pt_id", *names])[names].to_numpy(float)


def pairwise(x: DataFrame, y: DataFrame, pairs: DataFrame, method: str = "inc_gap", skip: int = 0, fanout: int = FANOUT, costs: bool = False, variant: str | None = None, limit: int = MAX_GROUP_POINTS, witness: bool = False, **options) -> DataFrame:
    """x_set, y_set, h for each of `pairs` (x_set, y_set), with the costs if asked for. `variant` asks
    for the symmetric distance. A pair with an empty side has no row; skip >= |X| gives null. With `witness`
    also x_id and y_id, the points that attain it.

    Both sides meet in one shuffle by pair, and no set is held by the driver. Sizes are
    checked first, since a task holds both sets of its pair."""
    spark, d = x.sparkSession, dims(x)
    ship_package(spark)
    check_sizes(x, limit)
    if y is not x:
        check_sizes(y, limit)
    names = coords(d)
    keys = ["x_set", "y_set"]
    side = lambda t, k, n: pairs.join(t.withColumnRenamed("set_id", k), k).select(*keys, F.lit(n).alias("_side"), "pt_id", *names)
    both = side(x, "x_set", 0).unionByName(side(y, "y_set", 1))

    def compare(key, rows):
        c = Costs()
        left, right = (rows[rows["_side"] == n].sort_values(["pt_id", *names]) for n in (0, 1))
        p, q = left[names].to_numpy(float), right[names].to_numpy(float)
        if not len(p) or not len(q):
            return pd.DataFrame(columns=[*keys, "h", *["x_id", "y_id"] * witness, *c.row()])
        if witness:
            h, i, j = searches.witnessed(p, q, method, skip, fanout, c, **options) or (None, None, None)
            ids = {"x_id": None if i is None else left["pt_id"].iloc[i], "y_id": None if j is None else right["pt_id"].iloc[j]}
            return pd.DataFrame([{"x_set": key[0], "y_set": key[1], "h": h, **ids, **c.row()}])
        h = searches.symmetric(Tree(p, fanout), Tree(q, fanout), method, variant, c) if variant else searches.directed(p, q, method, skip, fanout, c if costs or method != "cut" else None, **options)
        return pd.DataFrame([{"x_set": key[0], "y_set": key[1], "h": h, **c.row()}])

    kinds = {f.name: f.dataType.simpleString() for f in both.schema}
    out = both.groupBy(*keys).applyInPandas(compare, f"x_set {kinds['x_set']}, y_set {kinds['y_set']}, h double, {"x_id long, y_id long, " * witness}{COSTS}")
    return out if costs else out.select("x_set", "y_set", "h", *["x_id", "y_id"] * witness)


def cost_report(x: DataFrame, y: DataFrame, pairs: DataFrame, methods=searches.METHODS, fanout: int = FANOUT) -> DataFrame:
    """method, pairs, and mean costs a pair of each method on the same pairs, which are listed once. All sizes are
    checked, and the sets that are named are written once for all methods."""
    for side in (x,) if y is x else (x, y):
        check_sizes(side)
    scratch, out = Scratch(x.sparkSession, "report"), None
    pairs = scratch.put(pairs, "pairs")
    of = lambda side, c: scratch.put(side.join(F.broadcast(pairs.select(F.col(c).alias("set_id")).distinct()), "set_id", "left_semi"), c)
    x, y = of(x, "x_set"), of(y, "y_set")
    for m in methods:
        one = pairwise(x, y, pairs, m, fanout=fanout, costs=True)
        means = one.agg(F.count("*").alias("pairs"), *[F.avg(c.split()[0]).alias(c.split()[0]) for c in COSTS.split(", ")]).select(F.lit(m).alias("method"), "*")
        out = means if out is None else out.unionByName(means)
    return out


def tree_nodes(points: DataFrame, fanout: int = FANOUT, kind: str = "tiles") -> DataFrame:
    """set_id, node, level, first, last, lo and hi of every index node of each set's tree."""
    ship_package(points.sparkSession)
    check_sizes(points)
    names, key = coords(dims(points)), points.schema["set_id"].dataType.simpleString()

    def build(rows: pd.DataFrame) -> pd.DataFrame:
        t = Tree(_sorted(rows, names), fanout, kind)
        nodes = [n for n in range(len(t.level)) if t.level[n]]
        return pd.DataFrame({"set_id": [rows["set_id"].iloc[0]] * len(nodes), "node": nodes, "level": [t.level[n] for n in nodes], "first": [t.first[n] for n in nodes], "last": [t.last[n] for n in nodes], "lo": [t.lo[n].tolist() for n in nodes], "hi": [t.hi[n].tolist() for n in nodes]})

    return points.groupBy("set_id").applyInPandas(build, f"set_id {key}, node long, level int, first long, last long, lo array<double>, hi array<double>")


def _plain_block(rows: pd.DataFrame, names: list[str]) -> pd.DataFrame:
    """All ordered pairs of the sets of two sides, by every pair of their points in array steps."""
    (a, x, _), (b, y, yo) = ((part["set_id"].iloc[at].tolist(), part[names].to_numpy(float), at) for part, at in ((p, np.flatnonzero((p["set_id"] != p["set_id"].shift()).to_numpy())) for p in (rows[rows["_side"] == n].sort_values("set_id") for n in (0, 1))))
    owner = np.searchsorted(np.array(a, dtype=object), rows.loc[rows["_side"] == 0, "set_id"].sort_values().to_numpy(dtype=object)) if a else np.empty(0, int)
    h = np.zeros((len(a), len(b)))
    step = max(1, PLAIN_CELLS // max(1, len(y)))
    for k in range(0, len(x) if b else 0, step):
        part = x[k : k + step]
        d2 = np.square(part[:, :1] - y[:, 0])
        for i in range(1, len(names)):
            d2 += np.square(part[:, i : i + 1] - y[:, i])
        np.maximum.at(h, owner[k : k + step], np.minimum.reduceat(d2, yo, axis=1))
    left, right = np.repeat(np.array(a, dtype=object), len(b)), np.tile(np.array(b, dtype=object), len(a))
    found = pd.DataFrame({"x_set": left, "y_set": right, "h": np.sqrt(h).ravel()})
    return found[found["x_set"] != found["y_set"]]


def all_pairs_by_blocks(points: DataFrame, method: str = "inc_gap", limit: int = MAX_GROUP_POINTS, fanout: int = FANOUT) -> DataFrame:
    """x_set, y_set, h of all ordered pairs of different sets, by a search or, with "plain", by every pair of points. Sets are dealt to blocks and a task compares two
    blocks, so a set is copied once a block and not once a pair; each tree is built once a task. Blocks are as
    many as keep two of them under `limit` points, as far as single sets allow; their sizes are checked."""
    spark, names = points.sparkSession, coords(dims(points))
    ship_package(spark)
    sizes = points.groupBy("set_id").agg(F.count("*").alias("n")).agg(F.sum("n").alias("n"), F.max("n").alias("most"), F.count("*").alias("sets")).first()
    if not sizes["n"]:
        return points.select(F.col("set_id").alias("x_set"), F.col("set_id").alias("y_set"), F.lit(0.0).alias("h")).limit(0)
    if 2 * sizes["most"] > limit:
        raise ValueError(f"a set has {sizes['most']} points and a task may hold {limit} of two; use plans.frontier.directed_pairs")
    parallel = int(np.ceil(np.sqrt(spark.sparkContext.defaultParallelism)))
    blocks = min(int(sizes["sets"]), max(parallel, PLAIN_BLOCKS if method == "plain" else 1, int(np.ceil(4 * sizes["n"] / limit))))
    dealt = points.withColumn("_b", F.pmod(F.xxhash64("set_id"), F.lit(blocks)).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    x = dealt.select(F.col("_b").alias("_i"), every.alias("_j"), F.lit(0).alias("_side"), "set_id", "pt_id", *names)
    y = dealt.select(every.alias("_i"), F.col("_b").alias("_j"), F.lit(1).alias("_side"), "set_id", "pt_id", *names)
    key = points.schema["set_id"].dataType.simpleString()

    def compare(rows: pd.DataFrame) -> pd.DataFrame:
        if len(rows) > 2 * limit:
            raise ValueError(f"two blocks have {len(rows)} points; raise the limit or use plans.frontier.directed_pairs")
        if method == "plain":
            return _plain_block(rows, names)
        trees = [{k: searches.Tree(_sorted(part, names), fanout) for k, part in rows[rows["_side"] == n].groupby("set_id")} for n in (0, 1)]
        found = [(a, b, float(np.sqrt(searches.run(p, q, method)[0][0]))) for a, p in trees[0].items() for b, q in trees[1].items() if a != b]
        return pd.DataFrame(found, columns=["x_set", "y_set", "h"])

    return x.unionByName(y).groupBy("_i", "_j").applyInPandas(compare, f"x_set {key}, y_set {key}, h double")


class _Rows:
    """Sets in order of their ids, as points, where each begins and ends, and each point's cell of one grid over all."""

    def __init__(self, ids: np.ndarray, points: np.ndarray):
        self.points = points
        self.first = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]][: len(ids)])
        self.last, self.ids = np.r_[self.first[1:], len(ids)], ids[self.first]
        lo, span = points.min(0), np.maximum(np.ptp(points, axis=0), 1e-300)
        at = np.minimum((points - lo) / span * GRID, GRID - 1).astype(np.int64)
        used, self.cell = np.unique(at[:, 0] * GRID + at[:, 1], return_inverse=True)
        self.centres = lo + (np.stack([used // GRID, used % GRID], 1) + 0.5) * (span / GRID)
        self.off = np.sqrt(np.square(points - self.centres[self.cell]).sum(1)) * (1 + 1e-9)
        self.slack = 1e-9 * float(np.abs(points).max() + span.max())

    def to_each(self, first: int, last: int) -> np.ndarray:
        """Distances from sets `first` to `last` to every set. The distance of a cell's centre to Y bounds that of its points both
        ways, so of each X only the points that may be the farthest meet the points of Y."""
        a, b = self.first[first], self.last[last - 1]
        x, cell, starts = self.points[a:b], self.cell[a:b], self.first[first:last] - a
        owner = np.repeat(np.arange(last - first), np.diff(np.r_[starts, b - a]))
        used, cell = np.unique(cell, return_inverse=True)
        centres, off, out = self.centres[used], self.off[a:b], np.empty((last - first, len(self.ids)))
        for n in range(len(self.ids)):
            y = self.points[self.first[n] : self.last[n]]
            mid = np.sqrt(_nearest2(centres, y))[cell]
            bar = np.maximum.reduceat(mid - off, starts) - self.slack
            some = np.flatnonzero(mid + off >= bar[owner])
            mine = owner[some]
            cuts = np.searchsorted(mine, np.arange(last - first))
            out[:, n] = np.maximum.reduceat(_nearest2(x[some], y), cuts)
        return np.sqrt(out)


def _nearest2(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Squared distances of points of two coordinates to their nearest of y, in array steps that fit a cache."""
    out, step = np.empty(len(x)), max(1, (1 << 15) // len(y))
    for k in range(0, len(x), step):
        d2 = np.square(x[k : k + step, :1] - y[:, 0])
        d2 += np.square(x[k : k + step, 1:] - y[:, 1])
        out[k : k + step] = d2.min(1)
    return out


def rows_of_pairs(points: DataFrame, limit: int = MAX_ROWS_POINTS) -> DataFrame:
    """x_set and hs, the distances to every set in the order of their ids (null to itself), for points of two coordinates. Each task
    holds all points, whose number is checked, and makes whole rows for some sets, so no pair is shuffled."""
    spark, key = points.sparkSession, points.schema["set_id"].dataType.simpleString()
    ship_package(spark)
    if (n := points.count()) > limit:
        raise ValueError(f"the sets have {n} points and a task may hold {limit}; use all_pairs_by_blocks")
    # at most `limit` points
    table = points.select("set_id", "c0", "c1").orderBy("set_id", "c0", "c1").toArrow()
    ids = table.column("set_id").to_numpy(zero_copy_only=False)
    shared = spark.sparkContext.broadcast((ids, np.stack([table.column(c).to_numpy() for c in ("c0", "c1")], 1)))
    sets = int((ids[1:] != ids[:-1]).sum()) + 1 if n else 0
    tasks = min(sets, max(spark.sparkContext.defaultParallelism, -(-(sets**2) // ROW_CELLS)))

    def run(batches):
        held = None
        for batch in batches:
            for part in batch.column(0).to_pylist():
                held = held or _Rows(*shared.value)
                first, last = part * len(held.ids) // tasks, (part + 1) * len(held.ids) // tasks
                h = held.to_each(first, last)
                for k in range(first, last, 64):
                    some = h[k - first : min(last, k + 64) - first]
                    own = np.zeros(some.shape, bool)
                    own[np.arange(len(some)), np.arange(k, k + len(some))] = True
                    ends = pa.array(np.arange(len(some) + 1, dtype=np.int32) * len(held.ids))
                    yield pa.RecordBatch.from_arrays([pa.array(held.ids[k : k + len(some)].tolist()), pa.ListArray.from_arrays(ends, pa.array(some.ravel(), mask=own.ravel()))], names=["x_set", "hs"])

    return spark.range(0, tasks, 1, max(1, tasks)).mapInArrow(run, f"x_set {key}, hs array<double>")


def directed_polylines(points: DataFrame, pairs: DataFrame, limit: int = MAX_GROUP_POINTS) -> DataFrame:
    """x_set, y_set, h of listed pairs whose points, by pt_id, are the corners of polylines: every point of a
    segment of X counts, against the segments of Y."""
    from setdist.intask import polylines

    spark, names = points.sparkSession, coords(dims(points))
    ship_package(spark)
    check_sizes(points, limit)
    side = lambda k, n: pairs.join(points.withColumnRenamed("set_id", k), k).select("x_set", "y_set", F.lit(n).alias("_side"), "pt_id", *names)
    kinds = {f.name: f.dataType.simpleString() for f in pairs.schema}

    def compare(key, rows):
        h = polylines.directed(*(_sorted(rows[rows["_side"] == n], names) for n in (0, 1)))
        return pd.DataFrame([] if h is None else [{"x_set": key[0], "y_set": key[1], "h": h}], columns=["x_set", "y_set", "h"])

    both = side("x_set", 0).unionByName(side("y_set", 1))
    return both.groupBy("x_set", "y_set").applyInPandas(compare, f"x_set {kinds['x_set']}, y_set {kinds['y_set']}, h double")
