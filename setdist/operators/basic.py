"""Set boxes, brute force, partial distances and bounds: plans of built-in functions only."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from setdist.functions import boxes as B
from setdist.functions.metrics import between_points
from setdist.runtime import Scratch, partitions
from setdist.sources.points import dims

def set_boxes(points: DataFrame) -> DataFrame:
    """set_id, lo*, hi*, n: one partial and one final aggregate."""
    return points.groupBy("set_id").agg(*B.box_aggregates(dims(points)), F.count("*").alias("n"))


def renamed(points: DataFrame, side: str) -> DataFrame:
    """set_id, pt_id and coordinates with a prefix."""
    return points.select(*[F.col(c).alias(f"{side}_set" if c == "set_id" else f"{side}_id" if c == "pt_id" else f"{side}{c}") for c in points.columns])


def all_pairs(points: DataFrame) -> DataFrame:
    """Ordered pairs of different sets (x_set, y_set)."""
    ids = points.select("set_id").distinct()
    return ids.select(F.col("set_id").alias("x_set")).join(ids.select(F.col("set_id").alias("y_set")), F.col("x_set") != F.col("y_set"))


#: Factors and modulus of the hash that lists pairs; ids from which a product may not fit a long.
MIXED, MODULUS, WIDE = (7919, 104729), 1009, 1 << 45


def listed_pairs(points: DataFrame, count: int) -> DataFrame:
    """The first `count` ordered pairs of integer set ids by a hash that SQL engines share.

    Of ids that are not negative the hash goes by their remainders. How many ids have each (1,009 rows) tells the driver up to which
    hash `count` pairs are found, and only pairs of remainders up to that are joined: one in 1,009 of all if sets are many."""
    mixed = (F.col("x_set") * MIXED[0] + F.col("y_set") * MIXED[1]) % MODULUS
    first = lambda pairs: pairs.withColumn("_h", mixed).orderBy("_h", "x_set", "y_set").limit(count).drop("_h")
    if points.schema["set_id"].dataType.simpleString() not in ("int", "bigint"):
        return first(all_pairs(points))
    ids = points.select("set_id").filter("set_id is not null").distinct()
    seen = ids.groupBy(F.pmod("set_id", F.lit(MODULUS)).cast("int").alias("r")).agg(F.count("*").alias("n"), F.min("set_id").alias("lo"), F.max("set_id").alias("hi")).collect()
    if not seen or min(r["lo"] for r in seen) < 0 or max(r["hi"] for r in seen) >= WIDE:
        return first(all_pairs(points))
    n = np.zeros(MODULUS, np.int64)
    n[[r["r"] for r in seen]] = [r["n"] for r in seen]
    here = np.flatnonzero(n)
    hashes = (here[:, None] * MIXED[0] + here * MIXED[1]) % MODULUS
    many = n[here][:, None] * n[here] - np.diag(n[here])  # no set is listed with itself
    found = np.cumsum(np.bincount(hashes.ravel(), many.ravel(), MODULUS))
    a, b = np.nonzero((hashes <= int(np.searchsorted(found, count))) & (many > 0))
    spark = points.sparkSession
    classes = spark.createDataFrame(pa.table({"rx": here[a], "ry": here[b]}))
    side = lambda c, r: ids.select(F.col("set_id").alias(c), F.pmod("set_id", F.lit(MODULUS)).cast("long").alias(r))
    return first(side("x_set", "rx").join(F.broadcast(classes), "rx").join(side("y_set", "ry"), "ry").filter("x_set <> y_set").select("x_set", "y_set"))


def nearest_by_force(x: DataFrame, y: DataFrame, pairs: DataFrame | None = None, metric: str = "l2") -> DataFrame:
    """x_set, x_id, y_set, nn of every point of X to each set of Y, or to those `pairs` name."""
    d = dims(x)
    a, b = renamed(x, "x"), renamed(y, "y")
    joined = a.crossJoin(b) if pairs is None else a.join(pairs, "x_set").join(b, "y_set")
    apart = between_points(B.columns("xc", d), B.columns("yc", d), "sq_l2" if metric == "l2" else metric)
    near = joined.groupBy("x_set", "x_id", *[f"xc{i}" for i in range(d)], "y_set").agg(F.min(apart).alias("nn"))
    return near.select("x_set", "x_id", "y_set", (F.sqrt("nn") if metric == "l2" else F.col("nn")).alias("nn"))


def brute_directed(x: DataFrame, y: DataFrame, pairs: DataFrame | None = None, metric: str = "l2") -> DataFrame:
    """x_set, y_set, h by definition: every pair of points, the least of each, the greatest of those.
    Quadratic; the other plans and the tests are measured against it."""
    return nearest_by_force(x, y, pairs, metric).groupBy("x_set", "y_set").agg(F.max("nn").alias("h"))


def ranked_distances(nearest: DataFrame) -> DataFrame:
    """nearest rows with rank: 1 for the farthest point of a pair of sets (equals: smallest id)."""
    return nearest.withColumn("rank", F.row_number().over(Window.partitionBy("x_set", "y_set").orderBy(F.desc("nn"), "x_id")))


def partial_directed(nearest: DataFrame, skip: int | None = None, quantile: float | None = None) -> DataFrame:
    """The distance without the `skip` farthest points, or at a quantile (skip = floor((1-q)n)). A pair
    whose X has no more than `skip` points has h null."""
    ranked = ranked_distances(nearest)
    if quantile is None:
        ranked, wanted = ranked.filter(F.col("rank") <= skip + 1), F.lit(skip + 1)  # so that Spark keeps no more of a pair
    else:
        ranked = ranked.withColumn("_n", F.count("*").over(Window.partitionBy("x_set", "y_set")))
        wanted = F.floor((1 - F.lit(quantile)) * F.col("_n")) + 1
    return ranked.groupBy("x_set", "y_set").agg(F.max(F.when(F.col("rank") == wanted, F.col("nn"))).alias("h"))


def top_discrepancies(nearest: DataFrame, k: int) -> DataFrame:
    return ranked_distances(nearest).filter(F.col("rank") <= k)


def symmetric(directed: DataFrame) -> DataFrame:
    """x_set < y_set and H from a table of both directions."""
    low = F.least("x_set", "y_set")
    return directed.groupBy(low.alias("a_set"), F.greatest("x_set", "y_set").alias("b_set")).agg(F.max("h").alias("h"))


def box_pairs(boxes: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs with both boxes as alo*, ahi*, blo*, bhi*."""
    side = lambda s, key: boxes.select(F.col("set_id").alias(key), *[F.col(c).alias(f"{s}{c}") for c in boxes.columns if c != "set_id"])
    return pairs.join(side("a", "x_set"), "x_set").join(side("b", "y_set"), "y_set")


def bounds(points: DataFrame, pairs: DataFrame) -> DataFrame:
    """x_set, y_set and for the root boxes: gap, far, lb, ub, ub_safe. No points are joined."""
    d = dims(points)
    a, b = B.box("a", d), B.box("b", d)
    return box_pairs(set_boxes(points), pairs).select("x_set", "y_set", B.rect_gap(a, b).alias("gap"), B.rect_far(a, b).alias("far"), B.rect_lb(a, b).alias("lb"), B.rect_ub(a, b).alias("ub"), B.rect_ub(a, b, safe=True).alias("ub_safe"))


def within(points: DataFrame, pairs: DataFrame, eps: float) -> DataFrame:
    """x_set, y_set, inside: whether h <= eps. Bounds decide what they can; points are joined only for
    the pairs that they leave open."""
    known = bounds(points, pairs).select("x_set", "y_set", "lb", "ub")
    open_ = known.filter((F.col("lb") <= eps) & (F.col("ub") > eps)).select("x_set", "y_set")
    exact = brute_directed(points, points, open_)
    return known.join(exact, ["x_set", "y_set"], "left").select("x_set", "y_set", F.when(F.col("h").isNotNull(), F.col("h") <= eps).otherwise(F.col("ub") <= eps).alias("inside"))


def neighbours_1d(rows: DataFrame, by: list[str]) -> DataFrame:
    """`rows` (by, v, s: 1 for X and 0 for Y, ...) of X with _b and _a, the greatest v of Y at or before and the least
    at or after. Rows are dealt by ranges of (by, v), so a task has a range and not a whole group; what lies in a
    group's other ranges comes from a row for each range."""
    spark = rows.sparkSession
    scratch = Scratch(spark, "line")
    # of a join Spark's estimate of the size is a product, of a written table it is the files'
    rows = scratch.put(rows, "rows")
    dealt = scratch.put(rows.repartitionByRange(partitions(spark, rows), *by, "v", "s").withColumn("_part", F.spark_partition_id()), "dealt")
    # Spark goes over a frame that reaches to the end anew for each row, so what lies after is taken in descending order
    w, back = Window.partitionBy(*by, "_part").orderBy("v", "s"), Window.partitionBy(*by, "_part").orderBy(F.desc("v"), F.desc("s"))
    value = F.when(F.col("s") == 0, F.col("v"))
    ends = dealt.groupBy(*by, "_part").agg(F.min(value).alias("lo"), F.max(value).alias("hi"))
    parts, later = Window.partitionBy(*by).orderBy("_part"), Window.partitionBy(*by).orderBy(F.desc("_part"))
    ends = ends.select(*by, "_part", F.max("hi").over(parts.rowsBetween(Window.unboundedPreceding, -1)).alias("_before"), F.min("lo").over(later.rowsBetween(Window.unboundedPreceding, -1)).alias("_after"))
    near = dealt.withColumn("_b", F.last(value, True).over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("_a", F.last(value, True).over(back.rowsBetween(Window.unboundedPreceding, 0))).filter("s = 1")
    same = near["_part"] == ends["_part"]
    for c in by:
        same = same & near[c].eqNullSafe(ends[c])
    return near.join(ends, same).select(*[near[c] for c in near.columns if c not in ("_b", "_a", "_part")], F.coalesce(near["_b"], ends["_before"]).alias("_b"), F.coalesce(near["_a"], ends["_after"]).alias("_a"))


def directed_1d(x: DataFrame, y: DataFrame) -> DataFrame:
    """x_set, y_set, h for one coordinate: the neighbours before and after in one sort of both, whatever the size of a
    set. Equal points count once."""
    both = x.select(F.col("set_id").alias("k"), F.col("c0").alias("v"), F.lit(1).alias("s")).unionByName(y.select(F.col("set_id").alias("k"), F.col("c0").alias("v"), F.lit(0).alias("s"))).distinct()
    near = neighbours_1d(both, ["k"]).filter("_b is not null or _a is not null")
    return near.groupBy("k").agg(F.max(F.least(F.col("v") - F.col("_b"), F.col("_a") - F.col("v"))).alias("h")).select(F.col("k").alias("x_set"), F.col("k").alias("y_set"), "h")


def bounds_to_set(cells: DataFrame, boxes: DataFrame, d: int) -> DataFrame:
    """`cells` (set_id, lo*, hi*, ...) against the box of one whole set (`boxes`: one row of lo*, hi*, which is
    broadcast): gap, far, lb and ub, what the searches on X alone know of a node."""
    one = boxes.select(*[F.col(f"{e}{i}").alias(f"_y{e}{i}") for e in ("lo", "hi") for i in range(d)]).limit(1)
    a, b = B.box("", d), B.box("_y", d)
    met = cells.crossJoin(F.broadcast(one))
    return met.select(*cells.columns, B.rect_gap(a, b).alias("gap"), B.rect_far(a, b).alias("far"), B.rect_lb(a, b).alias("lb"), B.rect_ub(a, b).alias("ub"))
