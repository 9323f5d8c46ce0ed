"""Which plan to take for a directed distance, from the sizes of the sets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setdist.operators import basic
from setdist.operators.pairwise import MAX_GROUP_POINTS, MAX_ROWS_POINTS, all_pairs_by_blocks, pairwise, rows_of_pairs
from setdist.plans import frontier
from setdist.runtime import Scratch
from setdist.sources.points import dims

#: Point pairs up to which the quadratic plan is the cheapest.
FORCE_PAIRS = 10_000_000
#: Dimensions over which boxes of cells prune too little to be worth their joins.
FEW_DIMS = 8


#: Points of all sets up to which all pairs of sets go by array steps.
PLAIN_POINTS = 300_000


def choice(points: DataFrame, pairs: DataFrame) -> str:
    """force, sorted (one dimension, same sets), in_task or frontier."""
    n = basic.set_boxes(points).select("set_id", "n")
    sized = pairs.join(n.select(F.col("set_id").alias("x_set"), F.col("n").alias("xn")), "x_set").join(n.select(F.col("set_id").alias("y_set"), F.col("n").alias("yn")), "y_set")
    row = sized.agg(F.sum(F.col("xn") * F.col("yn")).alias("work"), F.max(F.greatest("xn", "yn")).alias("most")).first()
    if row["work"] is None or row["work"] <= FORCE_PAIRS:
        return "force"
    if dims(points) == 1:
        return "sorted"
    return "in_task" if row["most"] <= MAX_GROUP_POINTS else "frontier"


def directed(points: DataFrame, pairs: DataFrame, method: str = "auto") -> DataFrame:
    """x_set, y_set, h of listed pairs by the plan named, or by `choice`."""
    how = choice(points, pairs) if method == "auto" else method
    if how == "force":
        return basic.brute_directed(points, points, pairs)
    if how == "frontier":
        return frontier.directed_pairs(points, pairs)
    if how == "sorted":
        x, y, keys = frontier.grouped(points, pairs)
        return basic.directed_1d(x, y).select(F.col("x_set").alias("set_id"), "h").join(keys, "set_id").select("x_set", "y_set", "h")
    return pairwise(points, points, pairs, "inc_gap" if how == "in_task" else how)


def every_pair(points: DataFrame) -> DataFrame:
    """x_set, y_set, h of all ordered pairs of different sets. Equal points of a set are one; a set is copied once a block
    of sets and not once a pair. Sets that two tasks can't hold go by listed pairs."""
    unique = Scratch(points.sparkSession, "every").put(frontier.folded(points).drop("_n"), "points")
    row = basic.set_boxes(unique).agg(F.sum("n").alias("n"), F.max("n").alias("most")).first()
    if row["n"] and 2 * row["most"] > MAX_GROUP_POINTS:
        return directed(unique, basic.all_pairs(unique))
    return all_pairs_by_blocks(unique, "plain" if (row["n"] or 0) <= PLAIN_POINTS else "inc_gap")


def every_row(points: DataFrame, ids: list) -> DataFrame:
    """every_pair() as a row for each X: x_set and hs, the distances to the sets `ids`, which are all there are in order. What a task can
    hold makes whole rows; more is put together from the pairs."""
    unique = Scratch(points.sparkSession, "every").put(frontier.folded(points).drop("_n"), "points")
    n = unique.count()
    if dims(points) == 2 and n <= MAX_ROWS_POINTS:
        return rows_of_pairs(unique)
    place = F.array_position(F.array(*map(F.lit, ids)), F.col("y_set")).cast("int")
    kept = every_pair(unique).select("x_set", F.struct(place.alias("at"), "h").alias("p"))
    kept = kept.unionByName(unique.select(F.col("set_id").alias("x_set")).distinct().withColumn("p", F.struct(F.array_position(F.array(*map(F.lit, ids)), F.col("x_set")).cast("int").alias("at"), F.lit(None).cast("double").alias("h"))))
    return kept.groupBy("x_set").agg(F.transform(F.array_sort(F.collect_list("p")), lambda p: p["h"]).alias("hs"))
