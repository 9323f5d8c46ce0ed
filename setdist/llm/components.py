"""Connected components by alternating star joins over written tables, and the links they need of
rows that meet in buckets."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setdist.runtime import Scratch


def _both(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def components(edges: DataFrame, scratch: Scratch, rounds: int = 60) -> DataFrame:
    """(node, root) for every node of `edges` (a, b: long): root is the least node of its component.

    Each round hangs every node's greater neighbours under its least one, then its lesser ones; the
    number of rounds grows with the logarithm of the longest path. It ends when no edge changes,
    known by a count and a sum of hashes, so one row comes to the driver a round. The least
    neighbour of each node is written before it is joined, so Spark may split a hub's rows."""
    scratch = Scratch(scratch.spark, "components")
    now, seen = scratch.put(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges0"), None
    for k in range(rounds):
        full = _both(now)
        least = scratch.put(full.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")), f"least{k}")
        large = full.filter("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        large = scratch.put(large, f"large{k}")
        low = scratch.put(large.groupBy("a").agg(F.min("b").alias("m")), f"low{k}")
        hung = large.join(low, "a").filter("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        new = scratch.put(hung.unionByName(low.select("a", F.col("m").alias("b"))).distinct(), f"edges{k + 1}")
        state = new.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        for tag in (f"edges{k}", f"least{k}", f"large{k}", f"low{k}"):
            scratch.drop(tag)
        now = new
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


#: Rounds in which rows meet one member of their buckets, at most, the rows a row may meet in the last step before
#: another round is tried, and the components of a bucket from which `crowd` takes it.
ROUNDS, MEETINGS, CROWD = 2, 2, 16


def bucket_links(members: DataFrame, probes: DataFrame | None, verify: Callable[[DataFrame], DataFrame], scratch: Scratch, tag: str, fits: Callable[[Column, Column], Column] | None = None, more: DataFrame | None = None, crowd: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """(a, b): links with the same components as all pairs of a member (k, a) and a probe (k, b) of one bucket k
    that `verify` lets through; without `probes` the members are their own. The pairs of `more` are verified too.

    Of a group of like rows not every pair is formed. First each probe meets the least member of its buckets. Then,
    in rounds, rows meet a member drawn anew in their buckets if it is in another component by then, until few
    are left to meet. At last the rest does: a join names the other components of a bucket, and a second one their
    members, so rows that belong together cost a row each. `members` and `probes` may have a column `x`, on
    which `fits` rules pairs out after the first step. Rows may repeat. Where buckets with many components would
    still make too many pairs, `crowd` turns those buckets' members (k, a, x, other: the component) into links, which
    are not verified again."""
    own, rest = probes is None, ["x"] if fits else []
    probes = members.withColumnRenamed("a", "b") if own else probes
    spans = members.groupBy("k").agg(F.min("a").alias("lo"), F.max("a").alias("hi"))
    spans = scratch.put(spans.filter("lo <> hi") if own else spans, f"{tag}spans")
    # probes are larger by far than the table they are made of, by whose size Spark would judge
    met = probes.hint("merge").join(spans.hint("merge"), "k").filter("lo <> hi or lo <> b").select("k", "b", *rest, "lo")
    met = scratch.put(met, f"{tag}met")
    scratch.drop(f"{tag}spans")
    inside = met.select("k", F.col("b").alias("a"), *rest) if own else scratch.put(members.join(met.select("k").distinct(), "k", "left_semi"), f"{tag}members")
    ordered = lambda t: t.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    pairs = met.filter("lo <> b").select(F.col("lo").alias("a"), "b")
    edges = scratch.put(verify(ordered(pairs if more is None else pairs.unionByName(more))), f"{tag}edges0")
    for k in range(1, ROUNDS + 1):
        roots = scratch.put(components(edges, scratch), f"{tag}roots{k}")
        rooted = lambda rows, c: rows.join(roots, rows[c] == roots["node"], "left").withColumn("own", F.coalesce("root", F.col(c))).drop("node", "root")  # noqa: E731, B023
        left, right = scratch.put(rooted(inside, "a").withColumnRenamed("own", "other"), f"{tag}left{k}"), rooted(met.drop("lo"), "b")
        right = left.withColumnsRenamed({"a": "b", "other": "own"}) if own else scratch.put(right, f"{tag}right{k}")
        sides = scratch.put(left.select("k", "other").distinct(), f"{tag}sides{k}")
        tally = right.groupBy("k").agg(F.count("*").alias("n")).join(sides.groupBy("k").agg(F.count("*").alias("c")), "k").agg(F.sum("n").alias("rows"), F.sum(F.col("n") * (F.col("c") - int(own))).alias("meet")).first()
        if k == ROUNDS or not tally["rows"] or tally["meet"] <= MEETINGS * tally["rows"] * (1 if own else 2):
            break
        drawn = left.groupBy("k").agg(F.max(F.struct(F.xxhash64("a", F.lit(k)).alias("h"), "a", "other", *rest)).alias("m"))
        meet = right.withColumnRenamed("x", "y").join(drawn, "k").filter(F.col("own") != F.col("m.other")).select("b", "own", *["y"] * bool(fits), "m.*")
        meet = meet.filter(fits(F.col("x"), F.col("y"))) if fits else meet
        edges = scratch.put(edges.unionByName(verify(ordered(meet))), f"{tag}edges{k}")
        for name in (f"{tag}left{k}", f"{tag}right{k}", f"{tag}sides{k}", f"{tag}edges{k - 1}"):
            scratch.drop(name)
    if crowd:
        many = sides.groupBy("k").count().filter(F.col("count") > CROWD).select("k")
        crowded = scratch.put(left.join(many, "k", "left_semi").distinct(), f"{tag}crowd")
        right, left = right.join(many, "k", "left_anti"), left.join(many, "k", "left_anti")
        edges = edges if crowded.isEmpty() else edges.unionByName(crowd(crowded))
    apart = right.join(sides, "k").filter(F.col("other") > F.col("own") if own else F.col("other") != F.col("own"))
    meet = apart.withColumnRenamed("x", "y").join(left, ["k", "other"])
    meet = (meet.filter(fits(F.col("x"), F.col("y"))) if fits else meet).select("a", "b")
    return scratch.put(edges.unionByName(verify(ordered(meet))), f"{tag}edges")
