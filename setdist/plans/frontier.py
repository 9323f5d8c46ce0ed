"""Distances between sets of any size: both sets' grid cells are opened level by level, together, and
only what can still matter goes on. A level is one equi-join on the parents' cells, its bounds are
columns, and the points are read for what survives.

X and Y are point sets whose set_id is the group: a row of X is compared with the rows of Y of its
group. Use `grouped` to make groups of listed pairs. pt_id must tell the points of a set apart."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from setdist.functions import boxes as B
from setdist.operators.basic import set_boxes
from setdist.runtime import Scratch
from setdist.sources.points import coords, dims

#: Points of a cell aimed at, bits a dimension opened at a time, dimensions that cells are cut in.
PER_CELL, STEP, GRID_DIMS = 48, 2, 3
#: A cell with so many times the points aimed at has repeated points, which no level can part.
CROWDED = 32
#: Points of a group from which a sample of X sets the first bar, and the sample's points of a group.
SAMPLE_FROM, SAMPLE = 1_000_000, 256
SLACK = 1e-12
#: Pairs of cells that are left, up to which they are broadcast to the points; so the points of other cells are not moved.
FEW_CELLS = 100_000


def grouped(points: DataFrame, pairs: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """X, Y and (set_id, x_set, y_set): each pair of `pairs` as a group of its own."""
    keyed = pairs.withColumn("_g", F.concat_ws("\u0001", F.col("x_set").cast("string"), F.col("y_set").cast("string")))
    side = lambda c: keyed.select("_g", F.col(c).alias("set_id")).join(points, "set_id").drop("set_id").withColumnRenamed("_g", "set_id")
    return side("x_set"), side("y_set"), keyed.select(F.col("_g").alias("set_id"), "x_set", "y_set")


class Cells:
    """Cell tables of one side by level: set_id, cell, lo*, hi*, n, with tight boxes. Only the finest is
    made from the points; a coarser one is made from the next finer."""

    def __init__(self, points: DataFrame, lo: list[float], width: list[float], levels: list[int], scratch: Scratch, tag: str):
        self.d, g = dims(points), min(dims(points), GRID_DIMS)
        self.points = points.withColumn("cell", B.cell_id(B.columns("c", g), lo[:g], width[:g], levels[-1]))
        ends = [F.min(f"lo{i}").alias(f"lo{i}") for i in range(self.d)] + [F.max(f"hi{i}").alias(f"hi{i}") for i in range(self.d)]
        self.at = {levels[-1]: scratch.put(self.points.groupBy("set_id", "cell").agg(*B.box_aggregates(self.d), F.count("*").alias("n")), f"{tag}{levels[-1]}")}
        for fine, coarse in zip(levels[::-1], levels[-2::-1], strict=False):
            up = self.at[fine].withColumn("cell", B.cell_parent(F.col("cell"), g, fine - coarse))
            self.at[coarse] = scratch.put(up.groupBy("set_id", "cell").agg(*ends, F.sum("n").alias("n")), f"{tag}{coarse}")
        self.grid = g
        fullest = self.at[levels[-1]].agg(F.max("n").alias("n")).first()["n"]
        if fullest is not None and fullest > CROWDED * PER_CELL:
            self.crowded = True

    crowded = False

    def side(self, level: int, s: str, c: str) -> DataFrame:
        """A level with the columns of side s: its boxes, its cell as c, its count."""
        t = self.at[level]
        return t.select("set_id", F.col("cell").alias(c), F.col("n").alias(f"{s}n"), *[F.col(f"{e}{i}").alias(f"{s}{e}{i}") for e in ("lo", "hi") for i in range(self.d)])


@dataclass
class Grid:
    """Both sides' cells on one grid, its levels, extents, and the points of the largest group."""

    a: Cells
    b: Cells
    levels: list[int]
    lo: list[float]
    width: list[float]
    most: int


def cells(x: DataFrame, y: DataFrame, scratch: Scratch, per_cell: int = PER_CELL, step: int = STEP) -> Grid | None:
    """Cell tables of both sides; None if both are empty. A row of extents comes to the driver."""
    d = dims(x)
    both = set_boxes(x).unionByName(set_boxes(y))
    row = both.agg(*[F.min(f"lo{i}").alias(f"lo{i}") for i in range(d)], *[F.max(f"hi{i}").alias(f"hi{i}") for i in range(d)], F.max("n").alias("n")).first()
    if row["n"] is None:
        return None
    g = min(d, GRID_DIMS)
    bits = max(1, min(62 // g, 20, math.ceil(math.log2(max(2.0, row["n"] / per_cell)) / g)))
    levels = sorted({0, *range(bits, 0, -step)})
    lo, width = [row[f"lo{i}"] for i in range(d)], [row[f"hi{i}"] - row[f"lo{i}"] for i in range(d)]
    return Grid(Cells(x, lo, width, levels, scratch, "x"), Cells(y, lo, width, levels, scratch, "y"), levels, lo, width, row["n"])


def _open(pairs: DataFrame, a: Cells, b: Cells, level: int, above: int | None) -> DataFrame:
    """Candidate pairs of cells one level down: equi-joins on the parents."""
    xs, ys = a.side(level, "a", "xc"), b.side(level, "b", "yc")
    if above is None:
        return xs.join(ys, "set_id")
    up = lambda t, c, p: t.withColumn(p, B.cell_parent(F.col(c), a.grid, level - above))
    kept = pairs.select("set_id", F.col("xc").alias("xp"), F.col("yc").alias("yp"), "ub")
    return kept.join(up(xs, "xc", "xp"), ["set_id", "xp"]).join(up(ys, "yc", "yp"), ["set_id", "yp"]).drop("xp", "yp")


def candidates(a: Cells, b: Cells, levels: list[int], scratch: Scratch, skip: int | None = None, k: int = 1, floor: DataFrame | None = None, trace: list | None = None) -> DataFrame:
    """set_id, xc, yc, ub at the finest level, and the Y boxes: the cells of Y that may hold one of the
    k nearest of some point of an X cell. With `skip` set, X cells that can't hold one of the
    skip + 1 farthest points go as well.

    A Y cell goes if its gap is over the X cell's upper bound. Lower bounds are by face of the X
    cell, the least over its Y cells first and the greatest over faces after; each X cell vouches
    for one point, so the bar is the (skip + 1)-th of them, or `floor` (set_id, _floor: squared)
    if that is higher."""
    d, pairs, above = a.d, None, None
    A, Bx = B.box("a", d), B.box("b", d)
    mine = Window.partitionBy("set_id", "xc")
    far2 = B.rect_far2(A, Bx)
    for level in levels:
        now = _open(pairs, a, b, level, above).withColumn("_far", far2)
        if k == 1:
            top = F.min(B.rect_ub2(A, Bx) + SLACK * F.col("_far")).over(mine)
        else:
            seen = F.sum("bn").over(mine.orderBy("_far", "yc"))
            now = now.withColumn("_seen", seen)
            top = F.coalesce(F.min(F.when(F.col("_seen") >= k, F.col("_far"))).over(mine), F.max("_far").over(mine)) * (1 + SLACK)
        now = now.withColumn("_ub", F.least(top, F.col("ub")) if above is not None else top)
        now = now.filter(B.rect_gap2(A, Bx) <= F.col("_ub"))
        if skip is not None:
            for i, face in enumerate(B.face_gaps2(A, Bx)):
                now = now.withColumn(f"_f{i}", F.min(face - SLACK * F.col("_far")).over(mine))
            now = now.withColumn("_lb", F.greatest(*[F.col(f"_f{i}") for i in range(2 * d)])).drop(*[f"_f{i}" for i in range(2 * d)])
        now = scratch.put(now.withColumn("ub", F.col("_ub")), f"open{level}")
        if skip is not None:
            bars = now.groupBy("set_id", "xc").agg(F.first("_lb").alias("_lb"))
            bars = bars.withColumn("_r", F.row_number().over(Window.partitionBy("set_id").orderBy(F.desc("_lb")))).filter(F.col("_r") == skip + 1) if skip else bars.groupBy("set_id").agg(F.max("_lb").alias("_lb"))
            bars = bars.select("set_id", F.col("_lb").alias("_bar"))
            if floor is not None:
                bars = bars.join(floor, "set_id", "left").select("set_id", F.greatest("_bar", F.col("_floor") * (1 - SLACK)).alias("_bar"))
            now = now.join(bars, "set_id", "left").filter(F.col("_bar").isNull() | (F.col("ub") >= F.col("_bar")))
        keep = ["set_id", "xc", "yc", "ub", *[f"b{e}{i}" for e in ("lo", "hi") for i in range(d)]]
        pairs = scratch.put(now.select(*keep), f"kept{level}")
        if trace is not None:
            alive = pairs.agg(F.count("*").alias("n"), F.count_distinct("set_id", "xc").alias("x"), F.count_distinct("set_id", "yc").alias("y")).first()
            trace.append((level, a.at[level].count(), b.at[level].count(), scratch.spark.read.parquet(f"{scratch.root}/open{level}").count(), alive["n"], alive["x"], alive["y"], scratch.bytes(f"open{level}") + scratch.bytes(f"kept{level}")))
        scratch.drop(f"open{level}")
        if above is not None:
            scratch.drop(f"kept{above}")
        above = level
    return pairs


def _met(x: Cells, y: Cells, kept: DataFrame, k: int = 1, fold_x: bool = False) -> DataFrame:
    """Points of X with the points of Y in the cells that are left for them: set_id, x_id, c*, y_id, d2.
    With `fold_x` equal points of X count once, under the least id."""
    d = x.d
    own = x.points.withColumnRenamed("cell", "xc").withColumnRenamed("pt_id", "x_id")
    few = kept.count() <= FEW_CELLS
    left = lambda t, c: t.join(F.broadcast(kept.select("set_id", c).distinct()), ["set_id", c], "left_semi") if few else t
    if fold_x:
        own = left(own, "xc")
        own = own.groupBy("set_id", "xc", *coords(d)).agg(F.min("x_id").alias("x_id"))
    own = own.join(F.broadcast(kept) if few else kept, ["set_id", "xc"])
    here, box = B.point("c", d), B.box("b", d)
    if k == 1:
        best = F.min(B.rect_ub2(here, box) + SLACK * B.rect_far2(here, box)).over(Window.partitionBy("set_id", "x_id"))
        own = own.withColumn("_best", F.least(best, F.col("ub"))).filter(B.rect_gap2(here, box) <= F.col("_best"))
    own = own.select("set_id", "x_id", "yc", *coords(d))
    other = y.points.select("set_id", F.col("cell").alias("yc"), F.col("pt_id").alias("y_id"), *[F.col(c).alias(f"y{c}") for c in coords(d)])
    other = left(other, "yc")
    if k == 1 and y.crowded:  # equal points are one, under the least id; tasks sum them up first
        other = other.groupBy("set_id", "yc", *[f"y{c}" for c in coords(d)]).agg(F.min("y_id").alias("y_id"))
    return own.join(other, ["set_id", "yc"]).select("set_id", "x_id", *coords(d), "y_id", B.point_dist2(B.columns("c", d), B.columns("yc", d)).alias("d2"))


def _sampled_floor(x: DataFrame, grid: Grid, scratch: Scratch) -> DataFrame:
    """set_id, _floor: the greatest squared distance of a sample of X, which h can't be under."""
    share = max(1, grid.most // SAMPLE)
    some = Cells(x.filter(F.pmod(F.xxhash64("set_id", "pt_id"), F.lit(share)) == 0), grid.lo, grid.width, grid.levels, scratch, "s")
    near = _met(some, grid.b, candidates(some, grid.b, grid.levels, scratch)).groupBy("set_id", "x_id").agg(F.min("d2").alias("d2"))
    return scratch.put(near.groupBy("set_id").agg(F.max("d2").alias("_floor")), "floor")


def nn_join(x: DataFrame, y: DataFrame, skip: int | None = None, sample_from: int = SAMPLE_FROM) -> DataFrame:
    """set_id, x_id, y_id, nn: the nearest point of Y of the group for every point of X (equals: the
    least y_id). With `skip`, only for points that may be among the skip + 1 farthest."""
    scratch = Scratch(x.sparkSession, "nn")
    built = cells(x, y, scratch)
    if built is None:
        return x.select("set_id", F.col("pt_id").alias("x_id"), F.lit(None).cast("long").alias("y_id"), F.lit(None).cast("double").alias("nn")).limit(0)
    a, b, levels = built.a, built.b, built.levels
    floor = _sampled_floor(x, built, Scratch(x.sparkSession, "sample")) if skip == 0 and built.most >= sample_from else None
    near = _met(a, b, candidates(a, b, levels, scratch, skip, floor=floor), fold_x=skip == 0 and a.crowded).groupBy("set_id", "x_id", *coords(a.d)).agg(F.min(F.struct("d2", "y_id")).alias("m"))
    return near.select("set_id", "x_id", F.col("m.y_id").alias("y_id"), F.sqrt("m.d2").alias("nn"))


def level_report(x: DataFrame, y: DataFrame, skip: int = 0) -> DataFrame:
    """What the levels of nn_join cost: level, x_cells, y_cells (in all), opened (candidate pairs of cells), kept (left
    after the bounds), x_alive, y_alive (cells among those) and bytes written. A row a level, so a round."""
    scratch, trace = Scratch(x.sparkSession, "levels"), []
    built = cells(x, y, scratch)
    if built is not None:
        candidates(built.a, built.b, built.levels, scratch, skip, trace=trace)
    return x.sparkSession.createDataFrame(trace, "level int, x_cells long, y_cells long, opened long, kept long, x_alive long, y_alive long, bytes long")


def save_cells(points: DataFrame, path: str, lo: list[float], width: list[float], levels: list[int]) -> None:
    """The cell tables of `levels` on one grid, as files by level that are sorted by set and cell, so a reader of some
    cells skips the rest by the files' statistics."""
    scratch, out = Scratch(points.sparkSession, "cells"), None
    built = Cells(points, lo, width, sorted(levels), scratch, "c")
    for level in levels:
        one = built.at[level].withColumn("level", F.lit(level))
        out = one if out is None else out.unionByName(one)
    out.repartitionByRange("level", "set_id", "cell").sortWithinPartitions("level", "set_id", "cell").write.mode("overwrite").partitionBy("level").parquet(path)


def load_cells(spark: SparkSession, path: str, level: int, near: list[tuple[float, float]] | None = None) -> DataFrame:
    """The cells of a level, or those that meet a box (low and high by coordinate); both reach the scan."""
    out = spark.read.parquet(path).filter(F.col("level") == level)
    for i, (low, high) in enumerate(near or []):
        out = out.filter((F.col(f"hi{i}") >= low) & (F.col(f"lo{i}") <= high))
    return out.drop("level")


def knn_join(x: DataFrame, y: DataFrame, k: int) -> DataFrame:
    """set_id, x_id, rank, y_id, nn: the k nearest (equals: the least y_id)."""
    scratch = Scratch(x.sparkSession, "knn")
    built = cells(x, y, scratch)
    if built is None:
        return nn_join(x, y).withColumn("rank", F.lit(1))
    a, b, levels = built.a, built.b, built.levels
    met = _met(a, b, candidates(a, b, levels, scratch, None, k), k)
    ranked = met.withColumn("rank", F.row_number().over(Window.partitionBy("set_id", "x_id").orderBy("d2", "y_id"))).filter(F.col("rank") <= k)
    return ranked.select("set_id", "x_id", "rank", "y_id", F.sqrt("d2").alias("nn"))


def directed(x: DataFrame, y: DataFrame, skip: int = 0, witness: bool = False) -> DataFrame:
    """set_id, h of each group that has points on both sides, without the `skip` farthest points; with
    `witness` also x_id and y_id that attain it (equals: least ids). skip >= |X| gives null."""
    near = nn_join(x, y, skip)
    if skip == 0:
        best = near.groupBy("set_id").agg(F.max(F.struct(F.col("nn"), (-F.col("x_id")).alias("_x"), F.col("y_id"))).alias("m"))
        return best.select("set_id", F.col("m.nn").alias("h"), *([(-F.col("m._x")).alias("x_id"), F.col("m.y_id").alias("y_id")] if witness else []))
    ranked = near.withColumn("_r", F.row_number().over(Window.partitionBy("set_id").orderBy(F.desc("nn"), "x_id"))).filter(F.col("_r") <= skip + 1)
    pick = lambda c: F.max(F.when(F.col("_r") == skip + 1, F.col(c)))
    return ranked.groupBy("set_id").agg(pick("nn").alias("h"), *([pick("x_id").alias("x_id"), pick("y_id").alias("y_id")] if witness else []))


def folded(points: DataFrame) -> DataFrame:
    """Equal points of a set as one, under the least id, with their number as _n."""
    return points.groupBy("set_id", *coords(dims(points))).agg(F.min("pt_id").alias("pt_id"), F.count("*").alias("_n"))


def directed_pairs(points: DataFrame, pairs: DataFrame, skip: int = 0) -> DataFrame:
    """x_set, y_set, h of listed pairs. Equal points of a set are one point and count as many only where some are
    skipped; the sets that are named are written once."""
    scratch = Scratch(points.sparkSession, "pairs")
    pairs = scratch.put(pairs, "named")
    named = pairs.select(F.col("x_set").alias("set_id")).unionByName(pairs.select(F.col("y_set").alias("set_id"))).distinct()
    unique = scratch.put(folded(points.join(named, "set_id", "left_semi")), "points")
    x, y, keys = grouped(unique.drop("_n"), pairs)
    if not skip:
        return directed(x, y).join(keys, "set_id").select("x_set", "y_set", "h")
    times = unique.select(F.col("set_id").alias("x_set"), F.col("pt_id").alias("x_id"), "_n")
    near = nn_join(x, y, skip).join(keys, "set_id").join(times, ["x_set", "x_id"])
    met = Window.partitionBy("x_set", "y_set").orderBy(F.desc("nn"), "x_id").rowsBetween(Window.unboundedPreceding, 0)
    # the first of the farthest with which over `skip` points are seen; a pair that has no more has h null
    return near.withColumn("_seen", F.sum("_n").over(met)).groupBy("x_set", "y_set").agg(F.max(F.when(F.col("_seen") > skip, F.col("nn"))).alias("h"))


def bounds_by_level(x: DataFrame, y: DataFrame) -> DataFrame:
    """set_id, level, lb, ub: bounds of h that follow from opening Y down to each level while X stays one
    box (the tightness of a deeper Y)."""
    scratch, d = Scratch(x.sparkSession, "levels"), dims(x)
    built = cells(x, y, scratch)
    if built is None:
        return x.select("set_id", F.lit(0).alias("level"), F.lit(None).cast("double").alias("lb"), F.lit(None).cast("double").alias("ub")).limit(0)
    a, b, levels = built.a, built.b, built.levels
    A, Bx, out = B.box("a", d), B.box("b", d), None
    for level in levels:
        met = a.side(0, "a", "xc").join(b.side(level, "b", "yc"), "set_id")
        faces = [F.min(f).alias(f"_f{i}") for i, f in enumerate(B.face_gaps2(A, Bx))]
        one = met.groupBy("set_id").agg(*faces, F.min(B.rect_ub2(A, Bx)).alias("_ub")).select("set_id", F.lit(level).alias("level"), F.sqrt(F.greatest(*[F.col(f"_f{i}") for i in range(2 * d)])).alias("lb"), F.sqrt("_ub").alias("ub"))
        out = one if out is None else out.unionByName(one)
    return out


def extreme_pairs(x: DataFrame, y: DataFrame, k: int = 1, farthest: bool = False) -> DataFrame:
    """x_id, y_id, dist of the k closest (or farthest) pairs of two sets (equals: least ids); the ids of
    sets are left out of account. Each pair of cells vouches for one pair of points, so the k-th
    best of their bounds is the bar at each level; one number comes to the driver a level."""
    scratch, d = Scratch(x.sparkSession, "extreme"), dims(x)
    one = lambda t: t.withColumn("set_id", F.lit(0))
    built = cells(one(x), one(y), scratch)
    if built is None or x.isEmpty() or y.isEmpty():
        return x.select(F.col("pt_id").alias("x_id"), F.col("pt_id").alias("y_id"), F.lit(0.0).alias("dist")).limit(0)
    a, b, levels = built.a, built.b, built.levels
    A, Bx, pairs, above = B.box("a", d), B.box("b", d), None, None
    for level in levels:
        now = _open(pairs, a, b, level, above).select("set_id", "xc", "yc", B.rect_gap2(A, Bx).alias("near"), B.rect_far2(A, Bx).alias("far"), F.lit(0.0).alias("ub"))
        now = scratch.put(now, f"pairs{level}")
        sure, other = ("near", "far") if farthest else ("far", "near")
        order = F.desc(sure) if farthest else F.asc(sure)
        bar = now.orderBy(order).limit(k).agg(F.count("*").alias("n"), (F.min if farthest else F.max)(sure).alias("bar")).first()
        if bar["n"] == k:
            slack = SLACK * bar["bar"]
            now = now.filter(F.col(other) >= bar["bar"] - slack if farthest else F.col(other) <= bar["bar"] + slack)
        pairs, above = now, level
    own = a.points.select(F.col("cell").alias("xc"), F.col("pt_id").alias("x_id"), *coords(d)).join(pairs.select("xc", "yc"), "xc")
    other_side = b.points.select(F.col("cell").alias("yc"), F.col("pt_id").alias("y_id"), *[F.col(c).alias(f"y{c}") for c in coords(d)])
    met = own.join(other_side, "yc").select("x_id", "y_id", F.sqrt(B.point_dist2(B.columns("c", d), B.columns("yc", d))).alias("dist"))
    return met.orderBy(F.desc("dist") if farthest else F.asc("dist"), "x_id", "y_id").limit(k)
