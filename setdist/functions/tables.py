"""Table functions and an aggregate for SQL users: pairs compared, an index listed, h of flagged rows."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from setdist.runtime import ship_package


class HausdorffOfRows:
    """SELECT * FROM hausdorff_rows(TABLE(SELECT g, side, c0, c1 ...) PARTITION BY g): g, h from the rows
    with side 0 to those with side 1 of each partition, none if either is missing."""

    def __init__(self):
        self.key, self.sides = None, ([], [])

    def eval(self, row):
        self.key = str(row["g"])
        if row["c0"] is not None and row["c1"] is not None:
            self.sides[int(row["side"])].append((row["c0"], row["c1"]))

    def terminate(self):
        from setdist.intask.searches import directed

        x, y = (np.array(s, float).reshape(-1, 2) for s in self.sides)
        h = directed(x, y)
        if h is not None:
            yield self.key, h


class IndexNodes:
    """SELECT * FROM index_nodes(TABLE(SELECT set_id, c0, c1 ...) PARTITION BY set_id): the index nodes
    of each set's tree."""

    def __init__(self):
        self.key, self.points = None, []

    def eval(self, row):
        self.key = str(row["set_id"])
        self.points.append((row["c0"], row["c1"]))

    def terminate(self):
        from setdist.intask.tree import Tree

        if self.points:
            t = Tree(np.array(self.points, float))
            for n in range(t.n, t.root + 1):
                yield self.key, n, int(t.level[n]), t.last[n] - t.first[n]


def h_of_flagged(spark: SparkSession):
    """A grouped aggregate h(c0, c1, side) over rows of both sides, as a pandas UDF; null if one is missing."""
    ship_package(spark)

    @F.pandas_udf("double")
    def h(c0: pd.Series, c1: pd.Series, side: pd.Series) -> float:
        from setdist.intask.searches import directed

        p = np.stack([c0.to_numpy(float), c1.to_numpy(float)], 1)
        s = side.to_numpy()
        found = directed(p[s == 0], p[s == 1])
        return math.nan if found is None else found

    return h


def register_tables(spark: SparkSession) -> None:
    ship_package(spark)
    spark.udtf.register("hausdorff_rows", F.udtf(HausdorffOfRows, returnType="g string, h double"))
    spark.udtf.register("index_nodes", F.udtf(IndexNodes, returnType="set_id string, node int, level int, children int"))
