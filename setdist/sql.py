"""Names for SQL: views of the points and functions over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from setdist.operators.basic import set_boxes

#: Bodies over two-dimensional boxes given as (xlo, ylo, xhi, yhi) of each side.
_ARGS = "al0 DOUBLE, al1 DOUBLE, ah0 DOUBLE, ah1 DOUBLE, bl0 DOUBLE, bl1 DOUBLE, bh0 DOUBLE, bh1 DOUBLE"


def _gap(al, ah, bl, bh):
    return f"greatest(0D, {al} - {bh}, {bl} - {ah})"


def register(spark: SparkSession, points: DataFrame | None = None) -> None:
    """Functions point_dist, rect_gap, rect_far, rect_lb for SQL text, and, of point sets, the views
    `points` and `boxes`."""
    sq = lambda e: f"({e}) * ({e})"
    gaps = [_gap(f"al{i}", f"ah{i}", f"bl{i}", f"bh{i}") for i in (0, 1)]
    whole = " + ".join(map(sq, gaps))
    faces = [f"{sq(gaps[1 - i])} + {sq(_gap(v, v, f'bl{i}', f'bh{i}'))}" for i in (0, 1) for v in (f"al{i}", f"ah{i}")]
    far = " + ".join(sq(f"greatest(abs(ah{i} - bl{i}), abs(bh{i} - al{i}))") for i in (0, 1))
    for name, args, body in (
        ("point_dist", "x0 DOUBLE, x1 DOUBLE, y0 DOUBLE, y1 DOUBLE", f"sqrt({sq('x0 - y0')} + {sq('x1 - y1')})"),
        ("rect_gap", _ARGS, f"sqrt({whole})"),
        ("rect_far", _ARGS, f"sqrt({far})"),
        ("rect_lb", _ARGS, f"sqrt(greatest({', '.join(faces)}))"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")
    if points is not None:
        points.createOrReplaceTempView("points")
        set_boxes(points).createOrReplaceTempView("boxes")


def directed_sql(x_set: str, y_set: str) -> str:
    """The definition in SQL over the view `points`, for two sets given as literals."""
    return f"""
SELECT max(nn) AS h FROM (
  SELECT x.pt_id, min(point_dist(x.c0, x.c1, y.c0, y.c1)) AS nn
  FROM points x JOIN points y ON x.set_id = {x_set} AND y.set_id = {y_set} GROUP BY x.pt_id, x.c0, x.c1)
"""
