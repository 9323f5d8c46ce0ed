"""Other ways to measure: squared and plain Euclidean, city block, greatest difference. Boxes have their
least and greatest distance and the upper bound of the whole box to the other's best face, which
holds in any of them; the tighter bound by faces is proved for the Euclidean one alone."""

from __future__ import annotations

from functools import reduce
from operator import add

from pyspark.sql import Column
from pyspark.sql import functions as F

from setdist.functions.boxes import Box

METRICS = ("l2", "sq_l2", "l1", "linf")


def _joined(parts: list[Column], metric: str) -> Column:
    if metric not in METRICS:
        raise ValueError(f"metric must be one of {METRICS}")
    if metric == "linf":
        return parts[0] if len(parts) == 1 else F.greatest(*parts)
    total = reduce(add, parts if metric == "l1" else [p * p for p in parts])
    return F.sqrt(total) if metric == "l2" else total


def between_points(x, y, metric: str = "l2") -> Column:
    return _joined([F.abs(a - b) for a, b in zip(x, y, strict=True)], metric)


def least(a: Box, b: Box, metric: str = "l2") -> Column:
    return _joined([F.greatest(F.lit(0.0), al - bh, bl - ah) for al, ah, bl, bh in zip(*a, *b, strict=True)], metric)


def _far(al, ah, bl, bh) -> Column:
    return F.greatest(F.abs(ah - bl), F.abs(bh - al))


def greatest(a: Box, b: Box, metric: str = "l2") -> Column:
    return _joined([_far(*s) for s in zip(*a, *b, strict=True)], metric)


def safe_upper(a: Box, b: Box, metric: str = "l2") -> Column:
    sides = list(zip(*a, *b, strict=True))
    out = []
    for i, (al, ah, bl, bh) in enumerate(sides):
        for v in (bl, bh):
            out.append(_joined([_far(al, ah, v, v) if j == i else _far(*s) for j, s in enumerate(sides)], metric))
    return F.least(*out)
