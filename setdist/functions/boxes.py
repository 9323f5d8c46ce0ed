"""Distances between points and boxes and bounds of the Hausdorff distance, as column expressions.

A box is two lists of columns, lo and hi; a point is a box with lo = hi. Everything is squared
until the last step, so plans need one square root a result. All are closed forms of O(d) terms and
stay inside whole-stage code."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from operator import add

from pyspark.sql import Column
from pyspark.sql import functions as F

Box = tuple[Sequence[Column], Sequence[Column]]


def columns(prefix: str, d: int) -> list[Column]:
    return [F.col(f"{prefix}{i}") for i in range(d)]


def box(prefix: str, d: int) -> Box:
    """Columns {prefix}lo0.. and {prefix}hi0.. as a box."""
    return columns(f"{prefix}lo", d), columns(f"{prefix}hi", d)


def point(prefix: str, d: int) -> Box:
    c = columns(prefix, d)
    return c, c


def _most(xs: Sequence[Column]) -> Column:
    return xs[0] if len(xs) == 1 else F.greatest(*xs)


def _least(xs: Sequence[Column]) -> Column:
    return xs[0] if len(xs) == 1 else F.least(*xs)


def _total(xs: Sequence[Column]) -> Column:
    return reduce(add, xs)


def _sq(x: Column) -> Column:
    return x * x


def _gap(al: Column, ah: Column, bl: Column, bh: Column) -> Column:
    return F.greatest(F.lit(0.0), al - bh, bl - ah)


def _far(al: Column, ah: Column, bl: Column, bh: Column) -> Column:
    return F.greatest(F.abs(ah - bl), F.abs(bh - al))


def _sides(a: Box, b: Box):
    return list(zip(a[0], a[1], b[0], b[1], strict=True))


def point_dist2(x: Sequence[Column], y: Sequence[Column]) -> Column:
    return _total([_sq(a - b) for a, b in zip(x, y, strict=True)])


def rect_gap2(a: Box, b: Box) -> Column:
    """The least squared distance between any points of the boxes."""
    return _total([_sq(_gap(*s)) for s in _sides(a, b)])


def rect_far2(a: Box, b: Box) -> Column:
    """The greatest."""
    return _total([_sq(_far(*s)) for s in _sides(a, b)])


def face_gaps2(a: Box, b: Box) -> list[Column]:
    """For each of the 2d faces of a, its least squared distance to b. The greatest of the least of
    one face over boxes that together hold a set is a lower bound for that set; the other order of
    the two isn't."""
    sides = _sides(a, b)
    whole, out = rect_gap2(a, b), []
    for al, ah, bl, bh in sides:
        own = _sq(_gap(al, ah, bl, bh))
        out += [whole - own + _sq(_gap(v, v, bl, bh)) for v in (al, ah)]
    return out


def rect_lb2(a: Box, b: Box) -> Column:
    """A lower bound for the set in a to the set in b: some point touches each face of a."""
    return _most(face_gaps2(a, b))


def _savings(a: Box, b: Box) -> list[Column]:
    """By how much a dimension's greatest squared term falls when b is replaced by its better face."""
    out = []
    for al, ah, bl, bh in _sides(a, b):
        to_lo, to_hi = F.greatest(F.abs(al - bl), F.abs(ah - bl)), F.greatest(F.abs(al - bh), F.abs(ah - bh))
        out.append(_sq(_far(al, ah, bl, bh)) - _sq(F.least(to_lo, to_hi)))
    return out


def rect_ub_safe2(a: Box, b: Box) -> Column:
    """An upper bound in any dimension: the whole of a to the best face of b."""
    return rect_far2(a, b) - _most(_savings(a, b))


def rect_ub2(a: Box, b: Box) -> Column:
    """The upper bound by faces of a, each to the best face of b. One-dimensional faces say nothing
    of what lies between them, so there it is the safe one."""
    sides = _sides(a, b)
    if len(sides) == 1:
        return rect_ub_safe2(a, b)
    whole, saved, out = rect_far2(a, b), _savings(a, b), []
    for i, (al, ah, bl, bh) in enumerate(sides):
        rest = whole - _sq(_far(al, ah, bl, bh))
        other = _most([s for j, s in enumerate(saved) if j != i])
        for v in (al, ah):
            near, far = F.least(F.abs(v - bl), F.abs(v - bh)), F.greatest(F.abs(v - bl), F.abs(v - bh))
            out.append(F.least(rest + _sq(near), rest + _sq(far) - other))
    return _most(out)


def point_dist(x, y) -> Column:
    return F.sqrt(point_dist2(x, y))


def rect_gap(a: Box, b: Box) -> Column:
    return F.sqrt(rect_gap2(a, b))


def rect_far(a: Box, b: Box) -> Column:
    return F.sqrt(rect_far2(a, b))


def rect_lb(a: Box, b: Box) -> Column:
    return F.sqrt(rect_lb2(a, b))


def rect_ub(a: Box, b: Box, safe: bool = False) -> Column:
    return F.sqrt(rect_ub_safe2(a, b) if safe else rect_ub2(a, b))


def rect_union(a: Box, b: Box) -> Box:
    return [F.least(x, y) for x, y in zip(a[0], b[0], strict=True)], [F.greatest(x, y) for x, y in zip(a[1], b[1], strict=True)]


def rect_expand(a: Box, by: float) -> Box:
    return [x - by for x in a[0]], [x + by for x in a[1]]


def box_aggregates(d: int, c: str = "c", lo: str = "lo", hi: str = "hi") -> list[Column]:
    """min and max of each coordinate: always the points' own extremes, so each face is touched."""
    return [F.min(f"{c}{i}").alias(f"{lo}{i}") for i in range(d)] + [F.max(f"{c}{i}").alias(f"{hi}{i}") for i in range(d)]


def cell_id(c: Sequence[Column], lo: Sequence[float], width: Sequence[float], bits: int) -> Column:
    """The cell of a point on a grid of 2^bits cells a dimension, by interleaved bits; a parent is
    the same shifted right by d bits a level. Points outside go to the border cells."""
    d, top = len(c), (1 << bits) - 1
    out = F.lit(0).cast("long")
    for i, x in enumerate(c):
        at = F.least(F.greatest(F.floor((x - F.lit(lo[i])) / F.lit(width[i] or 1.0) * (1 << bits)), F.lit(0)), F.lit(top)).cast("long")
        for b in range(bits):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(at, b).bitwiseAND(F.lit(1).cast("long")), b * d + i))
    return out


def cell_parent(cell: Column, d: int, levels: int = 1) -> Column:
    return F.shiftright(cell, d * levels)
