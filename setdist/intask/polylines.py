"""The directed distance between two polylines, all points of whose segments count, in one task."""

from __future__ import annotations

import heapq
import math

import numpy as np


def segments(points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends; a single point is a segment of no length."""
    points = np.asarray(points, float)
    return (points, points) if len(points) == 1 else (points[:-1], points[1:])


def to_segments(p: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances of points (n, d) to segments (m, d): (n, m)."""
    along = b - a
    length2 = np.einsum("md,md->m", along, along)
    t = np.einsum("nmd,md->nm", p[:, None, :] - a[None], along) / np.where(length2 > 0, length2, 1.0)
    near = a[None] + np.clip(t, 0.0, 1.0)[..., None] * along[None]
    return np.sqrt(((p[:, None, :] - near) ** 2).sum(-1))


def directed(x: np.ndarray, y: np.ndarray, share: float = 1e-9, block: int = 256) -> float | None:
    """h of polyline x to polyline y, to `share` of the sets' extent; None if either has no point.

    The distance to one segment of y is convex along a segment of x, so the greater of its values at both
    ends bounds it, and the least of that over y bounds the distance to y. The piece with the highest bound is
    halved until no bound is over what some point attains, as the trees' nodes are opened for points."""
    if not len(x) or not len(y):
        return None
    (a, b), (c, d) = segments(x), segments(y)
    both = np.vstack([x, y]).astype(float)
    slack = share * max(float(np.ptp(both, axis=0).max()), 1e-300)
    ends = np.vstack([a, b[-1:]])
    apart = np.vstack([to_segments(ends[k : k + block], c, d) for k in range(0, len(ends), block)])
    best = float(apart.min(1).max())
    uppers = np.maximum(apart[: len(a)], apart[1 : len(a) + 1] if len(x) > 1 else apart[: len(a)]).min(1)
    queue = [(-float(u), k, a[k], b[k]) for k, u in enumerate(uppers) if u > best + slack]
    heapq.heapify(queue)
    count = len(a)
    while queue and -queue[0][0] > best + slack:
        _, _, p, q = heapq.heappop(queue)
        middle = (p + q) / 2
        three = to_segments(np.stack([p, middle, q]), c, d)
        best = max(best, float(three[1].min()))
        for start, end, two in ((p, middle, three[:2]), (middle, q, three[1:])):
            upper = float(two.max(0).min())
            if upper > best + slack and math.dist(start, end) > slack:
                heapq.heappush(queue, (-upper, count, start, end))
                count += 1
    return best
