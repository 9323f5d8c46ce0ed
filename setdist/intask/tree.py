"""A bulk-loaded containment tree in flat arrays, and a heap that counts its comparisons."""

from __future__ import annotations

from dataclasses import asdict, dataclass

import numpy as np

FANOUT = 8


@dataclass
class Costs:
    """nodes: index nodes opened. dists: least and greatest distances by definition (a bound takes one
    for each pair of faces). bound_evals: each bound as one. pq_cmps: comparisons in queues;
    sort_cmps: in sorts of children. pushes and pops of queues; millis: wall clock."""

    nodes: int = 0
    dists: int = 0
    bound_evals: int = 0
    pq_cmps: int = 0
    sort_cmps: int = 0
    pushes: int = 0
    pops: int = 0
    millis: float = 0.0

    def row(self) -> dict:
        return asdict(self)

    def add(self, other: Costs) -> None:
        self.nodes += other.nodes
        self.dists += other.dists
        self.bound_evals += other.bound_evals
        self.pq_cmps += other.pq_cmps
        self.sort_cmps += other.sort_cmps
        self.pushes += other.pushes
        self.pops += other.pops
        self.millis += other.millis


class Heap:
    """A binary heap of (key, payload), least key first, equal keys by insertion."""

    def __init__(self, costs: Costs):
        self.items, self.costs, self.count = [], costs, 0

    def __len__(self):
        return len(self.items)

    def push(self, key: float, load) -> None:
        items, c = self.items, self.costs
        entry = (key, self.count, load)
        self.count += 1
        c.pushes += 1
        items.append(entry)
        i = len(items) - 1
        while i:
            up = (i - 1) >> 1
            c.pq_cmps += 1
            if items[up] < entry:  # counts differ, so loads are not compared
                break
            items[i] = items[up]
            i = up
        items[i] = entry

    def fill(self, keys: list[float], loads: list) -> None:
        """Pushes in order."""
        items, n, cmps = self.items, self.count, 0
        for key, load in zip(keys, loads, strict=True):
            entry, i = (key, n, load), len(items)
            n += 1
            items.append(entry)
            while i:
                up = (i - 1) >> 1
                cmps += 1
                if items[up] < entry:
                    break
                items[i] = items[up]
                i = up
            items[i] = entry
        self.costs.pushes += n - self.count
        self.costs.pq_cmps += cmps
        self.count = n

    def pop(self):
        items, c = self.items, self.costs
        c.pops += 1
        top, last, n = items[0], items.pop(), len(items)
        if n:
            i = 0
            while (kid := 2 * i + 1) < n:
                if kid + 1 < n:
                    c.pq_cmps += 1
                    if items[kid + 1] < items[kid]:
                        kid += 1
                c.pq_cmps += 1
                if last < items[kid]:
                    break
                items[i] = items[kid]
                i = kid
            items[i] = last
        return top[0], top[2]


class Tree:
    """Nodes of all levels in shared arrays: `lo`, `hi`, `level` (0: a point), and the range `first`
    to `last` of each node's children. `ids` has the point's number in the input. The last node is
    the root. Boxes are the points' own extremes."""

    def __init__(self, points: np.ndarray, fanout: int = FANOUT, kind: str = "tiles"):
        points = np.asarray(points, float)
        if points.ndim != 2 or not len(points):
            raise ValueError("a tree needs points")
        order = {"tiles": _tiles, "zorder": _zorder, "grid": _zorder}[kind]
        first = order(points, fanout)
        levels = [{"lo": points[first], "hi": points[first], "a": np.zeros(len(points), np.int64), "b": np.zeros(len(points), np.int64)}]
        self.ids = first
        while len(levels[-1]["lo"]) > 1 or len(levels) == 1:
            low = levels[-1]
            if len(levels) > 1:
                perm = order((low["lo"] + low["hi"]) / 2, fanout)
                for k in low:
                    low[k] = low[k][perm]
            cuts = np.arange(0, len(low["lo"]), fanout)
            levels.append({"lo": np.minimum.reduceat(low["lo"], cuts), "hi": np.maximum.reduceat(low["hi"], cuts), "a": cuts, "b": np.minimum(cuts + fanout, len(low["lo"]))})
        base, parts = 0, {"lo": [], "hi": [], "a": [], "b": [], "level": []}
        for n, level in enumerate(levels):
            below = base - (len(levels[n - 1]["lo"]) if n else 0)
            parts["lo"].append(level["lo"])
            parts["hi"].append(level["hi"])
            parts["a"].append(level["a"] + below * bool(n))
            parts["b"].append(level["b"] + below * bool(n))
            parts["level"].append(np.full(len(level["lo"]), n))
            base += len(level["lo"])
        self.lo, self.hi = np.concatenate(parts["lo"]), np.concatenate(parts["hi"])
        self.first, self.last = np.concatenate(parts["a"]).tolist(), np.concatenate(parts["b"]).tolist()
        self.level = np.concatenate(parts["level"]).tolist()
        self.root, self.n, self.d, self._sides = base - 1, len(points), points.shape[1], None

    def sides(self) -> list[list[float]]:
        """Low and high ends of all nodes by coordinate."""
        if self._sides is None:
            self._sides = [e[:, i].tolist() for i in range(self.d) for e in (self.lo, self.hi)]
        return self._sides


def _tiles(centres: np.ndarray, fanout: int) -> np.ndarray:
    """Sort by the first coordinate, cut into slabs, sort those by the next, and so on."""
    order = np.arange(len(centres))

    def cut(rows: np.ndarray, dim: int) -> np.ndarray:
        rows = rows[np.argsort(centres[rows, dim], kind="stable")]
        left = centres.shape[1] - dim
        if left == 1 or len(rows) <= fanout or dim >= 3:
            return rows
        slabs = max(1, int(np.ceil((len(rows) / fanout) ** (1 / left))))
        size = int(np.ceil(len(rows) / slabs / fanout)) * fanout
        return np.concatenate([cut(rows[k : k + size], dim + 1) for k in range(0, len(rows), size)])

    return cut(order, 0)


def _zorder(centres: np.ndarray, fanout: int) -> np.ndarray:
    d = min(centres.shape[1], 6)
    lo, span = centres.min(0), np.maximum(np.ptp(centres, axis=0), 1e-300)
    bits = 60 // d
    at = np.minimum((centres - lo) / span * (1 << bits), (1 << bits) - 1).astype(np.int64)
    key = np.zeros(len(centres), np.int64)
    for b in range(bits):
        for i in range(d):
            key |= ((at[:, i] >> b) & 1) << (b * d + i)
    return np.argsort(key, kind="stable")
