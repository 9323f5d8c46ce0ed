"""Incremental search for the sets most like a query, over a tree of the sets' boxes in one task."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np

from setdist.functions import arrays as A
from setdist.intask.searches import SHARED_CELLS, Pair, made_pairs, run
from setdist.intask.tree import FANOUT, Costs, Heap, Tree

MODES = ("from", "to", "sym")
#: Pairs of nodes whose bounds are made in one array step.
STEP_CELLS = 1 << 15


def distance(q: Tree, y: Tree, mode: str, method: str, c: Costs) -> float:
    out = 0.0
    if mode in ("from", "sym"):
        out = run(q, y, method, 0, c)[0][0]
    if mode in ("to", "sym"):
        out = max(out, run(y, q, method, 0, c)[0][0])
    return math.sqrt(out)


def distances(q: Tree, y: Tree, mode: str, methods) -> dict[str, tuple[float, Costs]]:
    """The distance by each of several methods and what it cost."""
    return _by_method([Pair(q, y)] * (mode != "to") + [Pair(y, q)] * (mode != "from"), methods)


def _by_method(sides: list[Pair], methods) -> dict[str, tuple[float, Costs]]:
    out = {}
    for method in methods:
        c = Costs(millis=sum(pair.took for pair in sides if pair.lists))
        out[method] = math.sqrt(max(run(pair.x, pair.y, method, 0, c, pair)[0][0] for pair in sides)), c
    return out


def distances_to(q: Tree, ys: list[Tree], mode: str, methods) -> list[dict[str, tuple[float, Costs]]]:
    """distances() to each of many. The bounds of small trees of as many points are made in the same array steps."""
    out: list = [None] * len(ys)
    by_size: dict[int, list[int]] = {}
    for k, y in enumerate(ys):
        by_size.setdefault(y.n, []).append(k)
    for some in by_size.values():
        cells = len(q.lo) * len(ys[some[0]].lo)
        if cells > SHARED_CELLS:
            for k in some:
                out[k] = distances(q, ys[k], mode, methods)
            continue
        step = max(1, STEP_CELLS // cells)
        for at in range(0, len(some), step):
            part = some[at : at + step]
            sides = [made_pairs(q, [ys[k] for k in part], back) for back in (False, True) if mode != ("from" if back else "to")]
            for k, pairs in zip(part, zip(*sides, strict=True), strict=True):
                out[k] = _by_method(list(pairs), methods)
    return out


def set_bound2(ql, qh, lo, hi, mode: str, estimator: str = "face"):
    """A lower bound for one set with box (lo, hi), tight on both sides."""
    if estimator == "none":
        return np.zeros(np.shape(lo)[:-1])
    if estimator == "gap":
        return A.gap2(ql, qh, lo, hi)
    there, back = A.lb2(ql, qh, lo, hi), A.lb2(lo, hi, ql, qh)
    return {"from": there, "to": back}.get(mode, np.maximum(there, back))


def node_bound2(ql, qh, lo, hi, mode: str, estimator: str = "face"):
    """For an index node over several sets. Its faces are touched by some set and not by each, so only
    the query's own faces count, and in the other direction the gap between the boxes."""
    if estimator == "none":
        return np.zeros(np.shape(lo)[:-1])
    return A.gap2(ql, qh, lo, hi) if mode == "to" or estimator == "gap" else A.lb2(ql, qh, lo, hi)


class BoxTree(Tree):
    """A tree whose lowest nodes are the sets' boxes."""

    def __init__(self, lo: np.ndarray, hi: np.ndarray, fanout: int = FANOUT):
        super().__init__((lo + hi) / 2, fanout)
        n = len(lo)
        self.lo[:n], self.hi[:n] = lo[self.ids], hi[self.ids]
        first, level = np.array(self.first), np.array(self.level)
        for k in range(1, level[self.root] + 1):
            nodes, low = np.flatnonzero(level == k), np.flatnonzero(level == k - 1)
            nodes = nodes[np.argsort(first[nodes])]  # their children are all of the level below, in this order
            cuts = first[nodes] - low[0]
            self.lo[nodes] = np.minimum.reduceat(self.lo[low], cuts)
            self.hi[nodes] = np.maximum.reduceat(self.hi[low], cuts)


def browse(query: np.ndarray, sets: dict[object, np.ndarray], mode: str = "sym", method: str = "inc_gap", estimator: str = "face", c: Costs | None = None, fanout: int = FANOUT) -> Iterator[tuple[object, float]]:
    """(set, distance) in increasing distance, each as soon as it is certain. One queue holds index
    nodes, sets with a bound, and sets with their distance; one of the last at its head is final.
    The generator's costs are in `c`; `c.evaluated` counts the distances it took."""
    c = c or Costs()
    c.evaluated = 0
    names = list(sets)
    if not names or not len(query):
        return
    q = Tree(query, fanout)
    index = BoxTree(np.array([sets[k].min(0) for k in names]), np.array([sets[k].max(0) for k in names]), fanout)
    measure = lambda at: distance(q, Tree(sets[names[at]], fanout), mode, method, c)
    for at, dist in browse_index(q, index, measure, mode, estimator, c):
        yield names[at], dist


def bounds_of(q: Tree, index: BoxTree, mode: str, estimator: str) -> np.ndarray:
    """The lower bounds of the query's distance to all nodes of the index; its sets come first."""
    ql, qh, n = q.lo[q.root], q.hi[q.root], index.n
    sets, nodes = set_bound2(ql, qh, index.lo[:n], index.hi[:n], mode, estimator), node_bound2(ql, qh, index.lo[n:], index.hi[n:], mode, estimator)
    return np.sqrt(np.concatenate([sets, nodes]))


def browse_index(q: Tree, index: BoxTree, measure: Callable[[int], float], mode: str, estimator: str, c: Costs, keys: np.ndarray | None = None) -> Iterator[tuple[int, float]]:
    """browse() over an index that is there, with the numbers of its boxes. `measure` takes a set's distance; `keys` are bounds_of()."""
    c.evaluated = 0
    keys = bounds_of(q, index, mode, estimator) if keys is None else keys
    queue, n, level, first, last, names = Heap(c), index.n, index.level, index.first, index.last, index.ids
    # what is done is queued as the number of its node less the number of all
    queue.push(0.0, index.root)
    while len(queue):
        key, at = queue.pop()
        if at < 0:
            yield int(names[at + len(level)]), key
        elif at < n:
            c.evaluated += 1
            queue.push(measure(int(names[at])), at - len(level))
        else:
            c.nodes += 1
            a, b = first[at], last[at]
            c.bound_evals += b - a
            c.dists += (b - a) * 2 * q.d * (2 if level[at] == 1 and mode == "sym" else 1)
            queue.fill(keys[a:b].tolist(), range(a, b))
