"""The four searches for the directed distance between two sets in one task: scanning X, the two
branch-and-bound searches on X's tree alone, and the one that opens both trees together. All return
the `skip` + 1 largest nearest-neighbour distances, so `skip` outliers can be left out."""

from __future__ import annotations

import math
import time
from bisect import insort

import numpy as np

from setdist.functions import arrays as A
from setdist.intask.tree import FANOUT, Costs, Heap, Tree

METHODS = ("scan", "df", "bf", "inc", "inc_gap")
#: Slack of prunes as a share of the sets' extent, so that rounding never cuts the answer.
SLACK = 1e-12


#: Pairs of nodes of two trees up to which all their bounds are made at once, and points whose gaps are.
SHARED_CELLS, NEAR_ROWS = 1 << 14, 64


def nearest(p: np.ndarray, tree: Tree, c: Costs) -> tuple[float, int]:
    """Squared distance and node of the point of the tree nearest to p, best first."""
    queue = Heap(c)
    queue.push(0.0, tree.root)
    while True:
        key, node = queue.pop()
        if tree.level[node] == 0:
            return key, node
        a, b = tree.first[node], tree.last[node]
        c.nodes += 1
        c.dists += b - a
        c.bound_evals += b - a
        queue.fill(A.gap2(p, p, tree.lo[a:b], tree.hi[a:b]).tolist(), range(a, b))


def nearest_by_gaps(gaps: list[float] | None, tree: Tree, c: Costs, p: tuple[float, float] | None = None) -> tuple[float, int]:
    """nearest() of a point whose gaps to all nodes are there, or are made as nodes are opened (`p`, of two coordinates): the same
    steps of the same queue, in one loop."""
    level, first, last = tree.level, tree.first, tree.last
    if gaps is None:
        (p0, p1), (lo0, hi0, lo1, hi1) = p, tree.sides()
    items, count, cmps, pops, nodes = [(0.0, 0, tree.root)], 1, 0, 0, 0
    while True:
        pops += 1
        top, moved = items[0], items.pop()
        if n := len(items):
            i = 0
            while (kid := 2 * i + 1) < n:
                if kid + 1 < n:
                    cmps += 1
                    if items[kid + 1] < items[kid]:
                        kid += 1
                cmps += 1
                if moved < items[kid]:
                    break
                items[i] = items[kid]
                i = kid
            items[i] = moved
        node = top[2]
        if level[node] == 0:
            break
        nodes += 1
        for child in range(first[node], last[node]):
            if gaps is None:
                g0 = lo0[child] - p0 if p0 < lo0[child] else p0 - hi0[child] if p0 > hi0[child] else 0.0
                g1 = lo1[child] - p1 if p1 < lo1[child] else p1 - hi1[child] if p1 > hi1[child] else 0.0
                gap = g0 * g0 + g1 * g1
            else:
                gap = gaps[child]
            entry, i = (gap, count, child), len(items)
            count += 1
            items.append(entry)
            while i:
                up = (i - 1) >> 1
                cmps += 1
                if items[up] < entry:
                    break
                items[i] = items[up]
                i = up
            items[i] = entry
    c.nodes += nodes
    c.dists += count - 1
    c.bound_evals += count - 1
    c.pq_cmps += cmps
    c.pushes += count
    c.pops += pops
    return top[0], node


class Pair:
    """Two trees that several searches are run on. Nearest points with what they cost, and the bounds of small trees, are found
    once; each search counts them as its own, with the time they took."""

    def __init__(self, x: Tree, y: Tree):
        self.x, self.y = x, y
        self.found: dict[int, tuple[float, int, Costs]] = {}
        self.rows: dict[int, list] = {}
        self.bounds, self.ends, self.took, self.paid = None, None, 0.0, set()
        self.lists: tuple[list, list, list] | None = None

    def nearest(self, i: int, c: Costs) -> tuple[float, int]:
        if (got := self.found.get(i)) is None:
            own, began = Costs(), time.perf_counter()
            point = None
            if self.lists:
                gaps = self.lists[2][i]
            elif self.x.d == 2:
                gaps, point = None, self.x.lo[i].tolist()
            else:
                k = i // NEAR_ROWS * NEAR_ROWS
                if k not in self.rows:
                    p = self.x.lo[k : min(k + NEAR_ROWS, self.x.n), None]
                    self.rows = {k: A.gap2(p, p, self.y.lo, self.y.hi).tolist()}
                gaps = self.rows[k][i - k]
            got = self.found[i] = (*nearest_by_gaps(gaps, self.y, own, point), own)
            c.add(own)
            own.millis = (time.perf_counter() - began) * 1000
        else:
            c.add(got[2])
        return got[0], got[1]

    def against(self, first: int, last: int, nodes: np.ndarray, c: Costs):
        """Lower and upper bounds and gaps of nodes of X in a row to some of Y; nothing if there are too many to make all."""
        if len(self.x.lo) * len(self.y.lo) > SHARED_CELLS:
            return None
        if self.bounds is None:
            began = time.perf_counter()
            self.bounds = A.bounds2(self.x.lo[:, None], self.x.hi[:, None], self.y.lo, self.y.hi, True)
            self.took = (time.perf_counter() - began) * 1000
            self.paid.add(id(c))
        elif id(c) not in self.paid:
            self.paid.add(id(c))
            c.millis += self.took
        return tuple(b[first:last, nodes] for b in self.bounds)

    def to_root(self) -> tuple[list[float], list[float]]:
        """Lower and upper bounds of all nodes of X to the root of Y."""
        if self.ends is None:
            x, y, r = self.x, self.y, self.y.root
            self.ends = A.lb2(x.lo, x.hi, y.lo[r], y.hi[r]).tolist(), A.ub2(x.lo, x.hi, y.lo[r], y.hi[r]).tolist()
        return self.ends


def made_pairs(q: Tree, ys: list[Tree], back: bool) -> list[Pair]:
    """Pairs of small trees, from `q` to each of `ys` (or back), with all bounds made in the same array steps. Trees of as many points
    have nodes alike, so `ys` must have one number of points."""
    began = time.perf_counter()
    lo, hi, r = np.stack([y.lo for y in ys]), np.stack([y.hi for y in ys]), ys[0].root
    if back:
        made = A.bounds2(lo[:, :, None], hi[:, :, None], q.lo, q.hi, True)
        ends = (lo, hi, q.lo[q.root], q.hi[q.root])
    else:
        made = A.bounds2(q.lo[:, None], q.hi[:, None], lo[:, None], hi[:, None], True)
        ends = (q.lo, q.hi, lo[:, r, None], hi[:, r, None])
    made, lows, highs = [b.tolist() for b in made], A.lb2(*ends).tolist(), A.ub2(*ends).tolist()
    took, out = (time.perf_counter() - began) * 1000 / len(ys), []
    for k, y in enumerate(ys):
        pair = Pair(y, q) if back else Pair(q, y)
        pair.lists, pair.ends, pair.took = tuple(b[k] for b in made), (lows[k], highs[k]), took
        out.append(pair)
    return out


def _nearest(x: Tree, i: int, y: Tree, c: Costs, pair: Pair | None) -> tuple[float, int]:
    return nearest(x.lo[i], y, c) if pair is None else pair.nearest(i, c)


def _faces(d: int, is_point: bool) -> int:
    return 1 if is_point else 2 * d


class Top:
    """The best `size` results so far: (squared distance, x node, y node)."""

    def __init__(self, size: int):
        self.size, self.items = size, []

    def add(self, d2: float, x: int, y: int) -> None:
        insort(self.items, (d2, x, y))
        del self.items[: -self.size]

    @property
    def bar(self) -> float:
        """What a result must reach to count: the least of a full list."""
        return self.items[0][0] if len(self.items) == self.size else -math.inf


def scan(x: Tree, y: Tree, c: Costs, skip: int = 0, pair: Pair | None = None) -> list[tuple[float, int, int]]:
    top = Top(skip + 1)
    for i in range(x.n):
        d2, j = _nearest(x, i, y, c, pair)
        top.add(d2, i, j)
    return top.items[::-1]


def _lower(x: Tree, node: int, y: Tree, c: Costs, pair: Pair | None = None) -> float:
    r, p = y.root, x.level[node] == 0
    c.dists += _faces(x.d, p)
    c.bound_evals += 1
    if pair:
        return pair.to_root()[0][node]
    return float(A.lb2(x.lo[node], x.hi[node], y.lo[r], y.hi[r]))


def _uppers(x: Tree, a: int, b: int, y: Tree, c: Costs, pair: Pair | None = None) -> list[float]:
    r, p = y.root, x.level[a] == 0
    c.dists += (b - a) * _faces(x.d, p) * _faces(x.d, False)
    c.bound_evals += b - a
    if pair:
        return pair.to_root()[1][a:b]
    return A.ub2(x.lo[a:b], x.hi[a:b], y.lo[r], y.hi[r]).tolist()


def depth_first(x: Tree, y: Tree, c: Costs, skip: int = 0, pair: Pair | None = None) -> list[tuple[float, int, int]]:
    """Children by descending bound to the root of Y. The face bound of a node vouches for one point,
    so it may cut only while no result is to be skipped; a branch under the bar is cut with all
    that follow it."""
    top = Top(skip + 1)
    floor = _lower(x, x.root, y, c, pair) if skip == 0 else -math.inf
    slack = SLACK * float(A.far2(x.lo[x.root], x.hi[x.root], y.lo[y.root], y.hi[y.root]))
    stack = [(math.inf, [x.root], [math.inf])]
    while stack:
        bound, nodes, keys = stack[-1]
        if not nodes:
            stack.pop()
            continue
        node, key = nodes.pop(), keys.pop()
        if key < max(floor, top.bar) - slack:
            nodes.clear()  # they are in ascending order, taken from the end
            keys.clear()
            continue
        if x.level[node] == 0:
            d2, j = _nearest(x, node, y, c, pair)
            top.add(d2, node, j)
            continue
        c.nodes += 1
        if skip == 0:
            floor = max(floor, _lower(x, node, y, c, pair))
        a, b = x.first[node], x.last[node]
        ubs = _uppers(x, a, b, y, c, pair)
        order = sorted(range(b - a), key=ubs.__getitem__)
        c.sort_cmps += int((b - a) * max(1, math.ceil(math.log2(b - a))) if b - a > 1 else 0)
        stack.append((key, [a + i for i in order], [ubs[i] for i in order]))
    return top.items[::-1]


def best_first(x: Tree, y: Tree, c: Costs, skip: int = 0, lazy: bool = False, pair: Pair | None = None) -> list[tuple[float, int, int]]:
    """One queue by descending bound. A point's key is its distance, known when its parent is opened;
    with `lazy` it is a bound until the point comes to the head."""
    queue, out = Heap(c), []
    queue.push(-math.inf, (x.root, -1))
    while len(queue) and len(out) <= skip:
        key, (node, j) = queue.pop()
        if x.level[node] == 0:
            if j >= 0:
                out.append((-key, node, j))
            else:
                d2, j = _nearest(x, node, y, c, pair)
                queue.push(-d2, (node, j))
            continue
        c.nodes += 1
        a, b = x.first[node], x.last[node]
        if x.level[node] == 1 and not lazy:
            for child in range(a, b):
                d2, j = _nearest(x, child, y, c, pair)
                queue.push(-d2, (child, j))
        else:
            for child, ub in enumerate(_uppers(x, a, b, y, c, pair), a):
                queue.push(-ub, (child, -1))
    return out


def _count_bounds(x: Tree, first: int, last: int, many: int, points: int, c: Costs, prune: bool) -> None:
    """What the bounds of nodes of X in a row to `many` of Y cost, `points` of which are points."""
    d = x.d
    n, f = (last - first) * many, _faces(d, x.level[first] == 0)
    points *= last - first
    c.bound_evals += (3 if prune else 2) * n
    c.dists += n * f + points * f + (n - points) * f * 2 * d + (n if prune else 0)


def _against(x: Tree, first: int, last: int, y: Tree, nodes: np.ndarray, c: Costs, prune: bool, pair: Pair | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    """Lower and upper bounds, and gaps if they are to prune, of some nodes of X in a row to each of some of Y."""
    _count_bounds(x, first, last, len(nodes), int(np.count_nonzero(nodes < y.n)), c, prune)
    if pair and (made := pair.against(first, last, nodes, c)):
        return made
    return A.bounds2(x.lo[first:last, None], x.hi[first:last, None], y.lo[nodes], y.hi[nodes], prune)


def incremental(sides: list[tuple[Tree, Tree]], c: Costs, skip: int = 0, gap_prune: bool = False, inherit: bool = False, expand: str = "height", floor: float = -math.inf, ceiling: float = math.inf, pair: Pair | None = None) -> list[tuple[float, int, int]]:
    """A main queue of X nodes by descending upper bound, each with a queue of Y nodes by ascending
    lower bound; the head is done when both are points. The side farther from its points is opened,
    Y if they are level. Several (X, Y) sides share the main queue.

    gap_prune drops a Y node that lies farther from the X node than its upper bound: the nearest
    point can't be there (its lower bound would be the wrong test). inherit keeps a parent's bound.
    A head at or under `floor` ends the search without a result; so does one whose lower bound is
    over `ceiling`. `pair` is of one side only."""
    main, out = Heap(c), []
    for side, (x, y) in enumerate(sides):
        second = Heap(c)
        second.push(0.0, y.root)
        main.push(-math.inf, (side, x.root, second))
    slacks = [SLACK * float(A.far2(x.lo[x.root], x.hi[x.root], y.lo[y.root], y.hi[y.root])) for x, y in sides]
    lower, upper, apart = pair.lists if pair and pair.lists else (None, None, None)
    while len(main) and len(out) <= skip:
        key, (side, node, second) = main.pop()
        ub, (x, y) = -key, sides[side]
        if ub <= floor:
            break
        low, other = second.items[0][0], second.items[0][2]
        a, b = x.level[node], y.level[other]
        if a == 0 and b == 0:
            out.append((ub, node, other))
            continue
        if a == 0 and low > ceiling:  # every distance of this point is over it
            break
        if {"height": a > b, "x_first": a > 0, "y_first": b == 0}[expand]:
            c.nodes += 1
            first, last = x.first[node], x.last[node]
            if lower:
                named = [e[2] for e in second.items]
                _count_bounds(x, first, last, len(named), sum(i < y.n for i in named), c, gap_prune)
                for child in range(first, last):
                    best = min(map(upper[child].__getitem__, named))
                    if inherit:
                        best = min(best, ub)
                    queue, some = Heap(c), named
                    if gap_prune:
                        bar, gaps = best + slacks[side], apart[child]
                        some = [i for i in named if gaps[i] <= bar]
                    queue.fill(list(map(lower[child].__getitem__, some)), some)
                    main.push(-best, (side, child, queue))
                continue
            nodes = np.array([e[2] for e in second.items])
            lbs, ubs, gaps = _against(x, first, last, y, nodes, c, gap_prune, pair)
            bests = ubs.min(1)
            if inherit:
                bests = np.minimum(bests, ub)
            kept = gaps <= bests[:, None] + slacks[side] if gap_prune else None
            named = nodes.tolist()
            for k, best in enumerate(bests.tolist()):
                queue = Heap(c)
                if kept is None:
                    queue.fill(lbs[k].tolist(), named)
                else:
                    queue.fill(lbs[k][kept[k]].tolist(), nodes[kept[k]].tolist())
                main.push(-best, (side, first + k, queue))
        else:
            c.nodes += 1
            second.pop()
            if lower:
                first, last = y.first[other], y.last[other]
                _count_bounds(x, node, node + 1, last - first, last - first if y.level[first] == 0 else 0, c, gap_prune)
                best, some = min(ub, min(upper[node][first:last])), range(first, last)
                if gap_prune:
                    bar, gaps = best + slacks[side], apart[node]
                    some = [i for i in some if gaps[i] <= bar]
                second.fill(list(map(lower[node].__getitem__, some)), some)
                main.push(-best, (side, node, second))
                continue
            nodes = np.arange(y.first[other], y.last[other])
            lbs, ubs, gaps = _against(x, node, node + 1, y, nodes, c, gap_prune, pair)
            best = min(ub, float(ubs.min()))
            if gap_prune:
                inside = gaps[0] <= best + slacks[side]
                second.fill(lbs[0][inside].tolist(), nodes[inside].tolist())
            else:
                second.fill(lbs[0].tolist(), nodes.tolist())
            main.push(-best, (side, node, second))
    return out


def run(x: Tree, y: Tree, method: str, skip: int = 0, c: Costs | None = None, pair: Pair | None = None, **options) -> list[tuple[float, int, int]]:
    c = c or Costs()
    began = time.perf_counter()
    try:
        if method == "scan":
            return scan(x, y, c, skip, pair)
        if method == "df":
            return depth_first(x, y, c, skip, pair)
        if method == "bf":
            return best_first(x, y, c, skip, pair=pair, **options)
        if method in ("inc", "inc_gap"):
            return incremental([(x, y)], c, skip, gap_prune=method == "inc_gap", pair=pair, **options)
        raise ValueError(f"method must be one of {METHODS}")
    finally:
        c.millis += (time.perf_counter() - began) * 1000


def witnessed(x: np.ndarray, y: np.ndarray, method: str = "inc_gap", skip: int = 0, fanout: int = FANOUT, costs: Costs | None = None, **options) -> tuple[float, int, int] | None:
    """directed() with the places in x and y of the points that attain it."""
    if not len(x) or not len(y) or skip >= len(x):
        return None
    a, b = Tree(x, fanout), Tree(y, fanout)
    d2, i, j = run(a, b, method, skip, costs, **options)[skip]
    return math.sqrt(d2), int(a.ids[i]), int(b.ids[j])


def directed(x: np.ndarray, y: np.ndarray, method: str = "inc_gap", skip: int = 0, fanout: int = FANOUT, costs: Costs | None = None, **options) -> float | None:
    """h(X, Y) less `skip` outliers; None if either set is empty or has no point left."""
    if not len(x) or not len(y) or skip >= len(x):
        return None
    if method == "block":  # every pair, in blocks: for many coordinates, where boxes rule out little
        if costs is not None:
            costs.dists += len(x) * len(y)
            costs.bound_evals += len(x) * len(y)
        return math.sqrt(np.sort(A.brute(x, y))[-1 - skip])
    if method == "cut" and skip == 0:  # the same, less the rows that can't be the farthest any more
        if costs is not None:
            raise ValueError("method cut counts no costs")
        return math.sqrt(A.farthest(x, y))
    found = run(Tree(x, fanout), Tree(y, fanout), method, skip, costs, **options)
    return math.sqrt(found[skip][0])


def symmetric(x: Tree, y: Tree, method: str = "inc_gap", variant: str = "two_pass", c: Costs | None = None) -> float:
    """The greater of both directions. two_pass: each alone. carry: the second ends as soon as it
    can't pass the first. joint: both in one main queue, and the first result wins."""
    c = c or Costs()
    if variant == "two_pass":
        return math.sqrt(max(run(x, y, method, 0, c)[0][0], run(y, x, method, 0, c)[0][0]))
    if method not in ("inc", "inc_gap"):
        raise ValueError(f"variant {variant} opens both trees together: method must be inc or inc_gap, or variant two_pass")
    gap = method == "inc_gap"
    if variant == "carry":
        first = incremental([(x, y)], c, gap_prune=gap)[0][0]
        second = incremental([(y, x)], c, gap_prune=gap, floor=first)
        return math.sqrt(max(first, *(s[0] for s in second)) if second else first)
    if variant == "joint":
        return math.sqrt(incremental([(x, y), (y, x)], c, gap_prune=gap)[0][0])
    raise ValueError("variant must be two_pass, carry or joint")
