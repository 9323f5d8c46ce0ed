"""The searches in one task: worked values, equality with brute force, costs, and the traps."""

import math

import numpy as np
import pytest

from setdist.functions import arrays as A
from setdist.intask import searches as S
from setdist.intask.collection import browse, node_bound2
from setdist.intask.tree import Costs, Heap, Tree
from setdist.sources.trajgen import path

LEFT = np.array([(0, 0), (3, 4), (6, 0), (6, 8)], float)
RIGHT = np.array([(0, 1), (3, 0), (7, 0)], float)


def some_set(pick, d):
    n, kind = int(pick.integers(1, 80)), pick.integers(5)
    if kind == 0:
        return np.cumsum(pick.normal(size=(n, d)), 0)
    if kind == 1:
        return pick.random((n, d)) * 10
    if kind == 2:
        return pick.integers(0, 3, (n, d)).astype(float)
    if kind == 3:
        return np.tile(pick.random(d), (n, 1)) + 1e9
    return np.stack([np.linspace(0, 9, n)] * d, 1)


@pytest.mark.parametrize("method", [*S.METHODS, "block"])
def test_worked_example(method):
    assert S.directed(LEFT, RIGHT, method) == pytest.approx(math.sqrt(65))
    assert S.directed(RIGHT, LEFT, method) == pytest.approx(3)
    assert [S.directed(LEFT, RIGHT, method, k) for k in (1, 2, 3, 4)] == [pytest.approx(4), pytest.approx(1), pytest.approx(1), None]
    assert S.directed(LEFT[:0], RIGHT, method) is None and S.directed(LEFT, RIGHT[:0], method) is None
    ends = LEFT.min(0), LEFT.max(0), RIGHT.min(0), RIGHT.max(0)
    assert (A.lb2(*ends), A.ub2(*ends), A.ub_safe2(*ends)) == (49, 98, 98)


@pytest.mark.parametrize("seed", range(6))
def test_all_methods_equal_brute_force(seed):
    pick = np.random.default_rng(seed)
    for _ in range(40):
        d = int(pick.integers(1, 4))
        x, y = some_set(pick, d), some_set(pick, d)
        nn = np.sort(np.sqrt(A.brute(x, y)))[::-1]
        same = lambda got, want: got == pytest.approx(want, rel=1e-9, abs=1e-6)
        for method in S.METHODS:
            for skip in (0, 3):
                got = S.directed(x, y, method, skip, int(pick.integers(2, 9)))
                assert got is None if skip >= len(x) else same(got, nn[skip]), (method, skip)
        for options in ({"inherit": True}, {"expand": "x_first"}, {"expand": "y_first"}):
            assert same(S.directed(x, y, "inc_gap", **options), nn[0])
            assert same(S.directed(x, y, "inc", **options), nn[0])
        assert same(S.directed(x, y, "bf", lazy=True), nn[0])
        both = max(nn[0], math.sqrt(A.brute(y, x).max()))
        for variant in ("two_pass", "carry", "joint"):
            assert same(S.symmetric(Tree(x), Tree(y), variant=variant), both)
        assert S.directed(x, x) == 0 and S.directed(x[: len(x) // 2 + 1], x) == 0


def test_dropping_by_the_lower_bound_would_be_wrong():
    """A Y node whose face bound is over the X node's upper bound may still hold a nearest point."""
    pick, wrong = np.random.default_rng(8), 0
    for _ in range(300):
        x, y = pick.integers(0, 9, (5, 2)).astype(float), pick.integers(0, 9, (8, 2)).astype(float)
        al, ah = x.min(0), x.max(0)
        parts = [y[:4], y[4:]]
        ub = min(float(A.ub2(al, ah, p.min(0), p.max(0))) for p in parts)
        left = [p for p in parts if A.lb2(al, ah, p.min(0), p.max(0)) <= ub]
        near = [p for p in parts if A.gap2(al, ah, p.min(0), p.max(0)) <= ub * (1 + 1e-12)]
        assert A.brute(x, np.vstack(near)).max() == A.brute(x, y).max()
        wrong += not left or A.brute(x, np.vstack(left)).max() != A.brute(x, y).max()
    assert wrong > 0


@pytest.mark.parametrize("kind", ["tiles", "zorder"])
def test_trees_are_tight(kind):
    pick = np.random.default_rng(1)
    for n in (1, 2, 7, 8, 9, 300):
        x = pick.random((n, 3))
        t = Tree(x, 4, kind)
        assert sorted(t.ids.tolist()) == list(range(n)) and np.array_equal(t.lo[:n], x[t.ids])
        for node in range(n, t.root + 1):
            kids = slice(t.first[node], t.last[node])
            assert np.array_equal(t.lo[node], t.lo[kids].min(0)) and np.array_equal(t.hi[node], t.hi[kids].max(0))
            assert {t.level[k] for k in range(t.first[node], t.last[node])} == {t.level[node] - 1}


def test_heap_counts_and_orders():
    c = Costs()
    h, pick = Heap(c), np.random.default_rng(0)
    keys = pick.integers(0, 20, 200).tolist()
    for i, k in enumerate(keys):
        h.push(k, i)
    assert [h.pop() for _ in keys] == sorted(zip(keys, range(200), strict=True)) and c.pushes == c.pops == 200 and c.pq_cmps > 200


def test_costs_move_as_reported():
    """On paths along streets: fewer nodes for the searches on X than for the scan, far fewer when both
    trees are opened; its queue costs least. Distances are counted, and no order is claimed for them."""
    total = {m: Costs() for m in S.METHODS}
    for a in range(0, 24, 2):
        x, y = path(a, 400), path(a + 1, 400)
        for m in S.METHODS:
            S.directed(x, y, m, fanout=6, costs=total[m])
    nodes, queue = ({m: getattr(total[m], k) for m in S.METHODS} for k in ("nodes", "pq_cmps"))
    assert nodes["df"] * 2 < nodes["scan"] and nodes["bf"] * 2 < nodes["scan"]
    assert nodes["inc"] * 5 < min(nodes["df"], nodes["bf"]) and nodes["inc_gap"] <= nodes["inc"]
    assert queue["inc"] < min(queue["df"], queue["bf"], queue["scan"]) and queue["inc_gap"] < queue["inc"]


@pytest.mark.parametrize("mode", ["from", "to", "sym"])
@pytest.mark.parametrize("estimator", ["face", "gap", "none"])
def test_browsing_a_collection(mode, estimator):
    pick = np.random.default_rng(3)
    query = pick.random((15, 2)) * 5
    sets = {i: pick.random((int(pick.integers(1, 20)), 2)) * 5 + pick.random(2) * 30 for i in range(50)}
    want = {}
    for i, s in sets.items():
        a, b = math.sqrt(A.brute(query, s).max()), math.sqrt(A.brute(s, query).max())
        want[i] = {"from": a, "to": b, "sym": max(a, b)}[mode]
    c = Costs()
    it = browse(query, sets, mode, estimator=estimator, c=c)
    first = [next(it) for _ in range(5)]
    assert [d for _, d in first] == pytest.approx(sorted(want.values())[:5])
    if estimator == "face":
        assert c.evaluated < 40
    assert len(list(it)) == 45


def test_index_nodes_take_the_gap_towards_the_query():
    """A face of an index node is touched by some set, so its face bound is wrong for the others."""
    ql, qh = np.array([4.0, 4.0]), np.array([5.0, 5.0])
    sets = [np.array([[4.5, 4.5]]), np.array([[40.0, 4.5]])]
    lo, hi = np.minimum(sets[0].min(0), sets[1].min(0)), np.maximum(sets[0].max(0), sets[1].max(0))
    assert A.lb2(lo, hi, ql, qh) > A.brute(sets[0], np.array([[4.5, 4.5]])).max()
    assert node_bound2(ql, qh, lo, hi, "to") == 0
