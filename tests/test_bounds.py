"""Closed forms against the definition by faces, and what each bound promises."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from setdist.functions import arrays as A
from setdist.functions import boxes as B


def faces(lo, hi):
    for i, v in itertools.product(range(len(lo)), (lo, hi)):
        a, b = lo.copy(), hi.copy()
        a[i] = b[i] = v[i]
        yield a, b


def by_faces(al, ah, bl, bh):
    lower = max(A.gap2(a, b, bl, bh) for a, b in faces(al, ah))
    upper = max(min(A.far2(a, b, c, d) for c, d in faces(bl, bh)) for a, b in faces(al, ah))
    safe = min(A.far2(al, ah, c, d) for c, d in faces(bl, bh))
    return lower, upper, safe


def some_boxes(d, n, seed):
    pick = np.random.default_rng(seed)
    for k in range(n):
        whole = k % 3 == 0
        draw = (lambda: pick.integers(0, 5, (2, d)).astype(float)) if whole else (lambda: pick.normal(0, 3, (2, d)))
        p, q = np.sort(draw(), 0), np.sort(draw(), 0)
        yield p[0], p[1], q[0], q[1]


@pytest.mark.parametrize("d", [1, 2, 3, 5, 8])
def test_closed_forms_equal_faces(d):
    for al, ah, bl, bh in some_boxes(d, 150, d):
        lower, upper, safe = by_faces(al, ah, bl, bh)
        assert np.isclose(A.lb2(al, ah, bl, bh), lower) and np.isclose(A.ub_safe2(al, ah, bl, bh), safe)
        assert np.isclose(A.ub2(al, ah, bl, bh), safe if d == 1 else upper)


@pytest.mark.parametrize("d", [1, 2, 3])
def test_columns_equal_arrays(spark, d):
    rows = [[float(v) for part in b for v in part] for b in some_boxes(d, 60, 7)]
    names = [f"{s}{e}{i}" for s in "ab" for e in ("lo", "hi") for i in range(d)]
    a, b = B.box("a", d), B.box("b", d)
    got = spark.createDataFrame(rows, ", ".join(f"{n} double" for n in names)).select(*names, B.rect_gap2(a, b).alias("gap"), B.rect_far2(a, b).alias("far"), B.rect_lb2(a, b).alias("lb"), B.rect_ub2(a, b).alias("ub"), B.rect_ub_safe2(a, b).alias("safe")).collect()
    for r in got:
        part = [np.array([r[n] for n in names[k * d : k * d + d]]) for k in range(4)]
        want = [f(*part) for f in (A.gap2, A.far2, A.lb2, A.ub2, A.ub_safe2)]
        assert np.allclose([r[n] for n in ("gap", "far", "lb", "ub", "safe")], want)


points = st.integers(1, 3).flatmap(lambda d: st.tuples(*[st.lists(st.tuples(*[st.floats(-50, 50, allow_nan=False, width=32)] * d), min_size=1, max_size=12)] * 2))


@settings(max_examples=150, deadline=None)
@given(points)
def test_bounds_hold(sets):
    x, y = (np.array(s, float) for s in sets)
    nn = A.brute(x, y)
    ends = x.min(0), x.max(0), y.min(0), y.max(0)
    slack = 1e-9 * (1 + A.far2(*ends))
    assert A.lb2(*ends) <= nn.max() + slack and nn.max() <= A.ub2(*ends) + slack and A.ub2(*ends) <= A.ub_safe2(*ends) + slack


def test_one_dimension_needs_the_safe_bound():
    a = np.array([0.0]), np.array([1.0])
    assert max(min(A.far2(f, g, c, d) for c, d in faces(*a)) for f, g in faces(*a)) == 0  # and h may be 0.5
    assert A.ub2(*a, *a) >= 0.25


def test_least_over_boxes_first_then_faces():
    """The greatest over faces of the least over boxes is a lower bound; the other order isn't always."""
    pick, wrong = np.random.default_rng(2), 0
    for _ in range(400):
        x, y = pick.integers(0, 8, (4, 2)).astype(float), pick.integers(0, 8, (6, 2)).astype(float)
        h = A.brute(x, y).max()
        parts = [y[:2], y[2:4], y[4:]]
        al, ah = x.min(0), x.max(0)
        sound = max(min(A.gap2(f, g, p.min(0), p.max(0)) for p in parts) for f, g in faces(al, ah))
        wrong += min(A.lb2(al, ah, p.min(0), p.max(0)) for p in parts) > h + 1e-9
        assert sound <= h + 1e-9
    assert wrong > 0


def test_cells_nest(spark):
    pick = np.random.default_rng(4)
    rows = [(float(a), float(b)) for a, b in pick.random((200, 2))]
    df = spark.createDataFrame(rows, "c0 double, c1 double")
    fine, coarse = B.cell_id(B.columns("c", 2), [0.0, 0.0], [1.0, 1.0], 6), B.cell_id(B.columns("c", 2), [0.0, 0.0], [1.0, 1.0], 4)
    assert all(r["p"] == r["q"] for r in df.select(B.cell_parent(fine, 2, 2).alias("p"), coarse.alias("q")).collect())


def test_other_metrics(spark):
    from setdist.functions import metrics as M

    pick, d = np.random.default_rng(5), 2
    norm = {"l2": lambda v: np.sqrt((v * v).sum(-1)), "sq_l2": lambda v: (v * v).sum(-1), "l1": lambda v: np.abs(v).sum(-1), "linf": lambda v: np.abs(v).max(-1)}
    rows, sets = [], []
    for _ in range(30):
        x, y = pick.normal(0, 3, (6, d)), pick.normal(1, 3, (7, d))
        sets.append((x, y))
        rows.append([float(v) for part in (x.min(0), x.max(0), y.min(0), y.max(0)) for v in part])
    names = [f"{s}{e}{i}" for s in "ab" for e in ("lo", "hi") for i in range(d)]
    a, b = B.box("a", d), B.box("b", d)
    for metric, f in norm.items():
        got = spark.createDataFrame(rows, ", ".join(f"{n} double" for n in names)).select(M.least(a, b, metric).alias("least"), M.greatest(a, b, metric).alias("most"), M.safe_upper(a, b, metric).alias("upper")).collect()
        for r, (x, y) in zip(got, sets, strict=True):
            pairs = f(x[:, None] - y[None])
            assert r["least"] <= pairs.min() + 1e-9 and r["most"] >= pairs.max() - 1e-9 and r["upper"] >= pairs.min(1).max() - 1e-9
