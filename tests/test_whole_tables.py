"""Registered queries run over whole tables: ids lie where a subset would miss them."""

import duckdb
import numpy as np
import pytest

from setdist.queries import QUERIES, SQL
from setdist.sources import points as P

TABLES = {
    "orders": "* REPLACE (CASE WHEN o_custkey = 1 THEN 1 ELSE o_custkey + 1000 END AS o_custkey)",
    "conversations": "* REPLACE (conv_id * 40 AS conv_id)",
    "events": "*",
}


@pytest.fixture(scope="module")
def moved(sf_dir, tmp_path_factory):
    home, con = tmp_path_factory.mktemp("moved"), duckdb.connect()
    for t, columns in TABLES.items():
        con.execute(f"copy (select {columns} from '{sf_dir}/{t}.parquet') to '{home}/{t}.parquet' (format parquet)")
        con.execute(f"create view {t} as select * from '{home}/{t}.parquet'")
    return str(home), con


def sets(points):
    out = {}
    for r in points.collect():
        out.setdefault(r["set_id"], []).append((r["c0"], r["c1"]))
    return {k: np.array(v, float) for k, v in out.items()}


def h(x, y):
    return float(np.sqrt(((x[:, None] - y[None]) ** 2).sum(2)).min(1).max())


def equals_sql(con, name, rows, columns):
    cur = con.execute(SQL[name])
    names = [c[0] for c in cur.description]
    assert sorted(names) == sorted(columns)
    show = lambda v: f"{v:.6f}" if isinstance(v, float) else str(v)
    want = sorted(tuple(show(r[names.index(c)]) for c in columns) for r in cur.fetchall())
    assert sorted(tuple(map(show, r)) for r in rows) == want


def test_search_orders(spark, moved):
    x = sets(P.orders(spark, moved[0]))
    want = sorted((h(v, x[1]), k) for k, v in x.items() if k != 1)[:5]
    got = QUERIES["traj_search_orders"](spark, moved[0])
    rows = got.collect()
    assert [r["set_id"] for r in sorted(rows, key=lambda r: r["rank"])] == [k for _, k in want]
    equals_sql(moved[1], "traj_search_orders", rows, got.columns)


def test_knn_join(spark, moved):
    x = sets(P.conversations(spark, moved[0]))
    got = QUERIES["traj_knn_join"](spark, moved[0])
    rows = got.collect()
    want = {(q, n): round(d, 5) for q in x for n, d in enumerate(sorted(max(h(x[q], x[k]), h(x[k], x[q])) for k in x if k != q)[:3], 1)}
    assert {(r["q_id"], r["rank"]): round(r["dist"], 5) for r in rows} == pytest.approx(want, abs=2e-5)
    equals_sql(moved[1], "traj_knn_join", rows, got.columns)


def test_time_overlap(spark, moved):
    spans = {k: (v[:, 0].min(), v[:, 0].max()) for k, v in sets(P.orders(spark, moved[0])).items()}
    want = {(a, b) for a, (lo, hi) in spans.items() for b, (lo2, hi2) in spans.items() if a != b and lo <= hi2 and lo2 <= hi}
    got = QUERIES["traj_time_overlap"](spark, moved[0])
    rows = got.collect()
    assert {(r["a_set"], r["b_set"]) for r in rows} == want
    equals_sql(moved[1], "traj_time_overlap", rows, got.columns)


def test_distance_matrix(spark, moved):
    x = sets(P.events(spark, moved[0]))
    got = QUERIES["distance_matrix"](spark, moved[0])
    rows = got.collect()
    assert len(x) > 4 and {int(c) for c in got.columns[1:]} == set(x) == {r["x_set"] for r in rows}
    for r in rows:
        for k in x:
            assert r[str(k)] is None if k == r["x_set"] else r[str(k)] == pytest.approx(h(x[r["x_set"]], x[k]), abs=2e-6)
    equals_sql(moved[1], "distance_matrix", rows, got.columns)
