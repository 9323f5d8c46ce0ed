"""The driver's contract, and every query with an oracle on the small tables."""

import duckdb
import pytest

from setdist.queries import QUERIES, SQL

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One of each plan; the driver runs all of them.
SAMPLE = ["directed_frontier_pairs", "directed_inc_gap", "symmetric_joint", "partial_quantile", "rect_ub_pairs", "cells_level", "traj_search_sym", "knn_join", "farthest_pair", "box_range_join", "traj_time_overlap", "asof_nearest_event", "coverage_cube", "distance_matrix", "ranked_distances"]


@pytest.fixture(scope="module")
def con(sf_dir):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_sql(spark, sf_dir, con, name):
    got = QUERIES[name](spark, sf_dir)
    cur = con.execute(SQL[name])
    names = [c[0] for c in cur.description]
    assert sorted(names) == sorted(got.columns)
    show = lambda v: f"{v:.6f}" if isinstance(v, float) else str(v)
    want = sorted(tuple(show(r[names.index(c)]) for c in got.columns) for r in cur.fetchall())
    assert sorted(tuple(map(show, r)) for r in got.collect()) == want


def test_entry(spark):
    import __spark_entry__ as entry

    rows = entry.entry(spark).collect()
    assert len(rows) == 10 and [r["rank"] for r in rows] == list(range(1, 11))
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(entry.queries()) >= len(QUERIES)
