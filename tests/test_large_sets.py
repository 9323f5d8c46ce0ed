"""Queries whose sets grow with the table give the same distances once a set is too large for a task."""

from functools import partial

import numpy as np
import pytest

from setdist import queries
from setdist.operators import pairwise as in_task
from setdist.plans import auto
from setdist.sources import points as P


@pytest.mark.parametrize("name, source", [("docs_by_lang", "documents_by_lang"), ("toxic_vs_clean", "documents_by_toxic"), ("pages_vs_benchmark", "pages_and_items"), ("route_replacement", "parts")])
def test_sets_over_the_cap(spark, sf_dir, monkeypatch, name, source):
    small = partial(in_task.pairwise, limit=5)
    monkeypatch.setattr(queries, "pairwise", small)
    monkeypatch.setattr(auto, "pairwise", small)
    monkeypatch.setattr(auto, "MAX_GROUP_POINTS", 5)
    monkeypatch.setattr(auto, "FORCE_PAIRS", 0)
    sets = {}
    for r in getattr(P, source)(spark, sf_dir).collect():
        sets.setdefault(r["set_id"], []).append((r["c0"], r["c1"]))
    sets = {k: np.array(v, float) for k, v in sets.items() if k is not None}
    assert max(map(len, sets.values())) > 5
    h = lambda a, b: float(np.sqrt(((sets[a][:, None] - sets[b][None]) ** 2).sum(2)).min(1).max())
    rows = queries.QUERIES[name](spark, sf_dir).collect()
    got = {(r[0], r[1]): (r["h_ab"] if name == "route_replacement" else r["h"]) for r in rows}
    assert got == pytest.approx({(a, b): h(a, b) for a in sets for b in sets if (a < b if name == "route_replacement" else a != b)}, abs=2e-6)
