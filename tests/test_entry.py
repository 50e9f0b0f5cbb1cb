"""The driver's contract."""

from __future__ import annotations

import __spark_entry__ as entry


def test_names_match():
    queries, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(queries) and all(callable(q) for q in queries.values())
    assert {"range_grid_rects_synth", "knn_rtree_k10", "join_dj_auto_rects"} <= set(queries)
