"""The tables of the graph move phrases once, and items not at all."""

from __future__ import annotations

from phrasemine.indexes import shared


def test_graph_tables_shuffle_once(spark):  # noqa: ANN001, ANN201
    rows = [(d, 1, "a b c", 3) for d in range(30)] + [(1, 4, "a c", 2), (2, 2, "b d", 2), (None, 1, "a b", 2)]
    nodes, links, roots = shared.graph_tables(spark.createDataFrame(rows, "doc_id long, pos int, phrase string, len int"))
    for table in (nodes, links, roots):
        assert table._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1
    own = lambda t, d: sorted(tuple(r)[1:] for r in t.where(f"doc_id = {d}").collect())
    assert own(nodes, 1) == [(1, "a", 1), (2, "b", 2), (3, "c", 4), (5, "c", 2)] and own(links, 1) == [(1, 5)] and own(roots, 1) == [("a", 1), ("b", 2), ("c", 3)]
    assert own(nodes, 2) == [(1, "a", 1), (2, "b", 3), (3, "c", 4), (3, "d", 2)] and own(links, 2) == [] and own(roots, 2) == [("a", 1), ("b", 2), ("c", 3), ("d", 3)]
