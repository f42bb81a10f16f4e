"""Sampled sizes without an index."""

from pathplan.model import Graph
from pathplan.operators import traverse
from pathplan.operators.interval_index import build_index
from pathplan.plans import cost
from test_classes import reach, some_graph


def test_counts_of_many_sources_in_one_search(spark):
    """70 sources: two searches, one with a mark in the sign."""
    edges = some_graph(90, 130, 7)
    truth = reach(edges, range(90))
    g = Graph.from_rows(spark, edges, range(90)).saved()
    v, w = g.nodes.filter("node_id < 70").unionByName(spark.createDataFrame([(999,)], "node_id long")), g.nodes.filter("node_id % 3 = 1")
    found = {r.a: r["count"] for r in traverse.reach_counts(g, v, w).collect()}
    assert found == {a: n for a in range(70) if (n := sum(b % 3 == 1 for b in truth[a]))}
    index = build_index(g)
    same = [cost.estimate_reach(g, i, v.filter("node_id < 70"), w, 20).collect() for i in (None, index)]
    assert same[0] == same[1]
