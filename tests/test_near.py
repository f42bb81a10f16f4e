"""Plans over large graphs collect and index what lies between the ends of a path, not the whole."""

import pytest

from pathplan.conf import EngineConf
from pathplan.model import Graph
from pathplan.operators import search, traverse
from pathplan.plans.planner import Engine
from test_classes import reach, some_graph

TEXT = "SELECT x, y FROM g LET NODE x, NODE y, PATH p WHERE x.node_id < 3 AND y.node_id > 20 AND y.node_id < 1000 AND p CONNECTS x TO y"


@pytest.mark.parametrize("strategy", ["dfs", "kernel", "pair", "interval"])
def test_a_part_of_a_large_graph(spark, monkeypatch, strategy):
    """A graph of 60 nodes beside a ring of 500 that no source reaches."""
    edges = some_graph(60, 100, 5) + [(1000 + i, 1000 + (i + 1) % 500) for i in range(500)]
    e = Engine(Graph.from_rows(spark, edges, range(60)).saved(), EngineConf(whole_edges=50))
    sizes = []
    for owner, name in ((search.KernelIndex, "collect"), (traverse.Adjacency, "collect")):
        plain = getattr(owner, name)
        monkeypatch.setattr(owner, name, lambda x, *a, f=plain: sizes.append((x.rows if hasattr(x, "rows") else x.edges).count()) or f(x, *a))
    truth = reach(edges, range(3))
    found = e.execute(TEXT, strategies=(strategy,))
    assert sorted(map(tuple, found.collect())) == sorted((a, b) for a in range(3) for b in truth[a] if b > 20 and b < 1000)
    assert all(n <= 160 for n in sizes) and len(sizes) == (strategy != "interval")
    assert "index" not in e.made
