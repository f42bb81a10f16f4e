"""Indexes with rows of every node and edge at any size, and strategies over whole graphs."""

import pytest

from pathplan import queries
from pathplan.conf import EngineConf
from pathplan.model import Graph
from pathplan.operators import search, traverse
from pathplan.operators.interval_index import build_index
from pathplan.plans.planner import Engine
from test_classes import reach, some_graph


def ringed(spark):
    edges = some_graph(60, 150, 5) + [(100 + i, 100 + (i + 1) % 9) for i in range(9)]
    return edges, Graph.from_rows(spark, edges, range(70)).saved()


@pytest.mark.parametrize("conf", [EngineConf(dfs_max_edges=3, plain_edges=1), EngineConf(dfs_max_edges=3, plain_edges=1, condense_edges=5)])
def test_forest_edges_of_a_large_graph(spark, monkeypatch, conf):
    """Above dfs_max_edges the index for searches has rows of strong components only; the queries on the index itself do not."""
    edges, g = ringed(spark)
    e = Engine(g, conf)
    monkeypatch.setattr(queries, "engine", lambda *a: e)
    assert e.get("index").members is not None
    assert set(e.get("plain_index").verify(g).values()) == {0}
    assert sorted(map(tuple, queries.QUERIES["index_forest_edges"](spark, "").collect())) == edges
    size = queries.QUERIES["index_size_random"](spark, "").first()
    assert tuple(size) == (g.nodes.count(), len(edges))


def test_one_large_component_in_arrays(spark):
    edges, g = ringed(spark)
    index = build_index(g, conf=EngineConf(plain_edges=1))
    assert index.members is None and set(index.verify(g).values()) == {0}


@pytest.mark.parametrize("n,m", [(40, 20), (60, 120), (60, 400)])
def test_searches_by_class_of_a_large_graph(spark, n, m):
    """As in test_classes, with limits that such a graph is over."""
    edges = some_graph(n, m, n + m)
    truth = reach(edges, range(n))
    g = Graph.from_rows(spark, edges, range(n)).saved()
    v, w = g.nodes.filter("node_id % 2 = 0"), g.nodes.filter("node_id % 3 = 1")
    want = sorted((a, b) for a in range(0, n, 2) for b in truth[a] if b % 3 == 1)
    e = Engine(g, EngineConf(dfs_max_edges=10, plain_edges=5, whole_edges=5, task_rows=0, kernel_rows=0, broadcast_rows=4))
    for strategy in ("bfs", "dfs", "interval", "kernel", "pair"):
        assert sorted(map(tuple, e.phi(v, w, strategy, by_class=True).collect())) == want, strategy
    for strategy in ("dfs", "kernel", "pair"):
        assert sorted(map(tuple, e.phi(v, w, strategy).collect())) == want, strategy
    assert sorted(map(tuple, e.phi(v, w, "interval", backward=True, by_class=True).collect())) == want


@pytest.mark.parametrize("strategy", ["dfs", "kernel", "pair", "interval"])
def test_whole_engines_cut_no_part_out(spark, monkeypatch, strategy):
    edges, g = ringed(spark)
    truth = reach(edges, range(60))
    e = Engine(g, EngineConf(whole_edges=5, dfs_max_edges=10, plain_edges=5), whole=True)
    monkeypatch.setattr(traverse, "between", lambda *a: pytest.fail("a part was cut out"))
    text = "SELECT x, y FROM g LET NODE x, NODE y, PATH p WHERE x.node_id < 5 AND y.node_id > 20 AND p CONNECTS x TO y"
    assert sorted(map(tuple, e.execute(text, strategies=(strategy,)).collect())) == sorted((a, b) for a in range(5) for b in truth[a] if b > 20)


def test_plan_equivalence_cuts_no_part_out(spark, sf_dir, monkeypatch):
    e = Engine(queries.engine(spark, sf_dir, "supply").graph, EngineConf(whole_edges=5))
    monkeypatch.setattr(queries, "engine", lambda *a: e)
    monkeypatch.setattr(traverse, "between", lambda *a: pytest.fail("a part was cut out"))
    rows = queries.QUERIES["plan_equivalence"](spark, sf_dir).collect()
    assert sorted(r.plan_id for r in rows) == [0, 1, 2, 3, 4] and len({r.n_rows for r in rows}) == 1


def test_narrow_and_wide_numbers(spark):
    edges, g = ringed(spark)
    index = build_index(g)
    truth = reach(edges, range(60))
    v = g.nodes.filter("node_id < 9")
    for f in (search.sets_apart, search.cross_apart):
        assert sorted(map(tuple, f(index, v, g.nodes).collect())) == sorted((a, b) for a in range(9) for b in truth[a])
