"""Index searches over the part of a graph that matters: between sources and targets, or one node for each strong component."""

import pytest

from pathplan import queries
from pathplan.conf import EngineConf
from pathplan.model import Graph
from pathplan.operators import search, traverse
from pathplan.operators.interval_index import build_index
from test_classes import reach, some_graph


@pytest.mark.parametrize("n,m", [(60, 50), (80, 130)])
def test_between_keeps_all_paths(spark, n, m):
    edges = some_graph(n, m, n)
    truth = reach(edges, range(n))
    g = Graph.from_rows(spark, edges, range(n)).saved()
    v, w = g.nodes.filter("node_id % 7 = 0"), g.nodes.filter("node_id % 5 = 1")
    part = traverse.between(g, v, w)
    on = {x for x in range(n) if any(x in truth[a] for a in range(0, n, 7)) and any(b in truth[x] for b in range(1, n, 5))}
    assert {r.node_id for r in part.nodes.collect()} == on
    assert sorted(map(tuple, part.edges.collect())) == [(a, b) for a, b in edges if a in on and b in on]
    want = sorted((a, b) for a in range(0, n, 7) for b in truth[a] if b % 5 == 1)
    for builder in ("auto", "forest"):
        found = search.set_search(queries.build_index(part, builder), v, w)
        assert sorted(map(tuple, found.collect())) == want


@pytest.mark.parametrize("name,graph", [("phi_skewed", "skewed"), ("phi_forest_skewed", "skewed"), ("phi_forest", "handover")])
def test_only_a_part_is_indexed(spark, sf_dir, monkeypatch, name, graph):
    whole = queries.engine(spark, sf_dir, graph).graph.edges.count()
    seen = []
    plain = queries.build_index
    monkeypatch.setattr(queries, "build_index", lambda g, *a: seen.append(g.edges.count()) or plain(g, *a))
    assert queries.QUERIES[name](spark, sf_dir).count() > 0
    assert len(seen) == 1 and seen[0] < whole / 2


@pytest.mark.parametrize("n,m", [(40, 60), (30, 20), (1, 0)])
def test_forests_of_one_task_and_of_joins_are_the_same(spark, n, m):
    g = Graph.from_rows(spark, [*some_graph(n, m, 11), *((100 + i, 100 + (i + 1) % 3) for i in range(3))], range(n)).saved()
    one, joined = build_index(g, "forest"), build_index(g, "forest", conf=EngineConf(task_rows=0))
    assert sorted(one.rows.collect()) == sorted(joined.rows.select(*one.rows.columns).collect())
    assert set(one.verify(g).values()) == {0}
