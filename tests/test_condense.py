"""Components in arrays against the plain numbering; indexes made from them; the work of searches on condensed indexes."""

import numpy as np
import pytest

from pathplan.conf import EngineConf, LimitExceeded
from pathplan.model import Graph
from pathplan.operators import condense, search
from pathplan.operators.classes import number_classes
from pathplan.operators.interval_index import build_index

SMALL = EngineConf(dfs_max_edges=3)


def made(n, m, seed):
    e = np.unique(np.random.default_rng(seed).integers(0, n, (m, 2)), axis=0)
    return e[:, 0].astype(np.int32), e[:, 1].astype(np.int32)


@pytest.fixture(scope="module")
def graph(spark):
    """One large component, ids far apart, two nodes without edges, a loop."""
    src, dst = made(60, 90, 3)
    ids = np.random.default_rng(4).permutation(60).astype(np.int64) * 10**12
    edges = [(int(a), int(b)) for a, b in zip(ids[src], ids[dst], strict=True)] + [(int(ids[0]), int(ids[0]))]
    return Graph.from_rows(spark, sorted(set(edges)), [-5, 10**15, *ids.tolist()]).saved()


def reached(edges, a):
    seen, left = {a}, [a]
    while left:
        x = left.pop()
        for s, d in edges:
            if s == x and d not in seen:
                seen.add(d)
                left.append(d)
    return seen


@pytest.mark.parametrize("few", [0, 5, 10**6])
@pytest.mark.parametrize(("n", "m"), [(1, 0), (6, 10), (50, 60), (50, 120), (400, 700)])
def test_strong_places(n, m, few):
    src, dst = made(n, m, n + m)
    src, dst = src[src != dst], dst[src != dst]
    of = number_classes(*condense.adjacency(src, dst, n))
    greatest = np.zeros(n, int)
    greatest[of] = np.arange(n)
    assert (condense.strong_places(src, dst, n, few) == greatest[of]).all()


@pytest.mark.parametrize(("builder", "order"), [("auto", "ascending"), ("scc", "descending")])
def test_condensed_in_arrays_as_by_joins(graph, builder, order):
    at_once, joins = (build_index(graph, builder, order, conf=c) for c in (SMALL, small(condense_edges=0)))
    assert sorted(at_once.members.collect()) == sorted(joins.members.collect())
    assert at_once.rows.columns == joins.rows.columns
    links = joins.members.join(graph.links, joins.members["node"] == graph.links["src"]).select("rep", "dst")
    m = joins.members.toDF("dst", "to")
    links = links.join(m, "dst").filter("rep <> to").selectExpr("rep as src", "to as dst").distinct()
    inner = Graph(joins.members.selectExpr("rep as node_id").distinct(), links)
    assert set(at_once.verify(inner).values()) == {0}


def small(**values):
    return EngineConf(**({"dfs_max_edges": 3} | values))


def test_small_weak_components_stay_plain(spark):
    g = Graph.from_rows(spark, [(1, 2), (2, 1), (4, 5), (7, 8), (9, 8)], [11])
    index = build_index(g, conf=SMALL)
    assert index.members is None and set(index.verify(g).values()) == {0}
    assert sorted(index.rows.collect()) == sorted(build_index(g).rows.collect())


def test_dfs_refuses_one_large_component(graph):
    with pytest.raises(LimitExceeded):
        build_index(graph, "dfs", conf=SMALL)


@pytest.mark.parametrize("most", [0, 10**6])
def test_work_on_a_condensed_index(spark, graph, most):
    """most: 0 makes the index level by level, else depth-first."""
    edges = {(r.src, r.dst) for r in graph.links.collect()}
    nodes = [r.node_id for r in graph.nodes.collect()]
    index = build_index(graph, conf=small(condensed_max_edges=most))
    assert index.members is not None
    got = {r.a: r for r in search.search_metrics(index, graph.nodes.select("node_id").union(spark.createDataFrame([(77,)], "x long"))).collect()}
    assert {a: r.reached for a, r in got.items()} == {a: len(reached(edges, a)) for a in nodes} | {77: 0}
    assert got[77].windows == 0 and all(got[a].windows >= 1 for a in nodes)


def test_work_on_condensed_and_plain_rows_is_the_same(spark):
    """Without cycles the condensed index has the plain one's rows, in another order of the weak components."""
    g = Graph.from_rows(spark, [(a, b) for a, b in zip(*(x.tolist() for x in made(40, 90, 8)), strict=True) if a < b])
    plain, condensed = build_index(g), build_index(g, "scc", conf=SMALL)
    assert sorted(plain.rows.select("node", "is_tree", "depth", "is_stop").collect()) == sorted(condensed.rows.select("node", "is_tree", "depth", "is_stop").collect())
    assert sorted(search.search_metrics(plain, g.nodes).collect()) == sorted(search.search_metrics(condensed, g.nodes).collect())


def test_edges_to_no_node_are_refused(spark):
    g = Graph(spark.createDataFrame([(1,), (2,)], "node_id long"), spark.createDataFrame([(1, 3)], "src long, dst long"))
    with pytest.raises(Exception, match="not normalized"):
        condense.components_at_once(g, False)
