"""Strong components as classes of equal reach, and searches that go from one source of each."""

import numpy as np
import pytest

from pathplan.model import Graph
from pathplan.operators import classes as cl
from pathplan.plans.planner import Engine


def reach(edges, nodes):
    ahead = {}
    for a, b in edges:
        ahead.setdefault(a, []).append(b)
    out = {}
    for n in nodes:
        seen, stack = {n}, [n]
        while stack:
            for y in ahead.get(stack.pop(), ()):
                if y not in seen:
                    seen.add(y)
                    stack.append(y)
        out[n] = seen
    return out


def some_graph(n, m, seed):
    r = np.random.default_rng(seed)
    return sorted({(int(a), int(b)) for a, b in r.integers(0, n, (m, 2))})


@pytest.mark.parametrize("n,m", [(40, 20), (60, 120), (60, 400)])
def test_searches_by_class_equal_brute_force(spark, n, m):
    edges = some_graph(n, m, n + m)
    truth = reach(edges, range(n))
    g = Graph.from_rows(spark, edges, range(n)).saved()
    members = dict(map(tuple, cl.strong_classes(g).select("node", "rep").collect()))
    assert members == {x: max(y for y in truth[x] if x in truth[y]) for x in range(n)}
    e = Engine(g)
    v, w = g.nodes.filter("node_id % 2 = 0"), g.nodes.filter("node_id % 3 = 1")
    want = sorted((a, b) for a in range(0, n, 2) for b in truth[a] if b % 3 == 1)
    for strategy in ("bfs", "dfs", "interval", "kernel", "pair"):
        assert sorted(map(tuple, e.phi(v, w, strategy, by_class=True).collect())) == want, strategy
    assert sorted(map(tuple, e.phi(v, w, "interval", backward=True, by_class=True).collect())) == want


def test_one_search_for_a_large_class(spark, monkeypatch):
    """A ring of 300 nodes, its way in and its way out: three searches, not one for each source."""
    from pathplan.operators import search

    edges = [(i, (i + 1) % 300) for i in range(300)] + [(300, 5), (7, 301)]
    e = Engine(Graph.from_rows(spark, edges).saved())
    asked = []
    plain = search.set_search
    monkeypatch.setattr(search, "set_search", lambda index, v, w, **o: asked.append(v.count()) or plain(index, v, w, **o))
    assert e.phi(e.graph.nodes, e.graph.nodes, "interval", by_class=True).count() == 300 * 301 + 302 + 1
    assert asked == [3]


def test_strong_classes_by_joins(spark):
    from pathplan.conf import EngineConf

    edges = some_graph(50, 90, 3)
    g = Graph.from_rows(spark, edges, range(50)).saved()
    assert sorted(cl.strong_classes(g).collect()) == sorted(cl.strong_classes(g, EngineConf(dfs_max_edges=1)).collect())


def test_closure_is_stored_by_class(spark):
    from pathplan.operators import closure

    ring = [(i, (i + 1) % 100) for i in range(100)] + [(7, 200)]
    g = Graph.from_rows(spark, ring).saved()
    stored = closure.StoredClosure.of(g, "doubling")
    assert stored.pairs.count() == 2
    truth = reach(ring, [*range(100), 200])
    assert sorted(map(tuple, stored.rows().collect())) == sorted((a, b) for a in range(100) for b in truth[a])


def test_distances_end_where_the_sql_does(spark):
    from pathplan import queries
    from pathplan.operators import closure, traverse

    g = Graph.from_rows(spark, [(i, i + 1) for i in range(queries.MOST + 5)]).saved()
    zero = spark.createDataFrame([(0,)], "a long")
    assert traverse.path_witness(g, zero, g.nodes, most=queries.MOST).count() == queries.MOST + 1
    assert closure.build_closure(g, with_distance=True, most=queries.MOST).filter("src = 0").count() == queries.MOST


def test_weak_components_in_one_task(spark):
    from pathplan.operators.interval_index import weak_at_once

    edges = [(5, 3), (3, 9), (9, 8), (20, 21), (21, 22), (30, 30)]
    assert sorted(map(tuple, weak_at_once(Graph.from_rows(spark, edges).links).collect())) == [(3, 3), (5, 3), (8, 3), (9, 3), (20, 20), (21, 20), (22, 20)]


def test_rows_are_dealt_to_many_owners(spark):
    """More owners than are broadcast: a copy for each task goes along."""
    from pyspark.sql import functions as F

    from pathplan.conf import EngineConf

    found = spark.range(20).select(F.lit(7).cast("long").alias("rep"), F.col("id").alias("b"))
    owners = spark.range(30).select(F.col("id").alias("a"), F.lit(7).cast("long").alias("rep"))
    got = sorted(map(tuple, cl.dealt(found, owners, EngineConf(broadcast_rows=3)).collect()))
    assert got == [(a, b) for a in range(30) for b in range(20)]


def test_few_rows_that_become_many_stay_in_many_tasks(spark):
    from pyspark.sql import functions as F

    found = spark.range(1000).select(F.lit(7).cast("long").alias("rep"), F.col("id").alias("b"))
    owners = spark.range(30).select(F.col("id").alias("a"), F.lit(7).cast("long").alias("rep"))
    assert cl.dealt(found, owners).rdd.getNumPartitions() == cl.spread(found) > 4
