"""Every strategy against brute force on small graphs of all shapes."""

import random
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathplan.conf import EngineConf, LimitExceeded
from pathplan.model import Graph
from pathplan.operators import closure, hierarchy, labels, search, traverse
from pathplan.operators.interval_index import build_index
from pathplan.sources import graphs


def distances(edges, nodes):
    out = {}
    below = {}
    for a, b in edges:
        below.setdefault(a, set()).add(b)
    for v in nodes:
        seen, front, d = {v: 0}, [v], 0
        while front:
            d += 1
            front = list({y for x in front for y in below.get(x, ()) if y not in seen})
            seen |= dict.fromkeys(front, d)
        out |= {(v, w): n for w, n in seen.items()}
    return out


def make(seed):
    rng = random.Random(seed)
    n = 40
    edges = {(rng.randrange(n), rng.randrange(n)) for _ in range(60)} | {(50, 50), (60, 61), (61, 62), (62, 60), (62, 63)}
    return sorted(edges), sorted({x for e in edges for x in e} | {70})


@pytest.fixture(scope="module")
def case(spark):
    edges, nodes = make(3)
    g = Graph.from_rows(spark, edges, nodes).saved()
    v = spark.createDataFrame([(x,) for x in [*nodes[::4], 999]], "v long")
    w = spark.createDataFrame([(x,) for x in [*nodes[1::2], 999, nodes[0]]], "w long")
    vs, ws = set(nodes[::4]), {*nodes[1::2], nodes[0]}
    dist = {(a, b): d for (a, b), d in distances(edges, nodes).items() if a in vs and b in ws}
    return g, v, w, dist, edges, nodes


@pytest.fixture(scope="module")
def indexes(case):
    return {b: build_index(case[0], b) for b in ("dfs", "forest", "scc")}


def pairs(df):
    return sorted((r.a, r.b) for r in df.collect())


@pytest.mark.parametrize("builder", ["dfs", "forest", "scc"])
def test_set_search(case, indexes, builder):
    g, v, w, dist, *_ = case
    assert pairs(search.set_search(indexes[builder], v, w)) == sorted(dist)
    assert pairs(search.eager_set_search(indexes[builder], v, w)) == sorted(dist)


@pytest.mark.parametrize("prune", [set(p) for n in range(4) for p in combinations(sorted(search.PRUNINGS), n)], ids=str)
def test_prunings_change_work_not_results(case, indexes, prune):
    g, v, w, dist, _, nodes = case
    metrics = search.SearchMetrics()
    got = search.set_search(indexes["dfs"], v, w, prune, w_rows="all", metrics=metrics)
    assert pairs(got) == sorted(dist) and metrics.windows >= v.count() - 1
    kernel = search.KernelIndex.collect(indexes["dfs"])
    for order in ("pre", "stop_first", "widest_first"):
        for (a, b) in [(a, b) for a in nodes[::4] for b in nodes[::3]]:
            assert kernel.search(a, b, prune, order) == ((a, b) in distances(case[4], [a]))
    los, his = kernel.search(nodes[0], prune=prune)
    assert los == sorted(los)


def test_pair_searches(spark, case, indexes):
    g, v, w, dist, _, nodes = case
    cross = v.select(F.col("v").alias("a")).join(w.select(F.col("w").alias("b")))
    for found in (search.pair_search(indexes["dfs"], cross), search.kernel_pairs(indexes["dfs"], cross), search.pair_search(indexes["scc"], cross), search.pair_search(indexes["dfs"], cross, prune=set())):
        rows = found.collect()
        assert sorted((r.a, r.b) for r in rows if r.reachable) == sorted(dist) and len(rows) == cross.distinct().count()
    assert pairs(search.kernel_sets(indexes["dfs"], v, w)) == sorted(dist)
    work = {r.a: r for r in search.search_metrics(indexes["dfs"], v).collect()}
    assert all(work[a].reached == len({b for (x, b) in distances(case[4], [a])}) for a in nodes[::4])


def test_traversals(case):
    g, v, w, dist, edges, nodes = case
    assert pairs(traverse.bfs_pairs(g, v, w)) == sorted(dist)
    assert pairs(traverse.dfs_pairs(g, v, w)) == sorted(dist)
    assert sorted((r.a, r.b, r.len) for r in traverse.path_distance(g, v, w).collect()) == sorted((*k, d) for k, d in dist.items())
    for r in traverse.path_witness(g, v, w).collect():
        assert len(r.nodes) - 1 == dist[r.a, r.b] and all(e in edges for e in zip(r.nodes, r.nodes[1:], strict=False)) and (r.nodes[0], r.nodes[-1]) == (r.a, r.b)
    reached = {b for _, b in dist}
    assert sorted(r.b for r in traverse.semi_pairs(g, v, w).collect()) == sorted(reached)
    assert 999 in {r.b for r in traverse.semi_pairs(g, v, w, anti=True).collect()}
    assert sorted(r.a for r in traverse.semi_pairs(g, v, w, "a").collect()) == sorted({a for a, _ in dist})
    full = distances(edges, nodes)
    vs, ws = {a for a, _ in dist}, {b for _, b in dist}
    keep = {x for x in nodes if any((a, x) in full for a in vs) and any((x, b) in full for b in ws)}
    assert sorted((r.src, r.dst) for r in traverse.subgraph(g, v, w).collect()) == sorted(e for e in edges if set(e) <= keep)


def test_irreflexive(spark, case, indexes):
    g, v, _, _, edges, nodes = case
    one = spark.createDataFrame([(50,), (60,), (63,), (70,)], "v long")
    below = {x: {b for a, b in edges if a == x} for x in nodes}
    full = distances(edges, nodes)
    want = sorted((a, b) for a in (50, 60, 63, 70) for b in nodes if any((s, b) in full for s in below[a]))
    everyone = g.nodes
    assert pairs(search.set_search(indexes["dfs"], one, everyone, reflexive=False, links=g.links)) == want
    assert pairs(traverse.bfs_pairs(g, one, everyone, reflexive=False)) == want
    single = {r.node: r.rep for r in indexes["scc"].members.collect()}
    assert single[60] == single[61] == single[62] != single[63]


@pytest.mark.parametrize(("low", "high"), [(0, 2), (2, 4), (3, None), (0, None), (3, 3), (4, 2)])
def test_lengths(case, low, high):
    g, v, w, dist, edges, nodes = case
    below = {x: {b for a, b in edges if a == x} for x in nodes}
    want = set()
    vs, ws = {a for a, _ in dist}, {b for _, b in dist}
    for a in nodes[::4]:
        level = {a}
        for step in range(60 if high is None else high + 1):
            if step >= low:
                want |= {(a, b) for b in level if b in ws}
            level = {y for x in level for y in below[x]}
    assert pairs(traverse.path_length(g, v, w, low, high)) == sorted(want if high is None or low <= high else set())
    if high is not None:
        assert pairs(traverse.path_length(g, v, w, low - 1, high + 1, strict=True)) == sorted(want if low <= high else set())
    assert vs


def test_simple_paths(case):
    g, v, w, dist, edges, nodes = case
    want = []

    def walk(path):
        if path[-1] in ws:
            want.append(tuple(path))
        if len(path) <= 3:
            for a, b in edges:
                if a == path[-1] and b not in path:
                    walk([*path, b])

    ws = {*nodes[1::2], nodes[0]}
    for a in nodes[::4]:
        walk([a])
    got = traverse.simple_paths(g, v, w, 3)
    assert sorted(tuple(r.nodes) for r in got.collect()) == sorted(want)
    with pytest.raises(LimitExceeded):
        traverse.simple_paths(g, v, w, 3, EngineConf(simple_max_paths=2))


def test_closure_and_two_hop(spark, case):
    g, v, w, dist, edges, nodes = case
    full = distances(edges, nodes)
    below = {x: {b for a, b in edges if a == x} for x in nodes}
    proper = {(a, b): min(full[s, b] + 1 for s in below[a] if (s, b) in full) for a in nodes for b in nodes if any((s, b) in full for s in below[a])}
    stored = closure.build_closure(g, with_distance=True)
    assert {(r.src, r.dst): r.dist for r in stored.collect()} == proper
    double = closure.build_closure(g, "doubling")
    assert {(r.src, r.dst) for r in double.collect()} == set(proper)
    assert pairs(closure.closure_pairs(double, g, v, w)) == sorted(dist)
    two = closure.build_two_hop(g)
    assert {(r.a, r.b): r.dist for r in closure.two_hop_distance(two, v, w).collect()} == dist
    with pytest.raises(LimitExceeded):
        closure.build_closure(g, conf=EngineConf(closure_max_rows=5))


def test_via_and_labels(spark, case):
    g, v, w, dist, edges, nodes = case
    full = distances(edges, nodes)
    middle = spark.createDataFrame([(nodes[5],), (nodes[9],)], "m long")
    vs, ws = set(nodes[::4]), {*nodes[1::2], nodes[0]}
    want = sorted((a, b) for a in vs for b in ws if any((a, m) in full and (m, b) in full for m in (nodes[5], nodes[9])))
    assert pairs(traverse.via_pairs(g, v, middle, w)) == want
    marked = spark.createDataFrame([(1, 2, "x"), (2, 3, "y"), (3, 2, "x"), (3, 4, "z"), (1, 5, "z")], "src long, dst long, label string")
    start = spark.createDataFrame([(1,)], "v long")
    assert pairs(traverse.label_path(marked, start, "x/(y/x)*")) == [(1, 2)]
    assert pairs(traverse.label_path(marked, start, "(x/y)+/z|z?")) == [(1, 1), (1, 4), (1, 5)]
    for bad in ("(x", "x)", "", "x//"):
        with pytest.raises(ValueError):
            traverse.label_path(marked, start, bad)


def test_trace_of_the_example(spark):
    kernel = search.KernelIndex.collect(build_index(graphs.example(spark)))
    work = search.SearchMetrics()
    assert kernel.search(4, 0, work=work) is False
    assert (work.windows, work.stopped) == (2, 1)
    assert search.KernelIndex.collect(build_index(graphs.example(spark))).search(4)[0] == [1]
    index = build_index(graphs.example(spark))
    inside = {(r.node, r.is_tree) for r in search.windows_of(index, spark.createDataFrame([(4,)], "node long")).collect()}
    assert inside == {(4, True), (7, True), (8, True), (2, False), (1, False)}


def test_hierarchies(spark, sf_dir):
    edges = [("entity", "a"), ("entity", "b"), ("a", "c"), ("b", "c"), ("c", "d"), ("b", "e")]
    h = spark.createDataFrame(edges, "parent string, child string")
    want = {"a": {"a", "c", "d"}, "b": {"b", "c", "d", "e"}, "e": {"e"}, "entity": {"entity", *"abcde"}}
    for method in ("bfs", "dfs", "closure", "label"):
        for c, below in want.items():
            assert {r.concept for r in hierarchy.expand_concepts(h, [c], method).collect()} == below, (method, c)
        assert {r.concept for r in hierarchy.expand_concepts(h, ["a", "e"], method).collect()} == {"a", "c", "d", "e"}
    nodes = spark.createDataFrame([(1, "d"), (2, "e"), (3, None)], "node_id long, concept string")
    assert {r.node_id for r in hierarchy.is_a(nodes, h, ["a"]).collect()} == {1}
    assert {r.node_id for r in hierarchy.is_a(nodes, h, ["entity"]).collect()} == {1, 2, 3}
    assert {r.concept: r.n_nodes for r in hierarchy.concept_counts(nodes, h).collect()} == {"entity": 2, "a": 1, "b": 2, "c": 1, "d": 1, "e": 1}


def test_tree_labels(spark, sf_dir):
    g = graphs.place_tree(spark, sf_dir).saved()
    index = build_index(g)
    one, two = labels.tree_labels(g, index=index), labels.tree_labels(g, 2, index)
    edges = [(r.src, r.dst) for r in g.edges.collect()]
    top = spark.createDataFrame([(edges[0][1],), (0,)], "node long")
    got = {(r.anc, r.desc) for r in labels.tree_descendants(one, top).collect()}
    full = distances(edges, [edges[0][1], 0])
    assert got == set(full)
    rows = {r.node: (r.pre, r.post) for r in two.collect()}
    assert all((rows[b][0] > rows[a][0] and rows[b][1] < rows[a][1]) for a, b in full if a != b)
    assert labels.tree_reach(one, 0, edges[-1][1]) and not labels.tree_reach(two, edges[-1][1], 0, 2)
    with pytest.raises(ValueError, match="forest"):
        labels.tree_labels(graphs.example(spark))


def test_reversing_and_adding_edges(spark, case):
    g, v, w, dist, edges, nodes = case
    back = build_index(g.reversed())
    assert sorted((r.b, r.a) for r in search.set_search(back, w, v).collect()) == sorted(dist)
    more = Graph.from_rows(spark, [*edges, (nodes[4], nodes[-1])], nodes).saved()
    assert set(pairs(search.set_search(build_index(more, child_order="descending"), v, w))) >= set(dist)
    assert np.isfinite(len(dist))


@pytest.mark.parametrize("rows", [0, 10_000])
def test_searches_with_one_task_and_with_many(spark, rows):
    """task_rows, broadcast_rows = 0: blocks everywhere; the results are the same."""
    import random

    from pathplan.conf import EngineConf
    from pathplan.functions import intervals as iv
    from pathplan.model import Graph
    from pathplan.operators.interval_index import build_index
    from pathplan.operators.search import delta_search, set_search

    rng = random.Random(rows)
    conf = EngineConf(task_rows=rows, task_pairs=rows, broadcast_rows=rows)
    n = 40
    edges = list({(rng.randrange(n), rng.randrange(n)) for _ in range(70)})
    nodes = spark.createDataFrame([(i,) for i in range(n)], "node_id long")
    frame = lambda e: spark.createDataFrame(e or [(0, 0)], "src long, dst long")
    reach = {i: {i} for i in range(n)}
    for i in range(n):
        todo = [i]
        while todo:
            x = todo.pop()
            for a, b in edges:
                if a == x and b not in reach[i]:
                    reach[i].add(b)
                    todo.append(b)
    want = {(a, b) for a in (1, 5, 9) for b in range(0, n, 2) if b in reach[a]}
    v, w = nodes.filter("node_id in (1, 5, 9)"), nodes.filter("node_id % 2 = 0")
    index = build_index(Graph(nodes, frame(edges)).normalized())
    assert {tuple(r) for r in set_search(index, v, w, conf=conf).collect()} == want
    old = build_index(Graph(nodes.filter("node_id < 30"), frame([e for e in edges if max(e) < 30 and sum(e) % 3])).normalized())
    new = frame([e for e in edges if max(e) >= 30 or not sum(e) % 3])
    assert {tuple(r) for r in delta_search(old, new, v, w, conf=conf).collect()} == want
    spans = spark.createDataFrame([(s, a * 8, a * 8 + size - 1) for s in (0, 1) for size in (8, 16, 64) for a in rng.sample(range(0, 64, size // 8), 2)], "src long, lo long, hi long")
    key = lambda df: {tuple(r) for r in df.collect()}
    assert key(iv.outermost(spans, spans.count(), conf=conf)) == key(iv.maximal(spans.distinct()))
