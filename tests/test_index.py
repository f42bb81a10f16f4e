import random

import pytest
from pyspark.sql import functions as F

from pathplan.functions import intervals as iv
from pathplan.model import Graph, encode_ids, number_rows
from pathplan.operators.components import strong_components, weak_components
from pathplan.operators.interval_index import IntervalIndex, build_index
from pathplan.sources import graphs

EXAMPLE = {("r", 0, 21, True), ("A", 1, 20, True), ("B", 2, 7, True), ("E", 3, 4, True), ("F", 5, 6, True), ("C", 8, 9, True), ("D", 10, 19, True), ("G", 11, 14, True), ("B", 12, 13, False), ("H", 15, 18, True), ("A", 16, 17, False)}
EDGE_CASES = {
    "alone": ([], [7]),
    "loop": ([(1, 1)], []),
    "two_cycle": ([(1, 2), (2, 1)], []),
    "three_cycle": ([(5, 6), (6, 7), (7, 5)], []),
    "two_parts": ([(1, 2), (10, 11), (11, 10)], [20]),
    "diamond": ([(1, 2), (1, 3), (2, 4), (3, 4)], []),
    "doubled": ([(1, 2), (1, 2), (2, 3)], []),
    "path": ([(i, i + 1) for i in range(400)], []),
    "star": ([(0, i) for i in range(1, 500)], []),
    "dense": ([(random.Random(i).randint(0, 30), random.Random(-i).randint(0, 30)) for i in range(120)], []),
}


def test_example_table(spark):
    index = build_index(graphs.example(spark))
    name = "rABCDEFGH"
    assert {(name[r.node], r.pre, r.post, r.is_tree) for r in index.rows.collect()} == EXAMPLE
    assert {name[r.node] for r in index.tree.filter("is_stop").collect()} == set("rABEFC")


@pytest.mark.parametrize("case", EDGE_CASES)
@pytest.mark.parametrize("builder", ["dfs", "forest"])
def test_invariants(spark, case, builder):
    if builder == "forest" and case == "path":
        edges, nodes = [(i, i + 1) for i in range(12)], []
    else:
        edges, nodes = EDGE_CASES[case]
    g = Graph.from_rows(spark, edges, nodes).saved()
    index = build_index(g, builder)
    assert not any(index.verify(g).values()), index.verify(g)
    stop = brute_stops(index)
    assert {r.node for r in index.tree.filter("is_stop").collect()} == stop


def brute_stops(index):
    rows = index.rows.collect()
    return {t.node for t in rows if t.is_tree and all(t.pre <= h.tree_pre <= t.post for h in rows if not h.is_tree and t.pre <= h.pre <= t.post)}


def test_saved_index_is_the_same(spark, tmp_path):
    g = graphs.example(spark)
    build_index(g).save(str(tmp_path / "i"))
    again = IntervalIndex.load(spark, str(tmp_path / "i"))
    assert not any(again.verify(g).values())


def test_components(spark):
    rng = random.Random(4)
    edges = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(70)] + [(100, 101), (101, 102), (102, 100), (102, 103), (9, 9)]
    frame = spark.createDataFrame(edges, "src long, dst long")
    reach = {n: {n} for e in edges for n in e}
    for _ in range(80):
        for a, b in edges:
            reach[a] |= reach[b]
    got = {r.node: r.root for r in strong_components(frame).collect()}
    assert got == {n: max(m for m in reach[n] if n in reach[m]) for n in reach}
    weak = {r.node: r.root for r in weak_components(frame.select(F.col("src").alias("u"), F.col("dst").alias("v"))).collect()}
    root = {n: n for n in reach}
    for _ in range(80):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    assert all(weak.get(n, n) == r for n, r in root.items())


def test_containment_joins_agree(spark):
    rng = random.Random(5)
    rows = [(i % 3, a := rng.randint(0, 500), a + rng.choice([0, 1, 7, 40, 300])) for i in range(60)]
    intervals, points = spark.createDataFrame(rows, "src long, lo long, hi long"), spark.range(0, 900, 3).withColumnRenamed("id", "pre")
    want = sorted((s, lo, hi, p) for s, lo, hi in rows for p in range(0, 900, 3) if lo <= p <= hi)
    for method in ("broadcast", "bins", "dyadic", "auto"):
        got = iv.contain_join(intervals, points, method=method)
        assert sorted((r.src, r.lo, r.hi, r.pre) for r in got.collect()) == want, method


def test_interval_algebra(spark):
    nested = [(1, 0, 100), (1, 0, 100), (1, 5, 10), (1, 20, 30), (1, 22, 25), (1, 200, 210), (2, 22, 25)]
    frame = spark.createDataFrame(nested, "src long, lo long, hi long")
    top = iv.maximal(frame)
    assert sorted((r.src, r.lo, r.hi) for r in top.collect()) == [(1, 0, 100), (1, 200, 210), (2, 22, 25)]
    inner = spark.createDataFrame([(1, 5, 10), (1, 20, 30), (2, 22, 25)], "src long, lo long, hi long")
    assert sorted((r.src, r.lo, r.hi) for r in iv.gaps(top, inner).collect()) == [(1, 0, 4), (1, 11, 19), (1, 31, 100), (1, 200, 210)]
    points = spark.createDataFrame([(1, 7), (1, 150), (2, 22), (2, 30)], "src long, pre long")
    assert sorted((r.src, r.pre, r.lo) for r in iv.sweep_join(top, points).collect()) == [(1, 7, 0), (2, 22, 22)]


def test_numbers_and_dictionary(spark):
    numbered = number_rows(spark.range(1000).repartition(7), "id").collect()
    assert all(r.id == r.number for r in numbered)
    edges, words = encode_ids(spark.createDataFrame([("b", "a"), ("a", "c")], "x string, y string"), "x", "y")
    name = {r.node_id: r.label for r in words.collect()}
    assert sorted(name.items()) == [(0, "a"), (1, "b"), (2, "c")]
    assert {(name[r.src], name[r.dst]) for r in edges.collect()} == {("b", "a"), ("a", "c")}
