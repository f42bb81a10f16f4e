"""Registered queries against their SQL, and what surrounds them: files, views, SQL functions, streams, exports."""

import json

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from pathplan import export, queries
from pathplan.functions.udtf import register_reachable_from
from pathplan.model import Graph
from pathplan.operators.interval_index import build_index
from pathplan.plans import cost
from pathplan.sources import datasource, graphs
from pathplan.streaming import edges as streaming

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHEAP = [
    "graph_random_edges", "graph_skewed_edges", "graph_supply_edges", "graph_handover_edges", "graph_chain_edges", "graph_colink_edges", "concept_edges", "example_index", "example_stop", "example_hops", "example_reach", "reach_set",
    "reach_kernel", "phi_pairs", "phi_dfs", "phi_closure", "phi_two_hop", "index_size_random", "index_node_rows", "tree_labels", "tree_labels_two", "tree_descendants", "concept_estimate", "len_between", "witness_len", "simple_paths",
    "closure_dist", "two_hop_dist", "subgraph_supply", "via_node", "label_path", "pattern_affected", "pattern_not", "interval_join_dyadic", "asof_join", "merge_intervals", "interval_gaps", "concept_rollup", "cube_degree",
    "grouping_sets_kind", "pivot_reach", "child_rank", "rank_degree", "topk_reach", "sample_nodes", "attrs_string", "attrs_map", "attrs_json", "attrs_decimal", "order_month_edges", "interval_cover", "phi_recursive_sql", "stream_edge_counts", "stream_session_edges", "stream_reach",
]


@pytest.fixture(scope="module")
def sql(sf_dir):
    base = duckdb.connect()
    for t in TABLES:
        base.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return base


def plain(value):
    if isinstance(value, float):
        return f"{value:.9g}"
    if isinstance(value, list):
        return str([plain(v) for v in value])
    return str(value)


@pytest.mark.parametrize("name", CHEAP)
def test_query_equals_sql(spark, sf_dir, sql, name):
    df = queries.QUERIES[name](spark, sf_dir)
    want = sql.sql(queries.ORACLE_SQL[name])
    assert sorted(df.columns) == sorted(want.columns)
    columns = sorted(df.columns)
    at = [want.columns.index(c) for c in columns]
    assert sorted(tuple(plain(r[c]) for c in columns) for r in df.collect()) == sorted(tuple(plain(r[i]) for i in at) for r in want.fetchall())


def test_entry_and_registry(spark):
    df = __spark_entry__.entry(spark)
    assert df.columns == ["a", "b"]
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_edge_files(spark, tmp_path):
    rows = spark.createDataFrame([(1, 2), (2, 3)], "src long, dst long")
    for kind in ("csv", "json", "orc", "parquet"):
        export.write(rows, str(tmp_path / kind), kind)
        assert sorted(map(tuple, graphs.read_edges(spark, str(tmp_path / kind), kind).collect())) == [(1, 2), (2, 3)]
    (tmp_path / "text").mkdir()
    (tmp_path / "text" / "a.txt").write_text("# edges\n1 2\n\n2\t3\n")
    (tmp_path / "text" / "b.txt").write_text("4 5\n")
    assert sorted(map(tuple, graphs.read_edges(spark, str(tmp_path / "text"), "text").collect())) == [(1, 2), (2, 3), (4, 5)]
    datasource.register(spark)
    assert sorted(map(tuple, spark.read.format("graphedges").load(str(tmp_path / "text")).collect())) == [(1, 2), (2, 3), (4, 5)]
    with pytest.raises(ValueError, match="format"):
        export.write(rows, str(tmp_path / "x"), "xml")


def test_views_and_sql_function(spark):
    g = graphs.example(spark)
    g.create_views("ex")
    assert spark.sql("select count(*) from ex_edges").first()[0] == 10
    again = Graph.from_tables(spark, "ex_nodes", "ex_edges")
    register_reachable_from(build_index(again.saved()))
    assert sorted(r.node for r in spark.sql("select * from reachable_from(4)").collect()) == [1, 2, 3, 4, 5, 6, 7, 8]
    with pytest.raises(ValueError, match="src"):
        Graph(g.nodes, g.edges.select(F.col("src").cast("string"), "dst")).validate()


def test_exports(spark):
    nodes = spark.createDataFrame([(1, 'a "b"'), (2, None)], "node_id long, name string")
    edges = spark.createDataFrame([(1, 2)], "src long, dst long")
    assert {r.line for r in export.to_dot(edges, nodes).collect()} == {'  1 [label="a \\"b\\""];', '  2 [label="2"];', "  1 -> 2;"}
    assert {json.loads(r.json)["kind"] for r in export.to_json_graph(edges, nodes).collect()} == {"node", "edge"}


def test_streams_in_several_batches(spark, tmp_path):
    rows = [(i, f"2024-01-01 0{i % 9}:{i % 60:02d}:00", i % 5, "click", 1.0, json.dumps({"k": (i * 3) % 7})) for i in range(60)]
    frame = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp"))
    frame.repartition(6).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(streaming.EVENT_SCHEMA).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    links = {(r.src, r.dst) for r in streaming.as_edges(frame).collect()}
    reach, front = {1}, {1}
    while front:
        front = {b for a, b in links if a in front} - reach
        reach |= front
    assert {r.node for r in streaming.keep_reach(streaming.as_edges(stream).select("src", "dst"), 1).collect()} == reach
    kept = streaming.run_to_table(streaming.distinct_edges(stream, "30 days"), "append", "distinct-edges")
    assert sorted((r.src, r.dst) for r in kept.collect()) == sorted(links)
    slid = streaming.run_to_table(streaming.edge_counts(stream, "2 hours", "1 hour"), "complete", "sliding")
    assert sum(r.n for r in slid.collect()) == 120


def test_estimates(spark, sf_dir):
    e = queries.engine(spark, sf_dir, "random")
    v, w = queries.some(e, "node_id % 20 = 7"), queries.some(e, "node_id % 7 = 5")
    truth = e.phi(v, w, "kernel").count()
    full = cost.estimate_reach(e.graph, e.get("index"), v, w, 10_000).first()
    assert full.estimate == truth
    assert cost.q_error(cost.estimate_reach(e.graph, e.get("index"), v, w, 40).first().estimate, truth) < 2
    assert cost.q_error(5, 10) == 2 and cost.q_error(0, 0) == 1


def test_update_mode_late_rows_and_resuming(spark, tmp_path):
    import datetime as dt

    begin = dt.datetime(2024, 1, 1)
    rows = lambda hours: [(i, begin + dt.timedelta(hours=h), 1, "click", 1.0, "{}") for i, h in enumerate(hours)]
    stream = lambda: spark.readStream.schema(streaming.EVENT_SCHEMA).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    write = lambda hours: spark.createDataFrame(rows(hours), streaming.EVENT_SCHEMA).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    write([0, 0, 1])
    run = lambda: streaming.run_counted(streaming.edge_counts(stream(), late="1 hour"), "update", "x", ["start"], str(tmp_path / "out"))
    got = lambda df: {(r.start.hour, r.n) for r in df.collect()}
    assert got(run()[0]) == {(0, 2), (1, 1)}
    write([1, 2, 9])
    assert got(run()[0]) == {(0, 2), (1, 2), (2, 1), (9, 1)}
    write([0, 9])
    table, late = run()
    assert got(table) == {(0, 2), (1, 2), (2, 1), (9, 2)} and late == 1
    with pytest.raises(ValueError, match="columns"):
        streaming.run_to_table(stream(), "update", "x")


def test_via_with_length_is_one_walk(spark):
    from pathplan.model import Graph
    from pathplan.session import register_graph, sql_graph

    nodes = spark.createDataFrame([(i, f"n{i}") for i in range(1, 6)], "node_id long, name string")
    edges = spark.createDataFrame([(1, 3), (1, 2), (2, 3), (3, 4), (4, 2)], "src long, dst long")
    register_graph(spark, "small", Graph(nodes, edges).normalized())
    ask = lambda tail: {tuple(r) for r in sql_graph(spark, f"SELECT x, v, y FROM small LET NODE x, NODE v, NODE y, PATH p WHERE x.name = 'n1' AND v.name = 'n2' AND y.name = 'n3' AND p CONNECTS x TO y VIA v {tail}").collect()}
    assert ask("LENGTH = 1") == set() and ask("LENGTH = 2") == {(1, 2, 3)}
    assert ask("LENGTH BETWEEN 3 AND 3") == set() and ask("LENGTH BETWEEN 4 AND 5") == {(1, 2, 3)} and ask("") == {(1, 2, 3)}


def test_plan_takes_one_search_where_an_end_is_not_asked_for(spark):
    from pathplan.model import Graph
    from pathplan.plans.planner import Engine

    nodes = spark.createDataFrame([(i, i % 3) for i in range(60)], "node_id long, kind int")
    edges = spark.createDataFrame([(i, (i * 7 + 3) % 60) for i in range(60)] + [(i, i // 2) for i in range(60)], "src long, dst long")
    e = Engine(Graph(nodes, edges).normalized())
    text = "SELECT y FROM g LET NODE x, NODE y, PATH p WHERE x.kind = 1 AND y.kind = 2 AND p CONNECTS x TO y"
    plan = e.plan(text, strategies=("bfs", "semi"))
    assert "semi" in plan.explain() and "index" not in e.made
    assert {r.y for r in e.execute(plan).collect()} == {r.y for r in e.execute(text, strategies=("interval",)).collect()}
    assert "semi" not in e.plan(text.replace("SELECT y", "SELECT x, y")).explain()
