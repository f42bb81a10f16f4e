import pytest

from pathplan.model import Graph
from pathplan.plans import lang, logical
from pathplan.plans.planner import STRATEGIES, Engine

TEXT = "SELECT y FROM g LET NODE x, NODE y, PATH p WHERE x ISA customer AND x.name = 'a' AND p CONNECTS x TO y"


@pytest.fixture(scope="module")
def engine(spark):
    nodes = spark.createDataFrame([(1, "customer", "a", 1.0), (2, "order", None, 5.0), (3, "order", "b", 7.0), (4, "supplier", "s", None), (5, "supplier", "t", 2.0), (6, "customer", "z", 0.0)], "node_id long, concept string, name string, amount double")
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (6, 5), (4, 4), (2, 6)], "src long, dst long")
    tree = spark.createDataFrame([("entity", "agent"), ("entity", "order"), ("agent", "customer"), ("agent", "supplier")], "parent string, child string")
    return Engine(Graph(nodes, edges, tree, "g").saved())


CASES = {
    TEXT: {(4,), (5,), (1,), (2,), (3,), (6,)},
    "SELECT x, y FROM g LET NODE x, NODE y, PATH p WHERE x ISA customer AND y ISA supplier AND p.path = x[-*]y": {(1, 4), (1, 5), (6, 5)},
    "SELECT y FROM g LET NODE x, NODE y, PATH p WHERE x.name = 'a' AND y ISA supplier AND p CONNECTS x TO y LENGTH BETWEEN 1 AND 2": set(),
    "SELECT y FROM g LET NODE x, NODE y, PATH p WHERE x.name = 'a' AND y ISA supplier AND p CONNECTS x TO y LENGTH < 4": {(4,), (5,)},
    "SELECT y FROM g LET NODE x, NODE y, PATH p WHERE x.name = 'a' AND y ISA supplier AND p CONNECTS x TO y LENGTH > 9": {(4,)},
    "SELECT x FROM g LET NODE x WHERE x.amount >= 5 OR x.name LIKE 's%'": {(2,), (3,), (4,)},
    "SELECT x FROM g LET NODE x WHERE NOT (x.amount >= 5 OR x.name = 's')": {(1,), (5,), (6,)},
    "SELECT x FROM g LET NODE x WHERE x.name IS NULL": {(2,)},
    "SELECT x FROM g LET NODE x WHERE x.name IN ('a', 'z') AND x.amount BETWEEN -1 AND 0.5": {(6,)},
    "SELECT x FROM g LET NODE x WHERE NOT x ISA agent": {(2,), (3,)},
    "SELECT x FROM g LET NODE x WHERE x ISA entity AND x ISA agent AND x ISA customer": {(1,), (6,)},
    "SELECT x FROM g LET NODE x WHERE x ISA order AND x ISA customer": set(),
    "SELECT x FROM g LET NODE x, NODE y, PATH p WHERE x ISA order AND y.name = 't' AND NOT p CONNECTS x TO y": {(3,)},
    "SELECT x, y, z FROM g LET NODE x, NODE y, NODE z, PATH p, PATH q WHERE x.name = 'a' AND y ISA customer AND z ISA supplier AND p CONNECTS x TO y AND q CONNECTS y TO z": {(1, 1, 4), (1, 1, 5), (1, 6, 5)},
    "SELECT x, z FROM g LET NODE x, NODE y, NODE z, PATH p WHERE x.name = 'a' AND y.name = 'z' AND z ISA supplier AND p CONNECTS x TO z VIA y": {(1, 5)},
    "SELECT COUNT FROM g LET NODE x, NODE y, PATH p WHERE p CONNECTS x TO y AND x ISA customer": {(8,)},
    "SELECT SUBGRAPH p FROM g LET NODE x, NODE y, PATH p WHERE x.name = 'a' AND y.name = 's' AND p CONNECTS x TO y": {(1, 2), (2, 3), (3, 4), (4, 4)},
}


@pytest.mark.parametrize("text", CASES)
def test_queries(engine, text):
    assert {tuple(r) for r in engine.execute(text).collect()} == CASES[text]


def test_unoptimized_plans_say_the_same(engine):
    for text in list(CASES)[:6]:
        assert {tuple(r) for r in engine.execute(text, optimize=False).collect()} == CASES[text]


def test_every_strategy_says_the_same(engine):
    for strategy in STRATEGIES:
        for backward in (False, True):
            assert {tuple(r) for r in engine.phi(engine.bindings("x"), engine.bindings("y"), strategy, backward).collect()} == {(a, b) for a, bs in {1: (1, 2, 3, 4, 5, 6), 2: (2, 3, 4, 5, 6), 3: (3, 4), 4: (4,), 5: (5,), 6: (5, 6)}.items() for b in bs}


def test_builder_equals_text(engine):
    built = lang.Pattern("g").nodes("x", "y").path("p", "x", "y").where("x ISA customer").where("x.name = 'a'").returns("y")
    assert {tuple(r) for r in engine.execute(built).collect()} == CASES[TEXT]


def test_plans_are_explained_and_priced(engine):
    plan = engine.plan(TEXT)
    assert "bind x: `name` = 'a' and is a customer" in plan.explain() and plan.cost > 0
    assert engine.cost_table(plan).count() == 1
    few, many = engine.get("stats"), 10_000.0
    step = engine._cheapest(plan.parts[0][0].paths[0], {"x": many, "y": 1.0}, few, ("bfs",))
    assert step.backward and not engine._cheapest(plan.parts[0][0].paths[0], {"x": 1.0, "y": many}, few, ("bfs",)).backward
    assert "pair" not in {engine._cheapest(plan.parts[0][0].paths[0], {"x": many, "y": many}, few, ("pair", "kernel")).strategy}


def test_rewriting():
    q = lang.parse("SELECT x FROM g LET NODE x, NODE y, PATH p WHERE x ISA a AND (x ISA b OR NOT y.n = 1) AND p CONNECTS x TO y LENGTH BETWEEN 3 AND 2")
    (c,) = logical.conjunctions(q, {"a": {"a", "b"}, "b": {"b"}}, "top")
    assert c.empty
    q = lang.parse("SELECT x FROM g LET NODE x WHERE x ISA a AND x ISA b AND x ISA top")
    (c,) = logical.conjunctions(q, {"a": {"a", "b"}, "b": {"b"}}, "top")
    assert c.scans["x"].concepts == ("b",)


BAD = ["", "SELECT", "SELECT x FROM g", "SELECT x FROM g LET x", "SELECT z FROM g LET NODE x", "SELECT x FROM g LET NODE x, NODE x", "SELECT x FROM g LET NODE x WHERE x.nothing = 1", "SELECT x FROM g LET NODE x WHERE x ISA nothing", "SELECT x FROM g LET NODE x WHERE x.name = ", "SELECT x FROM g LET NODE x WHERE x.name = 'a' x", "SELECT x FROM g LET NODE x WHERE p CONNECTS x TO x", "SELECT x FROM g LET NODE x WHERE x.name = 1; drop", "SELECT SUBGRAPH x FROM g LET NODE x", "SELECT x FROM g LET NODE x, PATH p WHERE p CONNECTS x TO y", "SELECT x FROM g LET NODE x, PATH p WHERE p CONNECTS x TO x LENGTH 3"]


@pytest.mark.parametrize("text", BAD)
def test_errors(engine, text):
    with pytest.raises(lang.LanguageError):
        engine.plan(text)
