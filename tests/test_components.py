"""Weak components against a plain union-find."""

import random

import pytest

from pathplan.operators.components import weak_components


def plain(edges):
    parent = {}

    def top(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a != b:
            a, b = top(a), top(b)
            parent[max(a, b)] = min(a, b)
    return {x: top(x) for x in parent}


def shuffled_path(n):
    nodes = random.Random(3).sample(range(n), n)
    return list(zip(nodes, nodes[1:], strict=False))


def sparse(n, m):
    draw = random.Random(4)
    return [(draw.randrange(n), draw.randrange(n)) for _ in range(m)]


HUB = [(-5, i) for i in range(2500)] + [(10**6 + i, i) for i in range(500)]
CASES = {"empty": [], "loop": [(1, 1)], "one": [(2, 1)], "both ways": [(1, 2), (2, 1), (2, 2)], "path": shuffled_path(100), "sparse": sparse(600, 300), "hub": HUB}


@pytest.mark.parametrize("name", CASES)
def test_weak_components(spark, name):
    rows = [tuple(r) for r in weak_components(spark.createDataFrame(CASES[name], "u long, v long")).collect()]
    assert len(rows) == len({r[0] for r in rows})
    assert dict(rows) == plain(CASES[name])
