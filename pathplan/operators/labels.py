"""Pre/post labels of trees, with one counter or two."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.intervals import contain_join
from ..model import Graph, number_rows
from ..storage import saved
from .interval_index import IntervalIndex, build_index


def tree_labels(graph: Graph, counters: int = 1, index: IntervalIndex | None = None) -> DataFrame:
    """(node, pre, post).  One counter: intervals that nest.  Two: the places in preorder and in postorder."""
    index = index or build_index(graph)
    if index.hops.limit(1).count():
        raise ValueError("the graph is not a forest")
    labels = index.tree.select("node", "pre", "post")
    if counters == 1:
        return labels
    first = saved(number_rows(labels, "pre", name="a").select("node", F.col("a").alias("p"), "post"))
    return number_rows(first, "post", name="b").select("node", F.col("p").cast("long").alias("pre"), F.col("b").cast("long").alias("post"))


def tree_descendants(labels: DataFrame, nodes: DataFrame) -> DataFrame:
    """(anc, desc) of the given nodes (column node) and all below them, themselves included; labels of one counter."""
    top = labels.join(nodes.select("node").distinct(), "node").select(F.col("node").alias("anc"), F.col("pre").alias("lo"), F.col("post").alias("hi"))
    return contain_join(top, labels.select(F.col("node").alias("desc"), "pre")).select("anc", "desc")


def tree_reach(labels: DataFrame, v: int, w: int, counters: int = 1) -> bool:
    """Whether w is v or lies below it."""
    rows = {r.node: (r.pre, r.post) for r in labels.filter(F.col("node").isin(v, w)).collect()}
    if v not in rows or w not in rows:
        return False
    (a, b), (x, y) = rows[v], rows[w]
    return a <= x <= b if counters == 1 else v == w or (x > a and y < b)
