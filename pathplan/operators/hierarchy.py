"""Concept hierarchies (one root, several parents allowed): a concept with all that specialises it, in four ways."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..model import Graph, encode_ids
from ..storage import saved
from .interval_index import IntervalIndex, build_index
from .search import explore
from ..functions.intervals import contain_join


def root_of(hierarchy: DataFrame) -> str:
    roots = [r.parent for r in hierarchy.select("parent").distinct().join(hierarchy.select(F.col("child").alias("parent")), "parent", "left_anti").limit(2).collect()]
    if len(roots) != 1:
        raise ValueError("a hierarchy has one root")
    return roots[0]


def concept_closure(hierarchy: DataFrame) -> DataFrame:
    """(anc, desc) of every concept and all that specialises it, itself included."""
    edges = saved(hierarchy.select("parent", "child").distinct())
    total = saved(edges.select(F.explode(F.array("parent", "child")).alias("anc")).distinct().withColumn("desc", F.col("anc")))
    fresh = total
    while not fresh.isEmpty():
        ahead = fresh.join(edges, F.col("desc") == F.col("parent")).select("anc", F.col("child").alias("desc")).distinct()
        fresh = saved(ahead.join(total, ["anc", "desc"], "left_anti"))
        total = saved(total.unionByName(fresh))
    return total


class ConceptLabels:
    """An instance table over the concept DAG: one interval for a tree, hops where a concept has several parents."""

    def __init__(self, hierarchy: DataFrame):
        edges, self.names = encode_ids(hierarchy, "parent", "child")
        self.index: IntervalIndex = build_index(Graph(self.names.select("node_id"), edges.distinct(), name="concepts").saved())

    def expand(self, concepts: DataFrame) -> DataFrame:
        seeds = concepts.join(self.names, F.col("concept") == F.col("label")).select(F.lit(0).cast("long").alias("src"), F.col("node_id").alias("node"))
        found = contain_join(explore(self.index, seeds), self.index.tree.select("node", "pre"))
        return found.join(self.names, F.col("node") == F.col("node_id")).select(F.col("label").alias("concept")).distinct()


def expand_concepts(hierarchy: DataFrame, concepts: Iterable[str], method: str = "bfs", stored: DataFrame | ConceptLabels | None = None, conf: EngineConf = DEFAULT) -> DataFrame:
    """(concept): the given concepts and all their successors.

    bfs: rounds of joins; dfs: a walk over the collected hierarchy, whose size is checked; closure: one filter on a stored
    closure; label: the instance table.  stored: a closure or ConceptLabels made before."""
    concepts = list(concepts)
    spark = hierarchy.sparkSession
    seeds = spark.createDataFrame([(c,) for c in concepts], "concept string")
    if method == "bfs":
        front = saved(seeds.distinct())
        total = front
        while not front.isEmpty():
            ahead = front.join(hierarchy, F.col("concept") == F.col("parent")).select(F.col("child").alias("concept")).distinct()
            front = saved(ahead.join(total, "concept", "left_anti"))
            total = total.unionByName(front)
        return total
    if method == "dfs":
        conf.check("broadcast_rows", hierarchy.limit(conf.broadcast_rows + 1).count())
        below: dict[str, list[str]] = {}
        for r in hierarchy.select("parent", "child").collect():
            below.setdefault(r.parent, []).append(r.child)
        seen, stack = set(), list(concepts)
        while stack:
            c = stack.pop()
            if c not in seen:
                seen.add(c)
                stack.extend(below.get(c, ()))
        return spark.createDataFrame([(c,) for c in sorted(seen)], "concept string")
    if method == "closure":
        closure = stored if isinstance(stored, DataFrame) else concept_closure(hierarchy)
        return closure.filter(F.col("anc").isin(concepts)).select(F.col("desc").alias("concept")).unionByName(seeds).distinct()
    if method == "label":
        labels = stored if isinstance(stored, ConceptLabels) else ConceptLabels(hierarchy)
        return labels.expand(seeds).unionByName(seeds).distinct()
    raise ValueError(f"no method {method}")


def is_a(nodes: DataFrame, hierarchy: DataFrame, concepts: Iterable[str], method: str = "bfs") -> DataFrame:
    """The nodes whose concept is among the given ones or specialises one; the root restricts nothing."""
    concepts = list(concepts)
    if root_of(hierarchy) in concepts:
        return nodes
    return nodes.join(expand_concepts(hierarchy, concepts, method), "concept", "left_semi")


def concept_counts(nodes: DataFrame, hierarchy: DataFrame) -> DataFrame:
    """(concept, n_nodes): different nodes under each concept; one with several parents counts once in each ancestor."""
    return concept_closure(hierarchy).join(nodes.select("node_id", F.col("concept").alias("desc")), "desc", "left").groupBy(F.col("anc").alias("concept")).agg(F.countDistinct("node_id").alias("n_nodes"))
