"""Stored answers: the transitive closure, and 2-hop labels with distances."""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..model import Graph
from ..storage import saved
from .classes import Classes, dealt
from .traverse import Adjacency, known, one_column


@dataclass(frozen=True)
class StoredClosure:
    """A closure by classes: pairs (src, dst) of strong components, by their reps, with a path of at least one edge.  Its rows
    are those of the members and of the pairs, however many pairs of nodes they stand for."""

    classes: Classes
    pairs: DataFrame
    conf: EngineConf

    @classmethod
    def of(cls, graph: Graph, method: str = "linear", conf: EngineConf = DEFAULT) -> StoredClosure:
        classes = Classes.of(graph, conf)
        within = classes.members.join(classes.cyclic(graph.links), "node", "left_semi").select(F.col("rep").alias("src"), F.col("rep").alias("dst")).distinct()
        pairs = saved(_rounds(classes.links, method, classes.members.count(), conf).select("src", "dst").unionByName(within))
        return cls(classes, pairs, conf)

    def of_ends(self, v: DataFrame, w: DataFrame, reflexive: bool) -> DataFrame:
        """(a, b) of sources and targets (one column each); reflexive: a node and itself, too."""
        a, b = self.classes.named(v, "a", "rep"), self.classes.named(w, "b", "dst")
        if not reflexive:
            return dealt(self.pairs.withColumnRenamed("src", "rep").join(b, "dst").select("rep", "b"), a, self.conf)
        own = a.join(b.withColumnRenamed("b", "a"), "a").join(self.pairs.filter("src = dst").select(F.col("src").alias("rep")), "rep", "left_anti")
        return self.of_ends(v, w, False).unionByName(own.select("a", F.col("a").alias("b")))

    def rows(self) -> DataFrame:
        """(src, dst) of all nodes."""
        nodes = self.classes.members.select("node")
        return self.of_ends(nodes, nodes, False).toDF("src", "dst")


def build_closure(graph: Graph, method: str = "linear", with_distance: bool = False, conf: EngineConf = DEFAULT, most: int | None = None) -> DataFrame:
    """(src, dst[, dist]) of all paths of at least one edge; with distances, of at most ``most`` edges where that is given.

    Without distances the closure is that of the strong components, whose rows are dealt out to their nodes when it is read."""
    if with_distance:
        return _rounds(saved(graph.links.distinct()), method, 0, conf, with_distance=True, most=most)
    return StoredClosure.of(graph, method, conf).rows()


def _rounds(links: DataFrame, method: str, stored: int, conf: EngineConf, with_distance: bool = False, most: int | None = None) -> DataFrame:
    """(src, dst, dist) of all paths of at least one of the links.

    linear: new pairs are joined with edges, so rounds are as many as the longest shortest path has edges; doubling: with
    all pairs so far, so they are its logarithm.  Distances come out of the linear rounds themselves."""
    total = fresh = saved(links.withColumn("dist", F.lit(1)))
    step = 1
    rows = stored + fresh.count()
    conf.check("closure_max_rows", rows)
    while not fresh.isEmpty() and (most is None or step < most):
        step += 1
        conf.check("max_rounds", step)
        if method == "doubling" and not with_distance:
            ahead = total.select(F.col("src"), F.col("dst").alias("m")).join(total.select(F.col("src").alias("m"), "dst"), "m")
        else:
            ahead = fresh.select("src", F.col("dst").alias("m")).join(links.withColumnRenamed("src", "m"), "m")
        fresh = saved(ahead.select("src", "dst").distinct().join(total, ["src", "dst"], "left_anti").withColumn("dist", F.lit(step)))
        # Each round's rows are stored once, in one file set of their own.
        total = total.unionByName(fresh)
        rows += fresh.count()
        conf.check("closure_max_rows", rows)
    return total


def closure_pairs(closure: DataFrame, graph: Graph, sources: DataFrame, targets: DataFrame, reflexive: bool = True) -> DataFrame:
    """(a, b) by look-up in a closure."""
    v, w = known(graph, sources, "a"), one_column(targets, "b")
    found = closure.join(v, F.col("src") == F.col("a")).join(w, F.col("dst") == F.col("b")).select("a", "b")
    return found.unionByName(v.join(w, F.col("a") == F.col("b")).select("a", "b")).distinct() if reflexive else found.distinct()


def pruned_labels(g: Adjacency) -> pd.DataFrame:
    """2-hop labels: hubs in the order of degree search both ways, and stop where the labels so far know a way as short."""
    n = len(g.ids)
    back = Adjacency(g.target, np.repeat(np.arange(n), np.diff(g.first)), np.arange(n))
    degree = np.diff(g.first) * (np.diff(back.first) + 1) + np.diff(back.first)
    out: list[dict[int, int]] = [{} for _ in range(n)]
    into: list[dict[int, int]] = [{} for _ in range(n)]
    for hub in np.argsort(-degree, kind="stable").tolist():
        for side, graph, mine, other in ((into, g, out[hub], into), (out, back, into[hub], out)):
            best, heap = {hub: 0}, [(0, hub)]
            while heap:
                d, x = heapq.heappop(heap)
                known_way = min((mine[h] + e for h, e in other[x].items() if h in mine), default=None)
                if known_way is not None and known_way <= d:
                    continue
                side[x][hub] = d
                for y in graph.target[graph.first[x] : graph.first[x + 1]].tolist():
                    if y not in best:
                        best[y] = d + 1
                        heapq.heappush(heap, (d + 1, y))
    rows = [(int(g.ids[x]), side, int(g.ids[h]), d) for side, labels in (("out", out), ("in", into)) for x in range(n) for h, d in labels[x].items()]
    return pd.DataFrame(rows, columns=["node", "side", "hub", "dist"])


def build_two_hop(graph: Graph, conf: EngineConf = DEFAULT) -> DataFrame:
    """(node, side, hub, dist) of a graph of checked size, made in one task."""
    conf.check("two_hop_max_edges", graph.edges.count())
    ends = graph.links.distinct().unionByName(graph.nodes.select(F.col("node_id").alias("src"), F.lit(None).cast("long").alias("dst"))).withColumn("one", F.lit(0))

    def make(frame: pd.DataFrame) -> pd.DataFrame:
        e = frame[frame["dst"].notna()]
        return pruned_labels(Adjacency(e["src"].to_numpy(np.int64), e["dst"].to_numpy(np.int64), frame["src"].to_numpy(np.int64)))

    return saved(ends.groupBy("one").applyInPandas(make, "node long, side string, hub long, dist long"))


def two_hop_distance(labels: DataFrame, sources: DataFrame, targets: DataFrame) -> DataFrame:
    """(a, b, dist): hubs that a leads to and that lead to b."""
    a = labels.filter("side = 'out'").join(one_column(sources, "a"), F.col("node") == F.col("a")).select("a", "hub", F.col("dist").alias("x"))
    b = labels.filter("side = 'in'").join(one_column(targets, "b"), F.col("node") == F.col("b")).select("b", "hub", F.col("dist").alias("y"))
    return a.join(b, "hub").groupBy("a", "b").agg(F.min(F.col("x") + F.col("y")).alias("dist"))
