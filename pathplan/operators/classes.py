"""Strong components as classes of equal reach: all nodes of one reach the same nodes and are reached from the same ones.

A search from many sources needs one source of each class; what it finds is dealt out to the others at the end.  On sparse
random graphs most nodes are in one class."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..model import Graph
from ..storage import saved
from .components import strong_components


def number_classes(first: np.ndarray, target: np.ndarray) -> np.ndarray:
    """A number for each node that it shares with its strong component; out-edges of x are target[first[x]:first[x + 1]].

    Depth-first with a stack of open nodes: one that leads back to nothing older closes all that opened after it."""
    n = len(first) - 1
    begin, ahead = first.tolist(), target.tolist()
    order, low, of = [-1] * n, [0] * n, [-1] * n
    open_: list[int] = []
    clock = made = 0
    place = begin[:n]
    for root in range(n):
        if order[root] >= 0:
            continue
        path = [root]
        order[root] = low[root] = clock
        clock += 1
        open_.append(root)
        while path:
            x = path[-1]
            i = place[x]
            if i < begin[x + 1]:
                place[x] = i + 1
                y = ahead[i]
                if order[y] < 0:
                    order[y] = low[y] = clock
                    clock += 1
                    open_.append(y)
                    path.append(y)
                elif of[y] < 0 and order[y] < low[x]:
                    low[x] = order[y]
            else:
                path.pop()
                if path and low[x] < low[path[-1]]:
                    low[path[-1]] = low[x]
                if low[x] == order[x]:
                    while True:
                        y = open_.pop()
                        of[y] = made
                        if y == x:
                            break
                    made += 1
    return np.array(of, np.int64)


def strong_classes(graph: Graph, conf: EngineConf = DEFAULT) -> DataFrame:
    """(node, rep) of every node; rep is the greatest node of its strong component.  In one task where the edges are at most
    conf.dfs_max_edges, by rounds of joins where they are more."""
    nodes = graph.nodes.select(F.col("node_id").alias("node")).distinct()
    links = graph.links.filter("src <> dst").distinct()
    if graph.edges.count() > conf.dfs_max_edges:
        parts = strong_components(links, conf)
    else:

        def make(frame: pd.DataFrame) -> pd.DataFrame:
            src, dst = frame["src"].to_numpy(np.int64), frame["dst"].to_numpy(np.int64)
            ids, places = np.unique(np.concatenate([src, dst]), return_inverse=True)
            s, d = places[: len(src)], places[len(src) :]
            order = np.argsort(s, kind="stable")
            of = number_classes(np.searchsorted(s[order], np.arange(len(ids) + 1)), d[order])
            greatest = np.zeros(of.max() + 1, np.int64)
            greatest[of] = ids  # ids ascend: the last one stays
            return pd.DataFrame({"node": ids, "root": greatest[of]})

        parts = links.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(make, "node long, root long")
    return saved(nodes.join(parts, "node", "left").select("node", F.coalesce("root", "node").alias("rep")))


@dataclass(frozen=True)
class Classes:
    """members (node, rep): the class of every node.  links (src, dst): edges between different classes, by their reps.
    hub: the rep of the largest class, which a search enters once for all sources; None where every class is one node."""

    members: DataFrame
    links: DataFrame
    hub: int | None

    @classmethod
    def of(cls, graph: Graph, conf: EngineConf = DEFAULT) -> Classes:
        if conf.plain_edges < graph.edges.count() <= conf.condense_edges:
            from .condense import LINK, STRONG, components_at_once

            once = components_at_once(graph, False, conf)
            members = once.filter(F.col("kind") == STRONG).select(F.col("a").alias("node"), F.col("b").alias("rep"))
            links = once.filter(F.col("kind") == LINK).select(F.col("a").alias("src"), F.col("b").alias("dst"))
        else:
            members = strong_classes(graph, conf)
            a, b = (members.withColumnsRenamed({"node": n, "rep": f"r{n}"}) for n in ("src", "dst"))
            links = graph.links.join(a, "src").join(b, "dst").filter("rsrc <> rdst").select(F.col("rsrc").alias("src"), F.col("rdst").alias("dst")).distinct()
        top = members.groupBy("rep").count().filter("count > 1").orderBy(F.desc("count"), "rep").first()
        return cls(members, saved(links), top.rep if top else None)

    def graph(self) -> Graph:
        """The classes as nodes, by their reps: a graph without cycles."""
        return Graph(self.members.select(F.col("rep").alias("node_id")).distinct(), self.links, name="classes")

    def split(self) -> tuple[Graph, int | None]:
        """As graph(), but edges out of the hub start from a node of their own, which is the second result (None without a hub):
        a search that comes to the hub goes no further, and one from that node tells what lies behind it."""
        g = self.graph()
        if self.hub is None:
            return g, None
        out = self.members.agg(F.min("node")).first()[0] - 1
        src = F.when(F.col("src") == self.hub, F.lit(out)).otherwise(F.col("src")).cast("long")
        nodes = g.nodes.unionByName(g.spark.range(1).select(F.lit(out).cast("long").alias("node_id")))
        return Graph(nodes, self.links.select(src.alias("src"), "dst"), name="classes"), out

    def reversed(self) -> Classes:
        return Classes(self.members, self.links.select(F.col("dst").alias("src"), F.col("src").alias("dst")), self.hub)

    def cyclic(self, links: DataFrame) -> DataFrame:
        """(node): the nodes that reach themselves by at least one of the links (src, dst)."""
        large = self.members.groupBy("rep").count().filter("count > 1").select("rep")
        return self.members.join(large, "rep", "left_semi").select("node").unionByName(links.filter("src = dst").select(F.col("src").alias("node"))).distinct()

    def named(self, nodes: DataFrame, name: str, rep: str) -> DataFrame:
        """(name, rep) of the distinct nodes (one column) that the graph has."""
        one = nodes.select(F.col(nodes.columns[0]).cast("long").alias(name)).distinct()
        return saved(one.join(self.members.select(F.col("node").alias(name), F.col("rep").alias(rep)), name))


def spread(df: DataFrame) -> int:
    """Tasks for few rows that become many: named, since Spark puts partitions of an unnamed number together by the bytes they
    have before that."""
    return 16 * df.sparkSession.sparkContext.defaultParallelism


def dealt(found: DataFrame, owners: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b, ...) of found (rep, b, ...) for all owners (a, rep).  A class may have most of the owners: its rows are dealt over
    the tasks by b, and few owners go along with them, many with a copy for each task."""
    rest = [c for c in found.columns if c != "rep"]
    if owners.limit(conf.broadcast_rows + 1).count() <= conf.broadcast_rows:
        return found.repartition(spread(found), "b").join(F.broadcast(owners), "rep").select("a", *rest)
    tasks = 4 * found.sparkSession.sparkContext.defaultParallelism
    salted = owners.withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(tasks - 1).cast("long"))))
    return found.withColumn("__salt", F.pmod(F.xxhash64("b"), F.lit(tasks))).join(salted, ["rep", "__salt"]).select("a", *rest)
