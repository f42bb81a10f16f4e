"""The instance table: pre/post intervals of a spanning forest of any digraph, with one row for each edge and each root.

A node's first visit gives it its tree row, under which all its out-edges are rows: those to nodes not seen before are tree
rows with what follows below them, the others non-tree rows, which are leaves.  Numbers come from one counter, so a row's
interval contains those of all rows below it.

Each row also carries the interval of its node's tree row (a hop costs no join) and whether its node is a *stop node*: every
non-tree row below its tree row leads to a tree row below it too, so its interval covers all that it reaches.

Two builders, one invariant.  ``dfs`` numbers depth-first, whole weak components in a task.  ``forest`` works level by level
with joins and window sums only, for components that no task can hold: a breadth-first forest, subtree sizes from the
leaves up, numbers from the roots down (the i-th child starts after the sizes of its earlier siblings).
"""

from __future__ import annotations

from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf, LimitExceeded
from ..model import Graph, prefix_sums
from ..storage import saved
from .components import strong_components, weak_components
from .condense import BATCH, LINK, STRONG, adjacency, components_at_once, gathered, in_one_task

INSTANCE = "node long, pre long, post long, is_tree boolean, tree_pre long, tree_post long, depth int, is_stop boolean, parent_pre long"
COLUMNS = [c.split()[0] for c in INSTANCE.split(", ")]


@dataclass(frozen=True)
class IntervalIndex:
    """rows: INSTANCE.  members (node, rep): for condensed graphs, which row each node is found under."""

    rows: DataFrame
    members: DataFrame | None = None
    cache: dict = field(default_factory=dict, compare=False)

    @property
    def spark(self) -> SparkSession:
        return self.rows.sparkSession

    @property
    def tree(self) -> DataFrame:
        return self.rows.filter("is_tree")

    @property
    def hops(self) -> DataFrame:
        return self.rows.filter("not is_tree")

    def stats(self) -> dict[str, int]:
        if "stats" not in self.cache:
            r = self.rows.agg(
                F.count(F.lit(1)).alias("rows"), F.count_if("is_tree").alias("nodes"), F.count_if(F.col("depth") == 0).alias("roots"), F.count_if(F.col("is_tree") & F.col("is_stop")).alias("stops"), F.coalesce(F.max("depth"), F.lit(0)).alias("depth")
            ).first()
            self.cache["stats"] = r.asDict()
        return self.cache["stats"]

    def forest(self) -> DataFrame:
        """(parent_pre, pre, node, is_tree, depth) of the forest of instances."""
        return self.rows.select("parent_pre", "pre", "node", "is_tree", "depth")

    def save(self, path: str) -> None:
        """Sorted by pre, so that an interval reads few row groups; tree rows apart from the others."""
        self.rows.repartitionByRange("pre").sortWithinPartitions("pre").write.partitionBy("is_tree").parquet(f"{path}/rows")
        if self.members is not None:
            self.members.write.parquet(f"{path}/members")

    @classmethod
    def load(cls, spark: SparkSession, path: str, condensed: bool = False) -> IntervalIndex:
        rows = spark.read.schema(INSTANCE).parquet(f"{path}/rows").select(*COLUMNS)
        return cls(rows, spark.read.parquet(f"{path}/members") if condensed else None)

    def verify(self, graph: Graph) -> dict[str, int]:
        """Counts of broken invariants, all 0 for a right index of the graph (not for a condensed one)."""
        links = graph.links.distinct()
        child = self.rows.alias("c").join(self.tree.alias("p"), F.col("c.parent_pre") == F.col("p.pre")).select(F.col("p.node").alias("src"), F.col("c.node").alias("dst"), F.col("c.pre"), F.col("c.post"), F.col("p.pre").alias("a"), F.col("p.post").alias("b"))
        s = self.stats()
        return {
            "rows": s["rows"] - links.count() - s["roots"],
            "tree_rows": s["nodes"] - graph.nodes.select("node_id").distinct().count() + self.tree.groupBy("node").count().filter("count > 1").count(),
            "edges": links.exceptAll(child.select("src", "dst")).count() + child.select("src", "dst").exceptAll(links).count(),
            "nesting": child.filter("not (a < pre and post < b)").count(),
            "leaves": self.hops.filter("post <> pre + 1").count(),
            "numbers": s["rows"] * 2 - self.rows.select(F.explode(F.array("pre", "post"))).distinct().count(),
            "hops": self.hops.alias("h").join(self.tree.alias("t"), "node").filter("h.tree_pre <> t.pre or h.tree_post <> t.post or h.is_stop <> t.is_stop").count(),
        }


# -- depth-first, in one task for each bucket of weak components


def number_depth_first(src: np.ndarray, dst: np.ndarray, nodes: np.ndarray, descending: bool = False) -> pd.DataFrame:
    """Instance rows of one graph.  Roots are nodes without in-edges in the order of ids, then the least that is left."""
    ids = np.unique(np.concatenate([nodes, src, dst]))
    s, d = np.searchsorted(ids, src), np.searchsorted(ids, dst)
    order = np.lexsort((-d if descending else d, s))
    return pd.concat(walk_depth_first(ids, np.searchsorted(s[order], np.arange(len(ids) + 1)), d[order]), ignore_index=True)


def walk_depth_first(ids: np.ndarray, begin: np.ndarray, ends: np.ndarray) -> Iterator[pd.DataFrame]:
    """As number_depth_first, a batch after the other, at least one; out-edges of the place x lead to ends[begin[x]:begin[x + 1]].

    About 21 bytes a row and 50 a node are held."""
    n, m = len(ids), len(ends)
    if 2 * (n + m) >= 1 << 31:
        raise LimitExceeded(f"{n + m} rows are more than one task numbers")
    ints = lambda a: array("i", np.asarray(a, np.int32).tobytes())
    has_parent = np.zeros(n, bool)
    # A node whose only in-edge is its own has no parent either.
    has_parent[ends[ends != np.repeat(np.arange(n, dtype=np.int32), np.diff(begin))]] = True
    roots = ints(np.concatenate([np.flatnonzero(~has_parent), np.flatnonzero(has_parent)]))
    first, target = ints(begin), ints(ends)
    own, end, at = array("i", [-1]) * n, array("i", [0]) * n, array("i", [0]) * n
    node, pre, post, depth, parent, tree = (*(array("i") for _ in range(5)), bytearray())
    none = (1 << 31) - 1
    low, high, stop = array("i", [none]) * n, array("i", [-1]) * n, bytearray(n)
    place = first[:n]
    clock = 0
    for root in roots:
        if own[root] >= 0:
            continue
        stack = array("i", [root])
        own[root] = clock
        at[root] = len(node)
        node.append(root), pre.append(clock), post.append(0), depth.append(0), parent.append(-1), tree.append(True)
        clock += 1
        while stack:
            x = stack[-1]
            i = place[x]
            if i < first[x + 1]:
                place[x] = i + 1
                y = target[i]
                node.append(y), pre.append(clock), parent.append(own[x]), depth.append(len(stack))
                if (o := own[y]) < 0:
                    own[y] = clock
                    at[y] = len(post)
                    post.append(0), tree.append(True)
                    stack.append(y)
                    clock += 1
                else:
                    post.append(clock + 1), tree.append(False)
                    if o < low[x]:
                        low[x] = o
                    if o > high[x]:
                        high[x] = o
                    clock += 2
            else:
                stack.pop()
                post[at[x]] = end[x] = clock
                clock += 1
                stop[x] = high[x] < 0 or (low[x] >= own[x] and high[x] <= end[x])
                if stack:
                    up = stack[-1]
                    if low[x] < low[up]:
                        low[up] = low[x]
                    if high[x] > high[up]:
                        high[up] = high[x]
    whole = lambda a, t=np.int32: np.frombuffer(a, t)
    for i in range(0, max(1, len(node)), BATCH):
        part = lambda a, t=np.int32: whole(a, t)[i : i + BATCH]  # noqa: B023, E731
        index = part(node)
        yield pd.DataFrame({
            "node": ids[index], "pre": part(pre).astype(np.int64), "post": part(post).astype(np.int64), "is_tree": part(tree, bool), "tree_pre": whole(own)[index].astype(np.int64),
            "tree_post": whole(end)[index].astype(np.int64), "depth": part(depth), "is_stop": whole(stop, bool)[index], "parent_pre": part(parent).astype(np.int64),
        })


def _build_dfs(graph: Graph, parts: DataFrame, descending: bool, conf: EngineConf) -> DataFrame:
    """parts (node, root): the weak component of every node.  Small components share a task, as many as fill a quarter of what
    one may number."""
    buckets = max(64, -(-4 * (graph.edges.count() + parts.count()) // conf.dfs_max_edges))
    edges = graph.links.distinct().join(parts.withColumnRenamed("node", "src"), "src")
    alone = parts.select("root", F.col("node").alias("src"), F.lit(None).cast("long").alias("dst"))
    rows = edges.select("root", "src", "dst").unionByName(alone).withColumn("bucket", F.pmod(F.xxhash64("root"), F.lit(buckets)))

    def number(frame: pd.DataFrame) -> pd.DataFrame:
        made = []
        for root, part in frame.groupby("root", sort=True):
            links = part[part["dst"].notna()]
            made.append(number_depth_first(links["src"].to_numpy(np.int64), links["dst"].to_numpy(np.int64), part["src"].to_numpy(np.int64), descending).assign(root=root))
        return pd.concat(made, ignore_index=True)

    numbered = saved(rows.groupBy("bucket").applyInPandas(number, INSTANCE + ", root long"))
    sizes = prefix_sums(numbered.groupBy("root").agg(F.count(F.lit(1)).alias("size")), "size", "root").select("root", (F.col("offset") * 2).alias("offset"))
    moved = numbered.join(sizes, "root")
    shift = [(F.col(c) + F.col("offset")).alias(c) for c in ("pre", "post", "tree_pre", "tree_post")]
    up = F.when(F.col("parent_pre") >= 0, F.col("parent_pre") + F.col("offset")).otherwise(F.lit(-1))
    rows = moved.select("node", *shift[:2], "is_tree", *shift[2:], "depth", "is_stop", up.cast("long").alias("parent_pre"))
    # One component's rows come from one task; a search reads them in many.
    return rows.repartition(4 * graph.spark.sparkContext.defaultParallelism, "pre")


def weak_at_once(links: DataFrame) -> DataFrame:
    """As weak_components, in one task: for graphs that one task may number anyway."""

    def make(frame: pd.DataFrame) -> pd.DataFrame:
        src, dst = frame["src"].to_numpy(np.int64), frame["dst"].to_numpy(np.int64)
        ids, places = np.unique(np.concatenate([src, dst]), return_inverse=True)
        s, d = places[: len(src)], places[len(src) :]
        root = np.arange(len(ids))
        while True:
            a, b = root[s], root[d]
            apart = a != b
            if not apart.any():
                return pd.DataFrame({"node": ids, "root": ids[root]})
            # Roots hang on the least root beside them, then every node on its root's root.
            np.minimum.at(root, np.maximum(a, b)[apart], np.minimum(a, b)[apart])
            while (up := root[root]).tobytes() != root.tobytes():
                root = up

    return links.filter("src <> dst").withColumn("one", F.lit(1)).groupBy("one").applyInPandas(make, "node long, root long")


# -- level by level


def _spread(graph: Graph, conf: EngineConf) -> tuple[DataFrame, int]:
    """A breadth-first forest: (node, parent, depth), parent null for roots; and its deepest level."""
    links = saved(graph.links.filter("src <> dst").distinct())
    nodes = graph.nodes.select(F.col("node_id").alias("node")).distinct()
    seen = None
    left = nodes.join(links.select(F.col("dst").alias("node")), "node", "left_anti")
    deepest = 0
    for _ in range(conf.max_rounds):
        front = saved(left.select("node", F.lit(None).cast("long").alias("parent"), F.lit(0).alias("depth")))
        level = 0
        while not front.isEmpty():
            seen = front if seen is None else saved(seen.unionByName(front))
            deepest = max(deepest, level)
            level += 1
            step = front.select(F.col("node").alias("src")).join(links, "src").groupBy(F.col("dst").alias("node")).agg(F.min("src").alias("parent"))
            front = saved(step.join(seen.select("node"), "node", "left_anti").select("node", "parent", F.lit(level).alias("depth")))
        rest = nodes if seen is None else nodes.join(seen.select("node"), "node", "left_anti")
        rest = saved(rest)
        if rest.isEmpty():
            break
        inside = links.join(rest.withColumnRenamed("node", "src"), "src", "left_semi").join(rest.withColumnRenamed("node", "dst"), "dst", "left_semi")
        parts = weak_components(inside.select(F.col("src").alias("u"), F.col("dst").alias("v")))
        left = rest.join(parts, "node", "left").select(F.coalesce("root", "node").alias("node")).distinct()
    return seen, deepest


def number_by_levels(src: np.ndarray, dst: np.ndarray, nodes: np.ndarray) -> pd.DataFrame:
    """Instance rows over a breadth-first forest, as _build_forest numbers them, of a graph that one task holds."""
    ids = np.unique(np.concatenate([nodes, src, dst]))
    s, d = np.searchsorted(ids, src), np.searchsorted(ids, dst)
    order = np.lexsort((d, s))
    s, d = s[order], d[order]
    n, m = len(ids), len(s)
    parent, depth = np.full(n, -1), np.full(n, -1)
    front = np.setdiff1d(np.arange(n), d[d != s])
    while True:
        depth[front] = level = 0
        while len(front):
            at = np.zeros(n, bool)
            at[front] = True
            out = at[s] & (depth[d] < 0)
            front, first = np.unique(d[out], return_index=True)  # edges ascend by src: the first is the least
            level += 1
            parent[front], depth[front] = s[out][first], level
        rest = depth < 0
        if not rest.any():
            break
        # The least node of each weak component of the rest begins anew.
        root = np.arange(n)
        a, b = s[rest[s] & rest[d]], d[rest[s] & rest[d]]
        while (apart := root[a] != root[b]).any():
            x, y = root[a][apart], root[b][apart]
            np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
            while (up := root[root]).tobytes() != root.tobytes():
                root = up
        front = np.unique(root[rest])
    tree = parent[d] == s
    size = np.ones(n, np.int64)
    for level in range(int(depth.max(initial=0)), -1, -1):
        here = depth[s] == level
        np.add.at(size, s[here], np.where(tree, size[d], 1)[here])
    weight = np.where(tree, size[d], 1)
    before = np.concatenate([[0], np.cumsum(weight)])
    earlier = before[:-1] - before[np.searchsorted(s, s)]
    roots = np.flatnonzero(parent < 0)
    pre = np.full(n, -1, np.int64)
    pre[roots] = 2 * np.concatenate([[0], np.cumsum(size[roots])])[:-1]
    place = np.zeros(m, np.int64)
    for level in range(int(depth.max(initial=0)) + 1):
        here = depth[s] == level
        place[here] = pre[s[here]] + 1 + 2 * earlier[here]
        pre[d[here & tree]] = place[here & tree]
    post = pre + 2 * size - 1
    low, high = np.full(n, 1 << 62), np.full(n, -1)
    np.minimum.at(low, s[~tree], pre[d[~tree]])
    np.maximum.at(high, s[~tree], pre[d[~tree]])
    for level in range(int(depth.max(initial=0)), 0, -1):
        x = np.flatnonzero((depth == level) & (parent >= 0))
        np.minimum.at(low, parent[x], low[x])
        np.maximum.at(high, parent[x], high[x])
    stop = (high < 0) | (low >= pre) & (high <= post)
    node = np.concatenate([roots, d])
    return pd.DataFrame({
        "node": ids[node], "pre": np.concatenate([pre[roots], place]), "post": np.concatenate([post[roots], place + 2 * weight - 1]), "is_tree": np.concatenate([np.ones(len(roots), bool), tree]), "tree_pre": pre[node],
        "tree_post": post[node], "depth": np.concatenate([np.zeros(len(roots), np.int32), (depth[s] + 1).astype(np.int32)]), "is_stop": stop[node], "parent_pre": np.concatenate([np.full(len(roots), -1), pre[s]]),
    })


def _build_forest_at_once(graph: Graph) -> DataFrame:
    alone = graph.nodes.select(F.col("node_id").alias("src"), F.lit(None).cast("long").alias("dst"))

    def number(frame: pd.DataFrame) -> pd.DataFrame:
        links = frame[frame["dst"].notna()]
        return number_by_levels(links["src"].to_numpy(np.int64), links["dst"].to_numpy(np.int64), frame["src"].to_numpy(np.int64))

    return graph.links.distinct().unionByName(alone).withColumn("one", F.lit(1)).groupBy("one").applyInPandas(number, INSTANCE)


def _build_forest(graph: Graph, conf: EngineConf) -> DataFrame:
    if graph.edges.count() + graph.nodes.count() <= conf.task_rows:
        return _build_forest_at_once(graph)
    forest, deepest = _spread(graph, conf)
    links = graph.links.distinct()
    # One child row for each edge: the tree row's, or a leaf.
    kids = saved(links.join(forest.select(F.col("node").alias("dst"), F.col("parent")), "dst").select("src", "dst", F.coalesce(F.col("parent") == F.col("src"), F.lit(False)).alias("is_tree")))
    # A node's tree children are all one level below, so each level needs the sizes of the next one only.
    sizes: list[DataFrame] = []
    for level in range(deepest, -1, -1):
        here = forest.filter(F.col("depth") == level).select(F.col("node").alias("src"))
        below = kids.join(here, "src", "left_semi")
        weight = F.when(F.col("is_tree"), F.col("size")).otherwise(F.lit(1)) if sizes else F.lit(1)
        weighed = below.join(sizes[-1].withColumnRenamed("node", "dst"), "dst", "left") if sizes else below
        sums = weighed.groupBy("src").agg(F.sum(weight).alias("below"))
        sizes.append(saved(here.join(sums, "src", "left").select(F.col("src").alias("node"), (F.coalesce("below", F.lit(0)) + 1).cast("long").alias("size"))))
    size = sizes[0]
    for s in sizes[1:]:
        size = size.unionByName(s)
    size = saved(size)
    weighed = kids.join(size.withColumnRenamed("node", "dst"), "dst").select("src", "dst", "is_tree", F.when(F.col("is_tree"), F.col("size")).otherwise(F.lit(1)).alias("size"))
    earlier = F.coalesce(F.sum("size").over(Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = saved(weighed.withColumn("earlier", earlier))
    roots = prefix_sums(forest.filter("depth = 0").select("node").join(size, "node"), "size", "node")
    front = saved(roots.select("node", (F.col("offset") * 2).alias("pre"), (F.col("offset") * 2 + F.col("size") * 2 - 1).alias("post"), F.lit(True).alias("is_tree"), F.lit(0).alias("depth"), F.lit(-1).cast("long").alias("parent_pre")))
    levels = [front]
    for level in range(1, deepest + 2):
        up = front.filter("is_tree").select(F.col("node").alias("src"), F.col("pre").alias("parent_pre"))
        start = F.col("parent_pre") + 1 + F.col("earlier") * 2
        front = saved(placed.join(up, "src").select(F.col("dst").alias("node"), start.alias("pre"), (start + F.col("size") * 2 - 1).alias("post"), "is_tree", F.lit(level).alias("depth"), "parent_pre"))
        levels.append(front)
    rows = levels[0]
    for f in levels[1:]:
        rows = rows.unionByName(f)
    tree = rows.filter("is_tree").select("node", F.col("pre").alias("tree_pre"), F.col("post").alias("tree_post"))
    full = saved(rows.join(tree, "node"))
    return full.join(mark_stops(full, deepest), "node").select(*COLUMNS)


def mark_stops(rows: DataFrame, deepest: int) -> DataFrame:
    """(node, is_stop), from the range of the tree rows that non-tree rows lead to, folded level by level from below."""
    # A non-tree row is one level below the node it hangs under.
    own = rows.filter("not is_tree").select(F.col("parent_pre").alias("pre"), (F.col("depth") - 1).alias("depth"), F.col("tree_pre").alias("low"), F.col("tree_pre").alias("high"))
    tree = rows.filter("is_tree").select("pre", "parent_pre", "depth")
    total, passed = None, None
    for level in range(deepest, -1, -1):
        here = own.filter(F.col("depth") == level).select("pre", "low", "high")
        here = here if passed is None else here.unionByName(passed)
        folded = saved(here.groupBy("pre").agg(F.min("low").alias("low"), F.max("high").alias("high")))
        passed = tree.filter(F.col("depth") == level).join(folded, "pre").select(F.col("parent_pre").alias("pre"), "low", "high")
        total = folded if total is None else total.unionByName(folded)
    marked = rows.filter("is_tree").join(total, "pre", "left")
    return marked.select("node", (F.col("low").isNull() | ((F.col("low") >= F.col("pre")) & (F.col("high") <= F.col("post")))).alias("is_stop"))


def build_index(graph: Graph, builder: str = "auto", child_order: str = "ascending", conf: EngineConf = DEFAULT) -> IntervalIndex:
    """The index of a normalized graph.

    builder: ``dfs``; ``forest``; ``scc`` (strong components become one node each, the rest is numbered); ``auto``: dfs
    where every weak component has at most conf.dfs_max_edges edges, otherwise scc over a forest; ``plain``: rows of every node
    and edge at any size, depth-first as long as one task holds the edges as arrays (conf.condense_edges), otherwise a forest."""
    if builder == "scc":
        return _build_condensed(graph, child_order, conf)
    if builder == "plain":
        edges = graph.edges.count()
        if conf.plain_edges < edges <= conf.condense_edges:
            return IntervalIndex(saved(_build_at_once(graph, child_order == "descending")))
        return build_index(graph, "dfs" if edges <= conf.condense_edges else "forest", child_order, conf)
    links = graph.links.distinct()
    if builder in ("auto", "dfs"):
        edges = graph.edges.count()
        once = None
        if conf.dfs_max_edges < edges <= conf.condense_edges:
            once = components_at_once(graph, True, conf)
            if once.filter(F.col("kind") == STRONG).limit(1).count():
                if builder == "dfs":
                    raise LimitExceeded(f"dfs_max_edges: a weak component has more than {conf.dfs_max_edges} edges")
                return _build_condensed(graph, child_order, conf, once)
            parts = once.select(F.col("a").alias("node"), F.col("b").alias("root"))
        else:
            parts = weak_at_once(links) if edges <= conf.dfs_max_edges else weak_components(links.select(F.col("src").alias("u"), F.col("dst").alias("v")))
            parts = saved(graph.nodes.select(F.col("node_id").alias("node")).distinct().join(parts, "node", "left").select("node", F.coalesce("root", "node").alias("root")))
        largest = links.join(parts, F.col("src") == F.col("node")).groupBy("root").count().agg(F.max("count")).first()[0] or 0
        if conf.plain_edges < largest and edges <= conf.dfs_max_edges:
            return IntervalIndex(saved(_build_at_once(graph, child_order == "descending")))
        if largest <= conf.dfs_max_edges:
            return IntervalIndex(saved(_build_dfs(graph, parts, child_order == "descending", conf)))
        if builder == "dfs":
            conf.check("dfs_max_edges", largest)
        return _build_condensed(graph, child_order, conf)
    if builder == "forest":
        return IntervalIndex(saved(_build_forest(graph, conf)))
    raise ValueError(f"no builder {builder}")


def _build_at_once(graph: Graph, descending: bool) -> DataFrame:
    """As _build_dfs, whatever the weak components, in one task that holds the edges as arrays."""

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, src, dst = gathered(batches)
        n = len(ids)
        begin, ends = adjacency(src, n - 1 - dst if descending else dst, n)
        del src, dst
        for rows in walk_depth_first(ids, begin, n - 1 - ends if descending else ends):
            yield pa.RecordBatch.from_pandas(rows, preserve_index=False)

    graph = replace(graph, nodes=graph.nodes.select("node_id").distinct(), edges=graph.links.distinct())
    return in_one_task(graph).mapInArrow(number, INSTANCE).repartition(4 * graph.spark.sparkContext.defaultParallelism, "pre")


def _build_condensed(graph: Graph, child_order: str, conf: EngineConf, once: DataFrame | None = None) -> IntervalIndex:
    """once: what components_at_once told of the graph, where it was asked before."""
    if once is None and conf.dfs_max_edges < graph.edges.count() <= conf.condense_edges:
        once = components_at_once(graph, False, conf)
    if once is None:
        parts = strong_components(graph.links, conf)
        parts = saved(graph.nodes.select(F.col("node_id").alias("node")).distinct().join(parts, "node", "left").select("node", F.coalesce("root", "node").alias("rep")))
        a, b = (parts.withColumnsRenamed({"node": n, "rep": f"r{n}"}) for n in ("src", "dst"))
        links = saved(graph.links.join(a, "src").join(b, "dst").filter("rsrc <> rdst").select(F.col("rsrc").alias("src"), F.col("rdst").alias("dst")).distinct())
    else:
        parts = once.filter(F.col("kind") == STRONG).select(F.col("a").alias("node"), F.col("b").alias("rep"))
        links = once.filter(F.col("kind") == LINK).select(F.col("a").alias("src"), F.col("b").alias("dst"))
    condensed = replace(graph, nodes=parts.select(F.col("rep").alias("node_id")).distinct(), edges=links)
    largest = condensed.edges.count()
    if conf.dfs_max_edges < largest <= conf.condensed_max_edges:
        return IntervalIndex(saved(_build_at_once(condensed, child_order == "descending")), parts)
    inner = build_index(condensed, "dfs" if largest <= conf.dfs_max_edges else "forest", child_order, conf)
    return IntervalIndex(inner.rows, parts)
