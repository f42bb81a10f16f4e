"""Searches without an index: breadth-first as rounds of joins, depth-first in memory, lengths, witnesses, subgraphs."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..model import Graph
from ..storage import saved
from .classes import Classes, dealt, spread
from .condense import BATCH, adjacency, gathered, in_one_task


def one_column(df: DataFrame, name: str) -> DataFrame:
    return df.select(F.col(df.columns[0]).cast("long").alias(name)).distinct()


def known(graph: Graph, nodes: DataFrame, name: str) -> DataFrame:
    """The distinct nodes that the graph has."""
    return one_column(nodes, name).join(graph.nodes.select(F.col("node_id").alias(name)), name, "left_semi")


def reach_levels(links: DataFrame, start: DataFrame, conf: EngineConf = DEFAULT, most: int | None = None) -> DataFrame:
    """(src, node, len) of all that the rows (src, node) reach, with the least number of edges; at most ``most`` rounds."""
    front = saved(start.select("src", "node").distinct().withColumn("len", F.lit(0)))
    seen = front
    step = 0
    while not front.isEmpty() and (most is None or step < most):
        step += 1
        conf.check("max_rounds", step)
        ahead = front.select(F.col("src").alias("s"), F.col("node").alias("at")).join(links, F.col("at") == F.col("src")).select(F.col("s").alias("src"), F.col("dst").alias("node")).distinct()
        front = saved(ahead.join(seen.select("src", "node"), ["src", "node"], "left_anti").withColumn("len", F.lit(step)))
        seen = saved(seen.unionByName(front)) if step % 4 == 0 else seen.unionByName(front)
    return seen


def _start(graph: Graph, sources: DataFrame, reflexive: bool) -> DataFrame:
    v = known(graph, sources, "src")
    return v.withColumn("node", F.col("src")) if reflexive else graph.links.join(v, "src").select("src", F.col("dst").alias("node"))


def bfs_pairs(graph: Graph, sources: DataFrame, targets: DataFrame, reflexive: bool = True, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b): every source and target joined by a path; one round of joins for each step from the sources."""
    reached = reach_levels(graph.links, _start(graph, sources, reflexive), conf)
    return reached.join(one_column(targets, "b"), F.col("node") == F.col("b")).select(F.col("src").alias("a"), "b").distinct()


def class_pairs(found: DataFrame, classes: Classes, v: DataFrame, w: DataFrame, conf: EngineConf) -> DataFrame:
    """(a, b) of classes found (rep, to), sources v (a, rep) and targets w (b, to)."""
    return dealt(found.join(w, "to").select("rep", "b"), v, conf)


def class_bfs_pairs(classes: Classes, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """As bfs_pairs, breadth-first over classes from one source of each.  The hub is searched from once; searches that come to
    it go no further there and take over what it reaches."""
    v, w = classes.named(sources, "a", "rep"), classes.named(targets, "b", "to")
    start = v.select(F.col("rep").alias("src"), F.col("rep").alias("node")).distinct()
    if classes.hub is None:
        return class_pairs(reach_levels(classes.links, start, conf).select(F.col("src").alias("rep"), F.col("node").alias("to")), classes, v, w, conf)
    top = F.lit(classes.hub).cast("long")
    behind = saved(reach_levels(classes.links, start.sparkSession.range(1).select(top.alias("src"), top.alias("node")), conf).select(F.col("node").alias("to")))
    own = saved(reach_levels(classes.links.filter(F.col("src") != top), start, conf).select(F.col("src").alias("rep"), F.col("node").alias("to")))
    return past_hub(own, behind, classes, v, w, conf)


def past_hub(own: DataFrame, behind: DataFrame, classes: Classes, v: DataFrame, w: DataFrame, conf: EngineConf) -> DataFrame:
    """(a, b) of classes found by searches that end at the hub (rep, to) and of those behind it (to), which all sources that come
    to it reach.  The latter are many and go through no shuffle once they are paired."""
    into = own.filter(F.col("to") == F.lit(classes.hub)).select("rep").distinct()
    kept = own.join(into.withColumn("past", F.lit(True)), "rep", "left").join(behind.withColumn("held", F.lit(True)), "to", "left").filter("past is null or held is null").select("rep", "to")
    owners, ends = saved(v.join(into, "rep").select("a")), behind.join(w, "to").select("b").repartition(spread(v), "b")
    few = owners.limit(conf.broadcast_rows + 1).count() <= conf.broadcast_rows
    beyond = ends.crossJoin(F.broadcast(owners) if few else owners).select("a", "b")
    return class_pairs(kept, classes, v, w, conf).unionByName(beyond)


def class_search(classes: Classes, out: int | None, sources: DataFrame, targets: DataFrame, search, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) by ``search`` over the graph of Classes.split, given sources and targets (one column each), returning such pairs:
    from one source of each class, and from ``out`` once for all that come to the hub."""
    v, w = classes.named(sources, "a", "rep"), classes.named(targets, "b", "to")
    starts, ends = v.select("rep").distinct(), w.select("to").distinct()
    if classes.hub is None:
        return class_pairs(search(starts, ends).toDF("rep", "to"), classes, v, w, conf)
    top, start = F.lit(classes.hub).cast("long"), F.lit(out).cast("long")
    one = starts.sparkSession.range(1)
    found = saved(search(starts.filter(F.col("rep") != top).unionByName(one.select(start.alias("rep"))), ends.unionByName(one.select(top.alias("to"))).distinct()).toDF("rep", "to"))
    behind = found.filter(F.col("rep") == start).select("to").unionByName(one.select(top.alias("to"))).distinct()
    own = found.filter(F.col("rep") != start).unionByName(starts.filter(F.col("rep") == top).select("rep", F.col("rep").alias("to")))
    return past_hub(own, behind, classes, v, w, conf)


def bounded_recursive_pairs(graph: Graph, sources: DataFrame, targets: DataFrame, depth: int) -> DataFrame:
    """(a, b) joined by at most ``depth`` edges, as one recursive SQL statement.

    Spark's recursion keeps duplicates and has limits of its own (100 levels, a million rows), so it ends on cycles only by
    the bound and serves small graphs: the bounded baseline of bfs_pairs."""
    names = {"v": known(graph, sources, "a"), "e": graph.links, "w": one_column(targets, "b")}
    return graph.spark.sql(
        "with recursive r(a, node, len) as (select a, a, 0 from {v} union all select r.a, e.dst, r.len + 1 from r join {e} e on r.node = e.src where r.len < " + str(int(depth)) + ") select distinct r.a, w.b from r join {w} w on r.node = w.b",
        **names,
    )


class Adjacency:
    """Out-edges as arrays, for kernels on graphs of checked size."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, nodes: np.ndarray):
        self.ids = np.unique(np.concatenate([nodes, src, dst]))
        s, d = np.searchsorted(self.ids, src), np.searchsorted(self.ids, dst)
        order = np.lexsort((d, s))
        self.first, self.target = np.searchsorted(s[order], np.arange(len(self.ids) + 1)), d[order]

    @classmethod
    def collect(cls, graph: Graph, conf: EngineConf = DEFAULT) -> Adjacency:
        conf.check("kernel_max_bytes", 24 * graph.edges.count())
        e = graph.links.distinct().toPandas()
        return cls(e["src"].to_numpy(np.int64), e["dst"].to_numpy(np.int64), graph.nodes.select("node_id").toPandas()["node_id"].to_numpy(np.int64))

    def depth_first(self, node: int, leaf: int = -1) -> np.ndarray:
        """Marks of all that a node (given by place) reaches, itself included; from ``leaf`` it goes no further."""
        seen = np.zeros(len(self.ids), bool)
        seen[node] = True
        stack, first, target = [node], self.first, self.target
        while stack:
            x = stack.pop()
            if x == leaf:
                continue
            ahead = target[first[x] : first[x + 1]]
            ahead = ahead[~seen[ahead]]
            seen[ahead] = True
            stack.extend(ahead[::-1].tolist())
        return seen


def dfs_pairs(graph: Graph, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) by depth-first search in memory from each source; the edges are broadcast after their size is checked."""
    shared = graph.spark.sparkContext.broadcast(Adjacency.collect(graph, conf))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = shared.value
        for f in frames:
            for a in f["a"]:
                i = int(np.searchsorted(g.ids, a))
                if i < len(g.ids) and g.ids[i] == a:
                    found = g.ids[g.depth_first(i)]
                    yield pd.DataFrame({"a": np.full(len(found), a), "node": found})

    reached = one_column(sources, "a").mapInPandas(run, "a long, node long")
    return reached.join(one_column(targets, "b"), F.col("node") == F.col("b")).select("a", "b")


def dfs_pairs_apart(graph: Graph, sources: DataFrame, targets: DataFrame) -> DataFrame:
    """As dfs_pairs, for a normalized graph whose edges one task gets as arrays, without passing through the driver.  Of what is
    reached only targets leave the task."""
    tag = lambda df, i: one_column(df, "src").select("src", F.lit(None).cast("long").alias("dst"), F.lit(i).alias("tag"))
    rows = in_one_task(graph).withColumn("tag", F.lit(None).cast("int")).unionByName(tag(sources, 0)).unionByName(tag(targets, 1)).coalesce(1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tagged: tuple[list, list] = [], []

        def rest() -> Iterator[pa.RecordBatch]:
            for b in batches:
                for i in (0, 1):
                    tagged[i].append(b.filter(pc.equal(b.column(2), i)).column(0).to_numpy())
                yield b.filter(b.column(2).is_null())

        ids, src, dst = gathered(rest())
        first, target = adjacency(src, dst, len(ids))
        del src, dst
        starts, ends = (np.concatenate([np.zeros(0, np.int64), *t]) for t in tagged)
        asked = np.zeros(len(ids), bool)
        places = np.searchsorted(ids, ends)
        there = places < len(ids)
        there[there] = ids[places[there]] == ends[there]
        asked[places[there]] = True
        seen = np.zeros(len(ids), bool)
        for a in starts:
            i = int(np.searchsorted(ids, a))
            if i == len(ids) or ids[i] != a:
                continue
            seen[i] = True
            stack, met = [i], [np.array([i])]
            while stack:
                x = stack.pop()
                ahead = target[first[x] : first[x + 1]]
                ahead = ahead[~seen[ahead]]
                if len(ahead):
                    seen[ahead] = True
                    met.append(ahead)
                    stack.extend(ahead[::-1].tolist())
            reached = np.concatenate(met)
            seen[reached] = False
            found = ids[reached[asked[reached]]]
            for k in range(0, len(found), BATCH):
                part = found[k : k + BATCH]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), a)), pa.array(part)], ["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


def class_dfs_pairs(classes: Classes, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """As dfs_pairs, depth-first over classes from one source of each, in one task that holds the edges between them; what the hub
    reaches is found once and taken over by searches that come to it."""
    graph, out = classes.split()
    return class_search(classes, out, sources, targets, lambda v, w: dfs_pairs_apart(graph, v, w), conf)


def path_length(graph: Graph, sources: DataFrame, targets: DataFrame, min_len: int = 0, max_len: int | None = None, strict: bool = False, semantics: str = "walk", prune_with: DataFrame | None = None, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) with a path of at least min_len and at most max_len edges (strict: more and fewer).

    Walks may repeat nodes; ``simple`` paths may not.  prune_with: nodes (one column) that lead to some target, such as a
    reverse search gives; others are dropped on the way."""
    if strict:
        min_len, max_len = min_len + 1, None if max_len is None else max_len - 1
    wanted = one_column(targets, "b")
    if max_len is not None and max_len < min_len:
        return wanted.select(F.col("b").alias("a"), "b").limit(0)
    if semantics == "simple":
        found = simple_paths(graph, sources, targets, max_len, conf).filter(F.col("len") >= min_len)
        return found.select("a", "b").distinct()
    links = graph.links if prune_with is None else graph.links.join(one_column(prune_with, "dst"), "dst", "left_semi").select("src", "dst")
    match = lambda reached: reached.join(wanted, F.col("node") == F.col("b")).select(F.col("src").alias("a"), "b").distinct()
    start = _start(graph, sources, True)
    if min_len <= 0:
        return match(reach_levels(links, start, conf, max_len))
    # Nodes at exactly each number of steps; a node may be at several.
    level, kept = saved(start), None
    for step in range(1, (min_len if max_len is None else max_len) + 1):
        level = saved(level.select(F.col("src").alias("s"), F.col("node").alias("at")).join(links, F.col("at") == F.col("src")).select(F.col("s").alias("src"), F.col("dst").alias("node")).distinct())
        if max_len is not None and step >= min_len:
            kept = level if kept is None else kept.unionByName(level)
    return match(reach_levels(links, level, conf) if max_len is None else kept)


def path_distance(graph: Graph, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT, most: int | None = None) -> DataFrame:
    """(a, b, len): the fewest edges of a path, of at most ``most`` edges where that is given."""
    reached = reach_levels(graph.links, _start(graph, sources, True), conf, most)
    return reached.join(one_column(targets, "b"), F.col("node") == F.col("b")).select(F.col("src").alias("a"), "b", "len")


def path_witness(graph: Graph, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT, most: int | None = None) -> DataFrame:
    """(a, b, nodes): a shortest path of each pair, the one whose nodes come first from the end on; of at most ``most`` edges
    where that is given."""
    links = graph.links
    front = saved(_start(graph, sources, True).withColumn("nodes", F.array("node")))
    seen = front
    step = 0
    while not front.isEmpty() and (most is None or step < most):
        step += 1
        conf.check("max_rounds", step)
        ahead = front.withColumnsRenamed({"src": "s", "node": "at"}).join(links, F.col("at") == F.col("src"))
        best = ahead.groupBy(F.col("s").alias("src"), F.col("dst").alias("node")).agg(F.min_by("nodes", "at").alias("way"))
        front = saved(best.join(seen.select("src", "node"), ["src", "node"], "left_anti").select("src", "node", F.concat("way", F.array("node")).alias("nodes")))
        seen = seen.unionByName(front)
    return seen.join(one_column(targets, "b"), F.col("node") == F.col("b")).select(F.col("src").alias("a"), "b", "nodes")


def simple_paths(graph: Graph, sources: DataFrame, targets: DataFrame, max_len: int | None, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b, len, nodes) of all paths without repeated nodes of at most max_len edges, which must be given."""
    if max_len is None:
        raise ValueError("simple paths need a greatest length")
    front = saved(_start(graph, sources, True).withColumn("nodes", F.array("node")))
    every = front
    for _ in range(max_len):
        ahead = front.withColumnsRenamed({"src": "s", "node": "at"}).join(graph.links, F.col("at") == F.col("src"))
        front = saved(ahead.filter(~F.array_contains("nodes", F.col("dst"))).select(F.col("s").alias("src"), F.col("dst").alias("node"), F.concat("nodes", F.array("dst")).alias("nodes")))
        conf.check("simple_max_paths", front.count())
        every = every.unionByName(front)
    return every.join(one_column(targets, "b"), F.col("node") == F.col("b")).select(F.col("src").alias("a"), "b", (F.size("nodes") - 1).alias("len"), "nodes")


def forward(graph: Graph, sources: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(node) of all that any source reaches, the sources merged into one search.  Nodes to go on from are broadcast where they
    are few, so that a round reads the edges and shuffles none."""
    front = seen = saved(known(graph, sources, "node"))
    step = 0
    while n := front.count():
        step += 1
        conf.check("max_rounds", step)
        at = front.withColumnRenamed("node", "src")
        ahead = graph.links.join(F.broadcast(at) if n <= conf.broadcast_rows else at, "src", "left_semi").select(F.col("dst").alias("node")).distinct()
        front = saved(ahead.join(seen, "node", "left_anti"))
        seen = saved(seen.unionByName(front)) if step % 4 == 0 else seen.unionByName(front)
    return seen


def between(graph: Graph, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> Graph:
    """The nodes and edges on paths from a source to a target; these two reach each other there as in the whole graph.  What no
    source reaches is left first, so that the search from the targets is one in the rest."""
    ahead = saved(forward(graph, sources, conf))
    links = saved(graph.links.join(ahead.withColumnRenamed("node", "src"), "src", "left_semi"))
    part = Graph(ahead.withColumnRenamed("node", "node_id"), links, name=graph.name)
    both = saved(forward(part.reversed(), targets, conf))
    a, b = both.withColumnRenamed("node", "src"), both.withColumnRenamed("node", "dst")
    inside = links.join(a, "src", "left_semi").join(b, "dst", "left_semi").select("src", "dst")
    return Graph(both.withColumnRenamed("node", "node_id"), saved(inside), name=graph.name)


def reach_counts(graph: Graph, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, count): how many of the targets each source reaches, for sources that the driver may hold.  Up to 64 of them search
    together: a node's marks are a long with a bit for each source that came there, and only new ones are carried on."""
    spark = graph.spark
    ids = sorted(r.a for r in one_column(sources, "a").collect())
    wanted = saved(one_column(targets, "node"))
    total = None
    for k in range(0, len(ids), 64):
        group = ids[k : k + 64]
        bits = [1 << i if i < 63 else -(1 << 63) for i in range(len(group))]
        start = spark.createDataFrame(list(zip(group, bits, strict=True)), "node long, fresh long").join(graph.nodes.select(F.col("node_id").alias("node")), "node", "left_semi")
        state = saved(start.select("node", F.lit(0).cast("long").alias("marks"), "fresh"))
        step = 0
        while n := state.filter("fresh <> 0").count():
            step += 1
            conf.check("max_rounds", step)
            front = state.filter("fresh <> 0").select(F.col("node").alias("src"), "fresh")
            pushed = graph.links.join(F.broadcast(front) if n <= conf.broadcast_rows else front, "src").groupBy(F.col("dst").alias("node")).agg(F.bit_or("fresh").alias("fresh"))
            old, new = F.bit_or("marks"), F.bit_or("fresh")
            both = state.select("node", F.col("marks").bitwiseOR(F.col("fresh")).alias("marks"), F.lit(0).cast("long").alias("fresh")).unionByName(pushed.select("node", F.lit(0).cast("long").alias("marks"), "fresh"))
            state = saved(both.groupBy("node").agg(old.alias("marks"), new.bitwiseAND(F.bitwise_not(old)).alias("fresh")))
        hit = state.join(wanted, "node", "left_semi")
        counts = hit.agg(*(F.count_if(F.col("marks").bitwiseAND(F.lit(b)) != 0).alias(f"n{i}") for i, b in enumerate(bits)))
        one = counts.select(F.explode(F.array(*(F.struct(F.lit(a).cast("long").alias("a"), F.col(f"n{i}").alias("count")) for i, a in enumerate(group)))).alias("r")).select("r.*").filter("count > 0")
        total = one if total is None else total.unionByName(one)
    return spark.createDataFrame([], "a long, count long") if total is None else total


def semi_pairs(graph: Graph, sources: DataFrame, targets: DataFrame, keep: str = "b", anti: bool = False, conf: EngineConf = DEFAULT) -> DataFrame:
    """One column: the targets (keep ``b``) that some source reaches, or the sources (``a``) that reach some target; anti:
    the others."""
    if keep == "a":
        return semi_pairs(graph.reversed(), targets, sources, "b", anti, conf).withColumnRenamed("b", "a")
    reached = forward(graph, sources, conf).withColumnRenamed("node", "b")
    return one_column(targets, "b").join(reached, "b", "left_anti" if anti else "left_semi")


def subgraph(graph: Graph, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(src, dst): every edge on some path from a source to a target."""
    both = saved(forward(graph, sources, conf).intersect(forward(graph.reversed(), targets, conf)))
    a, b = both.withColumnRenamed("node", "src"), both.withColumnRenamed("node", "dst")
    return graph.links.join(a, "src", "left_semi").join(b, "dst", "left_semi").select("src", "dst")


def via_length(graph: Graph, sources: DataFrame, middle: DataFrame, targets: DataFrame, min_len: int = 0, max_len: int | None = None, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, via, b) joined by one walk of at least min_len and at most max_len edges that passes a node of ``middle`` (an end
    may be that node).

    A state of the search is (source, node, the middle node passed, none yet): the length is that of the whole walk."""
    wanted, marks = one_column(targets, "b"), one_column(middle, "via")
    if max_len is not None and max_len < min_len:
        return wanted.select(F.col("b").alias("a"), F.col("b").alias("via"), "b").limit(0)

    def marked(states: DataFrame) -> DataFrame:
        """The states, and those that take the node they are at as the one passed; at most one is kept in ``past``."""
        here = states.filter("size(past) = 0").join(marks, F.col("node") == F.col("via")).select("src", "node", F.array("via").alias("past"))
        return states.unionByName(here).distinct()

    def ahead(states: DataFrame) -> DataFrame:
        return marked(states.select(F.col("src").alias("s"), F.col("node").alias("at"), "past").join(graph.links, F.col("at") == F.col("src")).select(F.col("s").alias("src"), F.col("dst").alias("node"), "past"))

    level = saved(marked(_start(graph, sources, True).withColumn("past", F.array().cast("array<bigint>"))))
    kept = level if max_len is not None and min_len <= 0 else None
    for step in range(1, (min_len if max_len is None else max_len) + 1):
        level = saved(ahead(level))
        if max_len is not None and step >= min_len:
            kept = level if kept is None else kept.unionByName(level)
    if max_len is None:
        kept, front, step = level, level, 0
        while not front.isEmpty():
            step += 1
            conf.check("max_rounds", step)
            front = saved(ahead(front).join(kept, ["src", "node", "past"], "left_anti"))
            kept = saved(kept.unionByName(front))
    return kept.filter("size(past) = 1").join(wanted, F.col("node") == F.col("b")).select(F.col("src").alias("a"), F.col("past")[0].alias("via"), "b").distinct()


def via_pairs(graph: Graph, sources: DataFrame, middle: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) joined by a path through some node of ``middle``."""
    there = saved(bfs_pairs(graph, sources, middle, conf=conf))
    on = saved(bfs_pairs(graph, there.select("b"), targets, conf=conf))
    return there.withColumnRenamed("b", "x").join(on.withColumnRenamed("a", "x"), "x").select("a", "b").distinct()


# -- paths whose edge labels spell a word of a regular language


def _automaton(pattern: str) -> tuple[dict[tuple[int, str], set[int]], set[int], set[int]]:
    """Transitions, start and end states of ``a/b``, ``a|b``, ``(..)``, ``*``, ``+``, ``?`` over label names."""
    tokens = re.findall(r"[A-Za-z0-9_:.]+|[()|*+?/]", pattern)
    at, count = 0, 0
    steps: dict[tuple[int, str], set[int]] = {}
    empty: dict[int, set[int]] = {}

    def fresh() -> int:
        nonlocal count
        count += 1
        return count

    def either() -> tuple[int, int]:
        nonlocal at
        parts = [row()]
        while at < len(tokens) and tokens[at] == "|":
            at += 1
            parts.append(row())
        s, e = fresh(), fresh()
        for x, y in parts:
            empty.setdefault(s, set()).add(x)
            empty.setdefault(y, set()).add(e)
        return s, e

    def row() -> tuple[int, int]:
        nonlocal at
        s, e = item()
        while at < len(tokens) and tokens[at] not in ")|":
            at += tokens[at] == "/"
            x, y = item()
            empty.setdefault(e, set()).add(x)
            e = y
        return s, e

    def item() -> tuple[int, int]:
        nonlocal at
        if at >= len(tokens):
            raise ValueError(f"the pattern {pattern!r} ends too soon")
        if tokens[at] in ")|*+?/":
            raise ValueError(f"a label is missing before {tokens[at]!r} in {pattern!r}")
        if tokens[at] == "(":
            at += 1
            s, e = either()
            if at >= len(tokens) or tokens[at] != ")":
                raise ValueError(f"a bracket stays open in {pattern!r}")
        else:
            s, e = fresh(), fresh()
            steps.setdefault((s, tokens[at]), set()).add(e)
        at += 1
        while at < len(tokens) and tokens[at] in "*+?":
            if tokens[at] in "*+":
                empty.setdefault(e, set()).add(s)
            if tokens[at] in "*?":
                empty.setdefault(s, set()).add(e)
            at += 1
        return s, e

    start, end = either()
    if at < len(tokens):
        raise ValueError(f"cannot read {pattern!r} from {tokens[at]!r}")

    def closed(states: set[int]) -> set[int]:
        out, todo = set(states), list(states)
        while todo:
            for y in empty.get(todo.pop(), ()):
                if y not in out:
                    out.add(y)
                    todo.append(y)
        return out

    moves = {(s, a): closed(t) for (s, a), t in steps.items()}
    return moves, closed({start}), {s for s in range(1, count + 1) if end in closed({s})}


def label_path(edges: DataFrame, sources: DataFrame, pattern: str, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) joined by a path whose labels, edge by edge, match the pattern; edges are (src, dst, label)."""
    moves, start, final = _automaton(pattern)
    spark = edges.sparkSession
    table = F.broadcast(spark.createDataFrame([(s, a, t) for (s, a), ts in moves.items() for t in ts], "state int, label string, next int"))
    begin = spark.createDataFrame([(s,) for s in start], "state int")
    front = saved(one_column(sources, "a").withColumn("node", F.col("a")).join(F.broadcast(begin)))
    seen = front
    step = 0
    while not front.isEmpty():
        step += 1
        conf.check("max_rounds", step)
        ahead = front.join(edges, F.col("node") == F.col("src")).join(table, ["state", "label"]).select("a", F.col("dst").alias("node"), F.col("next").alias("state")).distinct()
        front = saved(ahead.join(seen, ["a", "node", "state"], "left_anti").select("a", "node", "state"))
        seen = saved(seen.unionByName(front))
    return seen.filter(F.col("state").isin(*final)).select("a", F.col("node").alias("b")).distinct()
