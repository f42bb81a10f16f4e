"""Reachability on the instance table: windows, hops and three prunings, for many sources at once.

A source's window is what lies under its tree row.  Non-tree rows in a window are hops to their nodes' tree rows.  In each
round all windows of all sources are read by one containment join.  Prunings: *simple* drops a hop whose interval lies in a
used one; *skip* reads only the gaps that used intervals leave in a new one; *stop* never looks for hops under a stop node.
Once a stop node's interval holds the source itself, all further hops lie inside and fall to *simple*: the search ends.
"""

from __future__ import annotations

import heapq
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..functions.intervals import contain_join, gaps, maximal, outermost, outside
from ..storage import saved
from .interval_index import IntervalIndex

PRUNINGS = frozenset(("simple", "skip", "stop"))


@dataclass
class SearchMetrics:
    """Work of a search: rounds, windows retrieved, hops met, hops that each pruning spared, rows under the windows."""

    rounds: int = 0
    windows: int = 0
    hops: int = 0
    pruned_simple: int = 0
    scanned: int = 0
    stopped: int = 0
    by_source: dict = field(default_factory=dict)


def _reps(index: IntervalIndex, nodes: DataFrame, column: str, to: str) -> DataFrame:
    """nodes with the row under which the index has each of them."""
    if index.members is None:
        return nodes.withColumn(to, F.col(column))
    return nodes.join(index.members.select(F.col("node").alias(column), F.col("rep").alias(to)), column)


def windows_of(index: IntervalIndex, nodes: DataFrame) -> DataFrame:
    """(owner, node, is_tree) of all rows under the nodes' tree rows (one column: node)."""
    tree = index.tree.join(nodes.select("node").distinct(), "node").select(F.col("node").alias("owner"), F.col("pre").alias("lo"), F.col("post").alias("hi"))
    return contain_join(tree, index.rows).select("owner", "node", "is_tree")


def explore(index: IntervalIndex, seeds: DataFrame, prune: frozenset[str] | set[str] = PRUNINGS, conf: EngineConf = DEFAULT, metrics: SearchMetrics | None = None) -> DataFrame:
    """(src, lo, hi): the disjoint intervals that hold all that each source reaches from its seed nodes (src, node)."""
    tree = index.tree.select("node", F.col("pre").alias("lo"), F.col("post").alias("hi"), F.col("is_stop").alias("stop"))
    begun = saved(_reps(index, seeds, "node", "rep").select("src", F.col("rep").alias("node")).join(tree, "node").select("src", "lo", "hi", "stop").distinct())
    # Bounds on the rows of fresh, used and read intervals choose the physical plans of a round.
    n_fresh = n_used = n_read = begun.count()
    n_points = index.hops.count()
    fresh = saved(outermost(begun, n_fresh, conf=conf))
    used, asked = fresh.select("src", "lo", "hi"), fresh.select("src", "lo", "hi")
    read = fresh
    for _ in range(conf.max_rounds):
        if metrics is not None:
            n, rows, stops = fresh.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.expr("(hi - lo + 1) div 2")), F.lit(0)), F.coalesce(F.count_if("stop"), F.lit(0))).first()
            metrics.rounds += 1
            metrics.windows, metrics.scanned, metrics.stopped = metrics.windows + n, metrics.scanned + rows, metrics.stopped + stops
        open_ = (read.filter("not stop") if "stop" in prune else read).select("src", "lo", "hi")
        hops = contain_join(open_, index.hops.select("pre", "tree_pre", "tree_post", "is_stop"), conf=conf, sizes=(n_read, n_points))
        hops = saved(hops.select("src", F.col("tree_pre").alias("lo"), F.col("tree_post").alias("hi"), F.col("is_stop").alias("stop")).distinct())
        n_hops = hops.count()
        if "simple" in prune:
            # Intervals nest or are disjoint: one lies in another if its start does.
            new = outermost(outside(hops, used, n_hops * n_used, conf=conf), n_hops, conf=conf)
        else:
            new = hops.join(asked, ["src", "lo", "hi"], "left_anti")
        if metrics is not None:
            new = saved(new)
            metrics.hops += n_hops
            metrics.pruned_simple += n_hops - new.count()
        fresh = saved(new)
        n_fresh = fresh.count()
        if not n_fresh:
            return used
        n_used, n_read = n_used + n_fresh, n_fresh + n_used
        if "skip" in prune and "simple" in prune:
            read = gaps(fresh.filter("not stop"), used).withColumn("stop", F.lit(False)) if "stop" in prune else gaps(fresh, used).withColumn("stop", F.lit(False))
        else:
            read = fresh
        added = fresh.select("src", "lo", "hi")
        asked = saved(asked.unionByName(added)) if "simple" not in prune else asked
        used = saved(outermost(used.unionByName(added).distinct(), n_used, conf=conf))
    raise AssertionError("unreachable")


def seeds_of(graph_links: DataFrame | None, sources: DataFrame, reflexive: bool) -> DataFrame:
    """(src, node) to start from: the source itself or, for paths of at least one edge, its successors."""
    one = sources.select(F.col(sources.columns[0]).alias("src")).distinct()
    if reflexive:
        return one.withColumn("node", F.col("src"))
    return graph_links.join(one, "src").select("src", F.col("dst").alias("node"))


def set_search(index: IntervalIndex, sources: DataFrame, targets: DataFrame, prune=PRUNINGS, reflexive: bool = True, links: DataFrame | None = None, w_rows: str = "tree", conf: EngineConf = DEFAULT, metrics: SearchMetrics | None = None) -> DataFrame:
    """(a, b) of all sources and targets (one column each) with a path from a to b: explore all, then one join.

    w_rows: ``tree`` joins each target's tree row, ``all`` each of its rows; after a full search both tell the same."""
    used = explore(index, seeds_of(links, sources, reflexive), prune, conf, metrics)
    wanted = _reps(index, targets.select(F.col(targets.columns[0]).alias("b")).distinct(), "b", "node")
    rows = (index.tree if w_rows == "tree" else index.rows).select("node", "pre").join(wanted, "node")
    found = contain_join(used, rows, conf=conf).select(F.col("src").alias("a"), "b")
    # A source's intervals are disjoint, so one tree row lies in one of them at most.
    return found if w_rows == "tree" else found.distinct()


def delta_search(index: IntervalIndex, delta: DataFrame, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) of all sources and targets with a path over the index's edges and the edges (src, dst) of ``delta``, which came
    after it was built; their ends may be nodes that the index lacks.

    Each round explores the index from the heads of the delta edges whose tails were reached in the round before."""
    one = sources.select(F.col(sources.columns[0]).alias("src")).distinct()
    links = saved(delta.select(F.col("src").alias("tail"), F.col("dst").alias("head")).distinct())
    tails = saved(_reps(index, links, "tail", "node").join(index.tree.select("node", "pre"), "node").select("pre", "head"))
    fresh = seen = saved(one.withColumn("node", F.col("src")))
    used = None
    for _ in range(conf.max_rounds):
        spans = saved(explore(index, fresh, conf=conf))
        used = spans if used is None else saved(used.unionByName(spans))
        ahead = contain_join(spans, tails, conf=conf).select("src", "head").unionByName(fresh.join(links, F.col("node") == F.col("tail")).select("src", "head"))
        fresh = saved(ahead.select("src", F.col("head").alias("node")).distinct().join(seen, ["src", "node"], "left_anti"))
        if fresh.isEmpty():
            break
        seen = saved(seen.unionByName(fresh))
    wanted = targets.select(F.col(targets.columns[0]).alias("b")).distinct()
    rows = _reps(index, wanted, "b", "node").join(index.tree.select("node", "pre"), "node")
    held = contain_join(used, rows, conf=conf).select(F.col("src").alias("a"), "b")
    return held.unionByName(seen.join(wanted, F.col("node") == F.col("b")).select(F.col("src").alias("a"), "b")).distinct()


def eager_set_search(index: IntervalIndex, sources: DataFrame, targets: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """As set_search, by the rejected strategy: targets are looked for in every window, and a source whose targets are all
    found is searched no further."""
    wanted = targets.select(F.col(targets.columns[0]).alias("b")).distinct()
    few = wanted.limit(conf.broadcast_rows + 1).count() <= conf.broadcast_rows
    pairs = sources.select(F.col(sources.columns[0]).alias("a")).distinct().join(F.broadcast(wanted) if few else wanted)
    return pair_search(index, pairs, conf=conf).filter("reachable").select("a", "b")


def pair_search(index: IntervalIndex, pairs: DataFrame, prune=PRUNINGS, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b, reachable) of each pair: all pairs go on together, solved ones leave, and sources without open pairs stop."""
    pairs = saved(pairs.select("a", "b").distinct())
    targets = _reps(index, pairs, "b", "rep").select("a", "b", F.col("rep").alias("node")).join(index.rows.select("node", "pre"), "node").select("a", "b", "pre")
    open_pairs = saved(targets)
    tree = index.tree.select("node", F.col("pre").alias("lo"), F.col("post").alias("hi"), F.col("is_stop").alias("stop"))
    starts = _reps(index, pairs.select(F.col("a").alias("src")).distinct(), "src", "node").join(tree, "node").select("src", "lo", "hi", "stop")
    fresh = saved(starts)
    used = asked = fresh.select("src", "lo", "hi")
    solved = None
    read = fresh
    for _ in range(conf.max_rounds):
        hit = open_pairs.join(fresh.select(F.col("src").alias("a"), "lo", "hi"), "a").filter(F.col("pre").between(F.col("lo"), F.col("hi"))).select("a", "b").distinct()
        hit = saved(hit)
        solved = hit if solved is None else saved(solved.unionByName(hit))
        open_pairs = saved(open_pairs.join(hit, ["a", "b"], "left_anti"))
        alive = open_pairs.select(F.col("a").alias("src")).distinct()
        open_ = (read.filter("not stop") if "stop" in prune else read).join(alive, "src", "left_semi").select("src", "lo", "hi")
        hops = contain_join(open_, index.hops.select("pre", "tree_pre", "tree_post", "is_stop"), conf=conf)
        hops = hops.select("src", F.col("tree_pre").alias("lo"), F.col("tree_post").alias("hi"), F.col("is_stop").alias("stop")).distinct()
        if "simple" in prune:
            inside = used.select(F.col("src").alias("s"), F.col("lo").alias("x"), F.col("hi").alias("y"))
            fresh = saved(maximal(hops.join(inside, (F.col("src") == F.col("s")) & F.col("lo").between(F.col("x"), F.col("y")), "left_anti")))
        else:
            fresh = saved(hops.join(asked, ["src", "lo", "hi"], "left_anti"))
        if fresh.isEmpty():
            break
        read = gaps(fresh.filter("not stop"), used).withColumn("stop", F.lit(False)) if {"skip", "simple", "stop"} <= set(prune) else fresh
        added = fresh.select("src", "lo", "hi")
        asked = saved(asked.unionByName(added)) if "simple" not in prune else asked
        used = saved(maximal(used.unionByName(added).distinct()))
    found = solved.withColumn("reachable", F.lit(True))
    return pairs.join(found, ["a", "b"], "left").select("a", "b", F.coalesce("reachable", F.lit(False)).alias("reachable"))


# -- in memory, for an index of checked size


@dataclass
class KernelIndex:
    """The instance table as arrays sorted by pre; one broadcast serves every task."""

    ids: np.ndarray
    tree_pre: np.ndarray
    tree_post: np.ndarray
    tree_stop: np.ndarray
    hop_pre: np.ndarray
    hop_lo: np.ndarray
    hop_hi: np.ndarray
    hop_stop: np.ndarray
    all_node: np.ndarray
    all_pre: np.ndarray

    @classmethod
    def collect(cls, index: IntervalIndex, conf: EngineConf = DEFAULT) -> KernelIndex:
        conf.check("kernel_max_bytes", index.stats()["rows"] * 64)
        if index.members is not None:
            raise ValueError("kernels search plain indexes, not condensed ones")
        rows = index.rows.select("node", "pre", "is_tree", "tree_pre", "tree_post", "is_stop").toPandas().sort_values("pre")
        tree = rows[rows["is_tree"]].sort_values("node")
        hop = rows[~rows["is_tree"]]
        by_node = rows.sort_values(["node", "pre"])
        take = lambda f, c: f[c].to_numpy()
        return cls(take(tree, "node"), take(tree, "tree_pre"), take(tree, "tree_post"), take(tree, "is_stop"), take(hop, "pre"), take(hop, "tree_pre"), take(hop, "tree_post"), take(hop, "is_stop"), take(by_node, "node"), take(by_node, "pre"))

    def place(self, node: int) -> int:
        i = int(np.searchsorted(self.ids, node))
        return i if i < len(self.ids) and self.ids[i] == node else -1

    def rows_of(self, node: int) -> list[int]:
        a, b = np.searchsorted(self.all_node, (node, node + 1))
        return self.all_pre[a:b].tolist()

    def search(self, v: int, w: int | None = None, prune=PRUNINGS, hop_order: str = "widest_first", work: SearchMetrics | None = None) -> tuple[list[int], list[int]] | bool:
        """The disjoint intervals (starts, ends) that hold all v reaches or, given w, whether w is among it, known as soon as
        a window holds any of its rows.

        hop_order: ``pre``, ``stop_first`` or ``widest_first`` (stop nodes first, wide ones before narrow)."""
        work = work or SearchMetrics()
        at = self.place(v)
        goal = None
        if w is not None:
            goal = self.rows_of(w)
        if at < 0 or goal == []:
            return False if w is not None else ([], [])
        own = int(self.tree_pre[at])
        los: list[int] = []
        his: list[int] = []
        used: set[int] = set()
        heap: list[tuple] = [(0, 0, own, int(self.tree_post[at]), bool(self.tree_stop[at]))]
        while heap:
            *_, lo, hi, stop = heapq.heappop(heap)
            i = bisect_right(los, lo) - 1
            if lo in used or ("simple" in prune and i >= 0 and his[i] >= hi):
                work.pruned_simple += 1
                continue
            used.add(lo)
            work.windows += 1
            if goal is not None and (g := bisect_left(goal, lo)) < len(goal) and goal[g] <= hi:
                return True
            j, k = bisect_left(los, lo), bisect_right(his, hi)
            free = [(lo, hi)]
            if "skip" in prune and "simple" in prune and j < k:
                edges = [lo - 1, *(x for p in range(j, k) for x in (los[p], his[p])), hi + 1]
                free = [(edges[p] + 1, edges[p + 1] - 1) for p in range(0, len(edges), 2)]
            if i < 0 or his[i] < hi:
                los[j:k], his[j:k] = [lo], [hi]
            if stop and "stop" in prune:
                work.stopped += 1
                if lo <= own <= hi:
                    break
                continue
            for a, b in free:
                work.scanned += (b - a + 1) // 2
                x, y = np.searchsorted(self.hop_pre, np.array((a, b + 1), self.hop_pre.dtype))
                starts, first = np.unique(self.hop_lo[x:y], return_index=True)
                ends, stops = self.hop_hi[x:y][first], self.hop_stop[x:y][first]
                work.hops += len(starts)
                if "simple" in prune and len(starts):
                    # Hops inside a used interval, or inside another hop of this window, need not wait in the queue.
                    i = np.searchsorted(los, starts, side="right") - 1
                    keep = (i < 0) | (np.array(his)[i] < ends)
                    keep[1:] &= ends[1:] > np.maximum.accumulate(ends)[:-1]
                    work.pruned_simple += int(len(starts) - keep.sum())
                    starts, ends, stops = starts[keep], ends[keep], stops[keep]
                for s, e, t in zip(starts.tolist(), ends.tolist(), stops.tolist(), strict=True):
                    key = (0, s) if hop_order == "pre" else (not t, s) if hop_order == "stop_first" else (not t, s - e)
                    heapq.heappush(heap, (*key, s, e, t))
        return False if w is not None else (los, his)

    def members(self, los: list[int], his: list[int], targets: np.ndarray) -> np.ndarray:
        """Which of the targets (by place, -1: unknown) lie in one of the intervals."""
        if not los:
            return np.zeros(len(targets), bool)
        pre = self.tree_pre[np.maximum(targets, 0)]
        i = np.searchsorted(los, pre, side="right") - 1
        return (targets >= 0) & (i >= 0) & (np.array(his)[np.maximum(i, 0)] >= pre)


def gathered_kernel(batches: Iterator[pa.RecordBatch], narrow: bool, wanted: int | None = None) -> tuple[KernelIndex, tuple[np.ndarray, np.ndarray]]:
    """Rows of an index, from all of its batches, and beside it (node, pre) of the rows whose is_tree is null.  narrow: numbers fit
    in 32 bits.  wanted: of nodes that have such a row with this pre, the places of all rows are kept, for searches of pairs."""
    kind = np.int32 if narrow else np.int64
    tree, hop, side, every = [], [], [], []
    for b in batches:
        own = b.filter(b.column(2).is_null())
        side.append((own.column(0).to_numpy(), own.column(1).to_numpy()))
        b = b.filter(b.column(2).is_valid())
        for to, kept, first in ((tree, b.filter(b.column(2)), 0), (hop, b.filter(pc.invert(b.column(2))), 1)):
            to.append([kept.column(0).to_numpy() if first == 0 else kept.column(1).to_numpy().astype(kind), *(kept.column(i).to_numpy().astype(kind) for i in (3, 4)), kept.column(5).to_numpy(zero_copy_only=False)])
        if wanted is not None:
            every.append((b.column(0).to_numpy(), b.column(1).to_numpy().astype(kind)))
    held = []
    for parts, first in ((tree, np.int64), (hop, kind)):
        columns = []
        for i, t in enumerate((first, kind, kind, bool)):
            columns.append(np.concatenate([np.zeros(0, t), *(p[i] for p in parts)]))
            for p in parts:
                p[i] = None
        order = np.argsort(columns[0], kind="stable")
        for i in range(4):
            columns[i] = columns[i][order]
        held += columns
    marks = tuple(np.concatenate([np.zeros(0, np.int64), *(s[i] for s in side)]) for i in (0, 1))
    nodes, pre = np.zeros(0, np.int64), np.zeros(0, kind)
    if wanted is not None:
        named = np.unique(marks[0][marks[1] == wanted])
        kept = [(n[m], p[m]) for n, p in every for m in (np.isin(n, named),)]
        nodes, pre = (np.concatenate([c, *(k[i] for k in kept)]) for i, c in enumerate((nodes, pre)))
        order = np.lexsort((pre, nodes))
        nodes, pre = nodes[order], pre[order]
    return KernelIndex(*held, nodes, pre), marks


def _apart(index: IntervalIndex, sources: DataFrame, targets: DataFrame, work, conf: EngineConf, pairs: bool = False) -> DataFrame:
    """(a, b) that ``work`` yields of the index in memory, the sources and the targets, in one task to which all of them go without
    passing through the driver."""
    if index.members is not None:
        raise ValueError("kernels search plain indexes, not condensed ones")
    n = index.stats()["rows"]
    narrow = 2 * n < 1 << 31
    conf.check("apart_max_bytes", n * (17 if narrow else 25))
    mark = lambda df, i: df.select(F.col(df.columns[0]).cast("long").alias("node"), F.lit(i).cast("long").alias("pre")).distinct()
    rows = index.rows.select("node", "pre", "is_tree", "tree_pre", "tree_post", "is_stop").unionByName(mark(sources, 0).unionByName(mark(targets, 1)), allowMissingColumns=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel, (nodes, marks) = gathered_kernel(batches, narrow, 1 if pairs else None)
        for a, found in work(kernel, nodes[marks == 0].tolist(), nodes[marks == 1]):
            for i in range(0, len(found), 1_000_000):
                part = found[i : i + 1_000_000]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), a)), pa.array(part)], ["a", "b"])

    return rows.coalesce(1).mapInArrow(run, "a long, b long")


def sets_apart(index: IntervalIndex, sources: DataFrame, targets: DataFrame, prune=PRUNINGS, conf: EngineConf = DEFAULT) -> DataFrame:
    """As kernel_sets, for any number of targets and an index that the driver need not hold."""

    def work(kernel: KernelIndex, starts: list[int], ends: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        at = np.searchsorted(kernel.ids, ends)
        there = at < len(kernel.ids)
        there[there] = kernel.ids[at[there]] == ends[there]
        pre, ends = kernel.tree_pre[at[there]], ends[there]
        order = np.argsort(pre)
        pre, ends = pre[order], ends[order]
        for a in starts:
            los, his = (np.array(x, pre.dtype) for x in kernel.search(a, prune=prune))
            x, y = np.searchsorted(pre, los), np.searchsorted(pre, his, "right")
            some = np.flatnonzero(x < y)
            yield a, np.concatenate([ends[:0], *(ends[i:j] for i, j in zip(x[some].tolist(), y[some].tolist(), strict=True))])

    return _apart(index, sources, targets, work, conf)


def cross_apart(index: IntervalIndex, sources: DataFrame, targets: DataFrame, prune=PRUNINGS, hop_order: str = "widest_first", conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) of all sources and targets with a path, by in-memory search of one pair after the other; as sets_apart otherwise."""

    def work(kernel: KernelIndex, starts: list[int], ends: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        for a in starts:
            yield a, ends[np.array([bool(kernel.search(a, b, prune, hop_order)) for b in ends.tolist()], bool)]

    return _apart(index, sources, targets, work, conf, pairs=True)


def kernel_pairs(index: IntervalIndex, pairs: DataFrame, prune=PRUNINGS, hop_order: str = "widest_first", conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b, reachable) by in-memory search of one pair after the other in all tasks."""
    shared = index.spark.sparkContext.broadcast(KernelIndex.collect(index, conf))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield f.assign(reachable=[bool(shared.value.search(int(a), int(b), prune, hop_order)) for a, b in zip(f["a"], f["b"], strict=True)])

    tasks = 4 * index.spark.sparkContext.defaultParallelism
    return pairs.select("a", "b").distinct().repartition(tasks, "a", "b").mapInPandas(run, "a long, b long, reachable boolean")


def kernel_sets(index: IntervalIndex, sources: DataFrame, targets: DataFrame, prune=PRUNINGS, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, b) by in-memory set search; targets are checked in size and go along with the index."""
    wanted = targets.select(F.col(targets.columns[0]).cast("long").alias("b")).distinct()
    conf.check("broadcast_rows", wanted.limit(conf.broadcast_rows + 1).count())
    ids = np.array(sorted(r.b for r in wanted.collect()), np.int64)
    shared = index.spark.sparkContext.broadcast((KernelIndex.collect(index, conf), ids))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kernel, names = shared.value
        places = np.array([kernel.place(int(b)) for b in names], np.int64)
        for f in frames:
            for a in f["a"]:
                found = names[kernel.members(*kernel.search(int(a), prune=prune), places)]
                yield pd.DataFrame({"a": np.full(len(found), a), "b": found})

    tasks = 4 * index.spark.sparkContext.defaultParallelism
    return sources.select(F.col(sources.columns[0]).cast("long").alias("a")).distinct().repartition(tasks, "a").mapInPandas(run, "a long, b long")


WORK = "a long, windows long, hops long, scanned long, pruned_simple long, stopped long, reached long"


def search_metrics(index: IntervalIndex, sources: DataFrame, prune=PRUNINGS, hop_order: str = "widest_first", conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, windows, hops, scanned, pruned_simple, stopped, reached): the work of a full in-memory search of each source.  On a
    condensed index the work is that on its rows, one for each strong component, and all nodes of those reached count."""
    if index.members is not None:
        return _condensed_metrics(index, sources, prune, hop_order, conf)
    shared = index.spark.sparkContext.broadcast(KernelIndex.collect(index, conf))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kernel = shared.value
        everyone = np.arange(len(kernel.ids))
        for f in frames:
            rows = []
            for a in f["a"]:
                work = SearchMetrics()
                los, his = kernel.search(int(a), prune=prune, hop_order=hop_order, work=work)
                rows.append((int(a), work.windows, work.hops, work.scanned, work.pruned_simple, work.stopped, int(kernel.members(los, his, everyone).sum())))
            yield pd.DataFrame(rows, columns=["a", "windows", "hops", "scanned", "pruned_simple", "stopped", "reached"])

    return sources.select(F.col(sources.columns[0]).cast("long").alias("a")).distinct().mapInPandas(run, WORK)


def _condensed_metrics(index: IntervalIndex, sources: DataFrame, prune, hop_order: str, conf: EngineConf) -> DataFrame:
    """In one task, to which the rows of the index go without passing through the driver; 33 bytes of each are held there."""
    conf.check("kernel_max_bytes", index.stats()["rows"] * 33)
    known = sources.select(F.col(sources.columns[0]).cast("long").alias("a")).distinct()
    conf.check("broadcast_rows", known.limit(conf.broadcast_rows + 1).count())
    at = index.members.join(F.broadcast(known), F.col("node") == F.col("a"))
    rep = {r.a: r.rep for r in at.select("a", "rep").collect()}
    # As in a plain index, a node that the index lacks reaches nothing.
    starts = [(r.a, rep.get(r.a)) for r in known.collect()]
    large = index.members.groupBy("rep").agg(F.count(F.lit(1)).alias("size")).filter("size > 1")
    rows = index.rows.select("node", "pre", "is_tree", "tree_pre", "tree_post", "is_stop").unionByName(large.select(F.col("rep").alias("node"), F.col("size").alias("pre")), allowMissingColumns=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree, hop, size = [[np.zeros(0, np.int64)] * 3 + [np.zeros(0, bool)]], [[np.zeros(0, np.int64)] * 3 + [np.zeros(0, bool)]], {}
        for b in batches:
            for kind, kept in ((tree, b.filter(b.column(2))), (hop, b.filter(pc.invert(b.column(2))))):
                kind.append([kept.column(i).to_numpy(zero_copy_only=i != 5) for i in (0 if kind is tree else 1, 3, 4, 5)])
            sizes = b.filter(b.column(2).is_null())
            size.update(zip(sizes.column(0).to_pylist(), sizes.column(1).to_pylist(), strict=True))
        held = []
        for kind in (tree, hop):
            columns = [np.concatenate(c) for c in zip(*kind, strict=True)]
            kind.clear()
            order = np.argsort(columns[0], kind="stable")
            held += [c[order] for c in columns]
        kernel = KernelIndex(*held, np.zeros(0, np.int64), np.zeros(0, np.int64))
        by_pre = np.argsort(kernel.tree_pre)
        pre, weight = kernel.tree_pre[by_pre], np.ones(len(by_pre), np.int64)
        for node, n in size.items():
            weight[np.searchsorted(pre, kernel.tree_pre[kernel.place(node)])] = n
        before = np.concatenate([[0], np.cumsum(weight)])
        out = []
        for a, node in starts:
            work = SearchMetrics()
            los, his = ([], []) if node is None else kernel.search(node, prune=prune, hop_order=hop_order, work=work)
            reached = int((before[np.searchsorted(pre, his, "right")] - before[np.searchsorted(pre, los)]).sum())
            out.append((a, work.windows, work.hops, work.scanned, work.pruned_simple, work.stopped, reached))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], [c.split()[0] for c in WORK.split(", ")])

    return rows.coalesce(1).mapInArrow(run, WORK)
