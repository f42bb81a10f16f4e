"""Statistics, estimates and costs.  The unit of cost is a row touched; a round trip to the driver costs ROUND rows."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph
from ..operators.interval_index import IntervalIndex
from ..operators.search import search_metrics

ROUND = 20_000.0
#: Rows that one row of an index costs to make.
BUILD = 20.0


@dataclass(frozen=True)
class GraphStats:
    """Sizes of a graph and means over a sample of sources: nodes reached, windows, rows scanned, rounds of breadth-first."""

    nodes: int
    edges: int
    reach: float
    windows: float
    scanned: float
    depth: float = 8.0

    @property
    def rows(self) -> int:
        return self.edges + max(1, self.nodes // 8)


def pick(nodes: DataFrame, n: int, seed: int = 0, column: str = "node_id") -> DataFrame:
    """n ids in the order of an integer hash: the same on every run and every engine."""
    key = (F.pmod(F.col(column), F.lit(1_000_003)) * 7919 + seed * 104729) % 1_000_003
    return nodes.select(column).orderBy(key, column).limit(n)


def collect_stats(graph: Graph, index: IntervalIndex, sample: int = 32) -> GraphStats:
    n, m = graph.nodes.count(), graph.edges.count()
    work = search_metrics(index, pick(graph.nodes, sample)).agg(*(F.coalesce(F.avg(c), F.lit(0.0)).alias(c) for c in ("reached", "windows", "scanned"))).first()
    return GraphStats(n, m, float(work.reached), float(work.windows), float(work.scanned))


def sampled_stats(graph: Graph, sample: int = 16, most: int = 8) -> GraphStats:
    """Statistics without an index: a breadth-first search of at most ``most`` rounds from a sample of sources.  A search that
    is still growing then counts as reaching all its next rounds might: its last level's share is carried on."""
    from ..operators.traverse import reach_levels

    n, m = graph.nodes.count(), graph.edges.count()
    some = pick(graph.nodes, sample)
    levels = {r.len: r.n for r in reach_levels(graph.links, some.select(F.col("node_id").alias("src"), F.col("node_id").alias("node")), most=most).groupBy("len").agg(F.count(F.lit(1)).alias("n")).collect()}
    of = max(1, levels.get(0, 0))
    reach = sum(levels.values()) / of
    if most in levels and levels[most] > levels.get(most - 1, 0):
        reach = max(reach, n / 2)
    # Windows and rows under them as measured on sparse graphs: few windows, about as many rows as nodes reached.
    return GraphStats(n, m, float(reach), 4.0, float(reach) * 1.2, float(max(levels, default=0) + 1))


def estimate_reach(graph: Graph, index: IntervalIndex | None, sources: DataFrame, targets: DataFrame, sample: int = 64, seed: int = 0) -> DataFrame:
    """(v_sampled, mean_reach, rel_err, estimate): how many pairs sources and targets make, from a sample of sources; without an
    index by one search from all of the sample together."""
    from ..operators.search import kernel_sets
    from ..operators.traverse import reach_counts

    some = pick(sources.select(F.col(sources.columns[0]).alias("node_id")).distinct(), sample, seed)
    found = reach_counts(graph, some, targets) if index is None else kernel_sets(index, some, targets).groupBy("a").count()
    counts = some.join(found, F.col("node_id") == F.col("a"), "left").select(F.coalesce("count", F.lit(0)).alias("n"))
    total = sources.select(sources.columns[0]).distinct().count()
    s = counts.agg(F.count(F.lit(1)).alias("v_sampled"), F.coalesce(F.avg("n"), F.lit(0.0)).alias("mean_reach"), F.coalesce(F.stddev_samp("n") / F.sqrt(F.count(F.lit(1))) / F.nullif(F.avg("n"), F.lit(0.0)), F.lit(0.0)).alias("rel_err"))
    return s.withColumn("estimate", F.col("mean_reach") * total)


def q_error(estimate: float, truth: float) -> float:
    a, b = max(estimate, 1.0), max(truth, 1.0)
    return max(a / b, b / a)


def path_cost(strategy: str, v: float, w: float, s: GraphStats, min_len: int = 0, max_len: int | None = None) -> float:
    """What a path condition costs from v sources to w targets."""
    degree = s.edges / max(1, s.nodes)
    if strategy == "length":
        steps = min_len if max_len is None else max_len
        levels = sum(min(s.nodes, degree**k) for k in range(1, steps + 1))
        return v * levels + ROUND * steps + (path_cost("bfs", v * min(s.nodes, degree**steps), w, s) if max_len is None else 0)
    return {
        "bfs": v * s.reach * degree + ROUND * s.depth * 2,
        # One search from all sources together; it tells ends, not pairs.
        "semi": min(v * s.reach, s.nodes) * degree + ROUND * s.depth * 2 - 1,
        "dfs": v * (s.reach + s.reach * degree) + s.edges * 2,
        "interval": v * s.scanned + (v * s.windows + w * s.rows / max(1, s.nodes)) * 16 + ROUND * (2 + s.windows),
        "pair": v * w * max(1.0, s.scanned * 0.5) + s.rows * 2,
        "kernel": v * s.scanned + w + s.rows * 2,
        "closure": v * s.reach + s.nodes * s.reach,
        "two_hop": (v + w) * 2 * s.windows * 8 + s.edges * 200,
    }[strategy]


def pairs_out(v: float, w: float, s: GraphStats) -> float:
    return v * w * min(1.0, s.reach / max(1, s.nodes))
