"""Choosing and running plans.

For each conjunction the planner lists the orders in which its path conditions can be joined and, for each condition, the
strategies and directions of search, and keeps the cheapest plan for every set of joined variables."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..functions.intervals import contain_join
from ..model import Graph
from ..operators import closure, hierarchy, search, traverse
from ..operators.classes import Classes
from ..operators.interval_index import IntervalIndex, build_index
from ..storage import saved
from . import cost, lang, logical
from .cost import GraphStats

STRATEGIES = ("bfs", "dfs", "interval", "pair", "kernel", "closure", "two_hop")
#: Those that a plan is made of unless others are asked for; ``semi`` only where one end of a path is not asked for.
USUAL = ("bfs", "interval", "kernel", "pair", "semi")


@dataclass
class Step:
    path: logical.PathExists
    strategy: str
    backward: bool
    rows: float
    cost: float

    def __str__(self) -> str:
        c = self.path.condition
        return f"{'not ' * self.path.negated}{c.path}: {c.start} -> {c.end} by {self.strategy}{' backward' * self.backward}, {self.rows:.0f} rows, cost {self.cost:.0f}"


@dataclass
class Plan:
    query: lang.Query
    parts: list[tuple[logical.Conjunction, list[Step], float]]

    @property
    def cost(self) -> float:
        return sum(c for *_, c in self.parts)

    def explain(self) -> str:
        lines = []
        for c, steps, total in self.parts:
            lines.append(f"alternative, cost {total:.0f}" + " (binds nothing)" * c.empty)
            lines += [f"  bind {s.var}: {' and '.join([*s.selections, *(f'is a {x}' for x in s.concepts), *(f'is no {x}' for x in s.excluded)]) or 'all nodes'}" for s in c.scans.values()]
            lines += [f"  {s}" for s in steps] + [f"  note: {n}" for n in c.notes]
        return "\n".join(lines)


@dataclass
class Engine:
    """A graph with what is made of it on demand: indexes, closures, labels, statistics."""

    graph: Graph
    conf: EngineConf = DEFAULT
    made: dict = field(default_factory=dict)
    #: Strategies run over the whole graph, also where a plan would take the part on paths between both ends of a condition.
    whole: bool = False

    def get(self, name: str):
        if name not in self.made:
            g = self.graph
            self.made[name] = {
                "index": lambda: build_index(g, conf=self.conf),
                # With rows of every node and edge; the index of a large graph may have them of its strong components only.
                "plain_index": lambda: self.get("index") if self.edges() <= self.conf.dfs_max_edges else build_index(g, "plain", conf=self.conf),
                "back_index": lambda: build_index(g.reversed(), conf=self.conf),
                "back_plain_index": lambda: self.get("back_index") if self.edges() <= self.conf.dfs_max_edges else build_index(g.reversed(), "plain", conf=self.conf),
                "class_index": lambda: self._class_index(self.get("classes")),
                "back_class_index": lambda: self._class_index(self.get("classes").reversed()),
                "closure": lambda: closure.StoredClosure.of(g, conf=self.conf),
                "two_hop": lambda: closure.build_two_hop(g, self.conf),
                "classes": lambda: Classes.of(g, self.conf),
                # An index is not built for its statistics: planning would pay for it before it knows whether it is wanted.
                "stats": lambda: cost.collect_stats(g, self.made["index"]) if "index" in self.made else cost.sampled_stats(g),
                "root": lambda: hierarchy.root_of(g.hierarchy) if g.hierarchy is not None else None,
            }[name]()
        return self.made[name]

    def _class_index(self, classes: Classes) -> tuple[IntervalIndex, int | None]:
        graph, out = classes.split()
        return build_index(graph, "plain", conf=self.conf), out

    # -- path existence

    def phi(self, sources: DataFrame, targets: DataFrame, strategy: str = "interval", backward: bool = False, by_class: bool = False) -> DataFrame:
        """(a, b) of all sources and targets with a path, by any strategy from either side.

        by_class: only one source of each strong component is searched from; for many sources in graphs of large components."""
        v, w = traverse.known(self.graph, sources, "a"), traverse.known(self.graph, targets, "b")
        if strategy == "closure":
            return self.get("closure").of_ends(v, w, True)
        if strategy == "two_hop":
            return closure.two_hop_distance(self.get("two_hop"), v, w).select("a", "b")
        one, other = (w, v) if backward else (v, w)
        if by_class and strategy in ("bfs", "dfs"):
            c = self.get("classes").reversed() if backward else self.get("classes")
            found = (traverse.class_bfs_pairs if strategy == "bfs" else traverse.class_dfs_pairs)(c, one, other, self.conf)
        elif by_class:
            c = self.get("classes").reversed() if backward else self.get("classes")
            index, out = self.get("back_class_index" if backward else "class_index")
            found = traverse.class_search(c, out, one, other, lambda a, b: self._by_index(index, a, b, strategy), self.conf)
        elif strategy in ("bfs", "dfs"):
            g = self.graph.reversed() if backward else self.graph
            large = self.edges() > self.conf.kernel_rows
            found = traverse.bfs_pairs(g, one, other, conf=self.conf) if strategy == "bfs" else traverse.dfs_pairs_apart(g, one, other) if large else traverse.dfs_pairs(g, one, other, self.conf)
        else:
            # Kernels search indexes with rows of every node.
            name = "index" if strategy == "interval" else "plain_index"
            found = self._by_index(self.get(f"back_{name}" if backward else name), one, other, strategy)
        return found.select(F.col("b").alias("a"), F.col("a").alias("b")) if backward else found

    def _by_index(self, index: IntervalIndex, one: DataFrame, other: DataFrame, strategy: str) -> DataFrame:
        """(a, b) of sources and targets (one column each) with a path."""
        if strategy == "interval":
            return search.set_search(index, one, other, conf=self.conf)
        if strategy not in ("pair", "kernel"):
            raise ValueError(f"no strategy {strategy}")
        most = self.conf.broadcast_rows
        few = other.limit(most + 1).count() <= most
        if index.stats()["rows"] > self.conf.kernel_rows or strategy == "kernel" and not few:
            return (search.cross_apart if strategy == "pair" else search.sets_apart)(index, one, other, conf=self.conf)
        if strategy == "kernel":
            return search.kernel_sets(index, one, other, conf=self.conf)
        left, right = one.select(F.col(one.columns[0]).alias("a")), other.select(F.col(other.columns[0]).alias("b"))
        return search.kernel_pairs(index, left.join(F.broadcast(right) if few else right), conf=self.conf).filter("reachable").select("a", "b")

    # -- planning

    def plan(self, query: lang.Query | str, optimize: bool = True, strategies: tuple[str, ...] = USUAL, stats: GraphStats | None = None) -> Plan:
        query = lang.parse(query) if isinstance(query, str) else query
        concepts = None
        below: dict[str, set[str]] = {}
        named = _concepts_of(query.where)
        if self.graph.hierarchy is not None:
            concepts = {r.c for r in self.graph.hierarchy.select(F.explode(F.array("parent", "child")).alias("c")).filter(F.col("c").isin(sorted(named))).distinct().collect()} if named else set()
        logical.bind(query, self.graph.nodes.columns, concepts)
        for name in named:
            below[name] = {r.concept for r in hierarchy.expand_concepts(self.graph.hierarchy, [name], "bfs").collect()}
        parts = []
        for c in logical.conjunctions(query, below, self.get("root") if named else None, optimize):
            steps, total = self._order(c, optimize, strategies, stats, None if query.count or query.subgraph else set(query.returns))
            parts.append((c, steps, total))
        return Plan(query, parts)

    def _order(self, c: logical.Conjunction, optimize: bool, strategies: tuple[str, ...], stats: GraphStats | None, asked: set[str] | None = None) -> tuple[list[Step], float]:
        """asked: the variables that are returned, None if all bindings count."""
        if c.empty or not c.paths:
            return [], 0.0
        if not optimize:
            return [Step(p, "length" if p.bounded else "bfs", False, 0, 0) for p in sorted(c.paths, key=lambda p: p.negated)], 0.0
        s = stats or self.get("stats")
        sizes = {v: float(self.bindings(scan).count()) for v, scan in c.scans.items()}
        best: dict[frozenset[int], tuple[float, dict[str, float], list[Step]]] = {frozenset(): (0.0, sizes, [])}
        wanted = [i for i, p in enumerate(c.paths) if not p.negated]
        for n in range(len(wanted)):
            for done, (spent, now, steps) in [(k, v) for k, v in best.items() if len(k) == n]:
                for i in wanted:
                    if i in done:
                        continue
                    step = self._cheapest(c.paths[i], now, s, strategies, loose_end(c, c.paths[i], asked))
                    k = c.paths[i].condition
                    share = step.rows / max(1.0, now[k.start] * now[k.end])
                    after = now | {k.start: max(1.0, min(now[k.start], step.rows)), k.end: max(1.0, min(now[k.end], now[k.end] * share * now[k.start]))}
                    total, key = spent + step.cost, done | {i}
                    if key not in best or total < best[key][0]:
                        best[key] = total, after, [*steps, step]
        total, now, steps = best[frozenset(wanted)]
        last = [self._cheapest(p, now, s, strategies) for p in c.paths if p.negated]
        return [*steps, *last], total + sum(x.cost for x in last)

    def _cheapest(self, p: logical.PathExists, sizes: dict[str, float], s: GraphStats, strategies: tuple[str, ...], loose: str | None = None) -> Step:
        k = p.condition
        v, w = sizes[k.start], sizes[k.end]
        out = cost.pairs_out(v, w, s)
        if p.bounded:
            return Step(p, "length", False, out, cost.path_cost("length", v, w, s, k.min_len, k.max_len))
        options = []
        for name in strategies:
            if name == "semi":
                if loose:
                    a, b = (w, v) if loose == k.end else (v, w)
                    options.append(Step(p, name, loose == k.end, min(b, a * s.reach), cost.path_cost(name, a, b, s)))
                continue
            if name == "pair" and min(v, w) > self.conf.pair_threshold and len(strategies) > 1:
                continue
            for backward in (False, True):
                a, b = (w, v) if backward else (v, w)
                options.append(Step(p, name, backward, out, cost.path_cost(name, a, b, s) + self._still_to_build(name, backward, s)))
        return min(options, key=lambda x: (x.cost, x.strategy, x.backward))

    def _still_to_build(self, strategy: str, backward: bool, s: GraphStats) -> float:
        """What it costs to make what a strategy needs, unless it is there.  Closures and 2-hop labels are much larger than an
        index; their own costs say so."""
        needs = {"closure": "closure", "two_hop": "two_hop", "bfs": None, "dfs": None}.get(strategy, "back_index" if backward else "index")
        return 0.0 if needs is None or needs in self.made else cost.BUILD * s.rows

    # -- running

    def bindings(self, scan: logical.NodeScan | str) -> DataFrame:
        """(node) of one variable."""
        scan = logical.NodeScan(scan) if isinstance(scan, str) else scan
        nodes = self.graph.nodes
        for test in scan.selections:
            nodes = nodes.filter(F.expr(test))
        for concept in scan.concepts:
            nodes = nodes.join(hierarchy.expand_concepts(self.graph.hierarchy, [concept]), "concept", "left_semi")
        if scan.excluded:
            nodes = nodes.filter("concept is not null").join(hierarchy.expand_concepts(self.graph.hierarchy, scan.excluded), "concept", "left_anti")
        return nodes.select(F.col("node_id").alias("node")).distinct()

    def edges(self) -> int:
        if "edges" not in self.made:
            self.made["edges"] = self.graph.edges.count()
        return self.made["edges"]

    def near(self, step: Step, sources: DataFrame, targets: DataFrame, key: str | None = None) -> Engine:
        """Where a strategy would collect a graph of over conf.whole_edges edges, or index it for this one step: an engine over
        what lies on paths from these sources to these targets.  key: names the two, whose engine then is kept."""
        index = "back_index" if step.backward else "index"
        whole = step.strategy not in ("dfs", "pair", "kernel", "interval") or step.strategy == "interval" and index in self.made
        if whole or self.whole or self.edges() <= self.conf.whole_edges:
            return self
        if key is None or ("near", key) not in self.made:
            part = Engine(traverse.between(self.graph, sources, targets, self.conf), self.conf)
            if key is None:
                return part
            self.made["near", key] = part
        return self.made["near", key]

    def pairs(self, step: Step, sources: DataFrame, targets: DataFrame, key: str | None = None) -> DataFrame:
        k = step.path.condition
        if step.strategy == "length":
            return traverse.path_length(self.graph, sources, targets, k.min_len, k.max_len, conf=self.conf)
        return self.near(step, sources, targets, key).phi(sources, targets, step.strategy, step.backward)

    def through(self, step: Step, sources: DataFrame, middle: DataFrame, targets: DataFrame) -> DataFrame:
        """(a, via, b) of a path condition with a node on the way."""
        k = step.path.condition
        if step.path.bounded:
            return traverse.via_length(self.graph, sources, middle, targets, k.min_len, k.max_len, self.conf)
        # Without a length, a walk through x is one to x and one from x on.
        there = saved(self.phi(sources, middle, step.strategy, step.backward).select("a", F.col("b").alias("via")))
        on = self.phi(there.select("via").distinct(), targets, step.strategy, step.backward).select(F.col("a").alias("via"), "b")
        return there.join(on, "via").select("a", "via", "b").distinct()

    def _rows(self, c: logical.Conjunction, steps: list[Step], asked: set[str] | None = None) -> DataFrame:
        """One column for each variable (or for those asked for): all bindings that meet the conjunction."""
        bound = {v: saved(self.bindings(s)) for v, s in c.scans.items()}
        rows: DataFrame | None = None
        joined: set[str] = set()
        left_out: set[str] = set()
        for step in steps:
            k = step.path.condition
            values = lambda v: rows.select(F.col(v).alias("node")).distinct() if v in joined else bound[v]  # noqa: E731, B023
            if step.strategy == "semi":
                loose, kept = (k.end, k.start) if step.backward else (k.start, k.end)
                left_out.add(loose)
                found = saved(traverse.semi_pairs(self.graph, values(k.start), values(k.end), "a" if step.backward else "b", conf=self.conf).toDF(kept))
                rows = found if rows is None else rows.join(found, kept) if kept in joined else rows.join(found)
                joined.add(kept)
                rows = saved(rows)
                continue
            names = {"a": k.start, "b": k.end, "via": k.via}
            found = self.through(step, values(k.start), values(k.via), values(k.end)) if k.via else self.pairs(step, values(k.start), values(k.end), None if {k.start, k.end} & joined else f"{c.scans[k.start]} {c.scans[k.end]}")
            # One variable may stand in two places.
            for one, other in (("a", "b"), ("a", "via"), ("b", "via")):
                if names[one] == names[other] and {one, other} <= set(found.columns):
                    found = found.filter(F.col(one) == F.col(other)).drop(other)
            found = saved(found.withColumnsRenamed({x: names[x] for x in found.columns}))
            ends = sorted({k.start, k.end} | ({k.via} if k.via else set()))
            if step.path.negated:
                for v in ends:
                    if v not in joined:
                        rows = bound[v].withColumnRenamed("node", v) if rows is None else rows.join(bound[v].withColumnRenamed("node", v))
                        joined.add(v)
                rows = rows.join(found, ends, "left_anti")
            else:
                common = [v for v in ends if v in joined]
                rows = found if rows is None else rows.join(found, common) if common else rows.join(found)
                joined |= set(ends)
            rows = saved(rows)
        for v in c.scans:
            if v not in joined and v not in left_out:
                one = bound[v].withColumnRenamed("node", v)
                rows = one if rows is None else rows.join(one)
        return rows.select(*sorted(c.scans if asked is None else asked)).distinct()

    def execute(self, plan: Plan | lang.Query | str, **options) -> DataFrame:
        """What the query returns: distinct bindings of the variables named, (n) for COUNT, (src, dst) for SUBGRAPH."""
        plan = plan if isinstance(plan, Plan) else self.plan(plan, **options)
        q = plan.query
        spark = self.graph.spark
        total, asked = None, None if q.count or q.subgraph else set(q.returns)
        for c, steps, _ in plan.parts:
            rows = spark.createDataFrame([], ", ".join(f"{v} long" for v in sorted(q.nodes if asked is None else asked))) if c.empty else self._rows(c, steps, asked)
            total = rows if total is None else total.unionByName(rows)
        if q.count:
            return total.distinct().agg(F.count(F.lit(1)).alias("n"))
        if q.subgraph:
            ends = next(p.condition for c, *_ in plan.parts for p in c.paths if p.condition.path == q.subgraph)
            total = saved(total)
            return traverse.subgraph(self.graph, total.select(ends.start), total.select(ends.end), self.conf)
        return total.select(*q.returns).distinct()

    def cost_table(self, plan: Plan) -> DataFrame:
        rows = [(i, f"{s.strategy}{' backward' * s.backward}", float(s.rows), float(s.cost)) for _, steps, _ in plan.parts for i, s in enumerate(steps)]
        return self.graph.spark.createDataFrame(rows, "step int, op string, rows_est double, cost double")


def loose_end(c: logical.Conjunction, p: logical.PathExists, asked: set[str] | None) -> str | None:
    """The variable of a path condition that only has to exist: not returned, and in no other path condition."""
    k = p.condition
    if asked is None or p.negated or p.bounded or k.via or k.start == k.end:
        return None
    others = [v for q in c.paths if q is not p for v in (q.condition.start, q.condition.end, q.condition.via)]
    return next((v for v in (k.start, k.end) if v not in asked and v not in others), None)


def _concepts_of(condition) -> set[str]:
    match condition:
        case lang.IsA(concept=c):
            return {c}
        case lang.Not(part=p):
            return _concepts_of(p)
        case lang.And(parts=ps) | lang.Or(parts=ps):
            return set().union(*map(_concepts_of, ps)) if ps else set()
    return set()


def count_reach(index: IntervalIndex, sources: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(a, n): how many nodes each source reaches, itself included."""
    used = search.explore(index, search.seeds_of(None, sources, True), conf=conf)
    return contain_join(used, index.tree.select("node", "pre"), conf=conf).groupBy(F.col("src").alias("a")).agg(F.count(F.lit(1)).alias("n"))
