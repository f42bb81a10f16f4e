"""Times the headline queries and the set-against-pair sweep; prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS (default 8) choose tables and cores.  BENCH_ONLY names some of
the parts, separated by commas."""

from __future__ import annotations

import json
import os
import sys
import time

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from pathplan.storage import scratch_path

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
ONLY = set(filter(None, os.environ.get("BENCH_ONLY", "").split(",")))
WIDTHS = (1, 2, 3, 5, 10, 30, 100, 300, 1000)


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .appName("bench")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def sweep(kernel, queries: int = 1000, seed: int = 1) -> dict:
    """Milliseconds of one query reach(v, W) by both strategies, for growing W, over the same number of queries at every
    size; v and W are picked by an integer hash.  Means, medians, 95th percentiles, and the line through the means."""
    out = {f"{s}{m}": {} for s in ("set", "pair") for m in ("", "_p50", "_p95")}
    ids = kernel.ids
    for width in WIDTHS:
        order = lambda i: (np.arange(width, dtype=np.int64) * 7919 + i * 104729 + seed) % len(ids)  # noqa: E731, B023
        for strategy in ("set", "pair"):
            spent = []
            for i in range(queries):
                v, w = int(ids[i * 7919 % len(ids)]), ids[order(i)]
                began = time.perf_counter()
                if strategy == "set":
                    kernel.members(*kernel.search(v), np.searchsorted(ids, w))
                else:
                    for x in w.tolist():
                        kernel.search(v, x)
                spent.append((time.perf_counter() - began) * 1000)
            out[strategy][width] = round(float(np.mean(spent)), 3)
            out[f"{strategy}_p50"][width], out[f"{strategy}_p95"][width] = (round(float(x), 3) for x in np.percentile(spent, (50, 95)))
    out["queries"] = queries
    out["crossover"] = max((w for w in WIDTHS if out["pair"][w] <= out["set"][w]), default=0)
    for strategy in ("set", "pair"):
        means = np.array([out[strategy][w] for w in WIDTHS])
        slope, start = np.polyfit(WIDTHS, means, 1)
        out[f"{strategy}_growth"] = means[-1] / means[0]
        out[f"{strategy}_line"] = {"ms_per_target": round(float(slope), 6), "ms_at_0": round(float(start), 3), "r2": round(float(np.corrcoef(WIDTHS, means)[0, 1] ** 2), 4)}
    return out


def stored_bytes(index) -> int:
    """Bytes of the index as it is saved, in the shared folder."""
    path = index.spark._jvm.org.apache.hadoop.fs.Path(scratch_path(index.spark, "index"))
    index.save(path.toString())
    files = path.getFileSystem(index.spark._jsc.hadoopConfiguration())
    size = files.getContentSummary(path).getLength()
    files.delete(path, True)
    return size


def main() -> None:
    spark = session()
    from pathplan import queries
    from pathplan.operators.interval_index import build_index
    from pathplan.operators.search import KernelIndex
    from pathplan.plans import cost
    from pathplan.sources.graphs import random_graph

    times: dict[str, float] = {}
    more: dict[str, object] = {}

    def timed(name: str, run) -> object:
        if ONLY and name not in ONLY:
            return None
        began = time.perf_counter()
        out = run()
        times[name] = round(time.perf_counter() - began, 3)
        print(f"{name}: {times[name]} s", file=sys.stderr, flush=True)
        return out

    def drain(df) -> int:
        df.write.format("noop").mode("overwrite").save()

    spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().collect()  # starts the executors
    for graph in ("random", "skewed"):
        g = timed(f"load_{graph}", lambda graph=graph: queries.engine(spark, SF, graph).graph)
        index = timed(f"build_index_{graph}", lambda graph=graph: queries.engine(spark, SF, graph).get("index"))
        if g is not None and index is not None:
            more[f"index_{graph}"] = index.stats() | {"edges": g.edges.count(), "stored_bytes": stored_bytes(index)}
    # The larger of the published builds that the tables can make: 50,000 nodes, about 100,000 edges.
    g = timed("load_50k", lambda: random_graph(spark, SF, 50_000).normalized().saved())
    index = timed("build_index_50k", lambda: build_index(g)) if g is not None else None
    if index is not None:
        more["index_50k"] = index.stats() | {"edges": g.edges.count(), "stored_bytes": stored_bytes(index)}
    # The sweep has the size of the published experiment: 10,000 nodes, about 20,000 edges.
    kernel = timed("build_10k", lambda: KernelIndex.collect(build_index(random_graph(spark, SF, 10_000).normalized().saved())))
    if kernel is not None:
        more["sweep_ms"] = timed("sweep_w", lambda: sweep(kernel))
    # Path existence from 30 sources to 1,000 targets by every strategy that takes graphs of this size.
    e = queries.engine(spark, SF, "random")
    v, w = cost.pick(e.graph.nodes, 30), cost.pick(e.graph.nodes, 1000, seed=1)
    for strategy in ("kernel", "interval", "dfs", "bfs"):
        timed(f"phi_{strategy}", lambda strategy=strategy: drain(e.phi(v, w, strategy)))
    if not ONLY or "q_error" in ONLY:
        guess = cost.estimate_reach(e.graph, e.get("index"), e.graph.nodes, w, 32).first()["estimate"] / e.graph.nodes.count() * 30
        more["phi_q_error"] = round(cost.q_error(guess, e.phi(v, w, "kernel").count()), 3)
    for name in ("reach_set", "phi_semi", "len_between", "concept_thing", "pattern_affected", "pattern_two_paths", "subgraph_supply", "via_node", "degree_stats", "interval_join_dyadic"):
        timed(name, lambda name=name: drain(queries.QUERIES[name](spark, SF)))
    try:
        from pathplan.llm import queries as corpus
    except ModuleNotFoundError:
        corpus = None
    for name, run in (corpus.QUERIES if corpus else {}).items():
        timed(name, lambda run=run: drain(run(spark, SF)))
    print(json.dumps({"metric": "headline_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF.rsplit("sf", 1)[-1], **more}))
    spark.stop()


if __name__ == "__main__":
    main()
