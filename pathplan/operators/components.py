"""Connected and strongly connected components as rounds of joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf, LimitExceeded
from ..functions.joins import unique_join
from ..storage import saved


def weak_components(edges: DataFrame, most_rounds: int = 100) -> DataFrame:
    """(node, root) of every node with an edge (u, v) to another node; root is the component's least node.

    Alternating star contractions: first every node hangs its greater neighbours on the least of its neighbourhood, then
    itself and its lesser ones.  Rounds are logarithmic in practice; each is saved.  The rows of a component's least node are
    those of a hub and are dealt over many tasks.

    Edges go from the greater node to the lesser.  All components are stars as soon as no node has a lesser neighbour and
    another one besides; the neighbourhoods that a round starts from tell so, and are the result then."""
    now = saved(edges.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), bare=True)
    for _ in range(most_rounds):
        turned = now.select(F.col("v").alias("u"), F.col("u").alias("v"))
        around = saved(now.unionByName(turned).groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")).select("u", F.least("u", "m").alias("m"), "n"), bare=True)
        unsettled, ends = around.agg(F.max((F.col("n") > 1) & (F.col("m") < F.col("u"))), F.sum("n")).first()
        if not unsettled:
            return around.select(F.col("u").alias("node"), F.col("m").alias("root"))
        large = saved(unique_join(turned, around, ["u"], "n", ends, ["v"]).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), bare=True)
        down = large.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n"))
        small = unique_join(large, down, ["u"], "n", ends, ["v"]).select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").unionByName(down.select("u", F.col("m").alias("v")))
        now = saved(small.distinct(), bare=True)
    raise LimitExceeded("components did not settle")


def strong_components(edges: DataFrame, conf: EngineConf = DEFAULT) -> DataFrame:
    """(node, root) of every node of the edges (src, dst); root is the greatest node of its strong component.

    Nodes without edges into or out of what is left are components of their own and are trimmed.  The others take the
    greatest label that reaches them (colours); walking back from each colour's namesake inside its colour gives one
    component for each colour, and the rest goes into the next pass."""
    live = saved(edges.select("src", "dst").filter("src <> dst").distinct())
    nodes = edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    done = None
    for _ in range(conf.max_rounds):
        while True:
            ends = live.select(F.col("src").alias("node")).intersect(live.select(F.col("dst").alias("node")))
            kept = saved(live.join(ends.withColumnRenamed("node", "src"), "src", "left_semi").join(ends.withColumnRenamed("node", "dst"), "dst", "left_semi").select("src", "dst"))
            settled = kept.count() == live.count()
            live = kept
            if settled:
                break
        if live.isEmpty():
            break
        colour = saved(live.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("colour", F.col("node")))
        while True:
            pushed = live.join(colour, F.col("src") == F.col("node")).select(F.col("dst").alias("node"), "colour")
            new = saved(colour.unionByName(pushed).groupBy("node").agg(F.max("colour").alias("colour")))
            changed = new.alias("n").join(colour.alias("o"), "node").filter("n.colour <> o.colour").limit(1).count()
            colour = new
            if not changed:
                break
        found = saved(colour.filter("node = colour"))
        front = found
        inside = saved(live.join(colour.withColumnsRenamed({"node": "src", "colour": "a"}), "src").join(colour.withColumnsRenamed({"node": "dst", "colour": "b"}), "dst").filter("a = b").select("src", "dst", F.col("a").alias("colour")))
        while True:
            back = inside.join(front, (F.col("dst") == F.col("node")) & (inside["colour"] == front["colour"])).select(F.col("src").alias("node"), inside["colour"]).distinct()
            front = saved(back.join(found, "node", "left_anti"))
            if front.isEmpty():
                break
            found = saved(found.unionByName(front))
        done = found if done is None else saved(done.unionByName(found))
        live = saved(live.join(found.select(F.col("node").alias("src")), "src", "left_anti").join(found.select(F.col("node").alias("dst")), "dst", "left_anti"))
    if done is None:
        return nodes.select("node", F.col("node").alias("root"))
    return nodes.join(done, "node", "left").select("node", F.coalesce("colour", "node").alias("root"))
