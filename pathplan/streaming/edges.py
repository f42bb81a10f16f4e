"""Edges that arrive over time: counts in event-time windows, and reach from one node kept up to date."""

from __future__ import annotations

import json

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ..storage import scratch_path

EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream."""
    return spark.readStream.schema(EVENT_SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def as_edges(events: DataFrame) -> DataFrame:
    """(src, dst, ts): a user and the number k of the event's properties."""
    return events.select(F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst"), "ts")


def run_counted(stream: DataFrame, mode: str, name: str, keys: list[str] | None = None, path: str | None = None) -> tuple[DataFrame, int]:
    """Runs a stream over all that is there now: the last state of its result, from the shared folder, and the rows that came
    too late and were dropped (of the batches that the query's progress still tells, 100 unless set otherwise).

    ``complete`` results replace what was written before; ``append`` adds to it; ``update`` tells changed rows only, so the
    newest row of each of the ``keys`` counts.  Given a path, state and results stay there, and the next run with it goes on
    where this one ended; otherwise both have a folder of their own."""
    if mode == "update" and not keys:
        raise ValueError("update results need the columns that name a row")
    spark = stream.sparkSession
    path = path or scratch_path(spark, name)

    def write(batch: DataFrame, number: int) -> None:
        # A batch that is run again after a failure replaces its own part.
        batch.write.mode("overwrite").parquet(f"{path}/rows/part={number}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").foreachBatch(write).trigger(availableNow=True).start()
    query.awaitTermination()
    late = sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in json.loads(p.json)["stateOperators"])
    try:
        written = spark.read.schema(StructType([*stream.schema.fields, StructField("part", LongType())])).parquet(f"{path}/rows")
    except AnalysisException:  # nothing has come yet
        return spark.createDataFrame([], stream.schema), late
    if mode == "append":
        return written.drop("part"), late
    if mode == "update":
        return written.groupBy(*keys).agg(F.max_by(F.struct(*stream.columns), "part").alias("row")).select("row.*"), late
    last = written.agg(F.max("part")).first()[0]
    return written.filter(F.col("part") == last).drop("part"), late


def run_to_table(stream: DataFrame, mode: str, name: str, keys: list[str] | None = None, path: str | None = None) -> DataFrame:
    """The rows of run_counted."""
    return run_counted(stream, mode, name, keys, path)[0]


def edges_with(events: DataFrame, nodes: DataFrame, key: str) -> DataFrame:
    """Edges of the stream joined with a static table of nodes by their source; edges from other nodes go."""
    return as_edges(events).join(nodes, F.col("src") == F.col(key))


def edge_counts(events: DataFrame, window: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """(start, n): events in tumbling or sliding windows; later ones than ``late`` are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", window, slide or window).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def edge_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """(user_id, start, n): bursts of a user's events without a gap."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def distinct_edges(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Each (src, dst) once within the watermark."""
    return as_edges(events).withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


class ReachKeeper:
    """Nodes that one node reaches, under insertions of edges.

    New edges out of reached nodes open new nodes, from which the search goes on over all edges so far.  Edges and reached
    nodes are tables in the shared folder, a folder for each batch; running a batch again replaces its folders."""

    def __init__(self, spark: SparkSession, start: int):
        self.spark, self.path = spark, scratch_path(spark, "reach")
        spark.createDataFrame([(start,)], "node long").write.parquet(f"{self.path}/nodes/batch=-1")

    def _table(self, name: str) -> DataFrame:
        schema = "node long" if name == "nodes" else "src long, dst long"
        return self.spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(f"{self.path}/{name}").distinct()

    def add(self, batch: DataFrame, number: int) -> None:
        batch.select("src", "dst").filter("src is not null and dst is not null").distinct().write.mode("overwrite").parquet(f"{self.path}/edges/batch={number}")
        links, reached = self._table("edges"), self._table("nodes")
        front = reached
        step = 0
        while True:
            new = front.join(links, F.col("node") == F.col("src")).select(F.col("dst").alias("node")).distinct().join(reached, "node", "left_anti")
            target = f"{self.path}/nodes/batch={number}/step={step}"
            new.write.mode("overwrite").parquet(target)
            front = self.spark.read.schema("node long").parquet(target)
            if front.isEmpty():
                break
            reached = reached.unionByName(front)
            step += 1

    def nodes(self) -> DataFrame:
        return self._table("nodes")


def keep_reach(edges: DataFrame, start: int) -> DataFrame:
    """(node) that ``start`` reaches once all edges of the stream (src, dst) have arrived."""
    keeper = ReachKeeper(edges.sparkSession, start)
    query = edges.writeStream.option("checkpointLocation", scratch_path(edges.sparkSession, "reach-state")).foreachBatch(keeper.add).trigger(availableNow=True).start()
    query.awaitTermination()
    return keeper.nodes()
