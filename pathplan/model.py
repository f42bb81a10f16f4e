"""Graphs as two tables and concept hierarchies as one."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .storage import saved

EDGE = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])
HIERARCHY = "parent string, child string"


@dataclass(frozen=True)
class Graph:
    """nodes: node_id long and any attributes (concept string among them); edges: src, dst long and any attributes;
    hierarchy: parent, child of a concept DAG with one root."""

    nodes: DataFrame
    edges: DataFrame
    hierarchy: DataFrame | None = None
    name: str = "graph"

    @classmethod
    def from_rows(cls, spark: SparkSession, edges: Iterable[tuple[int, int]], nodes: Iterable[int] | None = None, name: str = "graph") -> Graph:
        edges = list(edges)
        ids = sorted({n for e in edges for n in e} | set(nodes or ()))
        return cls(spark.createDataFrame([(i,) for i in ids], "node_id long"), spark.createDataFrame(edges, EDGE), name=name).normalized()

    @classmethod
    def from_tables(cls, spark: SparkSession, nodes: str, edges: str, hierarchy: str | None = None) -> Graph:
        return cls(spark.table(nodes), spark.table(edges), spark.table(hierarchy) if hierarchy else None, edges).normalized()

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    @property
    def links(self) -> DataFrame:
        """Only src and dst."""
        return self.edges.select("src", "dst")

    def validate(self) -> Graph:
        """Raises ValueError where the fixed columns are missing or have other types."""
        for frame, wanted in ((self.nodes, {"node_id": "bigint"}), (self.edges, {"src": "bigint", "dst": "bigint"}), (self.hierarchy, {"parent": "string", "child": "string"})):
            if frame is not None:
                have = dict(frame.dtypes)
                for column, kind in wanted.items():
                    if have.get(column) != kind:
                        raise ValueError(f"column {column} must be {kind}, is {have.get(column)}")
        return self

    def normalized(self, keep: bool = False) -> Graph:
        """Parallel edges become one, edges without both ends go, and every end is a node.  Self-loops stay.

        keep: all of it is saved, and the ends are those of the saved edges instead of edges made again."""
        self.validate()
        edges = self.edges.filter("src is not null and dst is not null").dropDuplicates(["src", "dst"])
        edges = saved(edges) if keep else edges
        ends = edges.select(F.explode(F.array("src", "dst")).alias("node_id")).distinct()
        missing = ends.join(self.nodes.select("node_id"), "node_id", "left_anti")
        nodes = self.nodes.unionByName(missing, allowMissingColumns=True)
        if not keep:
            return replace(self, edges=edges, nodes=nodes)
        return replace(self, edges=edges, nodes=saved(nodes), hierarchy=saved(self.hierarchy) if self.hierarchy is not None else None)

    def reversed(self) -> Graph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest), name=f"{self.name}_reversed")

    def saved(self) -> Graph:
        return replace(self, nodes=saved(self.nodes), edges=saved(self.edges), hierarchy=saved(self.hierarchy) if self.hierarchy is not None else None)

    def create_views(self, prefix: str) -> None:
        self.nodes.createOrReplaceTempView(f"{prefix}_nodes")
        self.edges.createOrReplaceTempView(f"{prefix}_edges")
        if self.hierarchy is not None:
            self.hierarchy.createOrReplaceTempView(f"{prefix}_concepts")


def number_rows(df: DataFrame, *order: str, name: str = "number") -> DataFrame:
    """df with consecutive numbers from 0 in the given order, without a window over all rows: range partitions are numbered
    each by itself, then moved by how many rows the earlier ones have."""
    return prefix_sums(df.withColumn("__one", F.lit(1)), "__one", *order, name=name).drop("__one")


def prefix_sums(df: DataFrame, size: str, *order: str, name: str = "offset") -> DataFrame:
    """df with the sum of ``size`` over all earlier rows in the given order, in two levels."""
    from pyspark.sql import Window

    placed = saved(df.repartitionByRange(*order).withColumn("__part", F.spark_partition_id()))
    # One row for each partition of the range exchange.
    parts = placed.groupBy("__part").agg(F.sum(size).alias("__size"))
    before = parts.select("__part", F.coalesce(F.sum("__size").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    inside = F.coalesce(F.sum(size).over(Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return placed.withColumn("__inside", inside).join(F.broadcast(before), "__part").withColumn(name, F.col("__before") + F.col("__inside")).drop("__part", "__before", "__inside")


def encode_ids(edges: DataFrame, src: str, dst: str) -> tuple[DataFrame, DataFrame]:
    """(edges with long ids, dictionary (node_id, label)) of an edge table with ids of any type, numbered in their order."""
    labels = edges.select(F.explode(F.array(F.col(src).cast("string"), F.col(dst).cast("string"))).alias("label")).filter("label is not null").distinct()
    dictionary = saved(number_rows(labels, "label", name="node_id").select(F.col("node_id").cast("long"), "label"))
    a, b = (dictionary.select(F.col("node_id").alias(n), F.col("label").alias(f"__{n}")) for n in ("src", "dst"))
    out = edges.join(a, F.col(src).cast("string") == F.col("__src")).join(b, F.col(dst).cast("string") == F.col("__dst"))
    return out.select("src", "dst"), dictionary
