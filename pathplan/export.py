"""Results as files and as drawings."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write(df: DataFrame, path: str, format: str = "parquet", mode: str = "errorifexists") -> None:
    if format not in ("parquet", "json", "csv", "orc"):
        raise ValueError(f"no format {format}")
    df.write.format(format).mode(mode).options(**({"header": "true"} if format == "csv" else {})).save(path)


def to_dot(edges: DataFrame, nodes: DataFrame | None = None, label: str = "name") -> DataFrame:
    """(line) of the body of a DOT digraph, one for each edge and labelled node."""
    lines = edges.select(F.format_string("  %d -> %d;", "src", "dst").alias("line"))
    if nodes is not None:
        text = F.replace(F.coalesce(F.col(label), F.col("node_id").cast("string")), F.lit('"'), F.lit('\\"'))
        lines = nodes.select(F.concat(F.lit("  "), F.col("node_id").cast("string"), F.lit(' [label="'), text, F.lit('"];')).alias("line")).unionByName(lines)
    return lines


def to_json_graph(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(json): one object for each node and each edge."""
    node = nodes.select(F.to_json(F.struct(F.lit("node").alias("kind"), *[F.col(c) for c in nodes.columns])).alias("json"))
    return node.unionByName(edges.select(F.to_json(F.struct(F.lit("edge").alias("kind"), *[F.col(c) for c in edges.columns])).alias("json")))
