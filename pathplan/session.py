"""Pattern queries as text over named graphs of a Spark session."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .model import Graph
from .plans import lang
from .plans.planner import Engine

_engines: dict[tuple[str, str], Engine] = {}


def register_graph(spark: SparkSession, name: str, graph: Graph) -> Engine:
    """From now on queries FROM this name read the graph; a graph of that name before is forgotten."""
    engine = _engines[spark.sparkContext.applicationId, name] = Engine(graph)
    return engine


def sql_graph(spark: SparkSession, text: str, **options) -> DataFrame:
    """What a pattern query returns; its FROM names a registered graph."""
    query = lang.parse(text)
    engine = _engines.get((spark.sparkContext.applicationId, query.graph))
    if engine is None:
        raise lang.LanguageError(f"no graph {query.graph} is registered")
    return engine.execute(engine.plan(query, **options))
