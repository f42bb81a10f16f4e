"""Joins to a table of one row for each key, where some keys have very many rows on the other side."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: At most so many keys count as hubs, and a hub's rows are dealt over so many partitions' worth of salts.
MOST_HUBS = 5_000
SALTS = 32
LEAST_HUB = 1_000


def hub_bar(rows: int) -> int:
    """From how many rows on a key is a hub: of ``rows`` rows at most MOST_HUBS keys can have as many."""
    return max(LEAST_HUB, -(-rows // MOST_HUBS))


def unique_join(many: DataFrame, one: DataFrame, keys: list[str], count: str, rows: int, spread: list[str]) -> DataFrame:
    """many join one on ``keys``; ``one`` has one row for each key and tells in ``count`` how many rows of many there are.

    ``rows`` is the number of rows of many (or more).  Hubs are known by a broadcast of their keys, at most MOST_HUBS by
    arithmetic; their rows are dealt out by a hash of the columns ``spread`` and their one row is repeated for each salt."""
    bar = hub_bar(rows)
    if rows < bar:
        return many.join(one, keys)
    hubs = one.filter(F.col(count) >= bar).select(*keys, F.lit(True).alias("__hub"))
    salted = many.join(F.broadcast(hubs), keys, "left").withColumn("__salt", F.when(F.col("__hub"), F.pmod(F.xxhash64(*spread), F.lit(SALTS)).cast("int")).otherwise(0)).drop("__hub")
    repeated = one.withColumn("__salt", F.explode(F.when(F.col(count) >= bar, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))))
    return salted.join(repeated, [*keys, "__salt"]).drop("__salt")
