"""Reachability in SQL: SELECT * FROM reachable_from(7)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..conf import DEFAULT, EngineConf
from ..operators.interval_index import IntervalIndex
from ..operators.search import KernelIndex


def register_reachable_from(index: IntervalIndex, name: str = "reachable_from", conf: EngineConf = DEFAULT) -> None:
    """A table function of a node that gives all that it reaches, over an index of checked size."""
    shared = index.spark.sparkContext.broadcast(KernelIndex.collect(index, conf))

    class Reachable:
        def eval(self, v: int):
            kernel = shared.value
            everyone = np.arange(len(kernel.ids))
            for node in kernel.ids[kernel.members(*kernel.search(v), everyone)].tolist():
                yield (node,)

    index.spark.udtf.register(name, F.udtf(Reachable, returnType="node: bigint"))
