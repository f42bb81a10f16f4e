"""Where intermediate tables go: the shared folder that the cluster names in spark.checkpoint.dir."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share.  Only where the session names none, as in tests, a temporary one."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", "")
        if not named and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return context._jsc.sc().getCheckpointDir().get()


def saved(df: DataFrame, bare: bool = False) -> DataFrame:
    """The same rows, read from a reliable checkpoint: later plans don't compute them again, and lost executors lose none.

    A checkpoint's plan inherits the statistics and the constraints of the plan it was made by.  Over rounds that rename
    columns to and fro the constraints multiply until planning takes longer than the work; ``bare`` rows have neither."""
    spark = df.sparkSession
    shared_folder(spark)
    kept = df.checkpoint()
    return DataFrame(spark._jsparkSession.internalCreateDataFrame(kept._jdf.queryExecution().toRdd(), kept._jdf.schema(), False), spark) if bare else kept


def release(spark: SparkSession) -> None:
    """Lets Spark remove the shuffle files of plans that nothing refers to any more; it learns of them when the driver's
    garbage is collected, which may be long after a large job.  Python's references to the plans go first."""
    for _ in range(2):
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(1)


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
