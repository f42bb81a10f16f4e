"""Pieces that several corpus operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that one call of a kernel gets; a single longer row makes a batch of its own.
BATCH_BYTES = 2 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the id and the text (null: empty), so that other columns can bear any name."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def pieces(batch: pa.RecordBatch, column: str, most: int = BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose values in a string or binary column have about ``most`` bytes."""
    size = batch.column(column).nbytes
    if size <= most or batch.num_rows <= 1:
        if batch.num_rows:
            yield batch
        return
    import pyarrow.compute as pc

    lengths = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    start = held = 0
    for i, n in enumerate(lengths):
        if held and held + n > most:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += int(n)
    yield batch.slice(start)


def arrow_map(df: DataFrame, column: str, kernel: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]], schema: str, most: int = BATCH_BYTES) -> DataFrame:
    """mapInArrow over bounded slices.  kernel() is called once a task and returns the function of a slice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        each = kernel()
        for batch in batches:
            for part in pieces(batch, column, most):
                yield each(part)

    return df.mapInArrow(run, schema)
