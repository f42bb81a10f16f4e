"""Exact top-k inner products of integer vectors in three phases around one uniform threshold.

A score is the sum of ``parts`` partial scores, one for each part of the dimensions.  Candidates lie in shards.

1. Each shard lists, for each query and part, the candidates of the highest partial scores, and sums up those listed.  The
   k-th best of them bounds the k-th best of all from below; the best such bound of any shard is the query's cutoff.
2. The cutoff goes back to all shards.  A candidate all of whose partial scores lie below cutoff / parts scores less than
   the cutoff, so only the others are collected.
3. Their scores are resolved exactly, and the k best of each shard, then of all shards, are the answer.

Shards and blocks of queries are packed rows of bounded size.  Each shard meets the query blocks one after the other in a
sorted stream, so a task holds one shard, one block of queries and the scores of STEP queries.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..storage import saved

SHARD_ROWS = 16_384
QUERY_ROWS = 2_048
STEP = 256
PARTS = 4
NO_ID = np.iinfo(np.int64).max
LOWEST = np.iinfo(np.int64).min

BLOCK = "block long, n int, dim int, ids binary, rows binary, data binary"
NAMES = ["block", "n", "dim", "ids", "rows", "data"]


def scaled(vector: Column, factor: float = 1024.0) -> Column:
    """floor(factor * x) of each component, null for vectors that take no part."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x.cast("double")) == float("inf")))
    return F.when(vector.isNotNull() & ~bad, F.transform(vector, lambda x: F.floor(F.lit(factor) * x.cast("double")).cast("long")))


def _pack(block: int, ids: np.ndarray, rows: np.ndarray, data: np.ndarray) -> list:
    return [block, len(ids), data.shape[1], ids.tobytes(), rows.tobytes(), data.astype(np.int64).tobytes()]


def _unpack(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    ids, rows = np.frombuffer(row["ids"], np.int64), np.frombuffer(row["rows"], np.int64)
    return ids, rows, np.frombuffer(row["data"], np.int64).reshape(row["n"], row["dim"])


def _batch(rows: list[list]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], NAMES)


def _widen(parts: list[np.ndarray]) -> np.ndarray:
    """One matrix of all; missing components count as 0."""
    wide = max(p.shape[1] for p in parts)
    return np.concatenate([p if p.shape[1] == wide else np.pad(p, ((0, 0), (0, wide - p.shape[1]))) for p in parts])


def pack_vectors(vectors: DataFrame, id_col: str, vector_col: str, factor: float = 1024.0) -> DataFrame:
    """Shards of at most SHARD_ROWS scaled vectors; every row gets a number of its own."""
    slim = vectors.select(F.col(id_col).cast("long").alias("id"), scaled(F.col(vector_col), factor).alias("v")).filter("v is not null")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = TaskContext.get().partitionId() << 32
        ids: list[np.ndarray] = []
        data: list[np.ndarray] = []

        def out() -> pa.RecordBatch:
            nonlocal block
            n = sum(map(len, ids))
            made = _batch([_pack(block, np.concatenate(ids), np.arange(n, dtype=np.int64) + (block << 15), _widen(data))])
            ids.clear()
            data.clear()
            block += 1
            return made

        for batch in batches:
            for start in range(0, batch.num_rows, 2048):
                part = batch.slice(start, 2048)
                v = part.column("v")
                size = v.value_lengths().to_numpy()
                flat = v.flatten().to_numpy()
                wide = int(size.max()) if len(size) else 0
                matrix = np.zeros((len(size), wide), np.int64)
                matrix[np.arange(wide) < size[:, None]] = flat
                ids.append(part.column("id").fill_null(NO_ID).to_numpy())
                data.append(matrix)
                if sum(map(len, ids)) + 2048 > SHARD_ROWS:
                    yield out()
        if ids:
            yield out()

    return slim.mapInArrow(run, BLOCK)


def pack_queries(shards: DataFrame, every: int, n_blocks: int) -> DataFrame:
    """Blocks of at most QUERY_ROWS of the vectors whose id is divisible by ``every``."""

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                ids, rows, data = _unpack(row)
                take = (ids != NO_ID) & (ids % every == 0)
                if take.any():
                    yield _batch([_pack(row["block"], ids[take], rows[take], data[take])])

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, held = TaskContext.get().partitionId() << 32, []
        for batch in batches:
            for row in batch.to_pylist():
                held.append(_unpack(row))
                if sum(len(h[0]) for h in held) + SHARD_ROWS // every + 2048 > QUERY_ROWS + 2048:
                    yield _joined(block, held)
                    block, held = block + 1, []
        if held:
            yield _joined(block, held)

    return shards.mapInArrow(pick, BLOCK).repartition(n_blocks, "block").mapInArrow(merge, BLOCK)


def _joined(block: int, held: list) -> pa.RecordBatch:
    return _batch([_pack(block, np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held]), _widen([h[2] for h in held]))])


def _partials(shard: np.ndarray, queries: np.ndarray, parts: int) -> list[np.ndarray]:
    """(candidate, query) partial scores of each part of the dimensions, as exact integers in the cheapest type."""
    wide = max(shard.shape[1], queries.shape[1])
    shard, queries = (np.pad(m, ((0, 0), (0, wide - m.shape[1]))) for m in (shard, queries))
    most = float(np.abs(shard).max(initial=0)) * float(np.abs(queries).max(initial=0)) * max(1, wide)
    kind = np.float64 if most < 2**52 else np.int64
    cut = np.linspace(0, wide, parts + 1).astype(int)
    return [shard[:, a:b].astype(kind) @ queries[:, a:b].astype(kind).T for a, b in zip(cut, cut[1:], strict=False)]


def _best(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k highest scores, ties to the smaller id."""
    if len(score) > 4 * k:
        near = np.flatnonzero(score >= np.partition(score, len(score) - k)[len(score) - k])
    else:
        near = np.arange(len(score))
    return near[np.lexsort((ids[near], -score[near]))[:k]]


def local_cutoffs(shard: tuple, queries: tuple, k: int, parts: int) -> np.ndarray:
    """Phase 1: for each query the k-th best score of the candidates that some part lists, LOWEST where there are fewer."""
    out = np.full(len(queries[0]), LOWEST, np.int64)
    n = len(shard[0])
    for at in range(0, len(out), STEP):
        partial = _partials(shard[2], queries[2][at : at + STEP], parts)
        total = sum(partial)
        total = np.where(shard[1][:, None] == queries[1][at : at + STEP][None], -np.inf if total.dtype == np.float64 else LOWEST, total)
        take = min(k + 1, n)
        listed = np.concatenate([np.argpartition(-p, take - 1, axis=0)[:take] for p in partial])
        for j in range(total.shape[1]):
            found = np.sort(total[np.unique(listed[:, j]), j])[::-1]
            if len(found) >= k and found[k - 1] > LOWEST:
                out[at + j] = int(found[k - 1])
    return out


def resolve(shard: tuple, queries: tuple, cutoff: np.ndarray, k: int, parts: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Phases 2 and 3: for each query (its place, ids, scores) of the shard's k best that reach the cutoff."""
    ids, rows, data = shard
    for at in range(0, len(queries[0]), STEP):
        partial = _partials(data, queries[2][at : at + STEP], parts)
        highest = np.maximum.reduce(partial)
        for j in range(highest.shape[1]):
            least = int(cutoff[at + j])
            # highest >= least / parts, in integers
            near = np.arange(len(ids)) if least == LOWEST else np.flatnonzero(highest[:, j] >= -(-least // parts))
            near = near[rows[near] != queries[1][at + j]]
            score = sum(p[near, j] for p in partial).astype(np.int64)
            reach = score >= least
            near, score = near[reach], score[reach]
            if len(near):
                best = _best(score, ids[near], k)
                yield at + j, ids[near[best]], score[best]


def _stream(shards: DataFrame, queries: DataFrame, slots: int, each, schema: str, extra: str = "") -> DataFrame:
    """Runs each(shard, query row) on every shard and every block of queries; a task holds the shards of one slot."""
    # The given set of queries goes against all rows, in blocks: a copy of each block for each slot, no join.
    copies = queries.select(F.explode(F.sequence(F.lit(0), F.lit(slots - 1))).alias("slot"), F.lit(1).alias("kind"), *NAMES, *([extra] if extra else []))
    own = shards.select(F.pmod(F.xxhash64("block"), F.lit(slots)).cast("int").alias("slot"), F.lit(0).alias("kind"), *NAMES)
    stream = own.unionByName(copies, allowMissingColumns=True).repartition(slots, "slot").sortWithinPartitions("slot", "kind", "block")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slot, held = None, []
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                if row["slot"] != slot:
                    slot, held = row["slot"], []
                if row["kind"] == 0:
                    held.append(_unpack(row))
                else:
                    for shard in held:
                        yield from each(shard, row)

    return stream.mapInArrow(run, schema)


def exact_top_k(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", every: int = 100, k: int = 10, parts: int = PARTS, factor: float = 1024.0) -> DataFrame:
    """(query_id, rank, vec_id, score): the k highest scores of each row whose id is divisible by ``every`` against every
    other row.

    Vectors that are null or hold null or non-finite components take no part; shorter vectors count as if zeros followed.
    Rows with equal ids are different candidates (and each is a query), ties among them in any order; a row with a null id
    is a candidate, its id the last in ties.  An empty table gives an empty result."""
    shards = saved(pack_vectors(vectors, id_col, vector_col, factor))
    n_rows, slots = shards.agg(F.coalesce(F.sum("n"), F.lit(0)), F.greatest(F.count(F.lit(1)), F.lit(1))).first()
    queries = saved(pack_queries(shards, every, max(1, n_rows // every // QUERY_ROWS)))

    def first(shard, row):
        cutoff = local_cutoffs(shard, _unpack(row), k, parts)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(cutoff), row["block"])), pa.array(np.arange(len(cutoff), dtype=np.int32)), pa.array(cutoff)], ["block", "place", "cutoff"])

    bounds = _stream(shards, queries, slots, first, "block long, place int, cutoff long").groupBy("block", "place").agg(F.max("cutoff").alias("cutoff"))
    lists = bounds.groupBy("block").agg(F.transform(F.sort_array(F.collect_list(F.struct("place", "cutoff"))), lambda x: x["cutoff"]).alias("cutoffs"))

    def second(shard, row):
        block, q = row["block"], _unpack(row)
        for place, ids, score in resolve(shard, q, np.array(row["cutoffs"], np.int64), k, parts):
            n = len(ids)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(n, q[1][place])), pa.array(np.full(n, q[0][place])), pa.array(ids, mask=ids == NO_ID), pa.array(score)], ["row", "query_id", "vec_id", "score"])

    found = _stream(shards, queries.join(lists, "block"), slots, second, "row long, query_id long, vec_id long, score long", "cutoffs")
    order = Window.partitionBy("row").orderBy(F.desc("score"), F.asc_nulls_last("vec_id"))
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


ORACLE_SQL = """
with v as (
  select row_number() over () as r, vec_id, [floor(1024 * x::double)::bigint for x in embedding] as e
  from embeddings
  where embedding is not null and len([x for x in embedding if x is null or not isfinite(x)]) = 0
), s as (
  select q.r, q.vec_id as query_id, c.vec_id as vec_id, list_sum([p[1] * p[2] for p in list_zip(q.e, c.e)])::bigint as score
  from v q join v c on q.r <> c.r where q.vec_id % 100 = 0
)
select query_id, rank::int as rank, vec_id, score from (
  select *, row_number() over (partition by r order by score desc, vec_id nulls last) as rank from s
) where rank <= 10
"""
