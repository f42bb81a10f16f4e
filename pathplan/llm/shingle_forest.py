"""Near duplicates by Jaccard similarity of word shingles: a MinHash forest finds candidates, exact counts decide.

Texts with the same set of shingles are one member with a number of copies.  A member's signature has ``trees`` times
``depth`` minima; the minima of one tree are its label there.  All labels, sorted by tree and label, are the prefix tries:
members below one node are neighbours, and a node's depth is the number of minima that they share.  Sorting is by ranges, so
a node of very many members is spread over tasks like any other.

Matches are sought from the longest prefixes on.  At each length the members of a node are held against its first one by
their signatures, and those that agree often enough hang together from then on.  A node whose members all hang together is
closed: its members' prefixes in that tree are not shortened any further.  The others are shortened until pairs at the
threshold are found with the wanted recall; in nodes that are open at that length all members of different clusters are held
against each other, but where a large cluster has members the others join it unseen (the exact comparison tells).  No pair at the threshold is lost to the signatures but with a probability of about 1e-9.

Only texts of clusters are gathered; inside a cluster every pair is compared exactly, by products of incidence matrices.
Large clusters are cut into blocks by hash, and each pair of blocks is a task of bounded size.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.joins import unique_join
from ..operators.components import weak_components
from ..storage import release, saved
from .common import arrow_map, pieces

WIDTH = 5
THRESHOLD = 0.8
TREES = 24
DEPTH = 10
RECALL = 0.9999
#: A shorter prefix is tried next that cuts the share of pairs not met so many times, or the last one.
STEP = 10.0
#: Standard deviations below the expected number of equal minima at which a pair still is a candidate.
SPREAD = 6.0
#: Bytes of a minimum; most members of a block of an open node.
MINIMUM = 2
NODE_MEMBERS = 1024
#: Members of one cluster in a node from which on the node's others join it.
FAMILY = 256
#: Most members and shingles (in expectation) of a block of a cluster.
BLOCK_MEMBERS = 512
BLOCK_SHINGLES = 400_000
#: Text bytes of one call of a kernel.
SLICE = 1 << 20
WORDS_KEPT = 120_000


def missed(length: int, trees: int, threshold: float) -> float:
    """The probability that a pair at the threshold shares no prefix of this length in any tree."""
    return (1 - threshold**length) ** trees


def prefix_lengths(trees: int, depth: int, threshold: float, recall: float) -> list[int]:
    """The lengths at which matches are sought, from the whole label to the longest one that reaches the recall."""
    last = next((k for k in range(depth, 0, -1) if 1 - missed(k, trees, threshold) >= recall), None)
    if last is None:
        raise ValueError("no prefix reaches this recall; use more trees")
    lengths = [depth]
    for k in range(depth - 1, last, -1):
        if missed(k, trees, threshold) * STEP <= missed(lengths[-1], trees, threshold):
            lengths.append(k)
    return lengths if lengths[-1] == last else [*lengths, last]


def least_agreement(trees: int, depth: int, threshold: float) -> int:
    """How many minima of a signature a candidate pair has in common at least."""
    n = trees * depth
    return max(1, math.floor(n * threshold - SPREAD * math.sqrt(n * threshold * (1 - threshold))))


class Shingler:
    """Shingle sets of batches of texts, with a cache of word hashes.  Words are what white space separates, in lower case;
    a text of fewer than ``width`` words has one shingle of all its words, one without words has none."""

    def __init__(self, width: int = WIDTH):
        self.width, self.cache = width, {}

    def sets(self, batch: list[str]) -> list[np.ndarray]:
        split = [t.lower().split() for t in batch]
        if len(self.cache) > WORDS_KEPT:
            self.cache = {}
        new = set(chain.from_iterable(split)).difference(self.cache)
        self.cache.update((w, xxhash.xxh3_64_intdigest(w)) for w in new)
        n = np.fromiter(map(len, split), np.int64, len(split))
        words = np.fromiter(map(self.cache.__getitem__, chain.from_iterable(split)), np.uint64, int(n.sum()))
        rolled = np.zeros(max(0, len(words) - self.width + 1), np.uint64)
        with np.errstate(over="ignore"):
            for i in range(self.width):
                rolled = rolled * np.uint64(0x9E3779B97F4A7C15) + words[i : len(words) - self.width + 1 + i]
                rolled ^= rolled >> np.uint64(29)
        out, at = [], 0
        for size in n.tolist():
            if size >= self.width:
                out.append(np.unique(rolled[at : at + size - self.width + 1]))
            elif size:
                out.append(np.array([xxhash.xxh3_64_intdigest(words[at : at + size].tobytes())], np.uint64))
            else:
                out.append(np.zeros(0, np.uint64))
            at += size
        return out


@lru_cache(maxsize=4)
def shingler(width: int) -> Shingler:
    return Shingler(width)


def signatures(sets: list[np.ndarray], trees: int, depth: int) -> np.ndarray:
    """(sets, trees * depth) minima, the low 16 bits of each; the labels of a set's trees in a row.  Sets may not be empty."""
    rng = np.random.default_rng(20_240_607)
    salt = rng.integers(0, 2**32, (trees * depth, 2), np.uint32)
    start = np.r_[0, np.cumsum([len(s) for s in sets])[:-1]].astype(np.int64)
    flat = np.concatenate(sets)
    folded = (flat ^ (flat >> np.uint64(32))).astype(np.uint32)
    out, value, shifted = np.empty((len(sets), trees * depth), np.uint16), np.empty_like(folded), np.empty_like(folded)
    for j, (mask, factor) in enumerate(salt):
        np.bitwise_xor(folded, mask, out=value)
        np.multiply(value, factor | np.uint32(1), out=value)
        np.right_shift(value, np.uint32(15), out=shifted)
        np.bitwise_xor(value, shifted, out=value)
        np.multiply(value, np.uint32(0x85EBCA6B), out=value)
        out[:, j] = np.minimum.reduceat(value, start).astype(np.uint16)
    return out


def sketches(docs: DataFrame, width: int, trees: int, depth: int) -> DataFrame:
    """(doc_id, text_key, set_key, size, signature) of rows (doc_id, text): the digests of the text and of its shingle set, and
    the labels of the set in all trees.  set_key is null for texts without words."""

    def kernel():
        shingles = shingler(width)

        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            sets = shingles.sets(part.column("text").to_pylist())
            full = [i for i, s in enumerate(sets) if len(s)]
            labels: list = [None] * len(sets)
            if full:
                for i, row in zip(full, signatures([sets[i] for i in full], trees, depth), strict=True):
                    labels[i] = row.tobytes()
            digest = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
            columns = [part.column("doc_id"), part.column("text_key"), pa.array(digest, pa.binary()), pa.array(map(len, sets), pa.int32()), pa.array(labels, pa.binary())]
            return pa.RecordBatch.from_arrays(columns, ["doc_id", "text_key", "set_key", "size", "signature"])

        return each

    return arrow_map(docs, "text", kernel, "doc_id long, text_key binary, set_key binary, size int, signature binary", SLICE)


def _grid(column: pa.Array) -> np.ndarray:
    """Values of a binary column that all have the same length, as rows of minima."""
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), np.uint16).reshape(len(rows), -1)


def tries(members: DataFrame, trees: int, depth: int, shortest: int) -> DataFrame:
    """(tree, label, id) of the members that share a prefix of the length ``shortest`` with a neighbour in the sorted tries.
    The first and last rows of each range stay too, since their neighbours are elsewhere."""
    size = depth * MINIMUM
    rows = members.select("id", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree"), "signature").select("tree", F.expr(f"substring(signature, tree * {size} + 1, {size})").alias("label"), "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, wanted = None, True
        for batch in batches:
            if not batch.num_rows:
                continue
            whole = pa.Table.from_batches([held, batch] if held else [batch]).combine_chunks().to_batches()[0]
            node = np.c_[whole.column("tree").to_numpy().astype(np.uint16), _grid(whole.column("label"))[:, :shortest]]
            same = (node[1:] == node[:-1]).all(axis=1)
            keep = np.r_[wanted, same] | np.r_[same, False]
            yield whole.slice(0, whole.num_rows - 1).filter(pa.array(keep[:-1]))
            held, wanted = whole.slice(whole.num_rows - 1), bool(keep[-1])
        if held:
            yield held

    return rows.repartitionByRange("tree", "label", "id").sortWithinPartitions("tree", "label", "id").mapInArrow(run, "tree int, label binary, id long")


def _agreeing(pairs: DataFrame, held: DataFrame, rows: int, least: int) -> DataFrame:
    """Those of the pairs (id, first) whose signatures have ``least`` minima in common, as (u, v)."""
    firsts = pairs.groupBy("first").agg(F.count(F.lit(1)).alias("n")).join(held.select(F.col("id").alias("first"), F.col("signature").alias("other")), "first")
    both = unique_join(pairs.join(held, "id"), firsts, ["first"], "n", rows, ["id"])

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            near = pa.array((_grid(part.column("signature")) == _grid(part.column("other"))).sum(axis=1) >= least)
            return pa.RecordBatch.from_arrays([part.column("id").filter(near), part.column("first").filter(near)], ["u", "v"])

        return each

    return arrow_map(both.select("id", "first", "signature", "other"), "signature", kernel, "u long, v long", SLICE)


def merged_clusters(ids: np.ndarray, clusters: np.ndarray, grid: np.ndarray, least: int) -> list[tuple[int, int]]:
    """Pairs of ids that make one cluster of those members' clusters that hold two agreeing members."""
    pairs, cluster = [], clusters.copy()
    kinds, count = np.unique(cluster, return_counts=True)
    for i in np.flatnonzero(clusters != kinds[np.argmax(count)]):
        apart = np.flatnonzero(cluster != cluster[i])
        if len(apart):
            near = apart[(grid[apart] == grid[i]).sum(axis=1) >= least]
            for c in np.unique(cluster[near]):
                pairs.append((int(ids[i]), int(ids[near[cluster[near] == c][0]])))
                cluster[cluster == c] = cluster[i]
    return pairs


def _across(tasks: DataFrame, least: int) -> DataFrame:
    """(u, v) of members of each task (tree, prefix, low, high) that make clusters one."""
    keys = "tree", "prefix", "low", "high"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        last = None

        def settle() -> pa.RecordBatch:
            ids, clusters, labels = zip(*held, strict=True)
            grid = np.frombuffer(b"".join(labels), np.uint16).reshape(len(held), -1)
            pairs = merged_clusters(np.array(ids), np.array(clusters), grid, least)
            return pa.RecordBatch.from_arrays([pa.array([p[i] for p in pairs], pa.int64()) for i in (0, 1)], ["u", "v"])

        for batch in batches:
            for *task, id_, cluster, signature in zip(*(batch.column(c).to_pylist() for c in (*keys, "id", "cluster", "signature")), strict=True):
                if held and task != last:
                    yield settle()
                    held = []
                held.append((id_, cluster, signature))
                last = task
        if held:
            yield settle()

    return tasks.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, "u long, v long")


def linked(sets: list[np.ndarray], threshold: float, left: int | None = None) -> np.ndarray:
    """Which pairs of sets reach the threshold; with ``left``, only pairs of one of the first ``left`` sets and a later one."""
    m = len(sets)
    size = np.array([len(s) for s in sets])
    both = np.zeros((m, m), np.float64)
    flat = np.concatenate(sets)
    owner = np.repeat(np.arange(m), size)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    new = np.r_[True, flat[1:] != flat[:-1]]
    column = np.cumsum(new) - 1
    common = np.bincount(column) > 1
    shared = common[column]
    owner, column = owner[shared], (np.cumsum(common) - 1)[column[shared]]
    width = max(256, min(1 << 14, (1 << 22) // m))
    for start in range(0, int(common.sum()), width):
        a, b = np.searchsorted(column, (start, start + width))
        grid = np.zeros((m, width), np.float32)
        grid[owner[a:b], column[a:b] - start] = 1
        both += grid @ grid.T
    # both / (a + b - both) >= threshold
    reach = both * (1 + threshold) >= threshold * (size[:, None] + size[None]) - 1e-9
    np.fill_diagonal(reach, False)
    if left is not None:
        reach[:left, :left] = False
        reach[left:, left:] = False
    return reach


def _roots(reach: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """The smallest id of each set's component."""
    root = ids.copy()
    todo = np.ones(len(ids), bool)
    for i in np.argsort(ids, kind="stable"):
        if todo[i]:
            front = np.zeros(len(ids), bool)
            front[i] = True
            while front.any():
                root[front], todo[front] = ids[i], False
                front = reach[front].any(axis=0) & todo
    return root


def _compare(tasks: DataFrame, width: int, threshold: float) -> DataFrame:
    """(id, links, root, split) of each member of each task: the copies of the members it reaches, and the smallest id it
    hangs together with there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = shingler(width)
        held: list[tuple] = []

        def settle() -> pa.RecordBatch:
            sets = [h[4] for h in held]
            ids, copies = np.array([h[3] for h in held]), np.array([h[5] for h in held])
            split = held[0][6] > 1
            left = sum(h[2] == held[0][1][1] for h in held) if held[0][1][1] != held[0][1][2] else None
            reach = linked(sets, threshold, left)
            return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(reach @ copies), pa.array(_roots(reach, ids)), pa.array([split] * len(ids))], ["id", "links", "root", "split"])

        for batch in batches:
            for part in pieces(batch, "text", SLICE):
                rows = part.to_pylist()
                for row, s in zip(rows, shingles.sets([r["text"] for r in rows]), strict=True):
                    task = row["cluster"], row["low"], row["high"]
                    if held and held[0][1] != task:
                        yield settle()
                        held = []
                    held.append((None, task, row["block"], row["id"], s, row["copies"], row["blocks"]))
        if held:
            yield settle()

    return tasks.mapInArrow(run, "id long, links long, root long, split boolean")


def _members(sketch: DataFrame) -> DataFrame:
    """One row for each different set: its id, copies, the least doc_id and a text that has it."""
    rows = sketch.filter("set_key is not null").groupBy("set_key").agg(F.count(F.lit(1)).alias("copies"), F.min("doc_id").alias("first_id"), F.min("text_key").alias("text_key"), F.first("size").alias("size"), F.first("signature").alias("signature"))
    return rows.withColumn("id", F.xxhash64("set_key"))


def _clusters(members: DataFrame, trees: int, depth: int, threshold: float, recall: float) -> DataFrame:
    """(node, root) of members that agree with another they meet in some tree, directly or through others."""
    lengths, least = prefix_lengths(trees, depth, threshold, recall), least_agreement(trees, depth, threshold)
    trie = saved(tries(members, trees, depth, lengths[-1]), bare=True)
    rows = trie.count()
    held = saved(members.join(trie.select("id").distinct(), "id", "left_semi").select("id", "signature"), bare=True)
    release(members.sparkSession)
    hung = trie.select(F.col("id").alias("node"), F.col("id").alias("root")).limit(0)

    def placed(length: int) -> DataFrame:
        own = trie.join(hung.withColumnRenamed("node", "id"), "id", "left")
        return own.select("tree", F.substring("label", 1, length * MINIMUM).alias("prefix"), "id", F.coalesce("root", "id").alias("cluster"))

    for length in lengths[:-1]:
        now = placed(length)
        nodes = now.groupBy("tree", "prefix").agg(F.min(F.struct("cluster", "id")).alias("least"), F.max("cluster").alias("most"), F.count(F.lit(1)).alias("n"))
        opened = nodes.filter("least.cluster <> most").select("tree", "prefix", F.col("least.id").alias("first"), F.col("least.cluster").alias("own"), "n")
        met = unique_join(now, opened, ["tree", "prefix"], "n", rows, ["id"]).filter("cluster <> own").groupBy("id").agg(F.min("first").alias("first"))
        hung = weak_components(_agreeing(met, held, rows, least).unionByName(hung.select(F.col("node").alias("u"), F.col("root").alias("v"))))
        release(members.sparkSession)
    now = placed(lengths[-1])
    each = now.groupBy("tree", "prefix", "cluster").agg(F.count(F.lit(1)).alias("m"))
    nodes = each.groupBy("tree", "prefix").agg(F.count(F.lit(1)).alias("kinds"), F.sum("m").alias("n"), F.max(F.struct("m", "cluster")).alias("largest")).filter("kinds > 1")
    opened = nodes.select("tree", "prefix", "n", F.col("largest.cluster").alias("family"), (F.col("largest.m") >= FAMILY).alias("taken"), F.ceil(F.col("n") / NODE_MEMBERS).cast("int").alias("blocks"))
    open_rows = saved(unique_join(now, opened, ["tree", "prefix"], "n", rows, ["id"]).withColumn("block", F.pmod(F.xxhash64("id", F.lit(2)), F.col("blocks")).cast("int")), bare=True)
    taken = open_rows.filter("taken and cluster <> family").select(F.col("cluster").alias("u"), F.col("family").alias("v")).distinct()
    spread = open_rows.filter("not taken").join(held, "id").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tasks = spread.withColumns({"low": F.least("block", "other"), "high": F.greatest("block", "other")}).select("tree", "prefix", "low", "high", "id", "cluster", "signature")
    found = weak_components(_across(tasks, least).unionByName(taken).unionByName(hung.select(F.col("node").alias("u"), F.col("root").alias("v"))))
    release(members.sparkSession)
    return found


def _source(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.unhex(F.md5(text.cast("binary"))).alias("text_key"), text.alias("text"))


def _classes(docs: DataFrame, width: int, threshold: float, trees: int, depth: int, recall: float) -> tuple[DataFrame, DataFrame]:
    """Sketches of the rows (doc_id, text_key, text), and the class and links of each different set."""
    drawn = saved(sketches(docs, width, trees, depth))
    members = saved(_members(drawn))
    sketch = drawn.drop("signature")
    near = members.join(_clusters(members, trees, depth, threshold, recall).withColumnsRenamed({"node": "id", "root": "cluster"}), "id").drop("signature")
    sizes = near.groupBy("cluster").agg(F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK_MEMBERS), F.ceil(F.sum("size") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    placed = near.join(sizes, "cluster").withColumn("block", F.pmod(F.xxhash64("id", F.lit(1)), F.col("blocks")).cast("int"))
    texts = docs.groupBy("text_key").agg(F.first("text").alias("text"))
    whole = placed.select("cluster", "blocks", "block", "id", "copies", "text_key").join(texts, "text_key").drop("text_key")
    spread = whole.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tasks = spread.withColumns({"low": F.least("block", "other"), "high": F.greatest("block", "other")}).drop("other")
    keys = "cluster", "low", "high"
    compared = saved(_compare(tasks.repartition(*keys).sortWithinPartitions(*keys, "block", "id"), width, threshold))
    links = compared.groupBy("id").agg(F.sum("links").alias("links"), F.min(F.when(~F.col("split"), F.col("root"))).alias("root"))
    hung = weak_components(compared.filter("split").select(F.col("id").alias("u"), F.col("root").alias("v"))).withColumnsRenamed({"node": "id", "root": "far"})
    rooted = links.join(hung, "id", "left").select("id", "links", F.coalesce("root", "far", "id").alias("root"))
    found = members.select("id", "set_key", "copies", "first_id").join(rooted, "id", "left").select("set_key", "first_id", "copies", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("root", "id").alias("root"))
    firsts = found.groupBy("root").agg(F.min("first_id").alias("class_id"))
    return sketch, found.join(firsts, "root")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, threshold: float = THRESHOLD, trees: int = TREES, depth: int = DEPTH, recall: float = RECALL) -> DataFrame:
    """(doc_id, class_id, n_links) of every row: the least doc_id of those it hangs together with by links of at least the
    threshold, and how many other rows it has such a link with, copies counted each.

    Texts without words (null and empty ones too) have no links and are classes of their own; rows with equal or null ids
    stay apart (a class of null ids only has a null class_id); other columns are ignored; an empty table gives an empty
    result."""
    sketch, found = _classes(_source(docs, id_col, text_col), width, threshold, trees, depth, recall)
    out = sketch.select("doc_id", "set_key").join(found.select("set_key", "class_id", "n_links"), "set_key", "left")
    return out.select("doc_id", F.when(F.col("set_key").isNull(), F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, threshold: float = THRESHOLD, trees: int = TREES, depth: int = DEPTH, recall: float = RECALL) -> DataFrame:
    """The rows of docs, with all their columns, but only one of each class: that with the least id, then the least digest of
    its text.  Rows without words stay."""
    sketch, found = _classes(_source(docs, id_col, text_col), width, threshold, trees, depth, recall)
    rank = F.struct(F.col("doc_id").isNull(), "doc_id", "text_key")
    own = sketch.filter("set_key is not null").groupBy("set_key").agg(F.min(rank).alias("best"))
    chosen = own.join(found.select("set_key", "root"), "set_key").groupBy("root").agg(F.min("best").alias("best")).select(F.col("best.doc_id").alias("__id"), F.col("best.text_key").alias("__key"))
    wordless = sketch.filter("set_key is null").select(F.col("doc_id").alias("__id"), F.col("text_key").alias("__key"), F.lit(True).alias("__all")).distinct()
    marks = chosen.withColumn("__all", F.lit(False)).unionByName(wordless)
    # The rows travel as one column, so that theirs may have any names.
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.unhex(F.md5(F.coalesce(F.col(text_col), F.lit("")).cast("binary"))).alias("__text"), F.col(id_col).cast("long").alias("__doc"))
    kept = keyed.join(marks, (F.col("__text") == F.col("__key")) & F.col("__doc").eqNullSafe(F.col("__id")))
    again = kept.withColumn("__n", F.row_number().over(Window.partitionBy("__text", "__id").orderBy(F.lit(0))))
    return again.filter("__n = 1 or __all").select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
