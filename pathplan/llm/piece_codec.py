"""SentencePiece BPE by rounds of simultaneous merges on flat numpy arrays, and the way back from ids to text.

A text is escaped (spaces become U+2581, one is put in front) and cut where no piece of the vocabulary can cross: before
a U+2581 that follows another character.  What lies between two cuts is a word.  All words of a batch that the cache
doesn't know are merged together: one array holds their symbols, and each round finds every word's lowest pair rank and
merges its leftmost pair of that rank, in all words at once, then drops the words in which no pair is left.

Within one word further pairs of the same rank are merged in the same round only if the new piece is *calm*: no piece
that it is the start or the end of has an equal or lower rank.  Then nothing that the first merge makes possible could
come before the others, so the outcome is that of merging one by one.
"""

from __future__ import annotations

import heapq
import re
from functools import cached_property, lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, texts

SPACE = "▁"
NONE = np.int64(1) << 40
#: Longer words are merged with a heap: one merge a round would take as many rounds as such a word has symbols.
LONG_WORD = 400
WORD = re.compile(f"{SPACE}+[^{SPACE}]*|[^{SPACE}]+")


class PieceVocabulary:
    """Symbols, pair ranks and byte pieces of one model file.

    Symbols are numbered as pieces are; characters that occur only inside pieces, and any other character, get numbers
    above (a character c outside the vocabulary is ``universe + ord(c)``)."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        size = model.get_piece_size()
        self.size, self.eos, self.unk = size, model.eos_id(), model.unk_id()
        self.byte_ids = np.full(256, -1, np.int64)
        self.out: list[bytes] = [b""] * size
        normal: dict[str, int] = {}
        for i in range(size):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.byte_ids[int(piece[3:5], 16)] = i
                self.out[i] = bytes([int(piece[3:5], 16)])
            elif model.is_unused(i):
                raise ValueError("models with unused pieces are not supported")
            elif i == self.unk:
                self.out[i] = " ⁇ ".encode()
            elif not model.is_control(i):
                normal[piece] = i
                self.out[i] = piece.replace(SPACE, " ").encode()
        if (self.byte_ids < 0).any() or any(re.search(f"[^{SPACE}]{SPACE}", p) for p in normal):
            raise ValueError("a BPE model with byte fallback whose pieces begin at spaces is needed")
        for probe in ("a  b\n\tc", " é\U0001f600", "Ａ"):
            if model.decode(model.encode(probe)) != probe:
                raise ValueError("only models without normalisation are supported")
        self._link(model, normal)

    def _link(self, model, normal: dict[str, int]) -> None:
        scores = np.array([model.get_score(i) for i in normal.values()])
        ranks = dict(zip(normal, np.unique(-scores, return_inverse=True)[1].tolist(), strict=True))
        shared = np.bincount(list(ranks.values()))
        symbols = dict(normal)
        for piece in normal:
            for c in piece:
                symbols.setdefault(c, self.size + len(symbols))
        self.universe = max(symbols.values()) + 1
        self.chars = {c: i for c, i in symbols.items() if len(c) == 1}
        keys, merged, rank = [], [], []
        calm = np.ones(self.universe, bool)
        for piece, i in normal.items():
            if shared[ranks[piece]] > 1:
                calm[i] = False
            for cut in range(1, len(piece)):
                x, y = symbols.get(piece[:cut]), symbols.get(piece[cut:])
                if x is None or y is None:
                    continue
                keys.append(x * self.universe + y)
                merged.append(i)
                rank.append(ranks[piece])
                for part, symbol in ((piece[:cut], x), (piece[cut:], y)):
                    if ranks.get(part, -1) >= ranks[piece]:
                        calm[symbol] = False
        order = np.argsort(np.array(keys, np.int64))
        self.keys, self.merged, self.rank, self.calm = np.array(keys, np.int64)[order], np.array(merged, np.int64)[order], np.array(rank, np.int64)[order], calm
        self._fill_slots()
        self.letter = {i: c for c, i in self.chars.items() if i >= self.size}

    # -- pairs by open addressing, so that a look-up of many pairs is a few gathers

    SLOT_BITS = 20
    SPREAD = np.uint64(0x9E3779B97F4A7C15)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * self.SPREAD) >> np.uint64(64 - self.SLOT_BITS)).astype(np.int64)

    def _fill_slots(self) -> None:
        if len(self.keys) > 1 << self.SLOT_BITS - 1:
            raise ValueError("too many pairs")
        self.slots = np.full((1 << self.SLOT_BITS) + 64, -1, np.int64)
        self.slot_item = np.zeros(len(self.slots), np.int32)
        left, at = np.arange(len(self.keys)), self._slot(self.keys)
        while len(left):
            _, first = np.unique(at, return_index=True)
            first = first[self.slots[at[first]] < 0]
            self.slots[at[first]], self.slot_item[at[first]] = self.keys[left[first]], left[first]
            rest = self.slots[at] != self.keys[left]
            left, at = left[rest], at[rest] + 1

    def _look_up(self, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank (NONE without one) and merged symbol of pairs."""
        rank, target = np.full(len(x), NONE), np.zeros(len(x), np.int64)
        ask = np.flatnonzero((x < self.universe) & (y < self.universe))
        key = x[ask] * self.universe + y[ask]
        at = self._slot(key)
        while len(ask):
            there = self.slots[at]
            hit = there == key
            item = self.slot_item[at[hit]]
            rank[ask[hit]], target[ask[hit]] = self.rank[item], self.merged[item]
            on = (there >= 0) & ~hit
            ask, key, at = ask[on], key[on], at[on] + 1
        return rank, target

    @cached_property
    def pair(self) -> dict[int, tuple[int, int]]:
        return dict(zip(self.keys.tolist(), zip(self.rank.tolist(), self.merged.tolist(), strict=True), strict=True))

    # -- merging

    def merge(self, words: list[str]) -> list[bytes]:
        """Ids of each word, as the bytes of 32-bit integers."""
        done = [b""] * len(words)
        short = []
        for i, w in enumerate(words):
            if len(w) > LONG_WORD:
                done[i] = self._ids(self._merge_heap(self._symbols(w)))
            else:
                short.append(i)
        sym, cut = self._merge_rounds([words[i] for i in short])
        raw = sym.astype(np.int32).tobytes()
        ends = (cut * 4).tolist()
        for i, a, b in zip(short, ends, ends[1:], strict=False):
            done[i] = raw[a:b]
        for j in np.unique(np.searchsorted(cut, np.flatnonzero(sym >= self.size), side="right") - 1).tolist():
            done[short[j]] = self._ids(sym[cut[j] : cut[j + 1]].tolist())
        return done

    def _symbols(self, word: str) -> list[int]:
        get, far = self.chars.get, self.universe
        return [s if (s := get(c)) is not None else far + ord(c) for c in word]

    def _ids(self, symbols: list[int]) -> bytes:
        """Symbols outside the vocabulary become the pieces of their bytes."""
        out: list[int] = []
        for s in symbols:
            if s < self.size:
                out.append(s)
            else:
                letter = self.letter[s] if s < self.universe else chr(s - self.universe)
                out.extend(self.byte_ids[list(letter.encode())].tolist())
        return np.array(out, np.int32).tobytes()

    def _merge_rounds(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Symbols of all words behind one another, and where each word's begin (and the last one's end)."""
        if not words:
            return np.zeros(0, np.int64), np.zeros(1, np.int64)
        length = np.fromiter(map(len, words), np.int64, len(words))
        code = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32)
        letters, where = np.unique(code, return_inverse=True)
        sym = np.array(self._symbols("".join(map(chr, letters.tolist()))), np.int64)[where]
        owner = np.repeat(np.arange(len(words)), length)
        finished_sym, finished_owner = [], []
        rank, target = np.full(len(sym), NONE), np.zeros(len(sym), np.int64)
        changed = np.flatnonzero(owner[:-1] == owner[1:])
        while len(sym):
            n = len(sym)
            rank[changed], target[changed] = self._look_up(sym[changed], sym[changed + 1])
            start = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            size = np.diff(np.r_[start, n])
            lowest = np.repeat(np.minimum.reduceat(rank, start), size)
            over = lowest == NONE
            if over.any():
                finished_sym.append(sym[over])
                finished_owner.append(owner[over])
                live = ~over
                sym, owner, rank, target, lowest = sym[live], owner[live], rank[live], target[live], lowest[live]
                if not len(sym):
                    break
            pick = np.flatnonzero(rank == lowest)
            first = np.r_[True, owner[pick][1:] != owner[pick][:-1]]
            # In a row of overlapping pairs every second one is merged, from the left.
            run = np.r_[True, np.diff(pick) != 1] | first
            begin = np.maximum.accumulate(np.where(run, np.arange(len(pick)), 0))
            pick = pick[first | (self.calm[target[pick]] & ((np.arange(len(pick)) - begin) % 2 == 0))]
            sym[pick] = target[pick]
            keep = np.ones(len(sym), bool)
            keep[pick + 1] = False
            sym, owner, rank, target = sym[keep], owner[keep], rank[keep], target[keep]
            # Only the pairs on either side of a merged symbol are new.
            at = pick - np.arange(len(pick))
            rank[at] = NONE
            changed = np.concatenate([at[at > 0] - 1, at[at < len(sym) - 1]])
            changed = changed[owner[changed] == owner[changed + 1]]
        sym, owner = np.concatenate(finished_sym), np.concatenate(finished_owner)
        order = np.argsort(owner, kind="stable")
        return sym[order], np.searchsorted(owner[order], np.arange(len(words) + 1))

    def _merge_heap(self, sym: list[int]) -> list[int]:
        n, top, pair = len(sym), self.universe, self.pair
        before, after = list(range(-1, n - 1)), [*range(1, n), -1]
        heap: list[tuple[int, int, int, int]] = []

        def offer(a: int, b: int) -> None:
            if a >= 0 and b >= 0 and sym[a] < top and sym[b] < top and (found := pair.get(sym[a] * top + sym[b])):
                heapq.heappush(heap, (found[0], a, sym[a] * top + sym[b], b))

        for i in range(n - 1):
            offer(i, i + 1)
        while heap:
            _, a, key, b = heapq.heappop(heap)
            if sym[a] < 0 or after[a] != b or sym[a] * top + sym[b] != key:
                continue
            sym[a], sym[b], after[a] = pair[key][1], -1, after[b]
            if after[b] >= 0:
                before[after[b]] = a
            offer(before[a], a)
            offer(a, after[a])
        return [s for s in sym if s >= 0]


class PieceCodec:
    """Encoder and decoder of one worker, with two generations of cached words: when the younger one is full, it takes
    the place of the older, and words that are met again come back from there."""

    CACHE = 150_000

    def __init__(self, path: str):
        self.vocabulary = PieceVocabulary(path)
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    @staticmethod
    def words(text: str) -> list[str]:
        """Words with the escaped space before them left out where it is the only one."""
        if not text:
            return []
        parts = text.split(" ")
        if "" not in parts and SPACE not in text:
            return parts
        return [w[1:] if w[0] == SPACE and w[1:2] not in ("", SPACE) else f"{SPACE}{w}" if w[0] == SPACE else w for w in WORD.findall(SPACE + text.replace(" ", SPACE))]

    def encode(self, batch: list[str]) -> list[np.ndarray]:
        """Ids of each text, with the end id only (an empty text has that id alone)."""
        split = [self.words(t) for t in batch]
        if len(self.cache) > self.CACHE:
            self.cache, self.older = {}, self.cache
        missing = set(chain.from_iterable(split)).difference(self.cache)
        known = missing.intersection(self.older)
        self.cache.update(zip(known, map(self.older.__getitem__, known), strict=True))
        new = list(missing.difference(known))
        # A word that starts with SPACE stands for itself after one more; all others lost one.
        self.cache.update(zip(new, self.vocabulary.merge([w[1:] if w[0] == SPACE else SPACE + w for w in new]), strict=True))
        get, end = self.cache.__getitem__, np.int32(self.vocabulary.eos).tobytes()
        return [np.frombuffer(b"".join([*map(get, words), end]), np.int32) for words in split]

    def decode(self, ids: np.ndarray) -> str:
        found = self.out[ids].tolist()
        raw = b"".join(found)
        first = next((x for x in found if x), b"")
        if first[:1] == b" " and first != b" \xe2\x81\x87 ":
            raw = raw[1:]
        return raw.decode("utf-8", "replace")

    @cached_property
    def out(self) -> np.ndarray:
        table = np.empty(self.vocabulary.size, object)
        table[:] = self.vocabulary.out
        return table


@lru_cache(maxsize=2)
def codec_of(path: str) -> PieceCodec:
    """One codec for all tasks of a worker, so that its cache of words stays."""
    return PieceCodec(path)


def _lists(found: list[np.ndarray]) -> pa.ListArray:
    offsets = np.r_[0, np.cumsum(np.fromiter(map(len, found), np.int64, len(found)))].astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(found)))


def encode_pieces(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids array<int>): each whole text as the library encodes it, with an end id.

    A null text counts as empty, an empty text gives the end id alone, rows with equal or null ids stay apart, other
    columns are ignored; an empty table gives an empty result."""

    def kernel():
        codec = codec_of(model_path)

        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([part.column("doc_id"), _lists(codec.encode(part.column("text").to_pylist()))], ["doc_id", "ids"])

        return each

    return arrow_map(texts(docs, id_col, text_col), "text", kernel, "doc_id long, ids array<int>")


def decode_pieces(encoded: DataFrame, model_path: str) -> DataFrame:
    """(doc_id, ids, text) for rows of (doc_id, ids): the text that the library's decode gives."""

    def run(batches):
        codec = codec_of(model_path)
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                part = batch.slice(start, 512)
                text = [codec.decode(np.array(ids or [], np.int32)) for ids in part.column("ids").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("ids"), pa.array(text, pa.string())], ["doc_id", "ids", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, ids array<int>, text string")


def round_trip(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids, text): what encode_pieces and decode_pieces give one after the other, in one pass."""

    def kernel():
        codec = codec_of(model_path)

        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            ids = codec.encode(part.column("text").to_pylist())
            return pa.RecordBatch.from_arrays([part.column("doc_id"), _lists(ids), pa.array(map(codec.decode, ids), pa.string())], ["doc_id", "ids", "text"])

        return each

    return arrow_map(texts(docs, id_col, text_col), "text", kernel, "doc_id long, ids array<int>, text string")


def digest(coded: DataFrame, keep_ids: bool = False) -> DataFrame:
    """Digest columns of (doc_id, ids, text), and the ids themselves if asked."""
    return coded.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), " ").cast("binary"), 256).alias("ids_sha256"),
        F.sha2(F.col("text").cast("binary"), 256).alias("decoded_sha256"),
        *(["ids"] if keep_ids else []),
    )
