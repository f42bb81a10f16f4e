"""Byte strings of at least a given length that occur more than once, by enhanced suffix arrays.

Candidates.  A text's windows of ``least`` bytes are cut into runs with the same lowest gram hash; equal windows have the
same lowest gram, so only runs that share theirs with another (or hold it twice) can have repeats.  Which these are is told
by one aggregate over all texts, the least and greatest place of each gram.

Groups.  The stretches of text under such runs are gathered by gram.  The suffixes of a group that start a repeated window
form an enhanced suffix array: sorted suffixes, the lengths of the prefixes that neighbours share, and the bytes before
them.  A scan with a stack walks the tree of common-prefix intervals; an interval whose suffixes have different bytes before
them can't be extended to the left, so it is a maximal repeat, and all its suffixes are its occurrences.  Suffixes that
can be extended to the left alike are left out beforehand: a longer repeat holds them.

Texts that are equal count as one text, all of whose windows are repeated.  Grams of very many stretches (a passage that a
good part of all texts share) are settled by aggregates over window digests instead of by gathering them.

Passages.  The same steps run on words in place of bytes, in the same pass: a text is then a sequence of 64-bit word hashes,
a window has ``words`` of them, and only what stands in two different documents counts.  The lowest bit of a gram tells
which of the two it belongs to.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.joins import unique_join
from ..storage import release, saved
from .common import arrow_map

LEAST = 400
GRAM = 64
#: Words of a passage that counts where it stands in two documents, and of a gram of words.
WORDS = 51
WORD_GRAM = 8
#: Bytes of a word's hash.
WORD = 8
#: Most windows that are looked at at once.
CHUNK = 1 << 20
#: Grams of more stretches, or more bytes of them, are not gathered.
HOT_STRETCHES = 2_000
HOT_BYTES = 8 << 20
SLICE = 1 << 20
GATHER = 1 << 20
BASE = np.uint64(0x9E3779B97F4A7C15)
#: Of a set of suffixes: not all have the same byte before them.
MIXED = -1
BASE2 = np.uint64(0xC2B2AE3D27D4EB4F)


def rolling(flat: np.ndarray, size: int, base: np.uint64 = BASE) -> np.ndarray:
    """Hash of the ``size`` values from each place on (modulo 2**64); as many as there are such places."""
    n = len(flat) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        power, at, one = np.uint64(base), 0, flat.astype(np.uint64) + np.uint64(1)
        total, scale = np.zeros(n, np.uint64), np.uint64(1)
        width, block = 1, one * np.uint64(0xD6E8FEB86659FD93)
        while True:
            if size & width:
                total += scale * block[at : at + n]
                at += width
                scale *= power
            width *= 2
            if width > size:
                break
            block = block[: len(block) - width // 2] + power * block[width // 2 :]
            power *= power
    return total


def _mixed(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        return x ^ (x >> np.uint64(29))


def _sliding(x: np.ndarray, width: int, pick) -> np.ndarray:
    """pick (minimum or maximum) over each ``width`` values in a row."""
    done = 1
    y = x
    while done * 2 <= width:
        y = pick(y[: len(y) - done], y[done:])
        done *= 2
    rest = width - done
    return pick(y[: len(y) - rest], y[rest:]) if rest else y


SPACE = np.zeros(256, bool)
SPACE[list(b" \t\n\v\f\r")] = True


def _word_hashes(joined: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(start, hash) of each word, which is what white space of ASCII separates."""
    flat = np.frombuffer(joined, np.uint8)
    gap = SPACE[flat]
    solid = np.flatnonzero(~gap)
    first = np.flatnonzero(np.r_[True, np.diff(solid) > 1]) if len(solid) else solid
    if not len(solid):
        return solid, np.zeros(0, np.uint64)
    inside = np.arange(len(solid)) - np.repeat(first, np.diff(np.r_[first, len(solid)]))
    with np.errstate(over="ignore"):
        power = np.cumprod(np.r_[np.uint64(1), np.full(int(inside.max()), BASE2)])
        value = (flat[solid].astype(np.uint64) + np.uint64(1)) * power[inside]
        return solid[first], _mixed(np.add.reduceat(value, first))


def word_symbols(texts: list[bytes]) -> list[np.ndarray]:
    """The word hashes of each text; long texts are cut at white space and taken piece by piece."""
    pieces, owner = [], []
    for i, text in enumerate(texts):
        at = 0
        while len(text) - at > CHUNK:
            cut = at + CHUNK
            while cut < len(text) and not SPACE[text[cut]]:
                cut += 1
            pieces.append(text[at:cut])
            owner.append(i)
            at = cut
        pieces.append(text[at:] if at else text)
        owner.append(i)
    out: list[list[np.ndarray]] = [[] for _ in texts]
    first = 0
    while first < len(pieces):
        last, size = first, 0
        while last < len(pieces) and (last == first or size + len(pieces[last]) <= CHUNK):
            size += len(pieces[last]) + 1
            last += 1
        taken = pieces[first:last]
        start, hashes = _word_hashes(b"\n".join(taken))
        edge = np.cumsum([0, *(len(t) + 1 for t in taken)])
        for k, (a, b) in enumerate(zip(np.searchsorted(start, edge[:-1]).tolist(), np.searchsorted(start, edge[1:]).tolist(), strict=True)):
            out[owner[first + k]].append(hashes[a:b])
        first = last
    return [x[0] if len(x) == 1 else np.concatenate(x) for x in out]


class Runs:
    """The runs of windows with the same lowest gram in each of some texts, which are bytes or arrays of symbols.  A long text
    is taken in chunks of windows; a window's lowest gram doesn't depend on them, so a run that they cut is two runs."""

    def __init__(self, texts: list, least: int = LEAST, gram: int = GRAM):
        symbols = [np.frombuffer(t, np.uint8) if isinstance(t, bytes) else t for t in texts]
        chunks = [(i, at, s[at : at + CHUNK + least - 1]) for i, s in enumerate(symbols) for at in range(0, len(s) - least + 1, CHUNK)]
        found, held, size = [], [], 0
        for chunk in chunks:
            if held and size + len(chunk[2]) > 2 * CHUNK:
                found.append(self._find(held, least, gram))
                held, size = [], 0
            held.append(chunk)
            size += len(chunk[2])
        if held:
            found.append(self._find(held, least, gram))
        none = np.zeros(0, np.int64)
        self.text, self.start, self.stop, self.hash, self.twice = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (none, none, none, none.astype(np.uint64), none.astype(bool))

    @staticmethod
    def _find(chunks: list[tuple[int, int, np.ndarray]], least: int, gram: int) -> tuple[np.ndarray, ...]:
        size = np.array([len(c[2]) for c in chunks], np.int64)
        begin = np.r_[0, np.cumsum(size)[:-1]].astype(np.int64)
        text, offset = np.array([c[0] for c in chunks]), np.array([c[1] for c in chunks], np.int64)
        wide = least - gram + 1
        grams = _mixed(rolling(np.concatenate([c[2] for c in chunks]), gram))
        lowest = _sliding(grams, wide, np.minimum)
        n = len(lowest)
        owner = np.repeat(np.arange(len(chunks)), size)
        inside = owner[:n] == owner[least - 1 : least - 1 + n]
        edge = np.flatnonzero(inside & np.r_[True, (lowest[1:] != lowest[:-1]) | (owner[1:n] != owner[: n - 1])])
        # A run ends before the next one, or at its chunk's last window.
        part = owner[edge]
        stop = np.minimum(np.r_[edge[1:], n] - 1, begin[part] + size[part] - least)
        # Places of lowest grams: those that reach the highest of the lowest grams of the windows around them.
        held = np.where(inside, lowest, np.uint64(0))
        around = _sliding(np.r_[np.zeros(wide - 1, np.uint64), held, np.zeros(wide - 1, np.uint64)], wide, np.maximum)
        place = np.flatnonzero(around[: len(grams)] == grams)
        seen = np.stack([owner[place].astype(np.uint64), grams[place]], axis=1)
        kinds, count = np.unique(seen, axis=0, return_counts=True) if len(seen) else (seen, np.zeros(0, np.int64))
        again = kinds[count > 1]
        hashes = lowest[edge]
        twice = np.isin(hashes, again[:, 1]) if len(again) else np.zeros(len(edge), bool)
        shift = offset[part] - begin[part]
        return text[part], edge + shift, stop + shift, hashes, twice


def shared_prefix(a: bytes, b: bytes) -> int:
    """Length of the longest prefix of both."""
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    low = 0
    while n - low > 1:
        mid = (low + n) // 2
        if a[low:mid] == b[low:mid]:
            low = mid
        else:
            n = mid
    return low


def repeat_intervals(lcp: list[int], left: list[int], least: int, whose: list[int] | None = None) -> Iterator[tuple[int, int, int, list[int]]]:
    """(length, first, last, fresh) of each maximal repeat of a suffix array, longer ones before those they lie in.

    lcp[i] is the prefix that suffixes i and i + 1 share.  left[i] is the byte before suffix i, negative where there is
    none.  fresh lists the suffixes of the repeat that no longer one has.  The stack holds the open intervals: length, first
    suffix, the byte before all of its suffixes so far (MIXED once they differ), and those that are fresh.

    With whose, the document of each suffix, only repeats that stand in two documents are told."""
    stack: list[tuple[int, int, list[int], list[int]]] = []
    for i, length in enumerate([*lcp, 0]):
        first, byte, loose = i, left[i] if left[i] >= 0 else MIXED, [i]
        doc = MIXED if whose is None else whose[i]
        while stack and stack[-1][0] > length:
            size, first, seen, fresh = stack.pop()
            byte, doc = byte if seen[0] == byte else MIXED, doc if seen[1] == doc else MIXED
            if len(fresh) < len(loose):
                fresh, loose = loose, fresh
            fresh += loose
            loose = fresh
            if byte == doc == MIXED:
                yield size, first, i, fresh
                loose = []
        if stack and stack[-1][0] == length:
            seen = stack[-1][2]
            seen[:] = seen[0] if seen[0] == byte else MIXED, seen[1] if seen[1] == doc else MIXED
            stack[-1][3].extend(loose)
        elif length >= least:
            stack.append((length, first, [byte, doc], loose))


class SuffixGroups:
    """Enhanced suffix arrays of those suffixes of some stretches whose first ``least`` symbols occur again, one array for each
    such beginning; but only where they can't all be extended to the left alike.  A symbol has ``unit`` bytes; places and
    lengths count symbols."""

    #: Beginnings with so many suffixes are sorted by comparing slices in place, others by copies of the suffixes.
    COPIED_BYTES = 16 << 20

    def __init__(self, texts: list[bytes], least: int, unit: int = 1):
        self.texts, self.least, self.unit = texts, least, unit
        size = np.array([len(t) // unit for t in texts], np.int64)
        self.begin = np.r_[0, np.cumsum(size)[:-1]].astype(np.int64)
        self.flat = np.frombuffer(b"".join(texts), np.uint8 if unit == 1 else np.uint64)
        self.owner = np.repeat(np.arange(len(texts)), size)

    def arrays(self) -> Iterator[tuple[list[tuple[int, int]], list[int], list[int]]]:
        """(suffixes in order as (text, place), shared prefixes, symbols before)."""
        hashes, least, owner = rolling(self.flat, self.least), self.least, self.owner
        n = len(hashes)
        place = np.flatnonzero(owner[:n] == owner[least - 1 : least - 1 + n]) if n else np.zeros(0, np.int64)
        if not len(place):
            return
        key = hashes[place]
        order = np.argsort(key, kind="stable")
        place, key = place[order], key[order]
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        count = np.diff(np.r_[first, len(key)])
        symbol = self.flat[np.maximum(place - 1, 0)]
        before = np.where(place == self.begin[owner[place]], MIXED, (symbol if self.unit == 1 else symbol >> np.uint64(1)).astype(np.int64))
        low, high = np.minimum.reduceat(before, first), np.maximum.reduceat(before, first)
        told = (count > 1) & ((low != high) | (low < 0))
        for a, m in zip(first[told].tolist(), count[told].tolist(), strict=True):
            whose = owner[place[a : a + m]]
            where = list(zip(whose.tolist(), (place[a : a + m] - self.begin[whose]).tolist(), strict=True))
            left = before[a : a + m].tolist()
            rank = self._sorted(where)
            lcp = [shared_prefix(self._suffix(where[x]), self._suffix(where[y])) // self.unit for x, y in zip(rank, rank[1:], strict=False)]
            yield [where[x] for x in rank], lcp, [left[x] for x in rank]

    def _suffix(self, at: tuple[int, int]) -> bytes:
        return self.texts[at[0]][at[1] * self.unit :]

    def _sorted(self, where: list[tuple[int, int]]) -> list[int]:
        if sum(len(self.texts[t]) - p * self.unit for t, p in where) <= self.COPIED_BYTES:
            suffixes = [self._suffix(at) for at in where]
            return sorted(range(len(where)), key=suffixes.__getitem__)
        from functools import cmp_to_key

        def order(x: int, y: int) -> int:
            a, b = self._suffix(where[x]), self._suffix(where[y])
            return (a > b) - (a < b)

        return sorted(range(len(where)), key=cmp_to_key(order))


def maximal_repeats(texts: list[bytes], least: int) -> list[tuple[int, list[tuple[int, int]]]]:
    """(length, occurrences (text, place)) of every maximal repeat of at least ``least`` bytes of stretches in memory."""
    return [(n, suffixes[first : last + 1]) for suffixes, lcp, left in SuffixGroups(texts, least).arrays() for n, first, last, _ in repeat_intervals(lcp, left, least)]


def covered(texts: list[bytes], least: int, unit: int = 1, docs: list[int] | None = None) -> dict[int, list[tuple[int, int]]]:
    """Of each text, the merged (start, end) of all occurrences of maximal repeats; a suffix counts with its longest.  With
    docs, the document of each text, only repeats that stand in two documents."""
    spans: dict[int, list[tuple[int, int]]] = {}
    for suffixes, lcp, left in SuffixGroups(texts, least, unit).arrays():
        for length, _, _, fresh in repeat_intervals(lcp, left, least, None if docs is None else [docs[t] for t, _ in suffixes]):
            for x in fresh:
                text, at = suffixes[x]
                spans.setdefault(text, []).append((at, at + length))
    return {t: merge_spans(s) for t, s in spans.items()}


def merge_spans(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            if b > out[-1][1]:
                out[-1] = out[-1][0], b
        else:
            out.append((a, b))
    return out


def _own(keys: list[bytes]) -> np.ndarray:
    return np.array([int.from_bytes(k[:8], "little") for k in keys], np.uint64)


def _ids(own: np.ndarray, text: np.ndarray, start: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return _mixed(own[text] + (start.astype(np.uint64) + np.uint64(1)) * BASE)


def _both_runs(texts: list[bytes], least: int, words: int) -> Iterator[tuple[Runs, np.ndarray, bool]]:
    """Runs of bytes and of words, the grams with their mark, and whether they are of words."""
    for runs, mark in ((Runs(texts, least, min(GRAM, least)), 0), (Runs(word_symbols(texts), words, min(WORD_GRAM, words)), 1)):
        yield runs, (runs.hash & ~np.uint64(1)) | np.uint64(mark), bool(mark)


def _gram_places(docs: DataFrame, least: int, words: int) -> DataFrame:
    """(gram, place, size): each run's lowest gram, a number for where it is and its stretch's bytes; two numbers for runs of
    bytes that hold their gram twice.  Runs of words in one text have the same place."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            own, columns = _own(part.column("text_key").to_pylist()), []
            for runs, gram, of_words in _both_runs(part.column("text").to_pylist(), least, words):
                place = own[runs.text] if of_words else _ids(own, runs.text, runs.start)
                again = np.flatnonzero(runs.twice) if not of_words else np.zeros(0, np.int64)
                size = (runs.stop - runs.start + (words if of_words else least)) * (WORD if of_words else 1)
                columns.append((np.r_[gram, gram[again]].view(np.int64), np.r_[place, ~place[again]].view(np.int64), np.r_[size, np.zeros(len(again), np.int64)]))
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*columns, strict=True)], ["gram", "place", "size"])

        return each

    return arrow_map(docs, "text", kernel, "gram long, place long, size long", SLICE)


def _run_rows(texts: DataFrame, least: int, words: int) -> DataFrame:
    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            found = [(gram, runs.text, runs.start, runs.stop) for runs, gram, _ in _both_runs(part.column("text").to_pylist(), least, words)]
            gram, text, start, stop = (np.concatenate(c) for c in zip(*found, strict=True))
            keys = part.column("text_key").take(pa.array(text))
            return pa.RecordBatch.from_arrays([pa.array(gram.view(np.int64)), keys, pa.array(start.astype(np.int32)), pa.array(stop.astype(np.int32))], ["gram", "text_key", "start", "stop"])

        return each

    return arrow_map(texts, "text", kernel, "gram long, text_key binary, start int, stop int", SLICE)


STRETCH = "gram long, text_key binary, start int, stretch binary"


def _stretches(texts: DataFrame, least: int, words: int) -> DataFrame:
    """The bytes or words (joined by spaces) under each run listed in the column runs (gram, start, stop), at most ``least`` windows in a
    row: a text that repeats itself all over makes one long run, whose suffixes would each be as long."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            rows = []
            for key, text, runs in zip(*(part.column(c).to_pylist() for c in ("text_key", "text", "runs")), strict=True):
                split = text.split() if any(r["gram"] & 1 for r in runs) else []
                for r in runs:
                    size = words if r["gram"] & 1 else least
                    for at in range(r["start"], r["stop"] + 1, size):
                        end = min(at + 2 * size - 1, r["stop"] + size)
                        rows.append((r["gram"], key, at, b" ".join(split[at:end]) if r["gram"] & 1 else text[at:end]))
            kinds = (pa.int64(), pa.binary(), pa.int32(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], ["gram", "text_key", "start", "stretch"])

        return each

    return arrow_map(texts, "text", kernel, STRETCH, SLICE)


SPANS = "text_key binary, start int, end int, of_words boolean"


def _gathered_spans(stretches: DataFrame, least: int, words: int) -> DataFrame:
    """Repeated spans of stretches that lie sorted by gram; whole groups are taken together until they fill a buffer."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, last = 0, None

        def settle() -> pa.RecordBatch:
            rows = []
            for of_words in (False, True):
                own = [h for h in held if (h[0] & 1) == of_words]
                if own:
                    name = {k: i for i, k in enumerate(dict.fromkeys(h[1] for h in own))}
                    told = [h[3] for h in own]
                    spans = covered([w.tobytes() for w in word_symbols(told)], words, WORD, [name[h[1]] for h in own]) if of_words else covered(told, least)
                    rows += [(own[i][1], own[i][2] + a, own[i][2] + b, of_words) for i, found in spans.items() for a, b in found]
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.binary(), pa.int32(), pa.int32(), pa.bool_()))], ["text_key", "start", "end", "of_words"])

        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("gram", "text_key", "start", "stretch")), strict=True):
                if row[0] != last and size > GATHER:
                    yield settle()
                    held, size = [], 0
                held.append(row)
                size += len(row[3])
                last = row[0]
        if held:
            yield settle()

    return stretches.mapInArrow(run, SPANS)


def _counted_spans(stretches: DataFrame, rows: int, least: int, words: int) -> DataFrame:
    """Repeated spans of stretches of hot grams: each window's digest, the least and greatest place of each (of words: text),
    and back.  Windows of a passage that very many texts have are dealt over many tasks on their way back.  There are
    ``rows`` windows at most."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            grams, raw, columns = part.column("gram").to_numpy(), part.column("stretch").to_pylist(), []
            own, begin = _own(part.column("text_key").to_pylist()), part.column("start").to_numpy()
            for of_words, wide in ((False, least), (True, words)):
                mine = np.flatnonzero((grams & 1) == of_words)
                told = [raw[i] for i in mine]
                symbols = word_symbols(told) if of_words else [np.frombuffer(t, np.uint8) for t in told]
                size = np.array([len(x) for x in symbols], np.int64)
                flat = np.concatenate(symbols) if symbols else np.zeros(0, np.uint64)
                owner = np.repeat(np.arange(len(mine)), size)
                n = max(0, len(flat) - wide + 1)
                at = np.flatnonzero(owner[:n] == owner[wide - 1 : wide - 1 + n])
                whose = owner[at]
                row = mine[whose]
                start = at - np.r_[0, np.cumsum(size)[:-1]].astype(np.int64)[whose] + begin[row]
                one, two = (rolling(flat, wide, b)[at].view(np.int64) for b in (BASE, BASE2))
                place = (own[row] if of_words else _ids(own, row, start)).view(np.int64)
                columns.append((one & ~1 | of_words, two, place, row, start.astype(np.int32), np.full(len(at), of_words)))
            one, two, place, row, start, of_words = (np.concatenate(c) for c in zip(*columns, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(one), pa.array(two), pa.array(place), part.column("text_key").take(pa.array(row)), pa.array(start), pa.array(of_words)], ["one", "two", "place", "text_key", "start", "of_words"])

        return each

    windows = arrow_map(stretches, "stretch", kernel, "one long, two long, place long, text_key binary, start int, of_words boolean", 1 << 17)
    again = windows.groupBy("one", "two").agg(F.min("place").alias("a"), F.max("place").alias("b"), F.count(F.lit(1)).alias("n")).filter("a <> b").select("one", "two", "n")
    met = unique_join(windows, again, ["one", "two"], "n", rows, ["place", "start"])
    return met.select("text_key", "start", (F.col("start") + F.when(F.col("of_words"), words).otherwise(least)).cast("int").alias("end"), "of_words")


def repeated_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = LEAST, words: int = WORDS) -> tuple[DataFrame, DataFrame]:
    """(doc_id, text_key) of every row, and (text_key, text, copies, spans) of every different text: its bytes, its rows, and
    the (start, end, of_words) of all strings of ``least`` bytes that start anywhere else too, in the same text or another,
    and of all passages of ``words`` words that another document has too (these places count words).

    A null text counts as empty; shorter texts have no spans; a text that occurs more than once is covered whole by its own
    bytes; rows with equal or null ids stay apart; other columns are ignored; empty tables give empty results."""
    text = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.unhex(F.md5(text)).alias("text_key"), text.alias("text"))
    grams = _gram_places(rows.select("text_key", "text"), least, words).groupBy("gram").agg(F.min("place").alias("a"), F.max("place").alias("b"), F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes"))
    repeated = saved(grams.filter("a <> b").select("gram", "bytes", ((F.col("n") > HOT_STRETCHES) | (F.col("bytes") > HOT_BYTES)).alias("hot")))
    release(docs.sparkSession)
    hot_bytes = repeated.filter("hot").agg(F.sum("bytes")).first()[0]
    # All uses of texts take all its columns, and the filter that inner joins would add: then its shuffle is done once and
    # read again.
    texts = rows.filter("text_key is not null").groupBy("text_key").agg(F.first("text").alias("text"), F.count(F.lit(1)).alias("copies"))
    listed = _run_rows(texts, least, words).join(repeated.select("gram", "hot"), "gram")

    def stretches(runs: DataFrame) -> DataFrame:
        by_text = runs.groupBy("text_key").agg(F.collect_list(F.struct("gram", "start", "stop")).alias("runs"))
        return _stretches(texts.join(by_text, "text_key"), least, words)

    spans = _gathered_spans(stretches(listed.filter("not hot")).repartition("gram").sortWithinPartitions("gram"), least, words)
    if hot_bytes:
        # One exchange, which all uses of the windows read.
        spans = spans.unionByName(_counted_spans(stretches(listed.filter("hot")).repartition("text_key", "start"), hot_bytes, least, words))
    by_text = spans.groupBy("text_key").agg(F.collect_list(F.struct("start", "end", "of_words")).alias("spans"))
    none = F.array().cast("array<struct<start:int,end:int,of_words:boolean>>")
    return rows.select("doc_id", "text_key"), texts.join(by_text, "text_key", "left").select("text_key", "text", "copies", F.coalesce("spans", none).alias("spans"))


def cut_spans(texts: DataFrame, least: int = LEAST, words: int = WORDS) -> DataFrame:
    """(text_key, n_bytes, spans, kept, n_passages, passage_words) of rows (text_key, text, copies, spans): merged spans of
    repeated bytes, the bytes outside them, and the merged passages that another document has and their words.  Of a text
    with copies everything is repeated that is long enough."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            merged, kept, passages, in_passages = [], [], [], []
            for text, copies, spans in zip(*(part.column(c).to_pylist() for c in ("text", "copies", "spans")), strict=True):
                found = merge_spans([(s["start"], s["end"]) for s in spans if not s["of_words"]])
                told = merge_spans([(s["start"], s["end"]) for s in spans if s["of_words"]])
                if copies > 1:
                    found = [(0, len(text))] if len(text) >= least else []
                    n = len(text.split())
                    told = [(0, n)] if n >= words else []
                merged.append([{"start": a, "end": b} for a, b in found])
                kept.append(b"".join(text[a:b] for a, b in zip([0, *(b for _, b in found)], [*(a for a, _ in found), len(text)], strict=True)) if found else text)
                passages.append(len(told))
                in_passages.append(sum(b - a for a, b in told))
            size = pa.array([len(t) for t in part.column("text").to_pylist()], pa.int64())
            kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
            return pa.RecordBatch.from_arrays([part.column("text_key"), size, pa.array(merged, kind), pa.array(kept, pa.binary()), pa.array(passages, pa.int64()), pa.array(in_passages, pa.int64())], ["text_key", "n_bytes", "spans", "kept", "n_passages", "passage_words"])

        return each

    return arrow_map(texts, "text", kernel, "text_key binary, n_bytes long, spans array<struct<start:int,end:int>>, kept binary, n_passages long, passage_words long", SLICE)


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = LEAST, words: int = WORDS) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_passages, passage_words) of every row; see repeated_spans for odd
    rows.  The last two tell of passages of at least ``words`` words that another document has too, removed or not: a
    passage of that many short words may have fewer than ``least`` bytes."""
    rows, texts = repeated_spans(docs, id_col, text_col, least, words)
    cut = cut_spans(texts, least, words).select("text_key", "n_bytes", (F.col("n_bytes") - F.length("kept")).cast("long").alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"), "n_passages", "passage_words")
    return rows.join(cut, "text_key").drop("text_key")
