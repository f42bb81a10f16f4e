"""Quality of texts by a generalised additive model with pairwise interactions.

Each feature has a table of values over its bins.  Shallow trees over the bins, each fitted to the gradient of the logistic
loss, are added to the tables feature by feature, round by round, so no feature is favoured.  The pairs whose residual a
four-way split explains best get tables over two features in the same way.  A score is the logistic of a sum of look-ups.

Features come from the text alone.  The model is fitted on the driver on at most ``train_rows`` labelled rows, those with
the lowest hash of their id; everything else is scored.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, texts

#: The bound of the sample that a model is fitted on.
TRAIN_ROWS = 20_000
THRESHOLD = 0.3

FEATURES = (
    "log_bytes", "log_words", "word_length", "longest_word", "distinct_words", "distinct_pairs", "repeated_next", "symbols", "marks",
    "digits", "capitals", "capital_words", "line_words", "distinct_lines", "spaces", "beyond_ascii", "controls", "stops", "short_words",
)

_BYTE = np.arange(256)
_CLASSES = np.stack([
    np.isin(_BYTE, list(b"#$%&*+/<=>@\\^_`{|}~[]")), np.isin(_BYTE, list(b"!\"'(),-.:;?")), (_BYTE >= 48) & (_BYTE < 58), (_BYTE >= 65) & (_BYTE < 91),
    _BYTE == 32, _BYTE > 127, (_BYTE < 32) & (_BYTE != 10), np.isin(_BYTE, list(b".?")), (_BYTE >= 97) & (_BYTE < 123),
]).astype(np.float64).T


def features(text: str) -> list[float]:
    """One row of FEATURES; an empty text gives finite values too."""
    raw = text.encode()
    symbols, marks, digits, upper, spaces, beyond, controls, stops, lower = (np.bincount(np.frombuffer(raw, np.uint8), minlength=256) @ _CLASSES).tolist()
    words = text.split()
    n, size = max(1, len(words)), max(1, len(raw))
    lengths = list(map(len, words))
    lines = text.split("\n")
    after = words[1:]
    return [
        np.log2(1 + len(raw)), np.log2(1 + len(words)), sum(lengths) / n, max(lengths, default=0), len(set(words)) / n, len(set(zip(words, after, strict=False))) / n,
        sum(map(eq, words, after)) / n, symbols / size, marks / size, digits / size, upper / max(1, upper + lower), sum(map(str.isupper, words)) / n,
        len(words) / len(lines), len(set(lines)) / len(lines), spaces / size, beyond / size, controls / size, stops / n, sum(x < 3 for x in lengths) / n,
    ]


def _cut(g: np.ndarray, h: np.ndarray, least: float) -> int:
    """The best place to cut a row of bins in two, 0 if none is allowed or gains."""
    gl, hl = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    gr, hr = g.sum() - gl, h.sum() - hl
    gain = np.where((hl >= least) & (hr >= least), gl**2 / (hl + 1) + gr**2 / (hr + 1) - g.sum() ** 2 / (h.sum() + 1), -1.0)
    return int(gain.argmax()) + 1 if len(gain) and gain.max() > 1e-9 else 0


def shallow_tree(g: np.ndarray, h: np.ndarray, depth: int = 2, least: float = 4.0) -> np.ndarray:
    """A tree over ordered bins: its value for each bin."""
    at = _cut(g, h, least) if depth else 0
    if not at:
        return np.full(len(g), g.sum() / (h.sum() + 1))
    return np.concatenate([shallow_tree(g[:at], h[:at], depth - 1, least), shallow_tree(g[at:], h[at:], depth - 1, least)])


def four_way(g: np.ndarray, h: np.ndarray, least: float = 4.0) -> tuple[float, np.ndarray]:
    """The best cut of a grid of bins in both directions: its gain, and its value for each cell."""
    cg, ch = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)
    parts_g, parts_h = [], []
    for c, out in ((cg, parts_g), (ch, parts_h)):
        a, right, below = c[:-1, :-1], c[:-1, -1:], c[-1:, :-1]
        out += [a, right - a, below - a, c[-1, -1] - right - below + a]
    gain = sum(x**2 / (y + 1) for x, y in zip(parts_g, parts_h, strict=True))
    gain = np.where(np.minimum.reduce(parts_h) >= least, gain, -1.0)
    if not gain.size or gain.max() <= 0:
        return 0.0, np.zeros_like(g)
    i, j = np.unravel_index(int(gain.argmax()), gain.shape)
    a, b, c, d = (x[i, j] / (y[i, j] + 1) for x, y in zip(parts_g, parts_h, strict=True))
    value = np.empty_like(g)
    value[: i + 1, : j + 1], value[: i + 1, j + 1 :], value[i + 1 :, : j + 1], value[i + 1 :, j + 1 :] = a, b, c, d
    return float(gain.max()), value


@dataclass
class AdditiveModel:
    """Look-up tables; ``base`` is the score of everything before any table."""

    base: float = 0.0
    edges: list[np.ndarray] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)

    def raw(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.base)
        for f, (edge, table) in enumerate(zip(self.edges, self.tables, strict=True)):
            total += table[np.searchsorted(edge, x[:, f], side="right")]
        for i, j, edge_i, edge_j, table in self.pairs:
            total += table[np.searchsorted(edge_i, x[:, i], side="right"), np.searchsorted(edge_j, x[:, j], side="right")]
        return total

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.raw(x), -40, 40)))


def _edges(column: np.ndarray, bins: int) -> np.ndarray:
    return np.unique(np.quantile(column, np.arange(1, bins) / bins, method="higher"))


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 200, pair_rounds: int = 80, n_pairs: int = 6, rate: float = 0.1, bins: int = 48, pair_bins: int = 12) -> AdditiveModel:
    """A model of rows x with labels y (0 or 1).  Without rows, or with one label only, its scores are that label's share."""
    share = (y.sum() + 0.5) / (len(y) + 1)
    model = AdditiveModel(float(np.log(share / (1 - share))))
    if not len(y) or y.min() == y.max():
        return model
    model.edges = [_edges(c, bins) for c in x.T]
    model.tables = [np.zeros(len(e) + 1) for e in model.edges]
    at = [np.searchsorted(e, c, side="right") for e, c in zip(model.edges, x.T, strict=True)]
    total = np.full(len(y), model.base)

    def slopes() -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-total))
        return y - p, p * (1 - p)

    for _ in range(rounds):
        for f, table in enumerate(model.tables):
            g, h = slopes()
            step = rate * shallow_tree(np.bincount(at[f], g, len(table)), np.bincount(at[f], h, len(table)))
            table += step
            total += step[at[f]]

    coarse = [_edges(c, pair_bins) for c in x.T]
    near = [np.searchsorted(e, c, side="right") for e, c in zip(coarse, x.T, strict=True)]

    def grid(i: int, j: int, w: np.ndarray) -> np.ndarray:
        shape = len(coarse[i]) + 1, len(coarse[j]) + 1
        return np.bincount(near[i] * shape[1] + near[j], w, shape[0] * shape[1]).reshape(shape)

    g, h = slopes()
    gains = sorted(((four_way(grid(i, j, g), grid(i, j, h))[0], i, j) for i, j in combinations(range(x.shape[1]), 2)), reverse=True)
    chosen = [(i, j, np.zeros((len(coarse[i]) + 1, len(coarse[j]) + 1))) for gain, i, j in gains[:n_pairs] if gain > 0]
    for _ in range(pair_rounds):
        for i, j, table in chosen:
            g, h = slopes()
            step = rate * four_way(grid(i, j, g), grid(i, j, h))[1]
            table += step
            total += step[near[i], near[j]]
    model.pairs = [(i, j, coarse[i], coarse[j], table) for i, j, table in chosen]
    return model


def held_out(id_col: str = "doc_id"):
    """Whether a row's label may not be learned from; a null id counts as an empty text."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % 5 == 0


def _matrix(part: pa.RecordBatch, column: str = "text") -> np.ndarray:
    return np.array([features(t or "") for t in part.column(column).to_pylist()], np.float64).reshape(part.num_rows, len(FEATURES))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", train_rows: int = TRAIN_ROWS) -> AdditiveModel:
    """A model of the labelled rows that aren't held out.  Rows without id or label teach nothing."""
    key = F.xxhash64("doc_id")
    known = labels.select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("label")).filter(F.col("doc_id").isNotNull() & F.col("label").isin(0, 1) & ~held_out("doc_id"))
    sample = known.orderBy(key, "doc_id", "label").limit(train_rows)
    rows = texts(docs, id_col, text_col).join(F.broadcast(sample), "doc_id")

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            x = _matrix(part)
            return pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("label"), pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), len(FEATURES)).cast(pa.list_(pa.float64()))], ["doc_id", "label", "x"])

        return each

    got = arrow_map(rows, "text", kernel, "doc_id long, label int, x array<double>").orderBy(key, "doc_id", "label", "x").limit(train_rows).toPandas()
    x = np.array(got["x"].tolist(), np.float64).reshape(len(got), len(FEATURES))
    return fit(x, got["label"].to_numpy(np.float64))


def score_texts(docs: DataFrame, model: AdditiveModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every row.  A null text counts as empty, and empty texts have a score too; rows with equal or null
    ids stay apart; other columns are ignored; an empty table gives an empty result."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(model.score(_matrix(part)))], ["doc_id", "score"])

        return each

    return arrow_map(texts(docs, id_col, text_col), "text", kernel, "doc_id long, score double")


def keep_good(docs: DataFrame, model: AdditiveModel, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """The rows of docs whose text scores at least the threshold, with all their columns."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            return part.filter(pa.array(model.score(_matrix(part, text_col)) >= threshold))

        return each

    return arrow_map(docs, text_col, kernel, docs.schema)
