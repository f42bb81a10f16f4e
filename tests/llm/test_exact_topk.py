import numpy as np
import pytest

from pathplan.llm import exact_topk as tk


def brute(rows, every, k):
    kept = [(i, [int(np.floor(1024 * np.float64(np.float32(x)))) for x in v]) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for a, (q, x) in enumerate(kept):
        if q is not None and q % every == 0:
            scored = sorted((-sum(s * t for s, t in zip(x, y, strict=False)), c is None, c or 0) for b, (c, y) in enumerate(kept) if b != a)
            out += [(q, r, None if none else c, -s) for r, (s, none, c) in enumerate(scored[:k], 1)]
    return sorted(out, key=str)


@pytest.mark.parametrize("rows", [1, 40, 4000])
def test_equals_brute_force(spark, rows, monkeypatch):
    rng = np.random.default_rng(rows)
    data = [(i, [float(np.float32(x)) for x in rng.normal(size=7)]) for i in range(rows)]
    data += [(10, [float("nan")] * 7), (20, None), (30, [1.0, None, 2.0]), (None, [0.5] * 7), (50, [float("inf")]), (0, [1.0] * 7), (0, [1.0] * 7), (60, [2.0, 1.0]), (70, []), (5, [0.25] * 7), (5, [0.25] * 7), (80, [-300.0, 5e4, 1.0])]
    frame = spark.createDataFrame([(i, v, "c") for i, v in data], "vec_id long, embedding array<float>, score string").repartition(3)
    got = sorted(((r.query_id, r["rank"], r.vec_id, r.score) for r in tk.exact_top_k(frame, every=10, k=5).collect()), key=str)
    assert got == brute(data, 10, 5)


def test_large_values_stay_exact(spark):
    data = [(i, [float(2.0**28 + i), 1.0]) for i in range(12)]
    frame = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    rows = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in tk.exact_top_k(frame, every=10, k=3, factor=1.0).collect()}
    assert rows[0, 1] == (11, 2**28 * (2**28 + 11) + 1) and rows[10, 1] == (11, (2**28 + 10) * (2**28 + 11) + 1)


def test_empty(spark):
    assert tk.exact_top_k(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_cutoff_is_safe_and_prunes():
    rng = np.random.default_rng(9)
    data = rng.integers(-500, 500, (3000, 16))
    shard = np.arange(3000), np.arange(3000), data
    queries = np.arange(5), np.arange(5), data[:5]
    cutoff = tk.local_cutoffs(shard, queries, 10, 4)
    scores = data @ data[:5].T
    for j in range(5):
        best = np.sort(np.delete(scores[:, j], j))[::-1]
        assert cutoff[j] <= best[9]
        kept = (np.maximum.reduce(tk._partials(data, data[:5], 4))[:, j] >= cutoff[j] / 4).sum()
        assert kept < 2500
