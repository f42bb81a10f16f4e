import zlib

import numpy as np
from pyspark.sql import functions as F

from pathplan.llm import mixing, quality_gam


def test_features_of_any_text_are_finite():
    for text in ("", " ", "\n", "a", "x" * 300_000, "é日😀" * 10, "A B C\nA B C", "\x00\x01"):
        assert np.isfinite(quality_gam.features(text)).all() and len(quality_gam.features(text)) == len(quality_gam.FEATURES)


def test_shallow_tree_is_the_best_first_cut():
    rng = np.random.default_rng(1)
    for _ in range(30):
        g, h = rng.normal(size=9), rng.uniform(5, 9, 9)
        gains = [g[:i].sum() ** 2 / (h[:i].sum() + 1) + g[i:].sum() ** 2 / (h[i:].sum() + 1) for i in range(1, 9)]
        got = quality_gam.shallow_tree(g, h, depth=1)
        i = int(np.argmax(gains)) + 1
        assert np.allclose(got, np.r_[np.full(i, g[:i].sum() / (h[:i].sum() + 1)), np.full(9 - i, g[i:].sum() / (h[i:].sum() + 1))])


def test_four_way_is_the_best_of_all_cuts():
    rng = np.random.default_rng(2)
    g, h = rng.normal(size=(5, 6)), rng.uniform(5, 9, (5, 6))
    best = max(sum(g[a, b].sum() ** 2 / (h[a, b].sum() + 1) for a in (slice(0, i), slice(i, 5)) for b in (slice(0, j), slice(j, 6))) for i in range(1, 5) for j in range(1, 6))
    assert np.isclose(quality_gam.four_way(g, h)[0], best)


def test_pairs_learn_what_single_features_cannot():
    rng = np.random.default_rng(3)
    x = rng.uniform(-1, 1, (4000, 3))
    y = (x[:, 0] * x[:, 1] > 0).astype(float)
    model = quality_gam.fit(x[:3000], y[:3000])
    alone = quality_gam.fit(x[:3000], y[:3000], n_pairs=0)
    right = lambda m: ((m.score(x[3000:]) > 0.5) == y[3000:]).mean()
    assert right(model) > 0.9 > 0.65 > right(alone)


def test_scores_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality_gam.train(docs, labels)
    rows = quality_gam.score_texts(docs, model).withColumn("held", quality_gam.held_out()).join(labels, "doc_id").collect()
    assert all(r.held == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)
    held = [r for r in rows if r.held]
    good, bad = [r.score for r in held if r.quality == 1], [r.score for r in held if r.quality == 0]
    assert np.mean([g > b for g in good for b in bad]) > 0.97
    assert np.mean([s >= 0.3 for s in good]) > 0.97 and all(0 <= r.score <= 1 for r in rows)


def test_odd_rows_have_scores(spark):
    docs = spark.createDataFrame([(1, None, "x"), (None, "", "x"), (2, "a b", None), (2, "a b", None)], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(1, 1, 0), (None, 0, 0), (2, None, 1)], "doc_id long, quality int, toxic int")
    model = quality_gam.train(docs, labels)
    rows = quality_gam.score_texts(docs, model).collect()
    assert len(rows) == 4 and all(0 <= r.score <= 1 for r in rows)
    assert quality_gam.keep_good(docs, model, 0.0).count() == 4 and quality_gam.keep_good(docs, model, 1.1).count() == 0
    assert quality_gam.score_texts(docs.limit(0), model).count() == 0
    assert quality_gam.fit(np.zeros((0, 19)), np.zeros(0)).score(np.zeros((1, 19)))[0] == 0.5


def plain_mix(rows):
    """doc -> taken, and targets, by definition."""
    import hashlib
    import re

    sized = [(i, s, len(re.findall(r"[^\x20\x09-\x0D]+", t or "")), t) for i, t, s in rows]
    sources = sorted({s for _, s, *_ in sized}, key=lambda s: (s is None, s or ""))
    size = {s: sum(n for _, x, n, _ in sized if x == s) for s in sources}
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(sources)}
    total, target, free = sum(size.values()), {}, set(sources)
    while True:
        left = total - sum(target.values())
        now = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = [s for s in free if now[s] > 3 * size[s]]
        if not over:
            target |= now
            break
        for s in over:
            target[s] = 3 * size[s]
            free.remove(s)
    taken = []
    for s in sources:
        at, want = 0, int(target[s])
        for i, _, n, t in sorted((d for d in sized if d[1] == s), key=lambda d: (hashlib.md5(f"mix:{'null' if d[0] is None else d[0]}".encode()).hexdigest(), hashlib.md5((d[3] or "").encode()).hexdigest())):
            passes = want // size[s] if size[s] else 0
            taken.append((str(i), n, passes * n + min(max(want - passes * size[s] - at, 0), n)))
            at += n
    return target, sorted(taken)


def test_mix_equals_plain_mix(spark):
    rng = np.random.default_rng(4)
    rows = [(i, " ".join(["w"] * int(rng.integers(0, 30))), f"s{int(rng.integers(0, 5)) ** 2}") for i in range(300)]
    rows += [(None, "a b c", None), (None, "a b c", None), (400, None, "s1"), (401, "", "é"), (402, "x\ty z", "tiny"), (403, "q " * 900, "big")]
    docs = spark.createDataFrame([(*r, 1, "c") for r in rows], "doc_id long, text string, source string, size int, target string")
    planned = mixing.plan_mix(docs).collect()
    target, taken = plain_mix(rows)
    assert sorted((str(r.doc_id), r["__size"], r["__taken"]) for r in planned) == taken
    assert all(abs(r["__target"] - target[r.source]) < 1e-6 for r in planned)
    ordered = mixing.training_order(docs)
    assert ordered.columns == docs.columns
    got = ordered.groupBy("source").agg(F.sum(F.regexp_count("text", F.lit(mixing.WORD))).alias("n")).collect()
    words = {r.source: r.n for r in got}
    longest = max(r["__size"] for r in planned)
    assert all(abs(words.get(s, 0) - t) <= longest for s, t in target.items())
    assert mixing.plan_mix(docs.limit(0)).count() == 0


def test_positions_invert_the_schedule(spark):
    knots = [(0.0, 0.2), (0.3, 2.0), (1.0, 0.0)]
    t, w, a = mixing.cumulative(knots)
    rows = spark.createDataFrame([(t, w, a, i / 50) for i in range(51)], "__times array<double>, __heights array<double>, __areas array<double>, u double").withColumn("t", mixing.time_of(F.col("u"))).collect()
    fine = np.linspace(0, 1, 200_001)
    area = np.r_[0, np.cumsum(np.interp((fine[1:] + fine[:-1]) / 2, t, w)) / 200_000]
    for r in rows:
        assert abs(np.interp(r.t, fine, area) - r.u) < 1e-6


def test_later_positions_ask_for_rising_sources(spark):
    docs = spark.createDataFrame([(i, "w " * 5, s) for i in range(400) for s in ("a", "b", "c")], "doc_id long, text string, source string")
    rows = [r.source for r in mixing.training_order(docs).collect()]
    half = len(rows) // 2
    assert rows[half:].count("a") > 1.2 * rows[:half].count("a") and rows[:half].count("c") > 1.2 * rows[half:].count("c")
