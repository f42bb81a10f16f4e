import hashlib
import random
from collections import Counter, defaultdict

import pytest

from pathplan.llm import exact_repeats as er


def brute(texts, k):
    seen = Counter(t[i : i + k] for t in texts for i in range(len(t) - k + 1))
    out = []
    for t in texts:
        gone = bytearray(len(t))
        for i in range(len(t) - k + 1):
            if seen[t[i : i + k]] > 1:
                gone[i : i + k] = b"\1" * k
        kept = bytes(c for c, g in zip(t, gone, strict=True) if not g)
        out.append((len(t), sum(gone), bytes(gone).replace(b"\1\0", b"\1 ").count(b"\1 ") + gone.endswith(b"\1"), hashlib.sha256(kept).hexdigest()))
    return out


def brute_passages(texts, k):
    """(merged passages of k words that another document has too, their words) of each text."""
    split = [t.split() for t in texts]
    where = defaultdict(set)
    for d, w in enumerate(split):
        for i in range(len(w) - k + 1):
            where[tuple(w[i : i + k])].add(d)
    out = []
    for w in split:
        spans = er.merge_spans([(i, i + k) for i in range(len(w) - k + 1) if len(where[tuple(w[i : i + k])]) > 1])
        out.append((len(spans), sum(b - a for a, b in spans)))
    return out


def corpus(seed, n=60):
    rng = random.Random(seed)
    passage = ["".join(rng.choice("abcdé ") for _ in range(rng.choice([90, 150, 400, 700]))) for _ in range(6)]
    texts = []
    for _ in range(n):
        parts = []
        for _ in range(rng.randint(0, 4)):
            pick = rng.choice(passage)
            parts.append(pick[rng.randint(0, 20) : len(pick) - rng.randint(0, 20)] if rng.random() < 0.5 else "".join(rng.choice("abcdefgh ") for _ in range(rng.randint(0, 600))))
        texts.append("".join(parts))
    return [*texts, texts[0], texts[1], "", None, None, "a" * 1500, "xyz" * 400, "q" * 99, "one" + "ab" * 300 + "two", "x" * 399, "y" * 400, "z" * 401, passage[0] * 3]


@pytest.mark.parametrize(("least", "hot", "words", "chunk"), [(100, 2000, 12, 1 << 20), (100, 1, 12, 150), (400, 2000, 51, 1 << 20), (400, 2, 51, 1000)])
def test_equals_brute_force(spark, monkeypatch, least, hot, words, chunk):
    monkeypatch.setattr(er, "HOT_STRETCHES", hot)
    monkeypatch.setattr(er, "CHUNK", chunk)
    texts = corpus(least)
    docs = spark.createDataFrame([(i % 50 or None, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, spans int").repartition(3)
    got = er.remove_repeats(docs, least=least, words=words).collect()
    raw = [(t or "").encode() for t in texts]
    want = [(*a, *b) for a, b in zip(brute(raw, least), brute_passages(raw, words), strict=True)]
    assert sorted((str(i % 50 or None), *w) for i, w in enumerate(want)) == sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256, r.n_passages, r.passage_words) for r in got)
    assert any(w[1] for w in want) and any(not w[1] for w in want)
    assert any(w[4] for w in want) and any(not w[4] for w in want)


def test_hot_windows_are_dealt_out(spark, monkeypatch):
    from pathplan.functions import joins

    monkeypatch.setattr(er, "HOT_STRETCHES", 3)
    monkeypatch.setattr(joins, "LEAST_HUB", 5)
    monkeypatch.setattr(joins, "MOST_HUBS", 100)
    rng = random.Random(5)
    common = "".join(rng.choice("abcd ") for _ in range(300))
    texts = ["".join(rng.choice("abcd ") for _ in range(rng.randint(0, 300))) + common[rng.randint(0, 40) :] for _ in range(60)]
    raw = [t.encode() for t in texts]
    got = er.remove_repeats(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), least=100, words=12).orderBy("doc_id").collect()
    want = [(*a, *b) for a, b in zip(brute(raw, 100), brute_passages(raw, 12), strict=True)]
    assert [(r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256, r.n_passages, r.passage_words) for r in got] == want
    assert min(w[1] for w in want) >= 260


def test_very_long_text(spark):
    rng = random.Random(6)
    word = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 9))) for _ in range(5000)]
    long = " ".join(rng.choice(word) for _ in range(600_000))
    texts = [long, long[1_500_000:1_500_900], "x" * 1_300_000]
    got = {r.doc_id: r for r in er.remove_repeats(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [(got[i].n_removed, got[i].n_spans) for i in range(3)] == [(900, 1), (900, 1), (1_300_000, 1)]
    assert got[0].n_passages == got[1].n_passages == 1 and got[2].n_passages == 0


def test_word_symbols_follow_split(monkeypatch):
    rng = random.Random(8)
    texts = [bytes(rng.choice(b"ab \n\t\xc3\xa9") for _ in range(rng.randint(0, 300))) for _ in range(40)]
    whole = er.word_symbols(texts)
    name = {}
    for t, s in zip(texts, whole, strict=True):
        assert len(s) == len(t.split())
        assert all(name.setdefault(w, h) == h for w, h in zip(t.split(), s.tolist(), strict=True))
    assert len(set(name.values())) == len(name)
    monkeypatch.setattr(er, "CHUNK", 20)
    assert all((a == b).all() for a, b in zip(whole, er.word_symbols(texts), strict=True))


def test_empty(spark):
    assert er.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_maximal_repeats_are_those_of_the_definition():
    rng = random.Random(1)
    for _ in range(60):
        texts = [bytes(rng.choice(b"ab") for _ in range(rng.randint(1, 30))) for _ in range(rng.randint(1, 4))]
        places = defaultdict(list)
        for t, s in enumerate(texts):
            for i in range(len(s)):
                for j in range(i + 4, len(s) + 1):
                    places[s[i:j]].append((t, i))
        want = []
        for s, at in places.items():
            left = {texts[t][i - 1] if i else ("start", t) for t, i in at}
            right = {texts[t][i + len(s)] if i + len(s) < len(texts[t]) else ("end", t) for t, i in at}
            if len(at) > 1 and len(left) > 1 and len(right) > 1:
                want.append((len(s), sorted(at)))
        got = [(n, sorted(at)) for n, at in er.maximal_repeats(texts, 4)]
        assert sorted(got) == sorted(want), texts
        spans = defaultdict(list)
        for n, at in want:
            for t, i in at:
                spans[t].append((i, i + n))
        assert er.covered(texts, 4) == {t: er.merge_spans(s) for t, s in spans.items()}


def test_periodic_texts_stay_cheap(monkeypatch):
    texts = [b"a" * 30_000, b"abcabcabd" * 3_000, b"x" + b"ab" * 9_000]
    pieces = [t[i : i + 799] for t in texts for i in range(0, len(t) - 399, 400)]
    got = er.covered(pieces, 400)
    assert all(got[i][0][1] >= min(400, len(p)) for i, p in enumerate(pieces))
    some = er.covered(pieces[:20], 400)
    monkeypatch.setattr(er.SuffixGroups, "COPIED_BYTES", 0)
    assert er.covered(pieces[:20], 400) == some


def test_runs_cover_all_windows_and_equal_windows_share_grams():
    texts = [(t or "").encode() for t in corpus(7)]
    runs = er.Runs(texts, 100, 16)
    gram = {}
    for t, a, b, h in zip(runs.text.tolist(), runs.start.tolist(), runs.stop.tolist(), runs.hash.tolist(), strict=True):
        for i in range(a, b + 1):
            assert gram.setdefault((t, i), h) == h
    assert set(gram) == {(t, i) for t, s in enumerate(texts) for i in range(len(s) - 99)}
    by_window = defaultdict(set)
    for (t, i), h in gram.items():
        by_window[texts[t][i : i + 100]].add(h)
    assert all(len(h) == 1 for h in by_window.values())
