import random
from collections import Counter

import numpy as np
import pytest

from pathplan.llm import shingle_forest as sf


def shingles(text):
    w = (text or "").lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute(rows, threshold=0.8):
    sets = [shingles(t) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    links = Counter()
    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and len(sets[i] & sets[j]) >= threshold * len(sets[i] | sets[j]):
                links[i] += 1
                links[j] += 1
                root[find(i)] = find(j)
    least = {}
    for i, (d, t) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    brute.classes = len({find(i) for i in range(len(rows))})
    return sorted((str(d), str(least.get(find(i)) if sets[i] else d), links[i]) for i, (d, t) in enumerate(rows))


def corpus(seed, n=160):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(400)]
    rows = []
    for i in range(n):
        if rows and rng.random() < 0.6:
            words = (rng.choice(rows)[1] or "").split()
            for _ in range(rng.randint(0, 4)):
                if words:
                    words[rng.randrange(len(words))] = rng.choice(vocabulary)
        else:
            words = [rng.choice(vocabulary) for _ in range(rng.choice([1, 3, 5, 60, 100, 300]))]
        rows.append((i, " ".join(words)))
    return [*rows, (None, rows[0][1]), (None, "null id alone here now"), (900, None), (901, ""), (902, " \n"), (3, rows[3][1]), (3, rows[4][1]), (903, "A b  c"), (904, "a B c")]


@pytest.mark.parametrize("blocks", [512, 8])
def test_equals_brute_force(spark, monkeypatch, blocks):
    monkeypatch.setattr(sf, "BLOCK_MEMBERS", blocks)
    rows = corpus(blocks)
    docs = spark.createDataFrame([(d, t, "c", 1) for d, t in rows], "doc_id long, text string, cluster string, id int").repartition(5)
    got = sorted((str(r.doc_id), str(r.class_id), r.n_links) for r in sf.near_duplicates(docs).collect())
    assert got == brute(rows)
    kept = sf.keep_one(docs)
    assert kept.columns == docs.columns
    left = [(r.doc_id, r.text) for r in kept.collect()]
    brute(rows)
    assert len(left) == brute.classes
    assert not any(n for _, _, n in brute(left))


def test_empty(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert sf.near_duplicates(docs).count() == 0 and sf.keep_one(docs).count() == 0


def test_prefixes_shorten_until_the_recall_is_reached():
    for recall in (0.5, 0.9, 0.99, 0.9999):
        lengths = sf.prefix_lengths(24, 10, 0.8, recall)
        k = lengths[-1]
        assert lengths[0] == 10 and lengths == sorted(set(lengths), reverse=True)
        assert 1 - sf.missed(k, 24, 0.8) >= recall and (k == 10 or 1 - sf.missed(k + 1, 24, 0.8) < recall)
    with pytest.raises(ValueError, match="recall"):
        sf.prefix_lengths(1, 3, 0.8, 0.99)


def test_forest_finds_pairs_as_often_as_predicted():
    rng = np.random.default_rng(1)
    trees, k = 6, 5
    hit = met = agree = 0
    for _ in range(1500):
        base = rng.integers(0, 2**63, 180).astype(np.uint64)
        a, b = np.unique(base[:162]), np.unique(base[18:])
        same = (lambda x: x[0] == x[1])(sf.signatures([a, b], trees, k).reshape(2, trees, k))
        met += int(same.all(axis=1).sum())
        hit += bool(same.all(axis=1).any())
        agree += int(same.sum())
    assert abs(met / 1500 / trees - 0.8**k) < 0.03
    assert abs(hit / 1500 - (1 - sf.missed(k, trees, 0.8))) < 0.04
    assert abs(agree / 1500 / trees / k - 0.8) < 0.01


def test_tries_keep_what_shares_a_prefix_with_any_neighbour(spark):
    rng = np.random.default_rng(3)
    labels = rng.integers(0, 3, (300, 2, 4)).astype(np.uint16)
    members = spark.createDataFrame([(i, bytearray(x.tobytes())) for i, x in enumerate(labels)], "id long, signature binary").repartition(3)
    got = {(r.tree, r.id) for r in sf.tries(members, 2, 4, 4).collect()}
    where = {}
    for i, x in enumerate(labels):
        for tree in range(2):
            where.setdefault((tree, x[tree].tobytes()), []).append(i)
    want = {(tree, i) for (tree, _), ids in where.items() if len(ids) > 1 for i in ids}
    assert want <= got and len(got - want) <= 2 * spark.sparkContext.defaultParallelism + 2


def test_merged_clusters_equal_components():
    rng = np.random.default_rng(4)
    for _ in range(50):
        n = int(rng.integers(2, 25))
        grid = rng.integers(0, 3, (n, 6)).astype(np.uint16)
        clusters = rng.integers(0, n, n)
        ids = np.arange(100, 100 + n)
        root = {int(c): int(c) for c in clusters}

        def find(c, root=root):
            while root[c] != c:
                c = root[c]
            return c

        def classes(pairs, find=find, root=root, clusters=clusters, n=n):
            for i, j in pairs:
                root[find(int(clusters[i]))] = find(int(clusters[j]))
            names = [find(int(c)) for c in clusters]
            root.update((c, c) for c in list(root))
            return {frozenset(i for i in range(n) if names[i] == x) for x in names}

        want = classes([(i, j) for i in range(n) for j in range(i) if (grid[i] == grid[j]).sum() >= 4])
        assert classes([(u - 100, v - 100) for u, v in sf.merged_clusters(ids, clusters, grid, 4)]) == want


def test_dissimilar_texts_that_meet_are_not_gathered(spark):
    """Texts at a similarity of about 0.5 meet in some node, but make no cluster."""
    rng = random.Random(9)
    common = [f"c{i}" for i in range(200)]
    rows = [(i, " ".join([f"u{i}x{j}" for j in range(70)] + common + [f"v{i}x{j}" for j in range(30)])) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    members = sf._members(sf.sketches(sf._source(docs, "doc_id", "text"), 5, 24, 10))
    assert sf.tries(members, 24, 10, 5).count() > 100
    assert sf._clusters(members, 24, 10, 0.8, 0.9999).count() == 0


@pytest.mark.parametrize("family", [3, 1000])
def test_open_nodes_of_many_blocks(spark, monkeypatch, family):
    monkeypatch.setattr(sf, "NODE_MEMBERS", 4)
    monkeypatch.setattr(sf, "FAMILY", family)
    rows = corpus(21, 90)
    got = sorted((str(r.doc_id), str(r.class_id), r.n_links) for r in sf.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == brute(rows)


def test_very_long_text(spark):
    rng = random.Random(10)
    words = [f"w{rng.randint(0, 10**6)}" for _ in range(400_000)]
    rows = [(1, " ".join(words)), (2, " ".join(words[:390_000])), (3, " ".join(words[:200_000]))]
    got = {r.doc_id: (r.class_id, r.n_links) for r in sf.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (1, 1), 2: (1, 1), 3: (3, 0)}


def test_keep_one_with_clashing_names(spark):
    docs = spark.createDataFrame([(1, "a b c d e f", 5, "x", 7), (2, "a b c d e f", 6, "y", 8)], "doc_id long, text string, __text int, __all string, __n int")
    left = sf.keep_one(docs)
    assert left.columns == docs.columns and [tuple(r) for r in left.collect()] == [(1, "a b c d e f", 5, "x", 7)]


def test_linked_equals_sets():
    rng = np.random.default_rng(2)
    sets = [np.unique(rng.integers(0, 60, rng.integers(1, 80)).astype(np.uint64)) for _ in range(60)]
    want = np.array([[i != j and len(a := set(x.tolist()) & set(y.tolist())) / len(set(x.tolist()) | set(y.tolist())) >= 0.5 for j, y in enumerate(sets)] for i, x in enumerate(sets)])
    assert (sf.linked(sets, 0.5) == want).all()
    half = sf.linked(sets, 0.5, 30)
    assert not half[:30, :30].any() and (half[:30, 30:] == want[:30, 30:]).all()

