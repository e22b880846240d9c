import itertools
import random

import numpy as np
import pytest

from bagview.llm import near_duplicates as nd
from bagview.llm.components import components


def brute(rows, threshold=0.8, n=5):
    sets = []
    for _, text in rows:
        w = (text or "").split()
        sets.append({tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set()))
    parent, links = list(range(len(rows))), [0] * len(rows)

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, j in itertools.combinations(range(len(rows)), 2):
        a, b = sets[i], sets[j]
        if a and b and len(a & b) >= threshold * len(a | b):
            links[i] += 1
            links[j] += 1
            parent[find(i)] = find(j)
    low = {}
    for i, (d, _) in enumerate(rows):
        r = find(i)
        low[r] = d if r not in low else min(low[r], d)
    return sorted((d, low[find(i)], links[i]) for i, (d, _) in enumerate(rows))


def result(spark, rows, **kw):
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return sorted((r.doc_id, r.class_id, r.n_links) for r in nd.near_duplicates(df, **kw).collect())


def corpus(seed=3):
    rnd = random.Random(seed)
    word = lambda: "".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(2, 6)))
    rows, k = [], 0
    for _ in range(40):
        base = [word() for _ in range(rnd.choice([3, 6, 30, 120]))]
        for c in range(rnd.choice([1, 1, 2, 6])):
            copy = list(base)
            for _ in range(rnd.randint(0, 3) if c else 0):
                copy[rnd.randrange(len(copy))] = word()
            rows.append((k, " ".join(copy)))
            k += 1
    return rows


def test_equals_brute_force(spark):
    rows = [*corpus(), (900, None), (901, ""), (902, " \n"), (903, "a b"), (904, "a  b"), (905, "a b c d e"), (905, "a b c d e"), (906, "x " * 3000)]
    assert result(spark, rows) == brute(rows)


def test_blocks_do_not_change_the_result(spark, monkeypatch):
    rnd = random.Random(5)
    base = [str(rnd.random()) for _ in range(150)]
    rows = []
    for i in range(60):
        c = list(base)
        for _ in range(rnd.randint(0, 4)):
            c[rnd.randrange(150)] = str(rnd.random())
        rows.append((i, " ".join(c)))
    want = brute(rows)
    assert result(spark, rows) == want
    monkeypatch.setattr(nd, "BLOCK_TEXTS", 9)
    assert result(spark, rows) == want
    fewer = result(spark, rows, recall=0.9)  # texts stop earlier, at no more loss than was asked for
    assert all(g[2] <= w[2] for g, w in zip(fewer, want, strict=True)) and sum(g[2] for g in fewer) >= 0.9 * sum(w[2] for w in want)


def test_forest_is_searched_from_long_prefixes_to_short():
    forest, rnd = nd.Forest(20, 8), np.random.default_rng(1)
    base = rnd.integers(0, 2**63, 400, dtype=np.uint64)
    sets = [np.unique(np.concatenate([base[: 400 - cut], rnd.integers(0, 2**63, cut, dtype=np.uint64)])) for cut in (0, 4, 20, 40, 44)]
    signed, sizes = np.stack([forest.signature(s) for s in sets]), np.array([len(s) for s in sets])
    seen = []
    for at in range(3):
        search = nd.Search(forest, (8, 6, 4), at, 0.8)
        for tree in range(20):
            met = search.pairs(tree, np.zeros(5, int), signed, sizes, np.ones(5, bool), False)
            prefix = forest.prefixes(signed, (8, 6, 4)[at])[:, tree]
            seen += [p for p in zip(*map(np.ndarray.tolist, met), strict=True) if prefix[p[0]] == prefix[p[1]]]
            assert not len(search.pairs(tree, np.zeros(5, int), signed, sizes, np.zeros(5, bool), False)[0])
    alike = lambda i, j: len(np.intersect1d(sets[i], sets[j])) / len(np.union1d(sets[i], sets[j]))
    assert len(seen) == len(set(seen)) and {(i, j) for i in range(5) for j in range(i) if alike(i, j) >= 0.8} <= {(j, i) for i, j in seen}
    assert forest.found(0.8, 8) < 0.9999 < forest.found(0.8, 4) and forest.found(0.97, 8) > 0.9999


def test_empty_and_clashing_columns(spark):
    df = spark.createDataFrame([], "doc_id long, text string, label string, size int, digest string")
    assert nd.near_duplicates(df).collect() == []
    df = spark.createDataFrame([(1, "a b c d e f", "x", 1, "y"), (2, "a b c d e f", None, 2, None)], "doc_id long, text string, label string, size int, digest string")
    assert [(r.doc_id, r.class_id, r.n_links, r.n_shingles) for r in nd.near_duplicates(df).orderBy("doc_id").collect()] == [(1, 1, 1, 2), (2, 1, 1, 2)]


def test_depth_is_shortened_until_the_recall():
    assert nd.depth_for(0.8, 20, 8, 0.9999) == 4
    assert nd.depth_for(0.8, 20, 8, 0.5) == 8
    with pytest.raises(ValueError):
        nd.depth_for(0.1, 1, 8, 0.99)


def test_common_counts():
    rnd = np.random.default_rng(0)
    sets = [np.unique(rnd.integers(0, 60, 40)).astype(np.uint64) for _ in range(9)]
    got = nd.common(sets, columns=7)
    got2 = nd.common(sets[:4], sets[4:], columns=7)
    for i, a in enumerate(sets):
        for j, b in enumerate(sets):
            if i != j:
                assert got[i, j] == len(np.intersect1d(a, b))
            if i < 4 <= j:
                assert got2[i, j - 4] == len(np.intersect1d(a, b))


def test_components_of_chains_and_hubs(spark):
    rnd = random.Random(1)
    names = list(range(300))
    rnd.shuffle(names)
    edges = [(names[i], names[i + 1]) for i in range(99)] + [(names[100], names[i]) for i in range(101, 200)] + [(names[200], names[201]), (names[202], names[202])]
    got = {r.node: r.label for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert {got[names[i]] for i in range(100)} == {min(names[:100])}
    assert {got[names[i]] for i in range(100, 200)} == {min(names[100:200])}
    assert got[names[200]] == got[names[201]] == min(names[200:202])


def test_one_of_each_stays(spark):
    words = " ".join(map(str, range(40)))
    rows = [(5, words, "a", None, 1), (3, words + " x", "b", "q", 2), (3, words + " x", "b", "q", 2), (9, None, None, None, None), (10, "", None, None, None), (None, "other text of a few words", "c", None, 3), (3, "quite another text under the same id", "d", None, 4)]
    df = spark.createDataFrame(rows, "doc_id long, text string, __md5 string, k_md5 string, k_id int")
    out = nd.keep_one_of_each(df)
    assert out.columns == df.columns
    assert sorted(map(tuple, out.collect()), key=str) == sorted([rows[1], *rows[3:]], key=str)
    assert nd.keep_one_of_each(df.where("false")).collect() == []


def test_the_same_row_stays_when_other_columns_differ(spark):
    words = " ".join(map(str, range(40)))
    rows = [(1, words, "b", 2), (1, words, "a", 9), (1, words, None, 9), (2, words + " x", "a", 1), (7, " ", "p", 1), (7, " ", "q", 2)]
    for order in (rows, rows[::-1]):
        df = spark.createDataFrame(order, "doc_id long, text string, `a.b` string, K_ID int").repartition(3)
        assert sorted(map(tuple, nd.keep_one_of_each(df).collect()), key=str) == [rows[1], rows[4], rows[5]]
