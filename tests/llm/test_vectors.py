import numpy as np
import pytest

from bagview.llm import additive_quantisation as aq
from bagview.llm import topk_search as ts
from bagview.llm import vector_blocks as vb


def clustered(n, dim=24, seed=0):
    rnd = np.random.default_rng(seed)
    return np.round(rnd.normal(0, 1, (8, dim))[rnd.integers(0, 8, n)] + rnd.normal(0, 0.4, (n, dim)), 2)


def brute(q, q_ids, x, ids, k):
    out = {}
    for v, own in zip(q, q_ids):
        rest = [(-float(v @ y), int(i)) for y, i in zip(x, ids) if i != own]
        out[int(own)] = sorted(rest)[:k]
    return out


def test_dual_tree_equals_brute_force_with_ties_and_copies():
    x = np.floor(clustered(900) * 4)
    x[100:400] = x[0]
    ids = np.random.default_rng(1).permutation(900)
    got, score, work = ts.dual_tree_search(x[:70], ids[:70], x, ids, 5)
    want = brute(x[:70], ids[:70], x, ids, 5)
    for row in range(70):
        assert [(-s, i) for s, i in zip(score[row], got[row])] == want[int(ids[row])]
    assert work["pruned"] > 0


def test_rows_without_structure_stay_in_few_leaves_and_are_searched_whole():
    x = np.random.default_rng(4).normal(size=(6000, 64))
    x /= np.linalg.norm(x, axis=1)[:, None]
    x[50:60] = x[7]
    ids = np.arange(6000)
    seen = []

    def count(node):
        seen.append(node)
        for c in node.children:
            count(c)

    count(ts.cover_tree(x, ids, 0))
    assert len(seen) < 6000 / ts.PER_CHILD * 2
    got, score, _ = ts.dual_tree_search(x[:40], ids[:40], x, ids, 5)
    want = brute(x[:40], ids[:40], x, ids, 5)
    for row in range(40):
        assert list(got[row]) == [i for _, i in want[row]]


def test_many_clusters_are_pruned():
    rnd = np.random.default_rng(6)
    x = (rnd.normal(size=(100, 64)) * 10)[rnd.integers(0, 100, 16000)] + rnd.normal(size=(16000, 64)) * 0.01
    ids = np.arange(16000)
    got, _, work = ts.dual_tree_search(x[:3200], ids[:3200], x, ids, 5)
    want = brute(x[:40], ids[:40], x, ids, 5)
    assert all(list(got[i]) == [j for _, j in want[i]] for i in range(40))
    assert work["products"] < 3200 * 16000 / 4


def test_tree_covers_its_points():
    x = clustered(1500)

    def check(node):
        held = node.points
        assert np.linalg.norm(x[held] - node.centre, axis=1).max() <= node.radius + 1e-9
        if node.children:
            assert sorted(np.concatenate([c.points for c in node.children])) == sorted(held)
            assert all(c.radius <= node.radius / ts.BASE + 1e-9 for c in node.children)  # the covering invariant, however many children it takes
            apart = np.linalg.norm(np.stack([c.centre for c in node.children])[:, None] - np.stack([c.centre for c in node.children]), axis=2)
            assert (apart + np.eye(len(apart)) * 1e9).min() > node.radius / ts.BASE - 1e-9
            for c in node.children:
                check(c)

    check(ts.cover_tree(x, np.arange(1500), 0, 32))


@pytest.fixture
def table(spark):
    rows = [(i, [float(v) for v in x]) for i, x in enumerate(clustered(300))]
    rows += [(1000, None), (1020, [1.0, None] * 12), (1040, [float("nan")] * 24), (1060, [0.0] * 24), (1080, []), (1100, [1.0, 2.0])]
    return spark.createDataFrame(rows, "vec_id long, embedding array<double>")


def test_operator_skips_unusable_and_blocks_agree(spark, table, monkeypatch):
    rows = vb.usable(table, "vec_id", "embedding")
    queries = rows.where("vec_id % 20 = 0")
    rounded = lambda: sorted((r.query_id, r["rank"], r.vec_id, round(r.score, 9)) for r in ts.top_k(rows, queries, 5).collect())
    one = rounded()
    monkeypatch.setattr(vb, "ROWS_PER_BLOCK", 70)
    monkeypatch.setattr(vb, "QUERIES_PER_BLOCK", 6)
    assert rounded() == one
    x = np.array([r["embedding"] for r in table.where("vec_id < 300").orderBy("vec_id").collect()] + [[0.0] * 24])
    ids = np.array([*range(300), 1060])
    want = brute(x[ids % 20 == 0], ids[ids % 20 == 0], x, ids, 5)
    for q, found in want.items():
        assert [v for a, _, v, _ in one if a == q] == [i for _, i in found]
    assert not [a for a in one if a[0] in (1000, 1020, 1040, 1080, 1100)]


def test_empty_tables_and_few_candidates(spark):
    empty = vb.usable(spark.createDataFrame([], "vec_id long, embedding array<float>"), "vec_id", "embedding")
    assert ts.top_k(empty, empty, 5).collect() == []
    few = vb.usable(spark.createDataFrame([(0, [1.0]), (1, [2.0])], "vec_id long, embedding array<float>"), "vec_id", "embedding")
    assert [tuple(r) for r in ts.top_k(few, few.where("vec_id = 0"), 5).select("query_id", "rank", "vec_id", "score").collect()] == [(0, 1, 1, 2.0)]


def test_additive_codes_and_recall(spark, table):
    rows = vb.usable(table, "vec_id", "embedding", allow_zero=False).where("size(vec) = 24")
    x = aq.sample(rows)
    books = aq.train(x, books=4, words=32)
    codes = books.encode(x, beam=8)
    greedy = books.encode(x, beam=1)
    error = lambda c: ((x - books.decode(c)) ** 2).sum()
    assert error(codes) <= error(greedy) < ((x - x.mean(0)) ** 2).sum()
    queries = rows.where("vec_id % 20 = 0")
    found = aq.search(rows, queries, 20, books, rerank=80).collect()
    ids = np.array([r["vec_id"] for r in rows.orderBy("vec_id").collect()])
    vec = np.array([r["vec"] for r in rows.orderBy("vec_id").collect()])
    want = brute(vec[ids % 20 == 0], ids[ids % 20 == 0], vec, ids, 20)
    hits = sum(r["vec_id"] in {i for _, i in want[r["query_id"]]} for r in found)
    assert hits >= 0.9 * sum(map(len, want.values()))
    by = {(r["query_id"], r["vec_id"]): r["score"] for r in found}
    at = {int(i): v for i, v in zip(ids, vec)}
    assert all(abs(s - at[q] @ at[v]) < 1e-12 for (q, v), s in by.items())


def test_repeated_rows_and_other_lengths(spark, table):
    import duckdb
    import pandas as pd

    x = [[float(v) for v in r] for r in np.round(clustered(40, 6, 3) * 3)]
    rows = [(i, r) for i, r in enumerate(x)] + [(0, x[0]), (0, x[5]), (7, x[7]), (20, None)] + [(100 + i, r[:3]) for i, r in enumerate(x[:30])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    usable = vb.usable(df, "vec_id", "embedding")
    got = sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in ts.top_k(usable, usable.where("vec_id % 20 = 0"), 5).collect())
    want = []
    for q, v in {(i, tuple(r)) for i, r in rows if r and i % 20 == 0}:
        best = sorted((-sum(a * b for a, b in zip(v, r)), i) for i, r in rows if r and i != q and len(r) == len(v))[:5]
        want += [(q, n + 1, i, -s) for n, (s, i) in enumerate(best)]
    assert got == sorted(want) and len([g for g in got if g[0] == 0]) == 10
    same = pd.DataFrame([(i, r) for i, r in rows if r and len(r) == 6], columns=["vec_id", "embedding"])
    con = duckdb.connect()
    con.register("embeddings", same)
    sql = ts._oracle(5, 20).replace("256 * x::DOUBLE", "x::DOUBLE")
    assert sorted(con.sql(sql).fetchall()) == [(a, b, c, int(d)) for a, b, c, d in got if a < 100]
    found = aq.search(usable, usable.where("vec_id % 20 = 0"), 5, aq.train(np.array(x), 2, 8), rerank=10_000)
    assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in found.collect()) == got
