import math
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from bagview.llm import lm_scoring as lm


def corpus(n=160, seed=2):
    rnd = random.Random(seed)
    words = {k: ["".join(rnd.choice(a) for _ in range(rnd.randint(1, 4))) for _ in range(60)] for k, a in (("x", "abcd"), ("y", "mnop"))}
    out = []
    for i in range(n):
        bag = words[rnd.choice("xy")]
        out.append((i, " ".join(bag[min(int(rnd.expovariate(0.1)), 59)] for _ in range(rnd.randint(1, 90)))))
    return [*out, (1000, None), (1001, ""), (1002, " \n "), (1003, "Only ONCE\x0bhere Ünï"), (1003, "Only ONCE\x0bhere Ünï"), (None, "abc"), (1004, "a " * 5000)]


def held(i):
    return i is not None and zlib.crc32(str(i).encode()) % 10 == 0


def test_counts_and_base_equal_brute_force(spark):
    rows = corpus()
    got = lm.score_documents(spark.createDataFrame(rows, "doc_id long, text string"), lm.Shape(8, 6, 8), head_words=20).collect()
    tokens = lambda t: (t or "").encode().lower().split() + [b""]
    counts = Counter(w for i, t in rows if not held(i) for w in tokens(t))
    n, v = sum(counts.values()), len(counts)
    assert len(got) == len(rows)
    want = Counter((i, held(i), len(tokens(t)), sum(counts[w] > 0 for w in tokens(t)), round(sum(math.log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in tokens(t)), 6)) for i, t in rows)
    assert Counter((r.doc_id, r.held_out, r.n_tokens, r.n_known, round(r.base_score, 6)) for r in got) == want
    assert {r.train_tokens for r in got} == {n}
    assert all(math.isfinite(r.score) and r.score < 0 for r in got)


def test_network_learns_on_held_out_documents(spark):
    rows = [(i, t) for i, t in corpus(900, 4) if i is not None and i < 900]
    got = lm.score_documents(spark.createDataFrame(rows, "doc_id long, text string").repartition(2), lm.Shape(16, 12, 16), rounds=4).where("held_out").collect()
    assert sum(r.score for r in got) > sum(r.base_score for r in got)


def test_start_is_the_unigram_model():
    mass = np.array([50.0, 30, 10, 6, 3, 1, 0.5, 0.2, 0.1, 7, 4])  # nine words and two bands
    net = lm.Network.start(lm.Shape(8, 3, 4), mass)
    net.w["class_w"][:] = 0
    net.w["word_w"][:] = 0
    docs = [np.array([0, 1, 2, 3, 4, 5, 9, 10, 0]), np.array([0])]
    want = [np.log(mass[d] / mass.sum()).sum() for d in docs]
    assert np.allclose(net.score(docs, 0), want, atol=1e-4)


def test_probabilities_sum_to_one_and_windows_do_not_matter():
    rnd = np.random.default_rng(0)
    net = lm.Network.start(lm.Shape(8, 3, 5, 2), np.arange(1.0, 17.0))
    for w in net.w.values():
        w += rnd.normal(0, 0.2, w.shape).astype(np.float32)
    prefix = [3, 7, 1, 15, 2, 9, 4]
    total = sum(math.exp(a - b) for a, b in ((net.score([np.array([*prefix, k])], 0)[0], net.score([np.array(prefix)], 0)[0]) for k in range(16)))
    assert abs(total - 1) < 1e-3
    docs = [rnd.integers(0, 16, n) for n in (1, 3, 40, 23)]
    one = net.score(docs, 0)
    net.shape.window = 64
    assert np.allclose(one, net.score(docs, 0), atol=1e-3)
    assert np.allclose(one, [net.score([d], 0)[0] for d in docs], atol=1e-3)


def window_of(net, block, fresh, end):
    """Gradients of a block (lanes, steps), -1 where a lane has ended."""
    lanes = len(block)
    got, _ = net._window(np.maximum(block, 0).T.copy(), (block >= 0).T, fresh.T, np.full(lanes, end), np.zeros((net.shape.hidden, lanes)), end)
    return got


def test_gradients_equal_finite_differences():
    rnd = np.random.default_rng(1)
    net = lm.Network.start(lm.Shape(5, 3, 6), np.arange(1.0, 12.0))
    net.w = {k: (w + rnd.normal(0, 0.3, w.shape)).astype(np.float64) for k, w in net.w.items()}
    block = rnd.integers(0, 11, (3, 6))
    block[1, 4:] = -1

    def loss():
        state, previous, total = np.zeros((5, 3)), np.zeros(3, int), 0.0
        for t in range(6):
            state = net.step(net.w["gates"][:, previous], state)
            on = block[:, t] >= 0
            total -= net.log_probs(state[:, on], block[on, t]).sum()
            previous = np.maximum(block[:, t], 0)
        return total

    grads = window_of(net, block, np.zeros(block.shape, bool), 0)
    for k, w in net.w.items():
        for _ in range(6):
            at = tuple(rnd.integers(0, n) for n in w.shape)
            keep, e = w[at], 1e-4
            w[at] = keep + e
            up = loss()
            w[at] = keep - e
            down = loss()
            w[at] = keep
            assert abs((up - down) / (2 * e) - grads[k][at]) < 2e-3 * (1 + abs(grads[k][at])), k


def test_nothing_to_learn_from(spark):
    alone = next(i for i in range(100) if held(i))
    r = lm.score_documents(spark.createDataFrame([(alone, "a b")], "doc_id long, text string")).collect()
    assert [(x.n_tokens, x.n_known, x.train_tokens) for x in r] == [(3, 0, 0)] and r[0].score == pytest.approx(0, abs=1e-3) and r[0].base_score == 0
    assert lm.score_documents(spark.createDataFrame([], "doc_id long, text string, words int, n int")).collect() == []


def test_every_document_is_trained_on_once_whatever_the_batches(spark):
    rows = [(i, t) for i, t in corpus(90, 7) if i is not None and i < 90]
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    found = []
    for size in ("7", before):
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
        found.append(sorted((r.doc_id, round(r.score, 4)) for r in lm.score_documents(docs, lm.Shape(8, 6, 8, 4)).collect()))
    assert found[0] == found[1]
    rnd = np.random.default_rng(3)
    whole = [np.append(rnd.integers(0, 15, n), 15) for n in (0, 3, 40, 7, 7, 90, 1)]
    dealt = lm._dealt(whole, 3)
    assert sorted(i for row in dealt for i in row) == list(range(7)) and len(dealt) == 3
    net = lm.Network.start(lm.Shape(8, 4, 5, 3), np.arange(1.0, 17.0))
    assert net.train(whole, 15) == sum(map(len, whole))
    moments, updates = net.moments["recur"][1].copy(), net.updates
    net.train(whole, 15)
    assert net.updates == 2 * updates and (net.moments["recur"][1] != moments).any()
    parts = [x for batch in ([whole[:2], whole[2:]], [whole]) for x in [[len(g) for g in lm._groups((pa.RecordBatch.from_arrays([pa.array([d.astype("<i2").tobytes() for d in b], pa.binary())], names=["s"]) for b in batch), np.dtype("<i2"), 45)]]]
    assert parts[0] == parts[1] and sum(parts[0]) == len(whole)


def test_documents_in_one_lane_do_not_meet():
    rnd = np.random.default_rng(5)
    net = lm.Network.start(lm.Shape(5, 3, 9), np.arange(1.0, 10.0))
    net.w = {k: (w + rnd.normal(0, 0.3, w.shape)).astype(np.float64) for k, w in net.w.items()}
    one, two = np.array([[3, 1, 8]]), np.array([[4, 0, 2, 7, 8]])
    apart = [window_of(net, x, np.zeros(x.shape, bool), 8) for x in (one, two)]
    fresh = np.zeros((1, 8), bool)
    fresh[0, [0, 3]] = True
    joined = window_of(net, np.concatenate([one, two], axis=1), fresh, 8)
    assert all(np.allclose(joined[k], apart[0][k] + apart[1][k], atol=1e-5) for k in joined)


def test_words_that_are_no_symbols_share_the_mass_of_their_band():
    words = [str(i).encode() for i in range(30)]
    counts = np.array([40] * 3 + [20] * 4 + [9] * 8 + [3] * 15)
    lex = lm.Lexicon(words, counts, int(counts.sum()) + 50, 70, own=4)  # 40 words outside the head
    assert lex.bands == 5 and lex.mass.sum() == pytest.approx(lex.n + 0.1 * 71)
    assert lex.symbols_of(lex.ids([b"0", b"4", b"8", b"29", b"other"])).tolist() == [0, 4, 5, 7, 8, 8]
    few = lm.Lexicon(words[:2], counts[:2], int(counts[:2].sum()), 2, own=4)
    assert few.bands == 1 and few.mass.tolist() == pytest.approx([40.1, 40.1, 0, 0, 0.1])


def test_words_are_cut_and_coded_by_column():
    rnd = random.Random(4)
    texts = [b"", b" ", b"A b", b" a", b"a ", bytes(range(256)), *(bytes(rnd.choice([32, 9, 10, 11, 12, 13, 28, 31, 0, 65, 97, 133, 160, 195]) for _ in range(rnd.randrange(30))) for _ in range(500))]
    want = [[*t.lower().split(), b""] for t in texts]
    words, numbers = lm.words_of(pa.array([b"x y", *texts], pa.binary()).slice(1))
    assert words.to_pylist() == [w for x in want for w in x] and numbers.tolist() == [len(x) for x in want]
    n, rare, times = lm._times_by_row(pa.array([b"q", b"p", b"q", b"q"], pa.binary()), np.array([0, 0, 0, 2]), 4)
    assert n.tolist() == [3, 0, 1, 0] and [dict(zip(*x, strict=True)) for x in zip(rare.to_pylist(), times.to_pylist(), strict=True)] == [{b"q": 2, b"p": 1}, {}, {b"q": 1}, {}]
    batches = [pa.RecordBatch.from_arrays([pa.array([t], pa.binary())], names=["text"]) for t in texts]
    assert [t for part in lm._parts(iter(batches), 1000) for t in part.column(0).to_pylist()] == texts and len(list(lm._parts(iter(batches)))) == 1
