import random

import numpy as np

from bagview.llm import toxicity, url_filters


def test_hosts_paths_and_listed_rules(spark):
    rows = [
        (1, "https://Example.ORG/es/a?x=/#"), (2, "http://a.b.example.org/en/12"), (3, "http://example.org"), (4, "ftp://x.com/fr/"), (5, "http://xcom/fr/"), (6, None), (7, "no scheme/de/"),
        (8, "http://a.com/de/x"), (9, "http://notexample.org/es/"), (10, "a://b://c/d"), (11, "http://É.com/fr/?q"), (11, "http://É.com/fr/?q"), (12, "://"),
    ]
    got = [tuple(r)[:5] for r in url_filters.judge(spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, host string")).orderBy("page_id").collect()]
    assert [r[1:4] for r in got] == [
        ("example.org", "/es/a", "example.org/es/"), ("a.b.example.org", "/en/12", "example.org/en/1"), ("example.org", "", None), ("x.com", "/fr/", "com/fr/"), ("xcom", "/fr/", None), ("", "", None), ("", "", None),
        ("a.com", "/de/x", "com/de/"), ("notexample.org", "/es/", "org/"), ("b:", "//c/d", None), ("É.com", "/fr/", "com/fr/"), ("É.com", "/fr/", "com/fr/"), ("", "", None),
    ]
    assert {r[0]: r[4] for r in got if r[3]} == {1: "block", 2: "block", 4: "allow", 8: "block", 9: "allow", 11: "allow"}
    assert {r[4] for r in got} <= {"allow", "block"}


def test_mined_rules_equal_counting(spark):
    rnd = random.Random(3)
    rows = [(["a", rnd.choice("bc"), rnd.choice("de")], None) for _ in range(400)]
    rows = [(t, "block" if "b" in t and "d" in t else "allow") for t, _ in rows]
    items, rules = url_filters.mine(spark.createDataFrame(rows, "tokens array<string>, verdict string"), 0.05, 0.95)
    assert sorted(items.count) == ["a", "b", "c", "d", "e"] and all(a == b for a, b in items.named.items())
    got = {(tuple(r.antecedent), r.verdict): (r.confidence, r.support) for r in rules.collect()}
    # shortest confident rules only
    assert set(got) == {(("b", "d"), "block"), (("c",), "allow"), (("e",), "allow")}
    for (antecedent, verdict), (confidence, support) in got.items():
        held = [v for t, v in rows if set(antecedent) <= set(t)]
        assert confidence == held.count(verdict) / len(held) and abs(support - held.count(verdict) / 400) < 1e-9
    found = {tuple(r.frequent): r.mined for r in url_filters.mined_verdicts(spark.createDataFrame([(["a", "b", "d"],), (["a", "b"],), (["e"],), ([],)], "frequent array<string>"), items, rules).collect()}
    assert found == {("a", "b", "d"): "block", ("e",): "allow"}


def test_rules_of_five_tokens_are_mined(spark):
    tokens = list("abcde")
    rows = [(tokens, "block")] * 20 + [([t for t in tokens if t != x], "allow") for x in tokens for _ in range(20)]
    _, rules = url_filters.mine(spark.createDataFrame(rows, "tokens array<string>, verdict string"), 0.05, 0.9)
    assert [(sorted(r.antecedent), r.confidence) for r in rules.where("verdict = 'block'").collect()] == [(tokens, 1.0)]


def test_no_rows_and_no_labels(spark):
    assert url_filters.judge(spark.createDataFrame([], "page_id long, url string")).collect() == []
    assert [r.verdict for r in url_filters.judge(spark.createDataFrame([(1, "http://q.net/")], "page_id long, url string")).collect()] == ["allow"]


def toxic_corpus(n=900, seed=6):
    rnd = random.Random(seed)
    word = lambda: "".join(rnd.choice(["th", "er", "an", "on", "is", "ou"]) for _ in range(rnd.randint(1, 4)))
    out = []
    for i in range(n):
        words = [word() for _ in range(rnd.randint(20, 200))]
        bad = rnd.random() < 0.2
        if bad:
            for _ in range(max(2, len(words) // rnd.choice([10, 40]))):
                words[rnd.randrange(len(words))] = rnd.choice(["vile", "awful", "horrid" + rnd.choice(["er", "ly", "ness"])])
        out.append((i, " ".join(words), int(bad)))
    return out


def test_held_out_accuracy_and_order_of_grades(spark):
    rows = toxic_corpus()
    docs = spark.createDataFrame([(i, t, 7) for i, t, _ in rows] + [(5000, None, 1), (5001, "", 1), (5002, "!!", 1)], "doc_id long, text string, severity int")
    labels = spark.createDataFrame([(i, 0, y) for i, _, y in rows if i < 600] + [(4, None, None), (7000, 0, 1), (3, 1, 1 - rows[3][2])][:2], "doc_id long, quality int, toxic int")
    model = toxicity.train(docs, labels)
    got = {r.doc_id: r for r in toxicity.score_documents(docs, model).collect()}
    test = [(i, y) for i, _, y in rows if i >= 600]
    assert sum(got[i].toxic == bool(y) for i, y in test) >= 0.97 * len(test)
    assert not any(got[i].toxic for i in (5000, 5001, 5002))
    assert (np.diff(model.thresholds) > 0).all() and all(0 <= r.severity <= 2 for r in got.values())
    kept = toxicity.keep_clean(docs, model)
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == sorted(i for i, r in got.items() if not r.toxic)


def test_ordinal_model_shares_weights():
    rnd = np.random.default_rng(2)
    x = rnd.normal(0, 1, (3000, 2))
    z = 2 * x[:, 0] - x[:, 1] + rnd.logistic(0, 1, 3000)
    w, cuts = toxicity.fit_ordinal(x, np.digitize(z, [-1.0, 1.5]), 3, penalty=0.0)
    assert np.allclose(w, [2, -1], atol=0.2) and np.allclose(cuts, [-1, 1.5], atol=0.2)


def test_without_usable_labels(spark):
    docs = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert [(r.severity, r.toxic) for r in toxicity.score_documents(docs, toxicity.train(docs, none)).collect()] == [(0.0, False)] * 2
    assert toxicity.score_documents(docs.where("false"), toxicity.fit([])).collect() == []


def test_long_urls_are_mined_in_seconds(spark):
    import random
    import time

    rnd, began = random.Random(1), time.time()
    same = "http://a.org/" + "/".join(f"p{i}" for i in range(40))
    rows = [(i, same) for i in range(50)]
    for i in range(200):
        keys = "&".join(f"k{j}=1" for j in range(40) if rnd.random() < 0.9)
        rows.append((1000 + i, f"http://x{rnd.randrange(5)}.com/{rnd.choice(['fr', 'de'])}/y?{keys}"))
    rows += [(5000 + i, f"http://a.net/p0/other{i}?k{i}=2") for i in range(20)]
    got = {r.page_id: (r.rule, r.verdict, r.mined_tokens) for r in url_filters.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert len(got) == len(rows) and time.time() - began < 120
    assert all(got[i][:2] == ("org/", "allow") for i in range(50))
    assert got[5000][1] == "allow" and got[5000][2]  # a token of the long URL stands for all of them
    few = [(i, f"http://h{i}.com/de/q") for i in range(4)] + [(10, "http://h1.net/q")]
    assert {r.mined_tokens for r in url_filters.judge(spark.createDataFrame(few, "page_id long, url string")).collect()} == {None}  # four URLs support nothing


def test_every_combination_gets_its_best_rule(spark):
    from itertools import combinations

    rnd, names = random.Random(8), list("abcdefgh")
    rows = []
    for _ in range(300):
        held = [t for t in names if rnd.random() < 0.6]
        rows.append((held, "block" if ("a" in held) + ("c" in held) + ("f" in held) + (rnd.random() < 0.3) >= 3 else "allow"))
    rows += [([*names[:4], "same", "x"], "allow")] * 9 + [(["b", "only"], "block")] * 7
    labelled = spark.createDataFrame(rows, "tokens array<string>, verdict string")
    wanted = sorted({tuple(sorted(t for t in [*names, "same", "only"] if rnd.random() < 0.5)) for _ in range(60)} | {tuple(names)})

    def best(held):
        found = []
        for antecedent in (set(x) for k in range(1, len(held) + 1) for x in combinations(held, k)):
            has = [v for t, v in rows if antecedent <= set(t)]
            found += [(has.count(v) / len(has), has.count(v) / len(rows), v) for v in ("allow", "block") if has.count(v) >= 6 and has.count(v) / len(has) >= 0.8]
        return max(found, default=None)

    want = {c: b for c in wanted if (b := best(c))}
    assert len(want) > 30 and {b[2] for b in want.values()} == {"allow", "block"}
    for most_items in (12, 3, 0):
        items, rules = url_filters.mine(labelled, 0.02, 0.8, 6, most_items)
        assert (items.beyond > 0) == (most_items < 12)
        asked = spark.createDataFrame([(list(c),) for c in wanted], "frequent array<string>")
        found = url_filters.mined_verdicts(asked, items, rules)
        if items.beyond:
            found = url_filters.improved(asked, found, labelled, items, 0.8)
        got = {tuple(r.frequent): r for r in found.collect()}
        assert {c: (r.confidence, r.support, r.mined) for c, r in got.items()} == want
        for c, r in got.items():  # the tokens given are a rule with these figures
            has = [v for t, v in rows if {items.named[x] for x in r.because.split()} <= {items.named.get(x) for x in t}]
            assert (has.count(r.mined) / len(has), has.count(r.mined) / len(rows)) == want[c][:2]


def test_rules_longer_than_the_mined_items(spark):
    keys = [f"k{i}" for i in range(20)]
    urls = [f"http://a.com/de/?{'&'.join(keys)}"] * 20 + [f"http://a.com/fr/?{'&'.join(k for k in keys if k != x)}" for x in keys for _ in range(20)]
    urls += [f"http://n.net/q?{'&'.join(keys)}", f"http://n.net/q?{'&'.join(keys[1:])}", "http://n.net/q?k19", "http://n.net/q"]
    got = [(r.verdict, r.mined_tokens) for r in url_filters.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), min_confidence=0.95).orderBy("page_id").tail(4)]
    assert [v for v, _ in got] == ["block", "allow", "allow", "allow"]
    assert got[0][1].split() == sorted(f"key:{k}" for k in keys) and got[2][1] == "key:k19" and got[3][1] is None
