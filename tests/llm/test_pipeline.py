import corpus_pipeline
from bagview.llm.packing import WordIds
from tests.llm.test_filters import toxic_corpus
from tests.llm.test_near_duplicates import brute as classes
from tests.llm.test_pii import brute as spans


def test_stages_take_effect(spark, tmp_path):
    from bagview import _tokenizer_assets as P

    rows = toxic_corpus(300, 9)
    docs = [(i, t, "en", "s", len(t)) for i, t, _ in rows]
    docs += [(1000 + k, rows[5][1], "en", "s", 1) for k in range(3)] + [(2000, "write to a@b.cd or call +1 (377) 555-0271 now please", "en", "s", 1), (2001, None, None, None, None), (2002, "", "en", "s", 0)]
    docs += [(2000, "write to a@b.cd or call +1 (377) 555-0271 now please", "en", "s", 1)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, y) for i, _, y in rows], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    now, kept = spark.read.parquet(f"{tmp_path}/documents.parquet"), []
    columns = now.columns
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, now, str(tmp_path))
        if k < 3:
            assert out.columns == columns
        out.write.parquet(f"{tmp_path}/{k}")
        now = spark.read.parquet(f"{tmp_path}/{k}")
        kept.append(now.collect())
    clean = {r.doc_id for r in kept[0]}
    assert sum((i in clean) == (not y) for i, _, y in rows) >= 0.97 * len(rows)
    want = {c for _, c, _ in classes([(r.doc_id, r.text) for r in kept[0]])}
    assert {r.doc_id for r in kept[1]} == want and len(kept[1]) == len(want)
    assert not any(spans(r.text) for r in kept[2]) and len(kept[2]) == len(kept[1])
    assert [r.text for r in kept[2] if r.doc_id == 2000] == ["write to [email] or call [phone] now please"]
    words = WordIds(P.path("word_bpe_49k.json"))
    tokens = {r.doc_id: len(words.encode([r.text or ""])[0]) // 4 + 1 for r in kept[2]}
    assert {r.doc_id: r.doc_tokens for r in kept[3]} == tokens
    assert sum(r.length for r in kept[3]) == sum(tokens.values())
    again = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert sorted((r.doc_id, r.start, r.ids_crc32) for r in again) == sorted((r.doc_id, r.start, r.ids_crc32) for r in kept[3])


def test_empty_tables_clashing_columns_and_the_session(spark, tmp_path):
    schema = "doc_id long, text string, lang string, source string, n_chars long, `a.b` string, digest string, K_ID int, label string"
    words = "one two three four five six seven eight nine ten"
    rows = [(1, words, "en", "s", 3, "y", "d", 1, None), (1, words, "en", "s", 3, "x", "d", 1, None), (2, None, None, None, None, None, None, None, None), (None, "mail a@b.cd", "en", "s", 1, "z", None, 2, "l")]
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    for name, data in (("some", rows), ("none", [])):
        spark.createDataFrame(data, schema).write.parquet(f"{tmp_path}/{name}/documents.parquet")
        spark.createDataFrame([(1, 1, 0), (1, 1, 1), (50, 1, 1)] if data else [], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/{name}/labels.parquet")
        now = spark.read.parquet(f"{tmp_path}/{name}/documents.parquet")
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES[:3]):
            out = stage(spark, now, f"{tmp_path}/{name}")
            assert out.columns == now.columns
            out.write.parquet(f"{tmp_path}/{name}/{k}")
            now = spark.read.parquet(f"{tmp_path}/{name}/{k}")
        left = sorted(((r.doc_id, r.text, r["a.b"]) for r in now.collect()), key=str)
        assert left == ([(1, words, "x"), (2, None, None), (None, "mail [email]", "z")] if data else [])
        assert len(corpus_pipeline.run(spark, f"{tmp_path}/{name}").collect()) == len(left)
    assert spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == before
