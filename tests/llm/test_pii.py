import hashlib
import re

from bagview.llm import pii

BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
ROWS = [
    (1, None), (2, ""), (3, "a@b.c_d@e.f x@y z@@q.r.s. 😀 é 1.2.3.4.5.6.7.8 256.1.1.1 0001.2.3.255"),
    (4, "4111 1111-1111 1111, 4111111111111111x 4111  1111 +1 (377) 555-0271. +12 +123456789012345678"),
    (5, "5" * 9000 + " @ " + "a" * 20000 + "@b.c"), (6, "DE89 3704 0044 0532 0130 00 bank, GB82WEST12345698765432 iban, GB83WEST12345698765432 iban"),
    (7, "1" * 5000 + "." + "1 " * 4000), (8, "ssn 123-45-6789, order 123-45-6789, 000-12-3456"), (8, "x.y@z.w\nx.y@z.w +44 20 7946 0958"),
    (9, 'token = "ede43f42c939b6405768150e0411590525cf889e" ' + "and so on " * 9 + 'sha ede43f42c939b6405768150e0411590525cf889e'), (10, "a%b+c@d-e.f-g.h, 192.168.0.1:80 5500-0000 0000-0004"), (None, "q@r.s"),
]


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        n = int(c)
        total += (n * 2 - 9 if n > 4 else n * 2) if i % 2 else n
    return total % 10 == 0


def brute(text):
    found = []
    for no, (kind, pattern) in enumerate(BASE.items()):
        for m in re.finditer(pattern, text or ""):
            digits = re.sub("[^0-9]", "", m.group())
            if kind == "ip" and any(int(x[-4:]) > 255 or len(x.lstrip("0")) > 3 for x in m.group().split(".")):
                continue
            if kind == "card" and not (14 <= len(digits) <= 19 and luhn(digits)):
                continue
            if kind == "phone" and not 10 <= len(digits) <= 15:
                continue
            found.append((m.start(), no, kind, m.end()))
    return ",".join(f"{k}:{s}:{e}" for s, _, k, e in sorted(found))


def test_base_spans_equal_brute_force(spark, tmp_path):
    spark.createDataFrame(ROWS, "doc_id long, text string").withColumnRenamed("x", "y").write.parquet(f"{tmp_path}/documents.parquet")
    got = pii.op7_pii(spark, str(tmp_path)).collect()
    want = sorted((str(i), hashlib.sha256(brute(t).encode()).hexdigest()) for i, t in ROWS)
    assert sorted((str(r.doc_id), r.base_sha256) for r in got) == want
    for r in got:
        for kind in BASE:
            assert r[f"n_{kind}"] == len(re.findall(rf"\b{kind}:", r.spans))
        starts = [int(x.split(":")[1]) for x in r.spans.split(",") if x]
        assert starts == sorted(starts)


def test_validators_and_context(spark):
    got = {r.doc_id: [(s.kind, s.start) for s in r.spans] for r in pii.find_spans(spark.createDataFrame(ROWS, "doc_id long, text string").where("doc_id in (6, 9)")).collect()}
    assert [k for k, _ in got[6]] == ["iban", "iban"]
    assert got[9] == [("secret", 9)]  # the second one has no word that speaks for it


def test_redaction_keeps_columns_and_rows(spark):
    df = spark.createDataFrame([(1, "mail a@b.cd now", "x", 3), (2, None, None, None), (3, "clean", "y", 5)], "doc_id long, text string, spans string, start int")
    out = pii.redact(df)
    assert out.columns == df.columns
    assert sorted((tuple(r) for r in out.collect()), key=lambda r: r[0]) == [(1, "mail [email] now", "x", 3), (2, None, None, None), (3, "clean", "y", 5)]
    assert pii.redact(df.where("false")).collect() == []
