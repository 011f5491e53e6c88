import hashlib
import re

from pyspark.sql import functions as F

from gramloom.llm import pii


def brute(text):
    text = text or ""
    out = []
    for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text):
        out.append(("email", *m.span()))
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text):
        if all(int(p) <= 255 for p in m[0].split(".")):
            out.append(("ip", *m.span()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = [int(c) for c in m[0] if c.isdigit()][::-1]
        if 13 <= len(d) <= 19 and sum(sum(divmod(2 * x, 10)) if i % 2 else x for i, x in enumerate(d)) % 10 == 0:
            out.append(("card", *m.span()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text):
        if 9 <= sum(c.isdigit() for c in m[0]) <= 15:
            out.append(("phone", *m.span()))
    return [":".join(map(str, s)) for s in out]


def test_base_spans_equal_the_patterns(spark, sf_small):
    docs = spark.read.parquet(f"{sf_small}/documents.parquet").select("doc_id", "text")
    odd = [
        (-1, None), (-2, ""), (-3, "a@b.c_d@e.f %x@y.z..q@r.s-"), (-4, "1.2.3.4.5.6.7.8 256.1.1.1 0001.2.3.04"), (-5, "é 4111 1111-1111 1111  4111 1111 1111 1112"),
        (-6, "+1 (310) 555-4510 ++12 3456789 +1234567890123456 +1.2"), (-7, "9" * 30_000), (-8, "a." * 20_000 + "@"), (-9, "4111111111111111" * 2), (-10, "x@y@z.com 12 34 56-78 90 12 34 5"),
        (-11, "token = \"2321bac4d15ec8f90433955bf9d3cf61da5bdd1e\""), (-12, "\U0001f600 a@b.cc"), (-3, "a@b.c_d@e.f %x@y.z..q@r.s-"),
    ]
    rows = docs.unionByName(spark.createDataFrame(odd, "doc_id long, text string")).withColumn("base", F.lit(1)).withColumn("spans", F.lit("x"))
    texts = {r.doc_id: r.text for r in rows.collect()}
    got = pii.digest(pii.find_personal_data(rows, pii.train(rows))).collect()
    assert len(got) == len(odd) + 1000
    for r in got:
        want = brute(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(",".join(want).encode()).hexdigest(), r.doc_id
        assert (r.spans + ",").startswith("".join(w + "," for w in want))
        for k in pii.BASE:
            assert r[f"n_{k}"] == sum(w.startswith(k) for w in want)


def test_redaction_and_empty_table(spark):
    rows = spark.createDataFrame([(1, "mail a@b.cc now, call +1 (310) 555-4510"), (2, None)], "doc_id long, text string")
    found = pii.find_personal_data(rows, (pii.BoostedTrees(), dict.fromkeys(pii.GENERATORS, 2.0)))
    texts = {r.doc_id: r.x for r in found.select("doc_id", pii.redacted(F.col("text"), F.col("spans")).alias("x")).collect()}
    assert texts == {1: "mail [EMAIL] now, call [PHONE]", 2: ""}
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert pii.digest(pii.find_personal_data(empty, pii.train(empty))).collect() == []


def test_secrets_are_added(spark, sf_small):
    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    got = pii.digest(pii.find_personal_data(docs, pii.train(docs))).where("spans like '%secret:%'")
    assert got.count() > 5


def test_long_hostile_texts_take_seconds(spark):
    mails = "ab@cd.ef " * 110_000
    rows = [(1, "a@" + "bb." * 100_000 + "cc"), (2, mails), (3, "1.2.3.4 4111 1111 1111 1111, +1 (310) 555-4510;" * 3000), (4, "x at y dot zz " * 20_000), (5, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r for r in pii.digest(pii.find_personal_data(docs, pii.train(docs))).collect()}
    for i, text in rows:
        assert got[i].base_sha256 == hashlib.sha256(",".join(brute(text)).encode()).hexdigest(), i
    assert got[2].n_email == 110_000
