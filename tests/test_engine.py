import math
import subprocess
import sys

import pytest
from pyspark.sql import functions as F

from gramloom.operators import compiled, counts, smooth
from gramloom.plans import catalog, experiments, sqlforms, streams  # noqa: F401

#: gram: (suffix, log2 P, log2 (1 - weight), first daughter): fixed values of the worked 3-gram model.
WORKED = {
    "": (None, None, -0.6323, 1), "a": (0, -2.6099, -0.4150, 6), "b": (0, -3.8989, -0.5850, 9), "r": (0, -3.8989, -0.5850, 12),
    "ab": (2, -2.5123, -0.5850, 13), "br": (5, -1.4034, -0.5850, 16), "ra": (1, -1.1761, -0.3219, 19), "abr": (9, -0.7726, None, None), "rac": (7, -1.8843, None, None),
}


@pytest.fixture(scope="module")
def toy(spark):
    return counts.count_grams(spark.createDataFrame([(1, "abracadabra")], "doc_id long, text string"), 3).persist()


def test_worked_model(spark, toy):
    rows = {r.gram: r for r in compiled.compile_model(toy, 3, 4.0).collect()}
    assert len(rows) == 20
    for gram, (suf, logp, log1ml, dtr) in WORKED.items():
        r = rows[gram]
        assert (r.suf, r.dtr) == (suf, dtr)
        for got, want in ((r.logp, logp), (r.log1ml, log1ml)):
            assert got is want is None or abs(got - want) < 1e-4
    model = compiled.compile_model(toy, 3, 4.0)
    docs = spark.createDataFrame(list(enumerate(["abracadabra", "aba", "zzz", "rab", "", None, "abracadabra" * 400])), "doc_id long, text string")
    got = {r.doc_id: r for r in compiled.score_compiled(docs, model).collect()}
    f = smooth.features(counts.windows(docs, 3, "doc_id"), toy, "doc_id", "pos")
    want = {r.doc_id: r.x for r in f.groupBy("doc_id").agg(F.sum(F.log2(smooth.fold(F.col("f"), "diversity", F.lit(4.0)))).alias("x")).collect()}
    for i, text in ((r.doc_id, r.text) for r in docs.collect()):
        assert math.isclose(got[i].log2p, want.get(i, 0.0), abs_tol=1e-6) and got[i].backoffs <= len(text or "")
    each = compiled.score_positions(docs, model).groupBy("doc_id").agg(F.count("*").alias("n"), F.sum("log2p").alias("x"), F.max("hit_order").alias("top")).collect()
    assert {r.doc_id: r.n for r in each}[6] == 4400 and all(math.isclose(r.x, got[r.doc_id].log2p, abs_tol=1e-6) for r in each) and max(r.top for r in each) == 3


def test_counts_of_the_word(toy):
    got = {r.gram: r.cnt for r in toy.collect()}
    assert got["a"] == 5 and got["bra"] == 2
    stats = {(r.k, r.ctx): (r.ext, r.num) for r in counts.context_stats(toy).collect()}
    assert stats[1, "a"] == (4, 3) and stats[0, ""] == (11, 5)
    local = {(r.gram): (r.ext, r.num) for r in counts.with_context(toy).collect()}
    assert local["ab"] == (4, 3) and local["bra"] == (2, 1)


def test_long_and_empty_texts(spark):
    text = "xyz" * 700
    rows = spark.createDataFrame([(1, text), (2, ""), (3, None), (4, "q")], "doc_id long, text string")
    got = {r.gram: r.cnt for r in counts.count_grams(rows, 5).collect()}
    assert got["xyzxy"] == sum(text.startswith("xyzxy", i) for i in range(len(text))) and got["q"] == 1 and sum(c for g, c in got.items() if len(g) == 1) == 2101


@pytest.mark.parametrize("name", ["gram_totals", "prob_diversity", "exclusion_counts", "alphabet_profile", "node_census"])
def test_queries_equal_their_sql(spark, sf_tiny, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.sql(f"create view {t} as select * from '{sf_tiny}/{t}.parquet'")
    df = catalog.QUERIES[name](spark, sf_tiny)
    want = con.sql(catalog.ORACLES[name])
    columns = sorted(df.columns)
    assert columns == sorted(want.columns)
    order = [want.columns.index(c) for c in columns]
    assert sorted((tuple(r[c] for c in columns) for r in df.collect()), key=repr) == sorted((tuple(r[i] for i in order) for r in want.fetchall()), key=repr)


def test_entry_works_without_the_training_data_operators():
    code = "import sys; sys.modules['gramloom.llm'] = None; import __spark_entry__ as e; assert len(e.queries()) > 50 and 'pipeline' not in e.queries()"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=__file__.rsplit("/", 2)[0])
