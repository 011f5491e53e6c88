"""Losses of samples without a row per position, against those of joins."""

import math

import pytest
from pyspark.sql import functions as F

from gramloom.operators import counts, needed, smooth
from gramloom.plans import catalog, experiments  # noqa: F401

TEXTS = ["abracadabra abracadabra", None, "", "banana bandana", "aé😀aé😀aé" * 3, "zzz", "abra" * 50, "unseen Ω after abracadabra", "a", "the abracadabra of bandanas ☃", "xabracadabra"]
CELLS = [("diversity", "raw", 4.0), ("diversity", "excl", 0.5), ("dirichlet", "excl", 2.0), ("discount", "raw", 0.7), ("discount", "excl", 0.7)]


@pytest.mark.parametrize(("n", "limits"), [(5, {}), (8, {"SPAN": 7, "MOST": 30, "GROUP": 20}), (12, {"SPAN": 7, "MOST": 30, "HASHED": 1 << 9}), (5, {"MOST_BITS": 2}), (4, {})])
def test_losses_equal_those_of_joins(spark, monkeypatch, n, limits):
    for name, value in limits.items():
        monkeypatch.setattr(needed, name, value)
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string").repartition(3)
    train, test = docs.where("doc_id < 9"), docs.where("doc_id >= 6")
    moments = needed.sample_losses(train, test, n, 3, CELLS, modulus=2)
    got = {(r.method, r.mode, r.parameter, r.part): r for r in needed.pooled(moments, "method", "mode", "parameter", "part").collect()}
    grams, rows = counts.count_grams(train, n).persist(), counts.windows(test, n, "doc_id", every=3)
    f = {mode: smooth.features(rows, g, "doc_id", "pos").persist() for mode, g in (("raw", grams), ("excl", counts.mixed_counts(grams, n)))}
    for method, mode, p in CELLS:
        losses = smooth.grid(f[mode], method, (p,), [n], "doc_id").groupBy((F.col("doc_id") % 2).alias("part"))
        for r in losses.agg(F.count("*").alias("samples"), F.avg("loss").alias("mean"), F.stddev_samp("loss").alias("sd")).collect():
            own = got.pop((method, mode, p, r.part))
            assert own.samples == r.samples and math.isclose(own.mean, r["mean"], rel_tol=1e-9) and math.isclose(own.sd, r.sd, rel_tol=1e-9)
    assert not got


def test_lower_orders_of_raw_counts(spark):
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    train, test = docs.where("doc_id < 9"), docs.where("doc_id >= 6")
    moments = needed.sample_losses(train, test, 8, 3, [("diversity", "raw", 4.0)], [2, 4, 8])
    got = {r.n: r for r in needed.pooled(moments, "n").collect()}
    f = smooth.features(counts.windows(test, 8, "doc_id", every=3), counts.count_grams(train, 8), "doc_id", "pos")
    for r in smooth.grid(f, "diversity", (4.0,), [2, 4, 8]).groupBy("n").agg(F.count("*").alias("samples"), F.avg("loss").alias("mean"), F.stddev_samp("loss").alias("sd")).collect():
        assert got[r.n].samples == r.samples and math.isclose(got[r.n].mean, r["mean"], rel_tol=1e-9) and math.isclose(got[r.n].sd, r.sd, rel_tol=1e-9)


def test_letters_of_several_words():
    of = needed.Letters(list(range(100, 300)), 12)
    letters = [needed.np.array([(7 * j + i) % 201 for i in range(5)]) for j in range(12)]
    words = of.words(letters)
    assert len(words) == 2 and all((of.letter(words, j) == letters[j]).all() for j in range(12))


@pytest.mark.parametrize("name", ["entropy_variance", "smoothing_12"])
def test_no_gram_of_the_corpus_is_a_row(spark, sf_tiny, name, monkeypatch):
    monkeypatch.setattr(catalog, "grams", None)
    monkeypatch.setattr(counts, "count_grams", None)
    rows = catalog.QUERIES[name](spark, sf_tiny)
    assert rows.count() == (3 if name == "entropy_variance" else 5) and rows.agg(F.min("entropy")).first()[0] > 0


def test_class_grams_are_counted_where_texts_are_read(spark, monkeypatch):
    docs = spark.createDataFrame([(i, t, [None, "a", "b"][i % 3]) for i, t in enumerate(TEXTS)], "u long, text string, y string").repartition(3)
    want = sorted(map(tuple, counts.count_grams(docs, 4, "y").collect()), key=repr)
    monkeypatch.setattr(counts, "count_windows", None)
    assert sorted(map(tuple, catalog._class_grams(docs, [None, "a", "b"], 4).collect()), key=repr) == want
