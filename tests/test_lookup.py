"""Texts scored by a held model against joins, and without a row a position."""

import math

import pytest
from pyspark.sql import functions as F

from gramloom.operators import counts, lookup, smooth
from gramloom.plans import catalog, experiments, sqlforms, streams  # noqa: F401

TEXTS = ["abracadabra", None, "", "banana bandana", "aé😀aé😀aé", "zzz", "abra" * 150, "unseen Ω after seen"]


def joined(docs, grams, own):
    f = smooth.features(counts.windows(docs, 4, "doc_id"), grams, "doc_id", "pos")
    p = smooth.fold(smooth.leave_one_out(F.col("f")) if own else F.col("f"), "diversity", F.lit(4.0))
    return {r.doc_id: (r.n, r.x) for r in f.groupBy("doc_id").agg(F.count("*").alias("n"), F.sum(F.log2(p)).alias("x")).collect()}


@pytest.mark.parametrize("own", [False, True])
@pytest.mark.parametrize("limits", [{}, {"DENSE": 1, "SPAN": 20}, {"MOST_GRAMS": 3}])
def test_scores_equal_those_of_joins(spark, monkeypatch, own, limits):
    for name, value in limits.items():
        monkeypatch.setattr(lookup, name, value)
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    grams = counts.count_grams(docs if own else docs.where("doc_id < 5"), 4).persist()
    got = {r.doc_id: (r.chars, r.log2p) for r in lookup.text_scores(docs, grams, 4, 4.0, own=own).collect()}
    want = joined(docs, grams, own)
    assert got.keys() == want.keys()
    for i in want:
        assert got[i][0] == want[i][0] and math.isclose(got[i][1], want[i][1], abs_tol=1e-9)


@pytest.mark.parametrize("name", ["score_joined_docs", "low_entropy_docs", "benchmark_overlap", "classify_lang", "classify_lang_measures"])
def test_no_position_becomes_a_row(spark, sf_tiny, name):
    plan = catalog.QUERIES[name](spark, sf_tiny)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Generate explode" not in plan


@pytest.mark.parametrize("limits", [{}, {"DENSE": 1, "SPAN": 20}, {"MOST_GRAMS": 3}])
def test_sampled_counts_equal_those_of_joins(spark, monkeypatch, limits):
    for name, value in limits.items():
        monkeypatch.setattr(lookup, name, value)
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    grams = counts.count_grams(docs.where("doc_id < 5"), 4).persist()
    got = sorted((r.doc_id, r.pos, r.f) for r in lookup.sample_features(docs, grams, 4, 3).collect())
    want = smooth.features(counts.windows(docs, 4, "doc_id", every=3), grams, "doc_id", "pos")
    assert got == sorted((r.doc_id, r.pos, r.f) for r in want.collect())


@pytest.mark.parametrize("name", ["stream_gram_totals", "stream_test_then_train"])
def test_a_batch_arrives_in_as_many_files_as_tasks_wrote(spark, sf_tiny, name, monkeypatch):
    seen = []
    drain = streams.online.drain
    monkeypatch.setattr(streams.online, "drain", lambda stream, each, *a: drain(stream, lambda b, i: (seen.append((i, b.select(F.input_file_name()).distinct().count())), each(b, i)), *a))
    monkeypatch.setattr(streams.corpus, "load", lambda s, d, t="documents", load=streams.corpus.load: load(s, d, t).repartition(3))
    assert catalog.QUERIES[name](spark, sf_tiny).count() in (3, 24)
    assert [i for i, _ in seen] == [0, 1, 2, 3] and all(n == 3 for _, n in seen)
