"""Operators that learn: certificates, held-out results and odd rows."""

import math
import random

import pytest

from gramloom.llm import langid, toxicity
from gramloom.llm.quality import binomial_tail, cutoffs, measured, quality_verdicts


def words(rng, letters, n):
    return " ".join("".join(rng.choices(letters, k=rng.randint(2, 8))) for _ in range(n))


def test_binomial_tail_is_exact():
    for n, k, p in ((10, 0, 0.1), (30, 4, 0.2), (200, 1, 0.01)):
        assert math.isclose(binomial_tail(k, n, p), sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1)), rel_tol=1e-9)


def test_certified_cutoffs_reject_few_good_documents(spark):
    rng = random.Random(1)
    rows, labels = [], []
    for i in range(4000):
        bad = i % 8 == 0
        text = words(rng, "abcdefghijklmnopqrst", 60) + (" #" * 40 if bad else " #" * (i % 3))
        rows.append((i, text, "en" if i % 10 else "tiny", 1))
        labels.append((i, 0 if bad else 1))
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, kept int")
    tags = spark.createDataFrame(labels, "doc_id long, quality int")
    chosen = cutoffs(measured(docs, keep=("lang",)), tags)
    assert ("en", "symbols_per_word") in chosen
    got = {r.doc_id: r.kept for r in quality_verdicts(docs, tags).collect()}
    bad = [i for i in range(4000) if i % 8 == 0 and i % 10]
    assert sum(not got[i] for i in bad) > 0.95 * len(bad)
    good = [i for i in range(4000) if i % 8]
    assert sum(not got[i] for i in good) <= 0.01 * len(good)
    # too few labels: the exact bound certifies nothing, so nothing is rejected
    few = spark.createDataFrame(labels[:60], "doc_id long, quality int")
    assert cutoffs(measured(docs, keep=("lang",)), few) == {}


ODD = [(None, None), (-1, ""), (-2, None), (-3, "12 34 !!"), (-4, "x" * 300_000), (7, "copy of seven"), (7, "copy of seven")]


@pytest.fixture(scope="module")
def labelled(spark):
    rng = random.Random(2)
    rows, labels = [], []
    for i in range(3000):
        insult, group = rng.random() < 0.5, rng.random() < 0.5
        text = words(rng, "abcdefgh", 12) + (" zorgon" if insult else " mild") + (" plinkers" if group else " nobody") + " " + words(rng, "abcdefgh", 6)
        rows.append((i, text, 1))
        labels.append((i, int(insult and group)))
    return spark.createDataFrame(rows + [(*r, 2) for r in ODD], "doc_id long, text string, score int"), spark.createDataFrame(labels, "doc_id long, toxic int"), dict(labels)


def test_toxic_pairs_of_terms_are_learned(spark, labelled):
    docs, tags, truth = labelled
    rows = toxicity.learn_and_score(docs, tags).collect()
    assert len(rows) == 3000 + len(ODD)
    held = [r for r in rows if r.held_out and r.doc_id in truth and r.doc_id != 7]
    right = sum((r.score >= 0.5) == (truth[r.doc_id] == 1) for r in held)
    assert len(held) > 500 and right > 0.9 * len(held)
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in rows)
    copies = {r.score for r in rows if r.doc_id == 7 and r.score is not None}
    assert len(copies) <= 2  # the row of the table and the two equal ones
    assert toxicity.learn_and_score(docs.limit(0), tags).collect() == []


def test_languages_of_odd_rows(spark):
    rng = random.Random(3)
    rows = []
    for i in range(1200):
        lang = ("en", "xx")[i % 2]
        rows.append((i, words(rng, "aeioudt" if lang == "en" else "zqkxvwj", 30), lang if i % 11 else None, 1.0))
    odd = [(i, t, None, 0.0) for i, t in ODD]
    docs = spark.createDataFrame(rows + odd, "doc_id long, text string, lang string, score double")
    got = langid.learn_and_identify(docs).collect()
    assert len(got) == len(rows) + len(odd)
    held = [r for r in got if r.held_out and r.doc_id is not None and r.doc_id >= 0 and r.doc_id != 7]
    assert sum(r.lang_pred == ("en", "xx")[r.doc_id % 2] for r in held) > 0.97 * len(held)
    und = {r.doc_id for r in got if r.lang_pred == "und"}
    assert und == {None, -1, -2, -3}
    assert all(0 <= r.score <= 1 for r in got)
    assert langid.learn_and_identify(docs.limit(0)).collect() == []
