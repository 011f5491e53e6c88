"""Losses of every character of the stream, against a count by hand and the SQL."""

from math import log2

import numpy as np
import pyarrow as pa
import pytest

from gramloom.operators import asof, prequential, smooth
from gramloom.plans import catalog, experiments
from test_asof import TEXTS, by_hand
from test_whole_tables import rows_of, rows_of_sql


def means_by_hand(texts, rates, orders):
    total = sum(len(t or "") for t in texts)
    losses = {}
    for off, f in by_hand(texts, max(orders), range(1, total + 1)).items():
        for parameter in smooth.GRID:
            p = 1 / 256
            for k in range(1, max(orders) + 1):
                _, c, ext, num = f[k - 1] if k <= len(f) else (k, 0, 0, 0)
                p = (c + parameter * num * p) / (ext + parameter * num) if ext else p
                if k in orders:
                    for r in rates:
                        if off % r == 0:
                            losses.setdefault((r, k, parameter), []).append(-log2(p))
    return {key: (len(x), sum(x) / len(x)) for key, x in losses.items()}


@pytest.mark.parametrize("ids", [1 << 11, 2])
def test_every_character_is_scored(spark, monkeypatch, ids):
    monkeypatch.setattr(asof, "IDS", ids)
    texts = TEXTS * 3
    rows = [(i, t) for i, t in enumerate(texts)][::-1] + [(None, "abra")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.every, r.n, r.parameter): (r.samples, r["mean"]) for r in prequential.rate_losses(docs, (1, 7, 100, 10**6), [2, 3, 4], smooth.GRID).collect()}
    want = means_by_hand(["abra", *texts], (1, 7, 100), [2, 3, 4])
    assert got.keys() == want.keys() and got[1, 2, 4.0][0] == sum(len(t or "") for t in texts) + 4
    assert all(got[x][0] == want[x][0] and abs(got[x][1] - want[x][1]) < 1e-9 for x in want)


@pytest.mark.parametrize("dense", [prequential.DENSE, 1])
def test_pieces_of_a_range_go_on_with_the_counts(monkeypatch, dense):
    monkeypatch.setattr(prequential, "DENSE", dense)
    monkeypatch.setattr(prequential, "STEP", 5)
    codes, edges, _ = asof._laid(pa.table({"doc_id": list(range(len(TEXTS))), "text": TEXTS, "base": [0] * len(TEXTS)}))
    grams = prequential.Grams(codes, edges, 4)
    want = by_hand(TEXTS, 4, range(1, len(codes) + 1))
    for step in (1, 3, 64):
        for a, _, counts in prequential.walk(grams, np.zeros((3, grams.first[-1]), np.int64), 4, step):
            for i in range(len(counts[0][0])):
                f = want[a + i + 1]
                assert [tuple(x[i] for x in row) for row in counts] == [f[k][1:] if k < len(f) and f[k][2] else (0, 0, 1) for k in range(4)]


def test_no_documents(spark):
    docs = spark.createDataFrame([(1, None), (2, "")], "doc_id long, text string")
    assert prequential.rate_losses(docs, (1, 25), [2, 3, 4], smooth.GRID).isEmpty()


def test_rates_reach_from_every_character_to_few(spark, sf_tiny):
    """Before, the least rate was one character in 500, with nothing to hold it against."""
    got = rows_of(spark, sf_tiny, "sample_rate_ablation")
    assert len(got) == 3 * len(experiments.RATES) and min(experiments.RATES) == 1
    assert got == rows_of_sql(sf_tiny, "sample_rate_ablation")


def test_sampled_rates_are_as_the_samples_have_them(spark, sf_tiny):
    walked = catalog._asof_losses(spark, sf_tiny).groupBy("n", "parameter").avg("loss").collect()
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    got = {(r.n, r.parameter): r["mean"] for r in prequential.rate_losses(docs, (catalog.ASOF,), [2, 3, 4], smooth.GRID).collect()}
    assert len(walked) == len(got) and all(abs(got[r.n, r.parameter] - r["avg(loss)"]) < 1e-9 for r in walked)
