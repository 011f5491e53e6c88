"""Counts before sampled positions: the walk over texts against the joins and a count by hand."""

import pyspark.sql.functions as F
import pytest

from gramloom.operators import asof, heldout

TEXTS = ["abracadabra", None, "", "banana bandana", "aé😀aé😀aé", "q", "abra" * 150, "the cat sat on the mat " * 9]


def by_hand(texts, n, wanted):
    grams, out, off = {}, {}, 0
    for text in texts:
        for i in range(len(text or "")):
            off += 1
            rows = []
            for k in range(1, min(n, i + 1) + 1):
                ctx, ch = text[i + 1 - k : i], text[i]
                seen = grams.setdefault((k, ctx), {})
                rows.append((k, seen.get(ch, 0), sum(seen.values()), len(seen)))
                seen[ch] = seen.get(ch, 0) + 1
            if off in wanted:
                out[off] = rows
    return out


@pytest.fixture(params=["one range", "ranges of two ids", "no direct tables"])
def small(request, monkeypatch):
    if request.param != "one range":
        monkeypatch.setattr(asof, "IDS", 2)
    if request.param == "no direct tables":
        monkeypatch.setattr(asof, "DENSE", 1)


def test_counts_before_each_sample(spark, small):
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(TEXTS)][::-1], "doc_id long, text string")
    total = sum(len(t or "") for t in TEXTS)
    for n, samples, wanted in ((4, asof.Every(7), set(range(7, total + 1, 7))), (12, asof.Marked([100, 300, total], 20), None)):
        if wanted is None:
            wanted = set(samples.at.tolist())
        got = {r.off: [tuple(x) for x in r.f] for r in asof.asof_features(docs, n, samples).collect()}
        assert got == by_hand(TEXTS, n, wanted)


def test_large_sample_sets_are_counted_by_joins(spark, monkeypatch):
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    walked = sorted((r.off, r.f) for r in asof.asof_features(docs, 4, asof.Marked([100, 300], 20)).collect())
    monkeypatch.setattr(asof, "MOST_WINDOWS", 0)
    assert sorted((r.off, r.f) for r in asof.asof_features(docs, 4, asof.Marked([100, 300], 20)).collect()) == walked


def test_no_position_becomes_a_row(spark):
    docs = spark.createDataFrame([(i, "abracadabra" * 50) for i in range(40)], "doc_id long, text string")
    got = asof.asof_features(docs, 4, asof.Every(500))
    rows = spark.read.parquet(*{f.rsplit("/probe=", 1)[0] for f in got.inputFiles()})
    assert got.count() == 44 and rows.count() < 500  # of 22000 positions


def test_samples_are_those_of_the_marks(spark):
    rows = spark.range(1, 1001).withColumnRenamed("id", "off")
    for marks in ([1000], [10, 500, 1000], [3, 1000]):
        placed, probe = heldout.marked(rows, marks, 50)
        samples = asof.Marked(marks, 50)
        assert sorted(r.off for r in placed.where(probe).select(F.col("off")).collect()) == samples.at.tolist() == [*samples.within(0, 400), *samples.within(400, 1000)]


def test_ranges_give_packed_rows_and_not_one_for_each_character(spark, monkeypatch):
    """Before, a range wrote and shuffled one row for each node and character."""
    monkeypatch.setattr(asof, "IDS", 2)
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(TEXTS)], "doc_id long, text string")
    tables = []
    monkeypatch.setattr(asof, "written", lambda df, *by, f=asof.written: tables.append(f(df, *by)) or tables[-1])
    asof.asof_features(docs, 12, asof.Marked([100, 300], 20)).collect()
    wanted = set(spark.read.parquet(tables[0]).toPandas()["w"])
    samples = asof.Marked([100, 300], 20).at
    assert wanted and spark.read.parquet(tables[2]).count() <= 12 * len(samples)
    assert spark.read.parquet(tables[1]).groupBy("part", "block").count().where("count > 1").isEmpty()
    packed = asof._packed([asof.np.arange(5), asof.np.arange(5) + 7])
    assert asof._unpacked([5], [packed], 2).tolist() == [[0, 1, 2, 3, 4], [7, 8, 9, 10, 11]]


def test_chunks_of_ranges_are_answered_apart(spark, monkeypatch):
    """Every sample asks for the node of no context, whose block was one group."""
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(TEXTS * 4)] + [(None, "abra")], "doc_id long, text string")
    total = sum(len(t or "") for t in TEXTS) * 4 + 4
    monkeypatch.setattr(asof, "IDS", 2)
    monkeypatch.setattr(asof, "CHUNK", 3)
    sizes = []
    monkeypatch.setattr(asof, "written", lambda df, *by, f=asof.written: sizes.append(f(df, *by)) or sizes[-1])
    got = {r.off: [tuple(x) for x in r.f] for r in asof.asof_features(docs, 5, asof.Every(7)).collect()}
    assert got == by_hand(["abra", *TEXTS * 4], 5, set(range(7, total + 1, 7)))
    assert spark.read.parquet(sizes[1]).select("chunk").distinct().count() > 4
