import hashlib
from collections import Counter

import pytest

from gramloom.llm.suffixes import remove_repeats


def brute(rows, length):
    seen = Counter()
    for _, t in rows:
        b = (t or "").encode()
        seen.update(b[i : i + length] for i in range(len(b) - length + 1))
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = [False] * len(b)
        until = 0
        for s in range(len(b) - length + 1):
            if seen[b[s : s + length]] > 1:
                for k in range(max(s, until), s + length):
                    gone[k] = True
                until = s + length
        kept = bytes(c for c, g in zip(b, gone) if not g)
        spans = sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone))
        out.append((i, len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def run(df, **options):
    return sorted((tuple(r)[:5] for r in remove_repeats(df, **options).collect()), key=str)


@pytest.mark.parametrize("hot", [20_000, 3])
def test_equals_brute_force_on_documents(spark, sf_tiny, hot):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    assert run(docs, hot=hot) == brute(rows, 200)


@pytest.mark.parametrize("hot", [20_000, 2])
def test_overlaps_periods_and_edge_cases(spark, hot):
    import random

    r = random.Random(7)
    block = "".join(r.choice("abc") for _ in range(120))
    rows = [(1, None), (2, ""), (3, "x" * 500), (4, "ab" * 40), (5, "é" * 60), (6, "short"), (6, "short"), (None, "q" * 45), (8, "\0" * 90 + "end")]
    for k in range(25):
        a, b = sorted(r.sample(range(121), 2))
        rows.append((10 + k, "".join(r.choice("xyz") for _ in range(r.randrange(60))) + block[a:b] + "".join(r.choice("xyz") for _ in range(r.randrange(60)))))
    rows += [(50, block), (50, block), (51, block[:60] + "!" + block[60:])]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, th int")
    assert run(docs, length=20, hot=hot) == brute(rows, 20)


def test_empty_table(spark):
    assert remove_repeats(spark.createDataFrame([], "doc_id long, text string")).collect() == []


def test_texts_longer_than_a_slice(spark):
    import random

    from gramloom.llm.suffixes import SLICE

    r = random.Random(3)
    long = "".join(r.choices("abcdefghijklmnop", k=2 * SLICE + 5000))
    places = [SLICE - 250, 2 * SLICE - 100, 100, 2 * SLICE + 4400]
    rows = [(0, long)] + [(k + 1, "q" * k + long[p : p + 500] + "z" * k) for k, p in enumerate(places)] + [(9, long[SLICE - 100 : SLICE + 99])]
    got = {r.doc_id: r for r in remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert (got[0].n_removed, got[0].n_spans) == (2000, 4)
    for k in range(4):
        assert (got[k + 1].n_removed, got[k + 1].n_spans) == (500, 1)
    assert got[9].n_removed == 0
    kept = long.encode()
    for p in sorted(places, reverse=True):
        kept = kept[:p] + kept[p + 500 :]
    assert got[0].kept_sha256 == hashlib.sha256(kept).hexdigest()


def test_segment_of_every_document_goes_out_a_few_times_a_task():
    import pyarrow as pa

    from gramloom.llm.suffixes import _segments

    hot = "".join(chr(97 + (i * i * 7 + i) % 26) for i in range(900))
    batches = [pa.RecordBatch.from_arrays([pa.array(range(b * 10, b * 10 + 10), pa.int64()), pa.array([f"{k:05d}" * 50 + hot for k in range(b * 10, b * 10 + 10)])], names=["th", "text"]) for b in range(40)]
    out = pa.Table.from_batches(list(_segments(200)(iter(batches)))).to_pandas()
    unsettled = out[out.nw > 0].groupby(["anchor", "seg"]).size()
    assert unsettled.max() <= 3 and len(out) > 400
