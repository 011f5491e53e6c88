"""Queries over all documents, against their SQL or a count of their own."""

import duckdb
import pytest

from gramloom.plans import catalog, experiments, sqlforms, streams  # noqa: F401


def rows_of(spark, sf, name):
    df = catalog.QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    return sorted((tuple(r[c] for c in columns) for r in df.collect()), key=repr)


def rows_of_sql(sf, name):
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got = con.sql(catalog.ORACLES[name])
    order = [got.columns.index(c) for c in sorted(got.columns)]
    return sorted((tuple(r[i] for i in order) for r in got.fetchall()), key=repr)


def near(a, b):
    return len(a) == len(b) and all(len(x) == len(y) and all(abs(u - v) <= 2e-3 if isinstance(u, float) else u == v for u, v in zip(x, y, strict=True)) for x, y in zip(a, b, strict=True))


@pytest.mark.parametrize("name", ["score_joined_docs", "score_compiled_docs"])
def test_every_document_has_a_score(spark, sf_tiny, name):
    got = rows_of(spark, sf_tiny, name)
    assert len(got) == 200 and near(got, rows_of_sql(sf_tiny, name))


def test_walk_and_quantised_entropy_cover_their_documents(spark, sf_tiny):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet").select("doc_id", "text").collect()
    walk = catalog.QUERIES["backoff_stats"](spark, sf_tiny).first()
    assert walk.chars == sum(len(r.text) for r in docs) and walk.backoffs <= walk.chars <= walk.lookups
    held = [r for r in rows_of(spark, sf_tiny, "score_joined_docs") if r[1] % 10 == 0]
    fine = {r.bits: r.entropy for r in catalog.QUERIES["quantized_scores"](spark, sf_tiny).collect()}
    assert abs(fine[8] + sum(r[2] for r in held) / sum(r[0] for r in held)) < 0.01


@pytest.mark.parametrize("name", ["low_entropy_docs", "benchmark_overlap"])
def test_every_document_is_judged(spark, sf_tiny, name):
    got = rows_of(spark, sf_tiny, name)
    assert len(got) == 200 and near(got, rows_of_sql(sf_tiny, name))


def test_adapted_model_has_not_seen_its_test_documents(spark, sf_tiny):
    got = rows_of(spark, sf_tiny, "adapt_by_source")
    assert len(got) == 2 and got[0][2] > 0 and near(got, rows_of_sql(sf_tiny, "adapt_by_source"))
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet").where("source = 'src3'")
    held = docs.where(catalog.HELD).count()
    assert 0 < held < docs.count()


@pytest.mark.parametrize("name", ["type_growth", "asof_checkpoint"])
def test_checkpoints_reach_the_total(spark, sf_tiny, name):
    got = rows_of(spark, sf_tiny, name)
    assert got == rows_of_sql(sf_tiny, name)
    if name == "type_growth":
        assert max(r[1] for r in got) == 485_088


def test_checkpoints_pass_two_million(spark, sf_small):
    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    assert catalog.whole_marks(docs)[-2:] == [2_000_000, 2_409_870]
    assert catalog.whole_marks(docs.unionByName(docs).unionByName(docs))[-2:] == [5_000_000, 7_229_610]


CENSUSES = (
    "gram_counts_topk", "context_stats", "count_vs_ext_gap", "extensions_of_context", "prune_min_count", "scale_counts_global", "scale_counts_local", "exclusion_counts",
    "compiled_nodes", "collocations", "count_of_counts", "counter_widths", "terminal_sharing", "node_census", "storage_ablation", "token_ngrams",
)


@pytest.mark.parametrize("name", CENSUSES)
def test_censuses_of_all_documents_equal_their_sql(spark, sf_tiny, name):
    assert "doc_id % 10" not in catalog.ORACLES[name] and "ext >= 100" not in catalog.ORACLES[name] and "g.cnt >= 50" not in catalog.ORACLES[name]
    got = rows_of(spark, sf_tiny, name)
    assert got and near(got, rows_of_sql(sf_tiny, name))


def test_no_gram_or_context_is_left_out(spark, sf_tiny):
    types = {r.k: r.types for r in catalog.QUERIES["gram_totals"](spark, sf_tiny).collect()}
    assert catalog.QUERIES["collocations"](spark, sf_tiny).count() == types[3]
    nodes = catalog.QUERIES["count_of_counts"](spark, sf_tiny).groupBy("k").sum("nodes").collect()
    assert {r.k: r[1] for r in nodes} == types
    assert catalog.QUERIES["context_stats"](spark, sf_tiny).agg({"num": "sum"}).first()[0] == sum(types.values())


STREAMS = ["stream_test_then_train", "stream_event_bigrams", "stream_late_events"]


@pytest.mark.parametrize("name", [*STREAMS, "sql_diversity", "sql_grams", "bounded_scores", "next_characters", "correct_words", "compiled_toy"])
def test_streams_functions_and_surfaces_equal_their_sql(spark, sf_tiny, name):
    con = duckdb.connect()
    for t in ("documents", "events", "customer", "nation"):
        con.sql(f"create view {t} as select * from '{sf_tiny}/{t}.parquet'")
    want = con.sql(catalog.ORACLES[name])
    order = [want.columns.index(c) for c in sorted(want.columns)]
    got = rows_of(spark, sf_tiny, name)
    assert got and got == sorted((tuple(r[i] for i in order) for r in want.fetchall()), key=repr)
