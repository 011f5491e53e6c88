import corpus_pipeline as cp
from gramloom.llm import packing


def test_stages_keep_columns_and_do_their_work(spark, sf_small):
    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    sizes = [docs.count()]
    for _, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, sf_small)
        assert out.columns == docs.columns
        docs = spark.createDataFrame(out.toPandas(), out.schema)
        sizes.append(docs.count())
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] < sizes[1] < sizes[0]
    pieces = cp.packed_sequences(spark, docs, sf_small)
    assert pieces.select("doc_id").distinct().count() == sizes[-1]
    assert cp.run(spark, sf_small).select("doc_id").distinct().count() == sizes[-1]


def test_odd_rows_pass_every_stage(spark, sf_small):
    schema = "doc_id long, text string, lang string, source string, n_chars long, set_id string, th int, __text string"
    rows = [(None, None, None, None, None, "a", 1, None), (1, "", "en", "s", 0, "b", 2, ""), (2, "x " * 100_000, "en", "s", 200_000, "c", 3, ""), (2, "x " * 100_000, "en", "s", 200_000, "c", 3, "")]
    rows += [(10 + k, " ".join(f"w{(i * 7 + k) % 90}{k // 2}" for i in range(80)) + "\nline two of it\n", "fr", None, 1, "d", 4, None) for k in range(6)]
    for table in (rows, []):
        docs = spark.createDataFrame(table, schema)
        for _, stage in cp.STAGES[:-1]:
            out = stage(spark, docs, sf_small)
            assert out.columns == docs.columns
            out.collect()
        cp.packed_sequences(spark, docs, sf_small).collect()
        left = cp.quality_rules(spark, docs, sf_small).collect()
        assert sorted(r.doc_id for r in left) == [10 + k for k in range(6)][: len(table)]


def test_packing_is_a_round_trip(spark, sf_small):
    from gramloom import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{sf_small}/documents.parquet").where("doc_id < 300").unionByName(spark.createDataFrame([(-1, None), (-2, " \n"), (-3, " á <|endoftext|> ÀÉ x's")], "doc_id long, text string"), allowMissingColumns=True)
    coder = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = {r.doc_id: coder.encode(r.text or "", add_special_tokens=False).ids + [1] for r in docs.select("doc_id", "text").collect()}
    pieces = packing.pack(docs, with_ids=True).collect()
    got: dict = {}
    seq: dict = {}
    for p in sorted(pieces, key=lambda p: (p.doc_id, p.start)):
        own = got.setdefault(p.doc_id, [])
        assert p.start == len(own) and p.length == len(p.ids) and p.doc_tokens == len(want[p.doc_id])
        own += p.ids
    assert got == want
    for p in sorted(pieces, key=lambda p: (p.sequence_id, p.offset)):
        at, context = seq.get(p.sequence_id, (0, p.context))
        assert p.offset == at and context == p.context
        seq[p.sequence_id] = (at + p.length, context)
    assert all(n <= c for n, c in seq.values())
    assert sum(c - n for n, c in seq.values()) <= 2048 * 8
