import zlib

import numpy as np
from gramloom import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from gramloom.llm.packing import pack

ODD = ["", None, "a <|endoftext|> b<|startoftext|>", 'He said: "no.", (twice)!', "it's 's don't '''", "日本 語 é ×÷ Ünï", "word " * 5000, "x" * 3000]


@pytest.mark.parametrize("copies", [1, 3])
def test_every_id_lies_in_one_piece(spark, sf_tiny, copies):
    texts = ODD * copies + [r["text"] for r in spark.read.parquet(f"{sf_tiny}/documents.parquet").select("text").collect()]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumnRenamed("text", "body")
    got = pack(df, text_col="body", with_ids=True).collect()
    coder = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    pieces, sequences = {}, {}
    for r in got:
        pieces.setdefault(r["doc_id"], []).append(r)
        sequences.setdefault(r["sequence_id"], []).append(r)
    for i, text in enumerate(texts):
        mine = sorted(pieces[i], key=lambda r: r["start"])
        want = [*coder.encode(text or "", add_special_tokens=False).ids, 1]
        assert [x for r in mine for x in r["ids"]] == want
        assert all(r["doc_tokens"] == len(want) for r in mine)
        assert all(zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"] for r in mine)
    for rows in sequences.values():
        at = 0
        for r in sorted(rows, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 2048


def test_empty_table(spark):
    assert pack(spark.createDataFrame([], "doc_id long, text string, ids string")).count() == 0
