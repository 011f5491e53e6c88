"""Names of byte spans, and texts that sums over positions cannot tell apart."""

import hashlib

import numpy as np
from gramloom import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from gramloom.llm import bytekit as bk
from gramloom.llm.jaccard import near_duplicates
from gramloom.llm.linedup import dedup_lines
from gramloom.llm.packing import pack
from gramloom.llm.quality import quality_verdicts
from gramloom.llm.suffixes import remove_repeats


def thue_morse(n):
    return "".join("ab"[bin(i).count("1") % 2] for i in range(n))


ONE = thue_morse(1024)
OTHER = ONE.translate(str.maketrans("ab", "ba"))


@pytest.mark.parametrize("size", [0, 1, 7, 8, 9, 63, 64, 65, 700])
def test_equal_spans_have_equal_names_anywhere(size):
    rng = np.random.default_rng(size)
    body = rng.integers(0, 256, size).astype(np.uint8)
    buf = np.concatenate([rng.integers(0, 256, 13).astype(np.uint8), body, rng.integers(0, 256, 5).astype(np.uint8), body, body[: size // 2]])
    starts, ends = np.array([13, 18 + size, 0]), np.array([13 + size, 18 + 2 * size, len(buf)])
    a, b, c = bk.span_hash(buf, starts, ends)
    assert a == b != c and a == bk.span_hash(body, np.array([0]), np.array([size]))[0]
    if size:
        other = body.copy()
        other[size // 2] ^= 1
        assert bk.span_hash(other, np.array([0]), np.array([size]))[0] != a
        assert (bk.window_hash(buf, size)[[13, 18 + size]] == bk.window_hash(body, size)[0]).all()


def test_zero_bytes_count():
    buf = np.zeros(40, np.uint8)
    names = bk.span_hash(buf, np.zeros(40, np.int64), np.arange(40))
    assert len(set(names.tolist())) == 40


def test_words_that_a_polynomial_takes_for_one(spark):
    docs = spark.createDataFrame([(1, ONE), (2, OTHER)], "doc_id long, text string")
    assert {r.doc_id: r.component_id for r in near_duplicates(docs).collect()} == {1: 1, 2: 2}
    coder = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    for r in pack(docs, with_ids=True).groupBy("doc_id").agg(F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("start", "ids"))), lambda x: x["ids"])).alias("ids")).collect():
        assert list(r.ids) == [*coder.encode({1: ONE, 2: OTHER}[r.doc_id], add_special_tokens=False).ids, 1]


def test_lines_and_windows_that_a_polynomial_takes_for_one(spark):
    pad = " ".join(f"p{i}" for i in range(12))
    docs = spark.createDataFrame([(1, f"{ONE} {pad}\nfirst"), (2, f"{OTHER} {pad}\nsecond")], "doc_id long, text string")
    assert [r.n_deleted for r in dedup_lines(docs).collect()] == [0, 0]
    rows = spark.createDataFrame([(1, f"{ONE}\n{OTHER}\n{ONE} x y {OTHER} x y", "en")], "doc_id long, text string, lang string")
    r = quality_verdicts(rows, spark.createDataFrame([], "doc_id long, quality int")).first()
    assert (r.n_dup_lines, r.n_repeat_words) == (0, 0)
    a, b = "".join(chr(97 + (i * i) % 23) for i in range(100)), "".join(chr(97 + (i * 7) % 19) for i in range(90))
    docs = spark.createDataFrame([(1, a + ONE), (2, OTHER + b)], "doc_id long, text string")
    seen = {}
    for k, t in ((1, a + ONE), (2, OTHER + b)):
        for i in range(len(t) - 199):
            seen.setdefault(t[i : i + 200], []).append((k, i))
    want = {1: "", 2: ""}
    for k, t in ((1, a + ONE), (2, OTHER + b)):
        gone = {p + j for places in seen.values() if len(places) > 1 for q, p in places if q == k for j in range(200)}
        want[k] = hashlib.sha256("".join(c for i, c in enumerate(t) if i not in gone).encode()).hexdigest()
    assert {r.doc_id: r.kept_sha256 for r in remove_repeats(docs).collect()} == want
