"""The registered query of each training-data operator, with production parameters.

Archives, similarity joins and repeated strings have SQL for their results.  Alignments, tokenizers and
trained models are beyond it; they are tested against a brute-force version, a round trip or held-out
labels instead.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gramloom.llm import decontaminate, langid, linedup, packing, pii, quality, suffixes, toxicity, warc
from gramloom.llm.jaccard import near_duplicates
from gramloom.plans.store import scratch


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_warc_archives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages written as archives, then read back through the index."""
    path = scratch(spark)
    warc.write_archives(_table(spark, sf_dir, "pages"), path)
    return warc.read_records(warc.read_index(spark, path)).drop("payload", "url")


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of each document, lines deleted as aligned blocks of an earlier one, and the digest of what stays."""
    out = linedup.dedup_lines(_table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_deleted", F.length("kept_text").cast("long").alias("kept_chars"), F.sha2("kept_text", 256).alias("kept_sha256"))


def op3_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base and added spans of personal data of every document."""
    docs = _table(spark, sf_dir, "documents")
    return pii.digest(pii.find_personal_data(docs, pii.train(docs)))


def op4_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that hold passages of benchmark items."""
    return decontaminate.contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of every document."""
    return toxicity.learn_and_score(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into sequences of at most 2048 tokens."""
    return packing.pack(_table(spark, sf_dir, "documents"))


def op7_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's set size and the least document reachable by links of 85 percent on 4-word shingles."""
    return near_duplicates(_table(spark, sf_dir, "documents"), width=4, percent=85)


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts, base rule and certified verdict of every document."""
    out = quality.quality_verdicts(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of every document."""
    return langid.learn_and_identify(_table(spark, sf_dir, "documents"))


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of each document removed as part of 200-byte strings that occur elsewhere."""
    return suffixes.remove_repeats(_table(spark, sf_dir, "documents")).drop("kept")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_warc_archives, op2_line_dedup, op3_personal_data, op4_benchmark_decontamination, op5_toxicity,
        op6_packing, op7_ngram_jaccard_join, op8_quality_rules, op9_language_id, op10_suffix_dedup,
    )
}

_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"

ORACLES: dict[str, str] = {
    "op1_warc_archives": """
        WITH d AS (SELECT page_id, strlen(coalesce(html, '')) AS n, sha256(coalesce(html, '')) AS s FROM pages),
        f AS (SELECT s, min(page_id) AS first FROM d WHERE n >= 100 GROUP BY s HAVING count(*) > 1)
        SELECT page_id, n::BIGINT AS payload_bytes, d.s AS payload_digest, CASE WHEN first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
          CASE WHEN first <> page_id THEN first END AS refers_to FROM d LEFT JOIN f ON f.s = d.s""",
    "op7_ngram_jaccard_join": f"""
        WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_UPPER.lower()}'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
        sh AS (SELECT DISTINCT doc_id, array_to_string(ws[i:i + 3], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, greatest(1, len(ws) - 3) + 1)) AS i FROM w WHERE len(ws) > 0)),
        n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
        c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
        l AS (SELECT a, b FROM c JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
        e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
        r AS (SELECT doc_id, doc_id AS other FROM documents UNION SELECT r.doc_id, e.b FROM r JOIN e ON e.a = r.other)
        SELECT r.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(other) AS component_id FROM r LEFT JOIN n ON n.doc_id = r.doc_id GROUP BY r.doc_id""",
    "op10_suffix_dedup": """
        WITH t AS (SELECT doc_id, hex(coalesce(text, '')) AS x, strlen(coalesce(text, '')) AS n FROM documents),
        p AS (SELECT doc_id, j * 200 AS pl, substr(x, j * 400 + 1, 798) AS piece FROM (SELECT doc_id, x, unnest(range(0, n // 200 + 1)) AS j FROM t WHERE n >= 200)),
        s AS (SELECT doc_id, pl + i AS s, md5(substr(piece, 2 * i + 1, 400)) AS m FROM (SELECT *, unnest(range(0, least(200, length(piece) // 2 - 199))) AS i FROM p)),
        q AS (SELECT doc_id, s FROM (SELECT doc_id, s, count(*) OVER (PARTITION BY m) AS c FROM s) WHERE c > 1),
        g AS (SELECT doc_id, s, sum(new) OVER (PARTITION BY doc_id ORDER BY s) AS g FROM (SELECT doc_id, s, CASE WHEN s <= lag(s) OVER (PARTITION BY doc_id ORDER BY s) + 200 THEN 0 ELSE 1 END AS new FROM q)),
        u AS (SELECT doc_id, min(s) AS b, max(s) + 200 AS e FROM g GROUP BY doc_id, g),
        k AS (SELECT doc_id, b, e, coalesce(lag(e) OVER (PARTITION BY doc_id ORDER BY b), 0) AS a FROM u),
        z AS (SELECT doc_id, count(*) AS spans, sum(e - b) AS removed, max(e) AS last, string_agg(substr(x, 2 * a + 1, 2 * (b - a)), '' ORDER BY b) AS head FROM k JOIN t USING (doc_id) GROUP BY doc_id)
        SELECT doc_id, n::BIGINT AS n_bytes, coalesce(removed, 0)::BIGINT AS n_removed, coalesce(spans, 0)::BIGINT AS n_spans,
          sha256(unhex(CASE WHEN last IS NULL THEN x ELSE head || substr(x, 2 * last + 1) END)) AS kept_sha256 FROM t LEFT JOIN z USING (doc_id)""",
}
