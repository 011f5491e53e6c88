"""The corpus pipeline: quality rules, line dedup, near duplicates, decontamination, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes every stage's result as
Parquet and reads it again as the next one's documents.  All stages but the last return the columns
of their input.  Rows with null ids or texts, repeated rows and empty tables pass as the operators'
docstrings say; a row without an id cannot be dropped by the stages that name documents by id
(near duplicates and decontamination).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gramloom.llm import decontaminate, linedup, packing, quality
from gramloom.llm.frames import settle
from gramloom.llm.jaccard import near_duplicates


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that the base rule or a certified rule rejects."""
    return quality.passing(docs, _table(spark, sf_dir, "labels"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Delete lines that an earlier document has in an aligned block; documents left without a word go."""
    out = linedup.dedup_lines(docs)
    emptied = (F.col("n_deleted") > 0) & ~F.col("kept_text").rlike(r"[^\x20\x09-\x0D]")
    kept = out.where(~F.coalesce(emptied, F.lit(False)))
    changed = F.col("n_deleted") > 0
    new = {"text": F.col("kept_text")} | ({"n_chars": F.when(changed, F.length("kept_text").cast("long")).otherwise(F.col("n_chars"))} if "n_chars" in docs.columns else {})
    return kept.select(*[new[c].alias(c) if c in new else kept[c] for c in docs.columns])


def near_duplicate_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the least document of each group of near duplicates (five words, 0.8)."""
    groups = near_duplicates(docs, width=5, percent=80)
    others = groups.where("component_id <> doc_id").select("doc_id").distinct()
    return docs.join(others, "doc_id", "left_anti").select(*docs.columns)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that hold benchmark passages."""
    found = decontaminate.contaminated(docs, _table(spark, sf_dir, "benchmark")).select("doc_id").distinct()
    return docs.join(found, "doc_id", "left_anti").select(*docs.columns)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pack what is left into sequences of at most 2048 tokens."""
    return packing.pack(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("ngram_jaccard_join", near_duplicate_documents),
    ("benchmark_decontamination", benchmark_decontamination),
    ("packing", packed_sequences),
]

#: Trained tokenizers, alignments and certified thresholds are beyond SQL; the tests hold the stages
#: against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to the documents under ``sf_dir``."""
    docs = _table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = settle(docs)
    return docs
