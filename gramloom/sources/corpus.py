"""Corpora: reading, text rules, document filters, alphabets and global offsets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_texts(spark: SparkSession, path: str, fmt: str = "text") -> DataFrame:
    """(doc_id, text) of each line of text files (gzip included), or of rows of another format."""
    rows = spark.read.format(fmt).load(path)
    text = rows.withColumnRenamed("value", "text") if "value" in rows.columns else rows
    return text if "doc_id" in text.columns else text.withColumn("doc_id", F.xxhash64("text"))


def normalize_newlines(text: Column) -> Column:
    """Each run of line ends becomes one space."""
    return F.regexp_replace(text, "[\\r\\n]+", " ")


def mark_paragraphs(text: Column) -> Column:
    """Each paragraph starts with one tab; paragraphs end at newlines."""
    return F.concat(F.lit("\t"), F.regexp_replace(text, "[\\r\\n]+", "\t"))


def strip_markers(text: Column, pattern: str = r"\s*(\(ABSTRACT TRUNCATED[^)]*\)|\[\.\.\.\])\s*$") -> Column:
    """Drop a truncation mark at the end of a text."""
    return F.regexp_replace(text, pattern, "")


def html_to_text(html: Column) -> Column:
    """Visible text of a page: scripts, styles and tags go, common entities are read, spaces collapse."""
    out = F.regexp_replace(html, "(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, "(?s)<[^>]*>", " ")
    for entity, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(out, "[ \\t\\r\\n]+", " "))


def select_bodies(docs: DataFrame, langs: list[str] | None = None, sources: list[str] | None = None) -> DataFrame:
    """Rows of the wanted kinds; the filters reach the scan."""
    if langs:
        docs = docs.where(F.col("lang").isin(langs))
    return docs.where(F.col("source").isin(sources)) if sources else docs


def alphabet(docs: DataFrame, *by: str) -> DataFrame:
    """(*by, ch, code, cnt): how often each character occurs."""
    chars = docs.where(F.length("text") > 0).select(*by, F.explode(F.split("text", "")).alias("ch")).where("ch <> ''")
    return chars.groupBy(*by, "ch").agg(F.count("*").alias("cnt")).select(*by, "ch", F.expr("ascii(ch)").alias("code"), "cnt")


#: Ids whose characters one task adds up.
IDS = 1 << 12


def with_offsets(docs: DataFrame, order: str = "doc_id") -> DataFrame:
    """Adds ``start_off``, the characters of all documents before, in order of an integer id.

    Ids are dealt by ranges, and each range adds the totals of those before it: only the totals, one row
    per ``IDS`` ids, are summed in one task.  Null ids come first.
    """
    chars = F.coalesce(F.length("text"), F.lit(0)).cast("long")
    placed = docs.withColumn("__part", F.coalesce(F.floor(F.col(order) / IDS), F.lit(-(1 << 62)))).withColumn("__chars", chars)
    totals = placed.groupBy("__part").agg(F.sum("__chars").alias("__sum"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("__part", F.coalesce(F.sum("__sum").over(before), F.lit(0)).alias("__base"))
    own = Window.partitionBy("__part").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    start = F.col("__base") + F.coalesce(F.sum("__chars").over(own), F.lit(0))
    return placed.join(totals, "__part").withColumn("start_off", start.cast("long")).drop("__part", "__chars", "__base")


def deduplicated(docs: DataFrame) -> DataFrame:
    """Of documents with equal texts the one of least id."""
    first = docs.groupBy(F.sha2("text", 256).alias("__t")).agg(F.min("doc_id").alias("doc_id"))
    return docs.join(first.select("doc_id"), "doc_id", "left_semi")
