from pyspark.sql import functions as F

from gramloom.llm import pii


def test_trees_learn_from_every_text(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(pii.BoostedTrees, "fit", lambda self, x, pos, neg: seen.append(pos.sum() + neg.sum()) or self)
    docs = spark.range(30_000).select(F.col("id").alias("doc_id"), F.concat(F.lit("mail user"), F.col("id"), F.lit("@site.org or 12345678")).alias("text"))
    pii.train(docs)
    assert 2 * 14_000 < seen[0] < 2 * 16_000  # two candidates a text, half of the texts
    pii.train(docs.unionByName(docs.limit(5_000)))
    assert seen[1] == seen[0]
