"""What trie storage would cost, as an analysis of the gram table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def width(cnt: Column) -> Column:
    """Bits of the least counter that holds a count."""
    return F.when(cnt <= 127, 8).when(cnt <= 32767, 16).when(cnt <= 2147483647, 32).otherwise(64)


def node_census(grams: DataFrame) -> DataFrame:
    """(k, gram, cnt, kind, chain): terminal, chain, or branching by its daughters.

    A node is on a chain if exactly one leaf lies below it and that leaf has its count; ``chain`` is the
    leaf's depth less its own.  Leaves report themselves to all their prefixes.
    """
    kids = grams.where("k > 1").groupBy((F.col("k") - 1).alias("k"), F.substring(F.col("gram"), F.lit(1), F.col("k") - 1).alias("gram")).agg(F.count("*").alias("num"))
    nodes = grams.join(kids, ["k", "gram"], "left").withColumn("num", F.coalesce("num", F.lit(0)))
    leaves = nodes.where("num = 0 and k > 1").select(F.col("k").alias("leaf"), F.col("cnt").alias("leaf_cnt"), "gram", F.explode(F.expr("sequence(1L, cast(k - 1 as bigint))")).alias("d"))
    below = leaves.select(F.col("d").cast("int").alias("k"), F.substring(F.col("gram"), F.lit(1), F.col("d").cast("int")).alias("gram"), "leaf", "leaf_cnt")
    below = below.groupBy("k", "gram").agg(F.count("*").alias("leaves"), F.max("leaf").alias("leaf"), F.max("leaf_cnt").alias("leaf_cnt"))
    rows = nodes.join(below, ["k", "gram"], "left")
    chain = (F.col("num") > 0) & (F.col("leaves") == 1) & (F.col("leaf_cnt") == F.col("cnt"))
    kind = F.when(F.col("num") == 0, "terminal").when(chain, "chain").when(F.col("num") == 1, "one").when(F.col("num") == 2, "two").when(F.col("num") == 3, "three").otherwise("many")
    return rows.select("k", "gram", "cnt", "num", kind.alias("kind"), F.when(chain, F.col("leaf") - F.col("k")).otherwise(0).cast("int").alias("chain"))


def storage(census: DataFrame, alphabet: int = 256, pointer: int = 4, header: int = 8) -> DataFrame:
    """(scheme, bytes): a labelled byte model of storage schemes over one census."""
    w = width(F.col("cnt")) / 8
    stored = F.col("kind") != "chain"
    schemes = {
        "dense_arrays": F.lit(header + 8 + pointer * alphabet),
        "fixed_64": header + 8 + F.col("num") * (pointer + 2),
        "unfolded_width": header + w + F.col("num") * (pointer + 2),
        "shared_terminals": F.when((F.col("kind") == "terminal") & (F.col("cnt") <= 255), 0).otherwise(header + w + F.col("num") * (pointer + 2)),
        "chains": F.when(F.col("kind") == "chain", 2).when((F.col("kind") == "terminal") & (F.col("cnt") <= 255), 0).otherwise(header + w + F.col("num") * (pointer + 2)),
        "scaled_16": header + 2 + F.col("num") * (pointer + 2),
        "text_pointers": F.when(stored, header + 8 + 2 * pointer).otherwise(0),
        "compiled": F.lit(18),
    }
    cells = F.array(*[F.struct(F.lit(s).alias("scheme"), c.cast("double").alias("b")) for s, c in schemes.items()])
    return census.select(F.explode(cells).alias("x")).groupBy("x.scheme").agg(F.sum("x.b").cast("long").alias("bytes"))
