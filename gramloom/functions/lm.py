"""The model's arithmetic as SQL functions, a table function and an aggregate."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

#: name: (parameter's name, (a, b) of one order): the estimate is a + b * lower where the context was extended.
STEPS = {
    "lm_diversity": ("k", "c / (ext + k * num) + k * num / (ext + k * num) * lower"),
    "lm_dirichlet": ("mu", "c / (ext + mu) + mu / (ext + mu) * lower"),
    "lm_discount": ("d", "greatest(c - d, 0D) / ext + d * num / ext * lower"),
}


class Grams:
    """Every substring of up to n characters, with its place."""

    def eval(self, text: str, n: int):
        text = text or ""
        for end in range(1, len(text) + 1):
            for k in range(1, min(n, end) + 1):
                yield end - k, k, text[end - k : end]


def queue_mean(off: pd.Series, loss: pd.Series) -> float:
    """Mean of the last 1000 losses of a group, in order of offset."""
    return float(loss.iloc[off.to_numpy().argsort(kind="stable")[-1000:]].mean())


def register_functions(spark: SparkSession) -> None:
    """lm_diversity, lm_dirichlet and lm_discount (c, ext, num, parameter, lower), lm_bits (p), lm_queue
    (off, loss), and the table function lm_grams (text, n), for this session."""
    for name, (parameter, body) in STEPS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(c DOUBLE, ext DOUBLE, num DOUBLE, {parameter} DOUBLE, lower DOUBLE) RETURNS DOUBLE RETURN CASE WHEN ext > 0 THEN {body} ELSE lower END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lm_bits(p DOUBLE) RETURNS DOUBLE RETURN -log2(p)")
    spark.udf.register("lm_queue", pandas_udf(queue_mean, "double"))
    spark.udtf.register("lm_grams", udtf(Grams, returnType="pos int, k int, gram string"))
