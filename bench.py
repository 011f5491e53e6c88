"""Headline timings: one JSON line for the driver."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from gramloom.operators import compiled, counts, smooth  # noqa: E402
from gramloom.plans import catalog, experiments  # noqa: E402, F401
from gramloom.sources import corpus  # noqa: E402


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(4 * int(cpus)))
        .config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    docs = corpus.load(spark, sf_dir).select("doc_id", "text").repartition(4 * int(cpus))  # the table is one file
    chars = docs.agg(F.sum(F.length("text"))).first()[0]
    seconds: dict[str, float] = {}
    queries = catalog.QUERIES

    def timed(name: str, work) -> None:
        began = time.time()
        work()
        seconds[name] = round(time.time() - began, 3)

    def run(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    for n in (5, 8, 12):
        timed(f"train_{n}", lambda n=n: run(counts.count_grams(docs, n)))
    # order 32 on a tenth: the published limit of that order is near ten million characters
    tenth = docs.where("doc_id % 10 = 0")
    tenth_chars = tenth.agg(F.sum(F.length("text"))).first()[0]
    timed("train_32_tenth", lambda: run(counts.count_grams(tenth, 32)))
    model = []
    timed("compile_5", lambda: model.append(catalog.model(spark, sf_dir)))
    timed("score_compiled", lambda: run(compiled.score_compiled(docs, model[0])))
    timed("score_joined_tenth", lambda: run(catalog.scored(spark, sf_dir, "doc_id % 10 = 0").select(F.log2(smooth.fold(F.col("f"), "diversity", F.lit(catalog.K))))))
    for name in ("entropy_by_order_and_k", "gram_totals", "node_census"):
        timed(name, lambda name=name: run(queries[name](spark, sf_dir)))
    sizes = {"train_5": chars, "train_8": chars, "train_12": chars, "train_32_tenth": tenth_chars, "score_compiled": chars, "score_joined_tenth": tenth_chars}
    rates = {f"{name}_chars_per_sec": round(n / seconds[name]) for name, n in sizes.items()}
    print(json.dumps({"metric": "total_query_time", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir), **rates}))


if __name__ == "__main__":
    main()
