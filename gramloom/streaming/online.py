"""Training and scoring as text arrives, by Structured Streaming.

A batch is scored by the model of the batches before it, and only then trained.  Every batch writes
folders of its own number, so a batch that is replayed after a failure overwrites what it wrote itself
and reads what was committed before it.  Counts are kept as one table a batch, with a merged table now
and then, so a batch costs its own size and not the model's.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gramloom.operators import counts, lookup, smooth

#: Batches between two merged tables of counts.
MERGE_EVERY = 8


def drain(stream: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str, mode: str = "append") -> None:
    """Run ``each`` on every batch that is there, then stop."""
    query = stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def committed(spark: SparkSession, folder: str, before: int) -> DataFrame | None:
    """(k, gram, cnt) of the batches before number ``before``."""
    merged = (before // MERGE_EVERY) * MERGE_EVERY
    tables = [f"{folder}/merged/{merged}"] if merged else []
    tables += [f"{folder}/delta/{i}" for i in range(merged, before)]
    if not tables:
        return None
    return counts.merge(*[spark.read.parquet(t) for t in tables])


def trainer(folder: str, n: int) -> Callable[[DataFrame, int], None]:
    """A batch handler that counts the grams of (doc_id, text) rows."""

    def each(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        counts.count_grams(batch, n).write.mode("overwrite").parquet(f"{folder}/delta/{number}")
        if (number + 1) % MERGE_EVERY == 0:
            committed(spark, folder, number + 1) if number + 1 < MERGE_EVERY else None
            old = [f"{folder}/merged/{number + 1 - MERGE_EVERY}"] if number + 1 > MERGE_EVERY else []
            new = [f"{folder}/delta/{i}" for i in range(number + 1 - MERGE_EVERY, number + 1)]
            counts.merge(*[spark.read.parquet(t) for t in [*old, *new]]).write.mode("overwrite").parquet(f"{folder}/merged/{number + 1}")

    return each


def tester_then_trainer(folder: str, n: int, every: int, parameters: tuple[float, ...], orders: list[int]) -> Callable[[DataFrame, int], None]:
    """A batch handler that scores every ``every``-th character by what was committed, then trains.

    Losses are (batch, doc_id, pos, n, parameter, loss); before the first batch all estimates are uniform.
    """
    train = trainer(folder, n)

    def each(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        known = committed(spark, folder, number)
        if known is None:
            rows = counts.windows(batch, n, "doc_id", every=every)
            f = rows.select("doc_id", "pos", F.expr("cast(array() as array<struct<k:int,c:bigint,ext:bigint,num:bigint>>)").alias("f"))
        else:
            f = lookup.sample_features(batch, known, n, every)
        losses = smooth.grid(f, "diversity", parameters, orders, "doc_id", "pos")
        losses.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{folder}/losses/{number}")
        train(batch, number)

    return each


QUEUE_STATE = "seen long, last array<double>"
QUEUE_ROWS = "n int, parameter double, seen long, mean double"
NEWEST_ROWS = "n int, parameter double, off long, loss double, seen long"


def newest(size: int) -> Callable:
    """Of the losses that a task of a batch holds, the last ``size`` of each (n, parameter); the first of them
    carries in ``seen`` how many there were, the others 0."""

    def apply(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kept: dict[tuple, pd.DataFrame] = {}
        seen: dict[tuple, int] = {}
        for batch in batches:
            for key, rows in batch.groupby(["n", "parameter"], sort=False):
                seen[key] = seen.get(key, 0) + len(rows)
                own = [kept[key], rows] if key in kept else [rows]
                kept[key] = pd.concat(own).nlargest(size, "off")
        for key, rows in kept.items():
            yield rows[["n", "parameter", "off", "loss"]].assign(seen=[seen[key]] + [0] * (len(rows) - 1))

    return apply


def queue(size: int) -> Callable:
    """State of each (n, parameter): the last ``size`` losses; a row per batch with their mean."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen, last = state.get if state.exists else (0, [])
        rows = pd.concat(list(batches)).sort_values("off")
        seen, last = seen + int(rows["seen"].sum()), [*last, *rows["loss"].tolist()][-size:]
        state.update((seen, last))
        yield pd.DataFrame({"n": [key[0]], "parameter": [key[1]], "seen": [seen], "mean": [sum(last) / len(last)]})

    return update


def loss_queues(losses: DataFrame, size: int) -> DataFrame:
    """(n, parameter, seen, mean) of each batch of a stream of (off, n, parameter, loss).

    A batch's tasks send only the losses that can still be in a queue.
    """
    few = losses.select("n", "parameter", "off", "loss").mapInPandas(newest(size), NEWEST_ROWS)
    return few.groupBy("n", "parameter").applyInPandasWithState(queue(size), QUEUE_ROWS, QUEUE_STATE, "update", "NoTimeout")


def _follow(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    last = state.get[0] if state.exists else None
    rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])["event_type"].tolist()
    pairs = list(zip([last, *rows[:-1]], rows, strict=True))
    state.update((rows[-1],))
    yield pd.DataFrame([p for p in pairs if p[0] is not None], columns=["prev", "nxt"])


def symbol_pairs(events: DataFrame) -> DataFrame:
    """(prev, nxt): each event's type after the type of the same user's event before it, across batches."""
    return events.groupBy("user_id").applyInPandasWithState(_follow, "prev string, nxt string", "last string", "append", "NoTimeout")


def windowed(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str | None = None) -> DataFrame:
    """(start, event_type, cnt) of tumbling or sliding windows; with ``late``, rows behind the watermark are dropped."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", late) if late else rows
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return rows.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("cnt")).select(F.unix_timestamp("w.start").alias("start"), "event_type", "cnt")


def first_texts(docs: DataFrame) -> DataFrame:
    """(digest, first): per text the document of least id so far, with its language and length, whichever
    batch it came in; the state keeps one row per text, and a batch returns the texts it touched."""
    one = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "lang", F.length("text").cast("long").alias("chars"))
    return docs.groupBy(F.sha2("text", 256).alias("digest")).agg(F.min(one).alias("first"))
