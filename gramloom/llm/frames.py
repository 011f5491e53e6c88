"""Shared steps of the distributed operators: scratch tables, runs of keys, components."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.plans.store import ship, written

__all__ = ["Forest", "batches_of", "components", "in_runs", "runs", "settle", "ship"]

def settle(df: DataFrame) -> DataFrame:
    """Write a table to the shared folder and read it back: short lineage, survives lost executors."""
    return df.sparkSession.read.schema(df.schema).parquet(written(df))


def batches_of(arrays: list[np.ndarray | pa.Array], schema: pa.Schema, rows: int = 65_536) -> Iterator[pa.RecordBatch]:
    n = len(arrays[0])
    for at in range(0, n, rows):
        yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in (a[at : at + rows] for a in arrays)], schema=schema)


def runs(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Tables of whole groups from batches sorted by ``keys`` (integers, no nulls).

    A table holds every group that ends in a batch, so small groups come many at a time.
    """
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(k).to_numpy(zero_copy_only=False) for k in keys]
        head = tuple(c[0] for c in columns)
        if held and head != last:
            yield pa.Table.from_batches(held)
            held = []
        last = tuple(c[-1] for c in columns)
        differs = np.zeros(batch.num_rows, bool)
        for c, v in zip(columns, last, strict=True):
            differs |= c != v
        cut = int(np.flatnonzero(differs)[-1]) + 1 if differs.any() else 0
        if cut:
            held.append(batch.slice(0, cut))
            yield pa.Table.from_batches(held)
            held = []
        held.append(batch.slice(cut))
    if held:
        yield pa.Table.from_batches(held)


def in_runs(df: DataFrame, keys: list[str], then: list[str], work: Callable[[pa.Table], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """Apply ``work`` to tables of whole groups, each sorted by ``keys`` and ``then``."""

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in runs(batches, keys):
            yield from work(table)

    return df.repartition(*keys).sortWithinPartitions(*keys, *then).mapInArrow(apply, schema)


def components(edges: DataFrame, most_rounds: int = 40) -> DataFrame:
    """(node, root) of the graph's components; ``edges`` has long columns a, b.

    Alternates the large-star and small-star steps: each replaces a node's links by links to
    the least neighbour.  The rounds end when every node points at a root that points nowhere.
    Links live in scratch tables; nothing is gathered on the driver but two counts a round.
    """
    links = settle(edges.where("a <> b").select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).distinct())
    for _ in range(most_rounds):
        # a forest of stars: one parent each, and no parent has a parent
        parents = links.groupBy("v").agg(F.count("*").alias("n"))
        deep = links.select(F.col("u").alias("v")).distinct().join(parents, "v", "left_semi").limit(1).count()
        many = parents.where("n > 1").limit(1).count()
        if not deep and not many:
            break
        both = links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").where("v <> m").select("v", F.col("m").alias("u")).distinct()
        least = large.groupBy("v").agg(F.min("u").alias("m"))
        small = large.join(least, "v").select(F.explode(F.array(F.struct("v", F.col("m").alias("u")), F.struct(F.col("u").alias("v"), F.col("m").alias("u")))).alias("x")).select("x.v", "x.u").where("v <> u").distinct()
        links = settle(small)
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return links.select(F.col("v").alias("node"), F.col("u").alias("root")).unionByName(links.select(F.col("u").alias("node"), F.col("u").alias("root")).distinct())


class Forest:
    """Union-find over 0..n-1."""

    def __init__(self, n: int) -> None:
        self.up = np.arange(n)

    def find(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return int(i)

    def join(self, i: int, j: int) -> bool:
        a, b = self.find(i), self.find(j)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True

    def roots(self) -> np.ndarray:
        while True:
            nxt = self.up[self.up]
            if (nxt == self.up).all():
                return nxt
            self.up = nxt
