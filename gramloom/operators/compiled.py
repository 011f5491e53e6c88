"""Compiled models: numbered nodes with estimates, context values and pointers, and linear-time scoring.

Nothing of a model passes through the driver.  Numbers and pointers are prefix sums over small tables of
totals; the walk's arrays are read from a table by the processes that score, once each.
"""

from __future__ import annotations

from collections.abc import Iterator
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gramloom.operators import counts
from gramloom.plans.store import ship, written

#: Characters of the head by which nodes are dealt for numbering.
HEAD = 3
#: Nodes whose daughters are summed by one task.
RANGE = 1 << 20
#: Characters of a piece of text that one cursor walks.
PIECE = 1024
MOST_NODES = 20_000_000
_CODE_BITS = 21
_models: dict[str, Arrays] = {}  # of this worker process


def number_nodes(grams: DataFrame) -> DataFrame:
    """Adds ``idx``: breadth-first place, the root being 0.

    Nodes are dealt by order and head, numbered inside each, and shifted by the nodes before; the
    table of heads is bounded by the alphabet and the orders.
    """
    rows = grams.withColumn("__head", F.substring("gram", 1, HEAD))
    heads = rows.groupBy("k", "__head").agg(F.count("*").alias("__n"))
    before = Window.orderBy("k", "__head").rowsBetween(Window.unboundedPreceding, -1)
    heads = heads.select("k", "__head", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__base"))
    own = Window.partitionBy("k", "__head").orderBy("gram")
    return rows.join(heads, ["k", "__head"]).withColumn("idx", (F.row_number().over(own) + F.col("__base")).cast("long")).drop("__head", "__base")


def _with_daughters(nodes: DataFrame) -> DataFrame:
    """Adds ``dtr``: one more than the daughters of all nodes before, for nodes that have some."""
    ranged = nodes.withColumn("__r", F.floor(F.col("idx") / RANGE))
    totals = ranged.groupBy("__r").agg(F.sum("num").alias("__t"))
    totals = totals.select("__r", F.coalesce(F.sum("__t").over(Window.orderBy("__r").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__base"))
    inside = Window.partitionBy("__r").orderBy("idx").rowsBetween(Window.unboundedPreceding, -1)
    rows = ranged.join(F.broadcast(totals), "__r")
    start = F.lit(1) + F.col("__base") + F.coalesce(F.sum("num").over(inside), F.lit(0))
    return rows.withColumn("dtr", F.when(F.col("num") > 0, start).cast("long")).drop("__r", "__base")


def compile_model(grams: DataFrame, n: int, parameter: float = 4.0, alphabet: int = 256, *, least: int = 1, refit: bool = True) -> DataFrame:
    """(idx, depth, gram, ch, suf, logp, log1ml, dtr): the root and every gram.

    Estimates are folded order by order along suffixes, each order joined to the one below by its
    suffix; the same join gives the suffix pointer.  With ``least`` grams of lower counts are pruned first;
    contexts are then measured anew, or, without ``refit``, keep what was counted before.
    """
    kept = counts.prune(grams, least) if least > 1 else grams
    stats = counts.context_stats(kept if refit else grams)
    kn = F.lit(parameter) * F.col("num")
    node = number_nodes(kept)
    own = stats.select("k", F.col("ctx").alias("gram"), F.log2(kn / (F.col("ext") + kn)).alias("log1ml"))
    kids = (stats if refit else counts.context_stats(kept)).select("k", F.col("ctx").alias("gram"), "num")
    own = kids.join(own, ["k", "gram"])
    parent = stats.select((F.col("k") + 1).alias("k"), "ctx", F.col("ext").alias("pe"), F.col("num").alias("pn"))
    rows = node.withColumn("ctx", F.substring(F.col("gram"), F.lit(1), F.col("k") - 1)).join(parent, ["k", "ctx"])
    pk = F.lit(parameter) * F.col("pn")
    rows = rows.select("k", "gram", "idx", (F.col("cnt") / (F.col("pe") + pk)).alias("a"), (pk / (F.col("pe") + pk)).alias("b"))
    rows = grams.sparkSession.read.schema(rows.schema).parquet(written(rows, "k"))  # every level reads its own folder
    level = rows.where("k = 1").select("k", "gram", "idx", F.lit(0).cast("long").alias("suf"), (F.col("a") + F.col("b") / alphabet).alias("p"))
    out = level
    for k in range(2, n + 1):
        below = level.select(F.col("gram").alias("tail"), F.col("idx").alias("suf"), F.col("p").alias("lower"))
        level = rows.where(F.col("k") == k).withColumn("tail", F.substring(F.col("gram"), F.lit(2), F.lit(k - 1))).join(below, "tail").select("k", "gram", "idx", "suf", (F.col("a") + F.col("b") * F.col("lower")).alias("p"))
        out = out.unionByName(level)
    root = own.where("k = 0").select(F.lit(0).cast("long").alias("idx"), F.lit(0).alias("depth"), F.lit("").alias("gram"), F.lit(None).cast("string").alias("ch"), F.lit(None).cast("long").alias("suf"), F.lit(None).cast("double").alias("logp"), "log1ml", "num")
    nodes = out.join(own, ["k", "gram"], "left").select("idx", F.col("k").cast("int").alias("depth"), "gram", F.substring(F.col("gram"), F.col("k"), F.lit(1)).alias("ch"), "suf", F.log2("p").alias("logp"), "log1ml", "num")
    return _with_daughters(root.unionByName(nodes)).drop("num")


def write_model(model: DataFrame, path: str) -> None:
    """Save a model, sorted by node number."""
    model.repartitionByRange("idx").sortWithinPartitions("idx").write.parquet(path)


def read_model(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


class Arrays:
    """A compiled model as flat arrays, for the walk of many cursors at once."""

    def __init__(self, table: pa.Table, alphabet: int = 256) -> None:
        table = table.sort_by("idx")
        size = table.num_rows

        def column(name: str, missing: float) -> np.ndarray:
            return table[name].combine_chunks().fill_null(missing).to_numpy()

        self.suf, self.first, self.depth = column("suf", 0), column("dtr", -1), column("depth", 0)
        self.logp, self.log1ml = column("logp", 0.0), column("log1ml", 0.0)
        inner = np.flatnonzero(self.first >= 0)
        kids = np.diff(np.append(self.first[inner], size))
        # daughters are numbered in order of their mother and their character
        self.keys = (np.repeat(inner, kids) << _CODE_BITS) | column("code", 0)[1:]
        self.hop = np.arange(size)  # where to go on after a match: the longest context with daughters
        while True:
            stuck = np.flatnonzero((self.first[self.hop] < 0) & (self.hop > 0))
            if not len(stuck):
                break
            self.hop[stuck] = self.suf[self.hop[stuck]]
        self.uniform = np.log2(alphabet)
        self.warm = max(0, int(self.depth.max(initial=0)) - 1)

    def walk(self, codes: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(log2 probability, order of the hit, backoffs) of each character of texts laid end to end.

        Texts are cut into pieces, each warmed up by the characters before it that the longest
        context holds, so every piece finds the context that one pass over the text would have.
        """
        total = len(codes)
        logp, hit, back = np.zeros(total), np.zeros(total, np.int16), np.zeros(total, np.int32)
        lengths = np.diff(edges)
        per = -(-lengths // PIECE)
        nth = np.arange(int(per.sum())) - np.repeat(np.cumsum(per) - per, per)
        start = np.repeat(edges[:-1], per) + nth * PIECE
        stop = np.minimum(start + PIECE, np.repeat(edges[1:], per))
        begin = np.where(nth > 0, start - np.minimum(self.warm, PIECE * nth), start)
        order = np.argsort(begin - stop, kind="stable")  # the longest first
        begin, start, size = begin[order], start[order], (stop - begin)[order]
        node = np.zeros(len(begin), np.int64)
        last = max(0, len(self.keys) - 1)
        for t in range(int(size.max(initial=0))):
            n = int(np.searchsorted(-size, -t, side="left"))
            place = begin[:n] + t
            code = codes[place].astype(np.int64)
            here = node[:n]
            gain, tries, found = np.zeros(n), np.zeros(n, np.int32), np.zeros(n, np.int16)
            todo = np.arange(n)
            while len(todo):
                at = here[todo]
                wanted = (at << _CODE_BITS) | code[todo]
                j = np.searchsorted(self.keys, wanted)
                ok = self.keys[np.minimum(j, last)] == wanted if len(self.keys) else np.zeros(len(j), bool)
                child = j[ok] + 1
                gain[todo[ok]] += self.logp[child]
                found[todo[ok]] = self.depth[child]
                here[todo[ok]] = self.hop[child]
                todo, at = todo[~ok], at[~ok]
                gain[todo] += self.log1ml[at]
                out = at == 0
                gain[todo[out]] -= self.uniform
                todo, at = todo[~out], at[~out]
                tries[todo] += 1
                here[todo] = self.suf[at]
            own = np.flatnonzero(place >= start[:n])
            logp[place[own]], hit[place[own]], back[place[own]] = gain[own], found[own], tries[own]
        return logp, hit, back


def table_at(path: str) -> pa.Table:
    """A table under the shared folder, read by this process."""
    from pyarrow import fs, parquet

    where = urlparse(path)
    system, inner = (fs.LocalFileSystem(), where.path) if where.scheme in ("", "file") else fs.FileSystem.from_uri(path)
    return parquet.read_table(inner, filesystem=system)


def arrays_at(path: str) -> Arrays:
    """The model's arrays, read once by each process."""
    if path not in _models:
        _models.clear()
        _models[path] = Arrays(table_at(path))
    return _models[path]


def codes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(code points of all texts, where each begins); nulls are empty."""
    texts = [t or "" for t in column.to_pylist()]
    edges = np.append(0, np.cumsum([len(t) for t in texts])).astype(np.int64)
    return np.frombuffer("".join(texts).encode("utf-32-le"), "<u4"), edges


def _shared(docs: DataFrame, model: DataFrame, most_nodes: int) -> str:
    ship(docs.sparkSession)
    n = model.count()
    if n > most_nodes:
        raise ValueError(f"{n} nodes: score by joins instead")
    return written(model.select("idx", "depth", F.expr("ascii(ch)").alias("code"), "suf", "logp", "log1ml", "dtr"))


def score_compiled(docs: DataFrame, model: DataFrame, *, most_nodes: int = MOST_NODES) -> DataFrame:
    """(doc_id, log2p, lookups, backoffs) by one pass over each text; null texts are empty.

    Each scoring process holds the model, so it may have at most ``most_nodes`` nodes; larger ones are
    scored by joins (:func:`gramloom.operators.smooth.features`).
    """
    path = _shared(docs, model, most_nodes)

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes, edges = codes_of(batch.column("text"))
            logp, hit, back = arrays_at(path).walk(codes, edges)
            sums = [np.append(0, np.cumsum(x))[edges] for x in (logp, back + 1, back)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(np.diff(s), t) for s, t in zip(sums, (pa.float64(), pa.int64(), pa.int64()), strict=True))], names=["doc_id", "log2p", "lookups", "backoffs"])

    return docs.select("doc_id", "text").mapInArrow(apply, "doc_id long, log2p double, lookups long, backoffs long")


def score_positions(docs: DataFrame, model: DataFrame, *, most_nodes: int = MOST_NODES) -> DataFrame:
    """(doc_id, pos, hit_order, backoffs, log2p) of every character."""
    path = _shared(docs, model, most_nodes)

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes, edges = codes_of(batch.column("text"))
            logp, hit, back = arrays_at(path).walk(codes, edges)
            size = np.diff(edges)
            ids = batch.column("doc_id").take(pa.array(np.repeat(np.arange(len(size)), size)))
            pos = np.arange(len(codes)) - np.repeat(edges[:-1], size)
            for lo in range(0, len(codes), 65_536):
                cut = slice(lo, lo + 65_536)
                yield pa.RecordBatch.from_arrays([ids[cut], pa.array(pos[cut]), pa.array(hit[cut].astype(np.int32)), pa.array(back[cut]), pa.array(logp[cut])], names=["doc_id", "pos", "hit_order", "backoffs", "log2p"])

    return docs.select("doc_id", "text").mapInArrow(apply, "doc_id long, pos long, hit_order int, backoffs int, log2p double")


def quantized(model: DataFrame, bits: int) -> DataFrame:
    """The model with its logarithms rounded to ``bits`` binary places."""
    unit = float(2**bits)
    return model.withColumn("logp", F.round(F.col("logp") * unit) / unit).withColumn("log1ml", F.round(F.col("log1ml") * unit) / unit)
