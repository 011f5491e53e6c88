"""Counts of windows looked up in a model that each scoring process holds, many positions at once.

A model's contexts form a trie from their last character to their first, as in ``asof``; a position goes
down order by order and reads the counts of its character there.  The work is the text's length by the order,
and positions are no rows.  Models of more than ``MOST_GRAMS`` grams go by joins (``smooth.features``).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gramloom.operators import counts, smooth
from gramloom.operators.asof import Contexts
from gramloom.operators.compiled import codes_of, table_at
from gramloom.plans.store import ship, written

MOST_GRAMS = 20_000_000
#: Cells of a table that is indexed directly.
DENSE = 1 << 24
#: Characters that are walked at once.
SPAN = 1 << 21
_held: dict[str, Model] = {}  # of this worker process


class Model:
    """Counts by node and character, from a table of (gram, cnt)."""

    def __init__(self, table: pa.Table) -> None:
        grams, cnt = table["gram"].combine_chunks(), table["cnt"].to_numpy()
        codes, edges = codes_of(grams)
        size, last = np.diff(edges), codes[edges[1:] - 1] if len(grams) else codes
        self.n = int(size.max(initial=0))
        self.contexts = Contexts(grams, self.n)
        chars = np.unique(last)
        self.char = np.zeros(len(self.contexts.letter), np.int32)  # 0: after no context
        self.char[chars] = np.arange(1, len(chars) + 1)
        self.width = len(chars) + 1
        self.levels = []
        for k in range(1, self.n + 1):
            of = np.flatnonzero(size == k)
            node = self.contexts.node[of]
            cells = self.contexts.sizes[k - 1]
            ext, num = np.bincount(node, cnt[of], cells), np.bincount(node, minlength=cells).astype(float)
            key = node * self.width + self.char[last[of]]
            order = np.argsort(key)
            key, c = key[order], cnt[of][order].astype(float)
            table = None
            if cells * self.width <= DENSE:
                table = np.zeros(cells * self.width)
                table[key] = c
            self.levels.append((ext, num, key, c, table))

    def orders(self, codes: np.ndarray, edges: np.ndarray, place: np.ndarray) -> Iterator[tuple]:
        """(k, which of the positions ``place``, c, ext, num) of each order whose contexts were extended."""
        letter, char = self.contexts.letter[codes], self.char[codes]
        depth = place - edges[np.searchsorted(edges, place, "right") - 1]
        which, node = np.arange(len(place)), np.zeros(len(place), np.int64)
        for k in range(1, self.n + 1):
            if k > 1:
                deep = depth[which] >= k - 1
                which, node = which[deep], node[deep]
                node = self.contexts.step(k - 1, node, letter[place[which] - (k - 1)])
                known = node >= 0
                which, node = which[known], node[known]
            if not len(which):
                return
            ext, num, keys, c, table = self.levels[k - 1]
            key = node * self.width + char[place[which]]
            if table is not None:
                found = table[key]
            else:
                j = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
                found = np.where(keys[j] == key, c[j], 0.0) if len(keys) else np.zeros(len(key))
            yield k, which, found, ext[node], num[node]

    def bits(self, codes: np.ndarray, edges: np.ndarray, parameter: float, alphabet: int, own: bool) -> np.ndarray:
        """log2 P of every position by the diversity estimate; with ``own`` without the position's own occurrence."""
        p = np.full(len(codes), 1.0 / alphabet)
        for _, which, c, ext, num in self.orders(codes, edges, np.arange(len(codes))):
            if own:
                c, ext, num = np.maximum(c - 1, 0), np.maximum(ext - 1, 0), num - (c == 1)
            on = ext > 0
            which, c, ext, kn = which[on], c[on], ext[on], parameter * num[on]
            p[which] = c / (ext + kn) + kn / (ext + kn) * p[which]
        return np.log2(p)


def model_at(path: str) -> Model:
    if path not in _held:
        if len(_held) >= 8:
            _held.clear()
        _held[path] = Model(table_at(path))
    return _held[path]


def spans(codes: np.ndarray, edges: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, int, int]]:
    """Runs of whole texts of about SPAN characters: (codes, edges, first text, end)."""
    lo = 0
    while lo < len(edges) - 1:
        hi = max(lo + 1, int(np.searchsorted(edges, edges[lo] + SPAN, "right")) - 1)
        yield codes[edges[lo] : edges[hi]], edges[lo : hi + 1] - edges[lo], lo, hi
        lo = hi


def small(grams: DataFrame) -> bool:
    return grams.limit(MOST_GRAMS + 1).count() <= MOST_GRAMS


def _sums(path: str, key: str, parameter: float, alphabet: int, own: bool) -> Callable:
    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes, edges = codes_of(batch.column("text"))
            out = np.zeros(batch.num_rows)
            for part, own_edges, lo, hi in spans(codes, edges):
                total = np.append(0, np.cumsum(model_at(path).bits(part, own_edges, parameter, alphabet, own)))
                out[lo:hi] = np.diff(total[own_edges])
            yield pa.RecordBatch.from_arrays([batch.column(key), pa.array(np.diff(edges)), pa.array(out)], names=[key, "chars", "log2p"])

    return apply


def text_scores(docs: DataFrame, grams: DataFrame, n: int, parameter: float, key: str = "doc_id", *, alphabet: int = smooth.ALPHABET, own: bool = False) -> DataFrame:
    """(key, chars, log2p) of each text with a character, every position by the diversity estimate.

    With ``own`` the model has counted these texts, and each position is scored without itself.
    """
    rows = docs.where(F.length("text") > 0).select(key, "text")
    if not small(grams):
        f = smooth.features(counts.windows(rows, n, key), grams, key, "pos")
        p = smooth.fold(smooth.leave_one_out(F.col("f")) if own else F.col("f"), "diversity", F.lit(float(parameter)), alphabet)
        return f.groupBy(key).agg(F.count("*").alias("chars"), F.sum(F.log2(p)).alias("log2p"))
    ship(docs.sparkSession)
    path = written(grams.select("gram", "cnt"))
    return rows.mapInArrow(_sums(path, key, float(parameter), alphabet, own), f"{key} {dict(rows.dtypes)[key]}, chars long, log2p double")


def _sampled(path: str, key: str, n: int, every: int) -> Callable:
    kind = pa.struct([("k", pa.int32()), ("c", pa.int64()), ("ext", pa.int64()), ("num", pa.int64())])

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes, edges = codes_of(batch.column("text"))
            for part, own, lo, hi in spans(codes, edges):
                sizes = np.diff(own)
                depth = np.arange(len(part)) - np.repeat(own[:-1], sizes)
                place = np.flatnonzero((depth + 1) % every == 0)
                pos = depth[place]
                orders = np.minimum(pos + 1, n)
                start = np.append(0, np.cumsum(orders))
                k = np.arange(start[-1]) - np.repeat(start[:-1], orders) + 1
                cells = np.zeros((3, len(k)), np.int64)
                for order, which, *found in model_at(path).orders(part, own, place):
                    cells[:, start[which] + order - 1] = found
                f = pa.StructArray.from_arrays([pa.array(k.astype(np.int32)), *(pa.array(x) for x in cells)], fields=list(kind))
                ids = batch.column(key).slice(lo, hi - lo).take(pa.array(np.repeat(np.arange(hi - lo), sizes)[place]))
                yield pa.RecordBatch.from_arrays([ids, pa.array(pos.astype(np.int32)), pa.ListArray.from_arrays(pa.array(start.astype(np.int32)), f)], names=[key, "pos", "f"])

    return apply


def sample_features(docs: DataFrame, grams: DataFrame, n: int, every: int, key: str = "doc_id") -> DataFrame:
    """(key, pos, f) of every ``every``-th position: what ``smooth.features`` finds by joins."""
    if not small(grams):
        return smooth.features(counts.windows(docs, n, key, every=every), grams, key, "pos")
    ship(docs.sparkSession)
    path = written(grams.select("gram", "cnt"))
    rows = docs.where(F.length("text") > 0).select(key, "text")
    return rows.mapInArrow(_sampled(path, key, n, every), f"{key} {dict(rows.dtypes)[key]}, pos int, f array<struct<k:int,c:bigint,ext:bigint,num:bigint>>")
