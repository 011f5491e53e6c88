"""Benchmark decontamination by q-gram lemma filtering and banded alignment.

Benchmark texts are cut into overlapping windows, and all text is reduced to lower-cased runs of
letters and digits.  An alignment of a window of ``m`` bytes with at most ``e`` edits keeps at least
``m - q + 1 - q * e`` of the window's q-grams, and they lie on diagonals no more than ``e`` from where
it starts.  So shared q-grams are counted in overlapping diagonal bands of twice the width that
needs, by item and then by window; regions that reach the bound are aligned in their band, all of a
slice side by side.

The benchmark is broadcast in parts of a fixed size, one pass over the documents each; its q-grams
are its own, so what is broadcast does not grow with the documents.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import ship

Q = 8
SPAN = 80
#: Bytes from window to window: a passage of SPAN bytes is a window but for STRIDE / 2 edits at one end.
STRIDE = 10
EDIT_SHARE = 0.1
#: Items of fewer reduced bytes are not looked for.
LEAST = 12
#: Characters of benchmark text in one broadcast.
PART_CHARS = 8_000_000

_WORD = np.zeros(256, bool)
_WORD[128:] = True
_WORD[[c for c in range(128) if chr(c).isalnum()]] = True


def plain(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, offsets, original place of each byte): words in lower case with one space between."""
    low = bk.LOWER[buf]
    if len(low) > 1:
        wide = np.flatnonzero((low[:-1] == 0xC3) & (low[1:] >= 0x80) & (low[1:] <= 0x9E) & (low[1:] != 0x97))
        low[wide + 1] += 0x20
    solid = _WORD[low]
    keep = solid.copy()
    if len(keep):
        keep[1:] |= solid[:-1]  # one separator after each word
        heads = offsets[1:-1]
        heads = heads[heads < len(keep)]
        keep[heads] = solid[heads]
    low[~solid] = 32
    at = np.flatnonzero(keep)
    return low[at], np.searchsorted(at, offsets), at


class Windows:
    """The items of one part of the benchmark, their windows and the table of their q-grams.

    The windows of one item have one size, so q-grams are kept by item, and windows are told apart last.
    """

    def __init__(self, items: list[tuple[int, str]], q: int, span: int, share: float) -> None:
        self.q = q
        self.item, self.text, size, starts = [], [], [], []
        ids = [i for i, t in items if t]
        for lo, _, buf, offsets in bk.slices(pa.array([t for _, t in items if t], pa.string()), 1 << 40):
            body, edge, _ = plain(buf, offsets)
            for k, (a, b) in enumerate(zip(edge[:-1], edge[1:], strict=True)):
                own = body[a:b]
                while len(own) and own[-1] == 32:
                    own = own[:-1]
                m = len(own)
                if m < max(q, LEAST):
                    continue
                self.item.append(ids[lo + k])
                self.text.append(own)
                size.append(min(m, span))
                starts.append(sorted({min(s, max(0, m - span)) for s in range(0, max(m - span, 0) + STRIDE, STRIDE)}))
        self.size = np.array(size, np.int64)
        self.edits = np.maximum(0, np.minimum((share * self.size).astype(np.int64), (self.size - q) // q))
        self.bound = self.size - q + 1 - q * self.edits
        self.start = np.array([s for own in starts for s in own], np.int64)
        self.of = np.append(0, np.cumsum([len(own) for own in starts])).astype(np.int64)
        grams, owner, place = [], [], []
        for w, t in enumerate(self.text):
            h = bk.window_hash(t, q)
            grams.append(h)
            owner.append(np.full(len(h), w))
            place.append(np.arange(len(h)))
        gram = np.concatenate(grams) if grams else np.zeros(0, np.uint64)
        order = np.argsort(gram, kind="stable")
        gram = gram[order]
        self.owner = np.concatenate(owner)[order] if owner else np.zeros(0, np.int64)
        self.place = np.concatenate(place)[order] if place else np.zeros(0, np.int64)
        at = bk.group_starts(gram)
        self.gram, self.begin = gram[at], np.append(at, len(gram))
        self.sieve = np.zeros(1 << 22, bool)
        self.sieve[(self.gram >> np.uint64(42)).astype(np.int64)] = True

    def regions(self, body: np.ndarray, edge: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(row, item, window's start in the item, lowest diagonal) of the bands that reach the bound."""
        none = (np.zeros(0, np.int64),) * 4
        n = len(body) - self.q + 1
        if n <= 0 or not len(self.gram):
            return none
        gram = bk.window_hash(body, self.q)
        at = np.flatnonzero(self.sieve[(gram >> np.uint64(42)).astype(np.int64)])
        k = np.minimum(np.searchsorted(self.gram, gram[at]), len(self.gram) - 1)
        known = self.gram[k] == gram[at]
        at, k = at[known], k[known]
        row = np.searchsorted(edge, at, side="right") - 1
        inside = at + self.q <= edge[row + 1]
        at, k, row = at[inside], k[inside], row[inside]
        times = self.begin[k + 1] - self.begin[k]
        ends = np.cumsum(times)
        post = np.repeat(self.begin[k] - (ends - times), times) + np.arange(int(ends[-1]) if len(ends) else 0)
        item, place, row, at = self.owner[post], self.place[post], np.repeat(row, times), np.repeat(at, times)
        # too few hits in row and item altogether, whatever their diagonals: counted by a hash of the pair
        pair = (row * len(self.item) + item) & ((1 << 24) - 1)
        enough = np.bincount(pair, minlength=1)[pair] >= self.bound[item] if len(pair) else np.zeros(0, bool)
        item, place, row, at = item[enough], place[enough], row[enough], at[enough]
        band = (at - place - edge[row]) // (2 * self.edits[item] + 1)
        # band b and the one before it both hold the diagonal, as bands are two steps wide
        row, item, place = (np.concatenate([x, x]) for x in (row, item, place))
        band = np.concatenate([band, band - 1])
        pair = ((row * len(self.item) + item) * 1_000_003 + band) & ((1 << 24) - 1)
        enough = np.bincount(pair, minlength=1)[pair] >= self.bound[item] if len(pair) else np.zeros(0, bool)
        row, item, place, band = row[enough], item[enough], place[enough], band[enough]
        order = np.lexsort((place, band, item, row))
        row, item, band, place = row[order], item[order], band[order], place[order]
        distinct = bk.group_starts(row, item, band, place)
        row, item, band, place = row[distinct], item[distinct], band[distinct], place[distinct]
        first = bk.group_starts(row, item, band)
        count = np.diff(np.append(first, len(row)))
        group = np.repeat(np.arange(len(first)), count)
        row, item, band = row[first], item[first], band[first]
        # the places of each group in each window of its item
        wide = max((len(t) for t in self.text), default=0) + 1
        g = np.flatnonzero(count >= self.bound[item])
        times = self.of[item[g] + 1] - self.of[item[g]]
        ends = np.cumsum(times)
        start = self.start[np.repeat(self.of[item[g]] - (ends - times), times) + np.arange(int(ends[-1]) if len(ends) else 0)]
        g = np.repeat(g, times)
        keys = group * wide + place
        held = np.searchsorted(keys, g * wide + start + self.size[item[g]] - self.q, side="right") - np.searchsorted(keys, g * wide + start)
        ok = held >= self.bound[item[g]]
        g, start = g[ok], start[ok]
        return row[g], item[g], start, band[g] * (2 * self.edits[item[g]] + 1) + start


def banded(windows: np.ndarray, bodies: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(least edits, end column) of aligning each row of ``windows`` inside the same row of ``bodies``.

    Only diagonals low .. low + width - 1 are looked at.  Row i of ``bodies`` holds the document's bytes
    from its lowest diagonal on, -1 outside of the document; start and end in the document are free.
    """
    n, m = windows.shape
    step = np.arange(width)
    last = np.zeros((n, width), np.int32)  # free start
    for i in range(m):
        match = bodies[:, i : i + width] != windows[:, i : i + 1]
        outside = bodies[:, i : i + width] < 0
        now = last + match
        now[outside] = last[outside] + 1
        now[:, :-1] = np.minimum(now[:, :-1], last[:, 1:] + 1)  # a byte of the window is missing
        now = np.minimum.accumulate(now - step, axis=1) + step  # bytes put in
        last = now
    best = last.argmin(1)
    return last[np.arange(n), best], best


def _work(shared):
    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        windows: Windows = shared.value
        schema = pa.schema([("id", pa.int64()), ("item_id", pa.int64()), ("edits", pa.int32()), ("start", pa.int64()), ("stop", pa.int64())])
        for batch in batches:
            ids = batch.column("id")
            for lo, _, buf, offsets in bk.slices(batch.column("text")):
                body, edge, origin = plain(buf, offsets)
                row, item, start, low = windows.regions(body, edge)
                out: dict[tuple[int, int], tuple] = {}
                for m in np.unique(windows.size[item]).tolist():  # windows of one size have one bound
                    pick = np.flatnonzero(windows.size[item] == m)
                    e = int(windows.edits[item[pick[0]]])
                    width = 2 * (2 * e + 1)
                    for part in np.array_split(pick, len(pick) // 512 + 1):
                        at = low[part][:, None] + np.arange(m + width)
                        size = np.diff(edge)[row[part]][:, None]
                        inside = (at >= 0) & (at < size)
                        bodies = np.where(inside, body[np.clip(at + edge[row[part]][:, None], 0, len(body) - 1)].astype(np.int16), -1)
                        edits, end = banded(np.stack([windows.text[w][s : s + m] for w, s in zip(item[part], start[part], strict=True)]), bodies, width)
                        for i, cost, d in zip(part, edits.tolist(), end.tolist(), strict=True):
                            if cost <= e:
                                r = int(row[i])
                                n = int(edge[r + 1] - edge[r])
                                s, t = max(0, min(int(low[i]) + d, n - 1)), max(1, min(int(low[i]) + d + m, n))
                                begin, stop = int(origin[edge[r] + s] - offsets[r]), int(origin[edge[r] + t - 1] - offsets[r]) + 1
                                key = (r, windows.item[item[i]])
                                old = out.get(key)
                                out[key] = (cost, begin, stop) if old is None else (min(cost, old[0]), min(begin, old[1]), max(stop, old[2]))
                if out:
                    keys, values = list(out), list(out.values())
                    yield pa.RecordBatch.from_arrays(
                        [ids.take(pa.array([lo + r for r, _ in keys])).cast(pa.int64()), pa.array([i for _, i in keys], pa.int64()), *(pa.array([v[k] for v in values], t) for k, t in ((0, pa.int32()), (1, pa.int64()), (2, pa.int64())))],
                        schema=schema,
                    )

    return apply


def contaminated(docs: DataFrame, benchmark: DataFrame, *, q: int = Q, span: int = SPAN, share: float = EDIT_SHARE, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """(id_col, item_id, edits, start, stop) of each document and benchmark item that overlap.

    A document overlaps an item if a window of the item (``span`` bytes of reduced text, one every
    STRIDE bytes, or the whole item if it is shorter) lies in it with at most ``share`` of its bytes
    edited, so a verbatim passage of ``span`` bytes is found wherever in the item it starts.  start and stop are
    UTF-8 byte places that hold all such windows; edits is the least of them.  Null and empty texts
    overlap nothing, nor do items of under LEAST (or ``q``) reduced bytes or with a null id.  Rows with a null id
    are reported with a null id; repeated rows are reported each.  Empty tables give no rows.
    """
    spark = docs.sparkSession
    ship(spark)
    items = benchmark.where(F.col(item_col).isNotNull() & (F.length(item_text) > 0)).select(F.col(item_col).cast("long").alias("item"), F.col(item_text).alias("text"))
    chars = items.agg(F.sum(F.length("text"))).first()[0] or 0
    parts = chars // PART_CHARS + 1
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    out = None
    for k in range(parts):
        own = sorted((r["item"], r["text"]) for r in items.where(F.pmod(F.xxhash64("item"), F.lit(parts)) == k).collect())
        found = rows.mapInArrow(_work(spark.sparkContext.broadcast(Windows(own, q, span, share))), "id long, item_id long, edits int, start long, stop long")
        out = found if out is None else out.unionByName(found)
    return out.withColumnRenamed("id", id_col)
