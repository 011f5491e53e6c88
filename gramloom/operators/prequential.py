"""Losses of every character of a stream, each scored with the counts before it.

A range of documents is read by one task, which names its grams and counts them.  Of each block of contexts
the ranges' packed counts are summed in order, so that every range learns what the ranges before it hold of its
own grams.  With that it walks its characters and adds up their losses: only sums leave it, by rate, order and
parameter.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.operators import asof
from gramloom.operators.smooth import ALPHABET
from gramloom.plans.store import ship

#: A context's name holds this many bits a character, and 63 at most.
BITS = 21
MOST = 4
#: Positions whose counts are made at once.
STEP = 1 << 16
#: Cells of a table that is indexed directly.
DENSE = 1 << 24
HELD = "block int, part long, held_rows int, held binary"
START = "part long, rows int, start binary"
SUMS = "every int, n int, parameter double, samples long, total double"


class Grams:
    """The grams of a range's texts: ``ids[k]`` numbers those of length k that end at each position."""

    def __init__(self, codes: np.ndarray, edges: np.ndarray, n: int) -> None:
        if n > MOST:
            raise ValueError(f"orders up to {MOST}")
        size = len(codes)
        #: Characters before a position in its document, ``n`` at most.
        self.depth = np.full(size, n, np.int8)
        for k in range(n - 1, -1, -1):
            at = edges[:-1] + k
            self.depth[at[at < edges[1:]]] = k
        seen = np.zeros(asof._CODES, bool)
        seen[codes] = True
        chars = np.flatnonzero(seen)
        number = np.zeros(asof._CODES, np.int32)
        number[chars] = np.arange(len(chars))
        ch, width = number[codes], len(chars)
        #: By length: of each gram its context's number and name, its last character, and how often it occurs.
        self.node, self.name, self.char, self.count = [], [], [], []
        self.ids = [np.zeros(size, np.int32)]
        names = np.zeros(1, np.int64)
        for k in range(1, n + 1):
            cells = len(names) * width
            ids = np.empty(size, np.int32)
            table, held = None, []
            if cells <= DENSE:
                table = np.zeros(cells + width, np.int32)
            for a in range(0, size, STEP):  # which there are
                key = self.context(k, a, min(size, a + STEP), len(names)) * width + ch[a : a + STEP]
                if table is not None:
                    table[key] = 1
                else:
                    held.append(np.unique(key))
            held = np.flatnonzero(table[:cells]) if table is not None else np.unique(np.concatenate(held)) if held else np.zeros(0, np.int64)
            held = held[held < cells]
            if table is not None:
                table[:] = len(held)
                table[held] = np.arange(len(held))
            count = np.zeros(len(held) + 1, np.int64)
            for a in range(0, size, STEP):  # which is where
                key = self.context(k, a, min(size, a + STEP), len(names)) * width + ch[a : a + STEP]
                ids[a : a + STEP] = table[key] if table is not None else np.where(key < cells, np.searchsorted(held, key), len(held))
                np.add.at(count, ids[a : a + STEP], 1)
            self.ids.append(ids)
            self.node.append(held // width)
            self.char.append(chars[held % width])
            self.name.append(names[held // width])
            self.count.append(count[:-1])
            if k < MOST:
                names = self.name[-1] << BITS | (self.char[-1] + 1)
        self.first = np.append(0, np.cumsum([len(x) for x in self.node]))  # number of the first gram of each length

    def context(self, k: int, a: int, b: int, none: int) -> np.ndarray:
        """The numbers of the k - 1 characters before positions a to b; ``none`` where a document has less."""
        out = np.full(b - a, none, np.int64)
        if k == 1:
            out[:] = 0
        else:
            out[a == 0 :] = self.ids[k - 1][max(0, a - 1) : b - 1]
            out[self.depth[a:b] < k - 1] = none
        return out


def _held(n: int, blocks: int) -> Callable[[pa.Table], pa.Table]:
    def apply(table: pa.Table) -> pa.Table:
        codes, edges, _ = asof._laid(table)
        grams = Grams(codes, edges, n)
        name, char, count = (np.concatenate(x) for x in (grams.name, grams.char, grams.count))
        of = (name.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)).astype(np.int64) % blocks
        order = np.argsort(of, kind="stable")
        columns = np.stack([name, char, count, np.arange(len(name))])[:, order]
        ends = np.append(0, np.cumsum(np.bincount(of, minlength=blocks)))
        used = np.flatnonzero(np.diff(ends)).tolist()
        parts = pa.array([table["part"][0].as_py()] * len(used), pa.int64())
        packed = [asof._packed(list(columns[:, ends[i] : ends[i + 1]])) for i in used]
        return pa.table([pa.array(used, pa.int32()), parts, pa.array(np.diff(ends)[used], pa.int32()), pa.array(packed, pa.binary())], names=["block", "part", "held_rows", "held"])

    return apply


def _until(key: np.ndarray, add: np.ndarray) -> np.ndarray:
    """For each row, what the rows of its key before it add up to; equal keys are neighbours."""
    total = np.append(0, np.cumsum(add))
    heads = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    return total[:-1] - np.repeat(total[heads], np.diff(np.append(heads, len(key))))


def _starts(table: pa.Table) -> pa.Table:
    """Of one block, for each range and gram of its own: the gram's count, its context's and that one's
    different extensions in all ranges before."""
    table = table.sort_by("part")
    part, sizes = table["part"].to_numpy(), table["held_rows"].to_numpy()
    name, char, count, own = asof._unpacked(sizes.tolist(), table["held"].to_pylist(), 4)
    rank = np.repeat(np.arange(len(part)), sizes)
    node = np.unique(name, return_inverse=True)[1].astype(np.int64)
    c, new = np.zeros(len(node), np.int64), np.zeros(len(node), np.int64)
    gram = node * asof._CODES + char
    order = np.argsort(gram, kind="stable")
    c[order] = _until(gram[order], count[order])
    new[order[np.append(True, gram[order][1:] != gram[order][:-1])]] = 1
    pair, inverse = np.unique(node * len(part) + rank, return_inverse=True)  # of a context and a range
    sums = []
    for x in (count, new):
        total = np.zeros(len(pair), np.int64)
        np.add.at(total, inverse, x)
        sums.append(_until(pair // len(part), total)[inverse])
    columns, ends = np.stack([own, c, *sums]), np.append(0, np.cumsum(sizes))
    packed = [asof._packed(list(columns[:, a:b])) for a, b in zip(ends[:-1], ends[1:], strict=True)]
    return pa.table([table["part"], pa.array(sizes, pa.int32()), pa.array(packed, pa.binary())], names=["part", "rows", "start"])


def _grouped(of: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(places by thing and time, each thing, where its places begin, how many they are)."""
    key = of << 32 | np.arange(len(of))
    key.sort()
    thing = key >> 32
    begin = np.flatnonzero(np.append(True, thing[1:] != thing[:-1]))
    return key & 0xFFFFFFFF, thing[begin], begin, np.diff(np.append(begin, len(of)))


def _before(of: np.ndarray, total: np.ndarray) -> tuple[np.ndarray, tuple]:
    """How often each position's thing came before it; ``total`` goes on to the end of the positions."""
    groups = place, thing, begin, size = _grouped(of)
    out = np.empty(len(of), np.int64)
    out[place] = np.arange(len(of)) + np.repeat(total[thing] - begin, size)
    total[thing] += size
    return out, groups


def walk(grams: Grams, start: np.ndarray, n: int, step: int):
    """(a, b, [(c, ext, num) of each order]) of pieces of a range, from the counts at its start; an order
    whose context has not been seen has 0, 0, 1, which leaves the estimate of the order below as it is."""
    size = len(grams.depth)
    count, ext, num = [], [], []
    for k in range(1, n + 1):
        own = slice(grams.first[k - 1], grams.first[k])
        nodes = 1 if k == 1 else grams.first[k - 1] - grams.first[k - 2]
        count.append(np.append(start[0, own], 0))
        for of, row in ((ext, 1), (num, 2)):
            of.append(np.zeros(nodes + 1, np.int64))  # the last is of no context
            of[-1][grams.node[k - 1]] = start[row, own]
    for a in range(0, size, step):
        b = min(size, a + step)
        out = []
        for k in range(1, n + 1):
            node = grams.context(k, a, b, len(ext[k - 1]) - 1)
            c, _ = _before(grams.ids[k][a:b].astype(np.int64), count[k - 1])
            e, (place, thing, begin, length) = _before(node, ext[k - 1])
            new = np.append(0, np.cumsum(c[place] == 0))
            d = np.empty(b - a, np.int64)
            d[place] = new[:-1] + np.repeat(num[k - 1][thing] - new[begin], length)
            num[k - 1][thing] += new[begin + length] - new[begin]
            short = grams.depth[a:b] < k - 1
            c[short], e[short] = 0, 0
            d[e == 0] = 1
            out.append((c.astype(float), e.astype(float), d.astype(float)))
        yield a, b, out


def _bits(p: np.ndarray) -> float:
    """The sum of the losses; four estimates of up to 1e-70 have a product."""
    even = len(p) // 4 * 4
    q = p[:even].reshape(4, -1)
    return -float(np.log2(q[0] * q[1] * (q[2] * q[3])).sum() + np.log2(p[even:]).sum())


def losses(pieces, base: int, rates: tuple[int, ...], orders: list[int], parameters: tuple[float, ...]) -> tuple[np.ndarray, np.ndarray]:
    """(samples by rate, bits by rate, order and parameter) of interpolation by diversity."""
    samples, total = np.zeros(len(rates), np.int64), np.zeros((len(rates), len(orders), len(parameters)))
    for a, b, counts in pieces:
        own = [slice((-(base + a + 1)) % r, None, r) for r in rates]  # offsets begin at 1
        samples += [len(range(*s.indices(b - a))) for s in own]
        for j, parameter in enumerate(parameters):
            p = np.full(b - a, 1.0 / ALPHABET)
            for k, (c, ext, num) in enumerate(counts, 1):
                given = parameter * num
                p *= given
                p += c
                given += ext
                p /= given
                if k in orders:
                    for i, s in enumerate(own):
                        total[i, orders.index(k), j] += _bits(p[s])
    return samples, total


def _sums(n: int, rates: tuple[int, ...], orders: list[int], parameters: tuple[float, ...]) -> Callable[[pa.Table, pa.Table], pa.Table]:
    def apply(texts: pa.Table, starts: pa.Table) -> pa.Table:
        codes, edges, base = asof._laid(texts)
        grams = Grams(codes, edges, n)
        found = asof._unpacked(starts["rows"].to_pylist(), starts["start"].to_pylist(), 4)
        start = np.zeros((3, grams.first[-1]), np.int64)
        start[:, found[0]] = found[1:]
        samples, total = losses(walk(grams, start, n, STEP), base, rates, orders, parameters)
        r, o, p = (x.ravel() for x in np.meshgrid(range(len(rates)), range(len(orders)), range(len(parameters)), indexing="ij"))
        columns = [pa.array(np.array(rates)[r], pa.int32()), pa.array(np.array(orders)[o], pa.int32()), pa.array(np.array(parameters, float)[p]), pa.array(samples[r]), pa.array(total.ravel())]
        return pa.table(columns, names=[x.split()[0] for x in SUMS.split(", ")])

    return apply


def rate_losses(docs: DataFrame, rates: tuple[int, ...], orders: list[int], parameters: tuple[float, ...]) -> DataFrame:
    """(every, n, parameter, samples, mean): of the losses at the offsets that each rate divides."""
    ship(docs.sparkSession)
    n = max(orders)
    placed = asof.ranges(docs)
    parts = docs.select(F.floor(F.col("doc_id") / asof.IDS)).distinct().count()
    blocks = int(np.clip(parts // 4, 64, 4096))
    held = placed.groupBy("part").applyInArrow(_held(n, blocks), HELD)
    starts = held.groupBy("block").applyInArrow(_starts, START)
    sums = placed.groupBy("part").cogroup(starts.groupBy("part")).applyInArrow(_sums(n, rates, orders, parameters), SUMS)
    sums = sums.groupBy("every", "n", "parameter").agg(F.sum("samples").alias("samples"), F.sum("total").alias("total"))
    return sums.where("samples > 0").select("every", "n", "parameter", "samples", (F.col("total") / F.col("samples")).alias("mean"))
