"""Counts before each sampled position of a stream, by one walk over the texts.

The sampled windows' contexts form a trie that is read from its last character to its first: a context's
suffixes are contexts of the same sample, so every position goes down as far as some sample's context
agrees with what is before it.  A range of documents is walked by one task, which counts what follows each
node and answers its own samples from the range's start; what the ranges before it hold is added in blocks of
nodes, for which each range gives one packed row.  No position is ever a row of a table.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gramloom.operators import heldout
from gramloom.operators.compiled import codes_of, table_at
from gramloom.plans.store import ship, written

#: Ids whose texts one task walks.
IDS = 1 << 11
#: Distinct sampled windows that every process may hold; beyond that the counts come from joins.
MOST_WINDOWS = 4_000_000
#: Cells of a table that is indexed directly.
DENSE = 1 << 25
#: Positions that go down at once.
STEP = 1 << 19
_CODES = 0x110000
_tries: dict[str, Contexts] = {}  # of this worker process


class Contexts:
    """The contexts of sampled windows by length; those of length k extend those of length k - 1 to the left."""

    def __init__(self, windows: pa.Array, n: int) -> None:
        codes, edges = codes_of(windows)
        letters = np.unique(codes)
        self.letter = np.zeros(_CODES, np.int32)  # 0: in no context
        self.letter[letters] = np.arange(1, len(letters) + 1)
        self.width = len(letters) + 1
        self.sizes, self.steps = [1], [None]
        left, end = np.diff(edges) - 1, edges[1:] - 1
        node = np.zeros(len(left), np.int64)
        alive = np.arange(len(left))
        for k in range(1, n):
            alive = alive[left[alive] >= k]
            own, node[alive] = np.unique(node[alive] * self.width + self.letter[codes[end[alive] - k]], return_inverse=True)
            cells = self.sizes[-1] * self.width
            table = None
            if cells <= DENSE:
                table = np.full(cells, -1, np.int32)
                table[own] = np.arange(len(own))
            self.steps.append((own, table))
            self.sizes.append(len(own))
        self.node = node  # of each window, among those of its length
        self.first = np.append(0, np.cumsum(self.sizes))  # number of the first node of each length

    def step(self, k: int, node: np.ndarray, letter: np.ndarray) -> np.ndarray:
        """The nodes of length k reached by the letters to the left; -1 where no sample has that context."""
        own, table = self.steps[k]
        key = node * self.width + letter
        if table is not None:
            return table[key].astype(np.int64)
        if not len(own):
            return np.full(len(key), -1, np.int64)
        j = np.minimum(np.searchsorted(own, key), len(own) - 1)
        return np.where(own[j] == key, j, -1)


def contexts_at(path: str, n: int) -> Contexts:
    """The trie of the windows written at ``path``, built once by each process."""
    if path not in _tries:
        _tries.clear()
        _tries[path] = Contexts(table_at(path).sort_by("w")["w"].combine_chunks(), n)
    return _tries[path]


class Every:
    """Samples at the offsets that ``every`` divides."""

    def __init__(self, every: int) -> None:
        self.every = every

    def within(self, lo: int, hi: int) -> np.ndarray:
        """Sampled offsets above ``lo`` and up to ``hi``."""
        return np.arange((lo // self.every + 1) * self.every, hi + 1, self.every)


class Marked:
    """Samples between checkpoints, as :func:`heldout.marked` takes them."""

    def __init__(self, marks: list[int], per_point: int) -> None:
        self.marks, self.per_point = marks, per_point
        spans = zip([0, *marks[:-1]], marks, strict=True)
        runs = [np.arange(hi, lo, -max(1, (hi - lo) // per_point))[::-1] for lo, hi in spans]
        self.at = np.concatenate(runs) if runs else np.zeros(0, np.int64)

    def within(self, lo: int, hi: int) -> np.ndarray:
        return self.at[np.searchsorted(self.at, lo, "right") : np.searchsorted(self.at, hi, "right")]


def _laid(table: pa.Table) -> tuple[np.ndarray, np.ndarray, int]:
    """(code points, where each document begins, characters before) of a range's texts by id, nulls first."""
    order = pc.sort_indices(table, sort_keys=[("doc_id", "ascending"), ("text", "ascending")], null_placement="at_start")
    codes, edges = codes_of(table["text"].take(order))
    return codes, edges, table["base"][0].as_py()


def _windows(n: int, samples) -> Callable[[pa.Table], pa.Table]:
    def apply(table: pa.Table) -> pa.Table:
        codes, edges, base = _laid(table)
        at = samples.within(base, base + len(codes)) - base - 1
        text = codes.astype("<u4").tobytes()
        start = np.maximum(edges[np.searchsorted(edges, at, "right") - 1], at - n + 1)
        found = {text[4 * a : 4 * (b + 1)].decode("utf-32-le") for a, b in zip(start.tolist(), at.tolist(), strict=True)}
        return pa.table({"w": pa.array(sorted(found), pa.string())})

    return apply


#: Ranges whose samples one task answers for a block of nodes: all samples ask for the node of no context.
CHUNK = 32
#: One row per range and block of nodes: what the range holds of them, and what its samples ask of them.
ROWS = "block int, chunk long, part long, base long, held_rows int, held binary, asked_rows int, asked binary"
ANSWERS = "off long, k int, c long, ext long, num long"


def _blocks(trie: Contexts) -> int:
    """Into how many blocks the nodes are dealt, by their number modulo that."""
    return int(np.clip(trie.first[-1] // 256, 128, 4096))


def _packed(columns: list[np.ndarray]) -> bytes:
    return pa.compress(np.concatenate(columns).astype("<i8").tobytes(), "zstd", asbytes=True)


def _unpacked(rows: list[int], data: list[bytes], columns: int) -> np.ndarray:
    """The columns of all packed tables, one after the other."""
    found = [np.frombuffer(pa.decompress(x, 8 * columns * n, "zstd"), "<i8").reshape(columns, n) for n, x in zip(rows, data, strict=True) if n]
    return np.concatenate(found, axis=1) if found else np.zeros((columns, 0), np.int64)


def _walk(codes: np.ndarray, edges: np.ndarray, at: np.ndarray, trie: Contexts, n: int) -> Iterator[tuple]:
    """For each order what followed each node in the range (node, character, count, first place), and each
    sample with the range's counts before it (node, character, order, place, c, ext)."""
    size = len(codes)
    seen = np.zeros(_CODES, bool)
    seen[codes] = True
    chars = np.flatnonzero(seen)
    number = np.zeros(_CODES, np.int32)
    number[chars] = np.arange(len(chars))
    ch, letter = number[codes], trie.letter[codes]
    place, node = np.arange(size, dtype=np.int32), np.zeros(size, np.int32)
    depth = place - np.repeat(edges[:-1].astype(np.int32), np.diff(edges))
    for k in range(1, n + 1):
        if k > 1:
            deep = depth[place] >= k - 1
            place, node = place[deep], node[deep]
            for i in range(0, len(place), STEP):
                own = slice(i, i + STEP)
                node[own] = trie.step(k - 1, node[own].astype(np.int64), letter[place[own] - (k - 1)])
            known = node >= 0
            place, node = place[known], node[known]
        if not len(place):
            break
        cells, own = trie.sizes[k - 1] * len(chars), None
        gram = (node if cells < 1 << 31 else node.astype(np.int64)) * len(chars) + ch[place]
        if cells > DENSE:
            own, gram = np.unique(gram, return_inverse=True)
            cells = len(own)
        count, total = np.zeros(cells, np.int64), np.zeros(trie.sizes[k - 1], np.int64)
        spot = np.searchsorted(place, at)
        spot = spot[(spot < len(place)) & (place[np.minimum(spot, len(place) - 1)] == at)]
        c, ext = np.zeros(len(spot), np.int64), np.zeros(len(spot), np.int64)
        last = 0
        for m, j in enumerate(spot.tolist()):
            np.add.at(count, gram[last:j], 1)
            np.add.at(total, node[last:j], 1)
            c[m], ext[m], last = count[gram[j]], total[node[j]], j
        count += np.bincount(gram[last:], minlength=cells)
        first = np.zeros(cells, np.int64)
        first[gram[::-1]] = place[::-1]
        held = np.flatnonzero(count)
        name = held if own is None else own[held]
        shift = trie.first[k - 1]
        row = (shift + name // len(chars), chars[name % len(chars)], count[held], first[held])
        yield row, (shift + node[spot], codes[place[spot]], np.full(len(spot), k), place[spot], c, ext)
        del gram, count, first  # the next order needs their room


def _dealt(rows: list[tuple], width: int, blocks: int) -> tuple[np.ndarray, np.ndarray]:
    """(columns in order of block, where each block begins)."""
    table = np.stack([np.concatenate([row[i] for row in rows]) for i in range(width)])
    of = table[0] % blocks
    return table[:, np.argsort(of, kind="stable")], np.append(0, np.cumsum(np.bincount(of, minlength=blocks)))


def _counts(n: int, samples, path: str, chunk: int) -> Callable[[pa.Table], pa.Table]:
    def apply(table: pa.Table) -> pa.Table:
        codes, edges, base = _laid(table)
        part, trie = table["part"][0].as_py(), contexts_at(path, n)
        rows = list(zip(*_walk(codes, edges, samples.within(base, base + len(codes)) - base - 1, trie, n), strict=True))
        blocks = _blocks(trie)
        (held, h), (asked, a) = _dealt(rows[0], 4, blocks), _dealt(rows[1], 6, blocks)
        used = np.flatnonzero(np.diff(h)).tolist()  # a sample's own position is held, too
        columns = (
            pa.array(used, pa.int32()), pa.array([part // chunk] * len(used), pa.int64()), pa.array([part] * len(used), pa.int64()), pa.array([base] * len(used), pa.int64()),
            pa.array(np.diff(h)[used], pa.int32()), pa.array([_packed(list(held[:, h[i] : h[i + 1]])) for i in used], pa.binary()),
            pa.array(np.diff(a)[used], pa.int32()), pa.array([_packed(list(asked[:, a[i] : a[i + 1]])) for i in used], pa.binary()),
        )
        return pa.table(columns, names=[x.split()[0] for x in ROWS.split(", ")])

    return apply


def _states(table: pa.Table) -> pa.Table:
    """Of one block, a row of ROWS for each chunk but the first: the sums of all ranges before it.

    Its first places are only known to be before the chunk, which is all that a sample there asks for.
    """
    block, chunk, part = table["block"][0].as_py(), table["chunk"].to_numpy(), table["part"].to_numpy()
    rows, data = table["held_rows"].to_pylist(), table["held"].to_pylist()
    key, total, out = np.zeros(0, np.int64), np.zeros(0, np.int64), []
    for i in np.unique(chunk).tolist():
        of = np.flatnonzero(chunk == i)
        if len(key):
            held = [key // _CODES, key % _CODES, total, np.zeros(len(key), np.int64)]
            out.append((block, i, int(part[of].min()) - 1, 0, len(key), _packed(held), 0, _packed([key[:0]])))
        node, ch, cnt, _ = _unpacked([rows[j] for j in of], [data[j] for j in of], 4)
        key, own = np.unique(np.append(key, node * _CODES + ch), return_inverse=True)
        sums = np.zeros(len(key), np.int64)
        np.add.at(sums, own, np.append(total, cnt))
        total = sums
    kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.int32(), pa.binary())
    return pa.table([pa.array([row[i] for row in out], t) for i, t in enumerate(kinds)], names=[x.split()[0] for x in ROWS.split(", ")])


def _earlier(key: np.ndarray, time: np.ndarray, add: np.ndarray, of: np.ndarray, until: np.ndarray) -> np.ndarray:
    """For each key in ``of``, what was added to it before the time in ``until``."""
    keys, own = np.unique(of, return_inverse=True)
    j = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
    same = keys[j] == key
    span = max(int(time.max(initial=0)), int(until.max(initial=0))) + 1
    at = j[same] * span + time[same]
    order = np.argsort(at)
    at, total = at[order], np.append(0, np.cumsum(add[same][order]))
    return total[np.searchsorted(at, own * span + until)] - total[np.searchsorted(at, own * span)]


def _answers(table: pa.Table) -> pa.Table:
    """ANSWERS of one block and chunk from the rows of its ranges and the sums before them."""
    part, base = (table[x].to_numpy() for x in ("part", "base"))
    rank = np.unique(part, return_inverse=True)[1].astype(np.int64)
    sizes = {x: table[f"{x}_rows"].to_numpy() for x in ("held", "asked")}
    node, ch, cnt, first = _unpacked(sizes["held"].tolist(), table["held"].to_pylist(), 4)
    of, char, k, place, c, ext = _unpacked(sizes["asked"].tolist(), table["asked"].to_pylist(), 6)
    at = np.repeat(rank, sizes["held"])
    since, off = np.repeat(base, sizes["held"]) + 1 + first, np.repeat(base, sizes["asked"]) + 1 + place
    if len(of):
        until = np.repeat(rank, sizes["asked"])
        gram = node * _CODES + ch
        c = c + _earlier(gram, at, cnt, of * _CODES + char, until)
        ext = ext + _earlier(node, at, cnt, of, until)
        kinds, which = np.unique(gram, return_inverse=True)
        least = np.full(len(kinds), np.iinfo(np.int64).max)
        np.minimum.at(least, which, since)
        num = _earlier(kinds // _CODES, least, np.ones(len(kinds), np.int64), of, off)
    else:
        num = of
    return pa.table([pa.array(off, pa.int64()), pa.array(k, pa.int32()), *(pa.array(x, pa.int64()) for x in (c, ext, num))], names=[x.split()[0] for x in ANSWERS.split(", ")])


def ranges(docs: DataFrame) -> DataFrame:
    """(part, doc_id, text, base): ranges of ids with the characters of all ranges before; no text is sorted."""
    placed = docs.select("doc_id", "text").withColumn("part", F.coalesce(F.floor(F.col("doc_id") / IDS), F.lit(-(1 << 62))).cast("long"))
    totals = placed.groupBy("part").agg(F.sum(F.coalesce(F.length("text"), F.lit(0)).cast("long")).alias("__sum"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("part", F.coalesce(F.sum("__sum").over(before), F.lit(0)).cast("long").alias("base"))
    return placed.join(F.broadcast(totals), "part").where(F.length("text") > 0)


def asof_features(docs: DataFrame, n: int, samples: Every | Marked) -> DataFrame:
    """(off, f) of each sampled position: counts of all its orders before the position itself."""
    spark = docs.sparkSession
    ship(spark)
    placed = ranges(docs)
    wanted = written(placed.groupBy("part").applyInArrow(_windows(n, samples), "w string").distinct())
    if spark.read.parquet(wanted).count() > MOST_WINDOWS:
        positions = heldout.stream(docs, n)
        probe = heldout.marked(positions, samples.marks, samples.per_point)[1] if isinstance(samples, Marked) else F.col("off") % samples.every == 0
        return heldout.asof_features(positions, probe=probe)
    rows = spark.read.schema(ROWS).parquet(written(placed.groupBy("part").applyInArrow(_counts(n, samples, wanted, CHUNK), ROWS)))
    held = rows.select("block", "chunk", "part", "held_rows", "held")
    states = held.groupBy("block").applyInArrow(_states, ROWS)
    answers = rows.unionByName(states).groupBy("block", "chunk").applyInArrow(_answers, ANSWERS)
    answers = spark.read.schema(ANSWERS).parquet(written(answers))
    return answers.groupBy("off").agg(F.sort_array(F.collect_list(F.struct("k", "c", "ext", "num"))).alias("f"))
