"""Counts of sampled windows over a training corpus, without a row per position: what ``smooth.features`` finds by joins.

A window is read from its last character, its context from the last character to the first.  Training windows are
cut where no sample shares their context, by a set of bits of hashed contexts (a clash keeps a letter too many, which
changes no count).  Equal cut windows are counted in the task and go packed, by the nearest characters of their
context, to the task that has the samples of that block.  Orders up to NEAR come from one table of grams of NEAR + 1.
That task folds the estimates as well: of the samples only moments of their losses come out.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.operators import counts, smooth
from gramloom.operators.compiled import codes_of, table_at
from gramloom.plans.store import ship, written

#: Characters of context by which windows are dealt.
NEAR = 3
#: Bits of a letter at most: NEAR + 1 letters share a word.
MOST_BITS = 15
#: Into how many blocks windows are dealt, a power of two, and their NEAR + 1 grams.
BLOCKS, LOW_BLOCKS = 512, 16
#: Hashed contexts: bits, and the parts in which they are gathered.
HASHED, PARTS = 1 << 28, 64
#: Bytes of text that are read at once, positions that are cut at once, and cut windows that a task holds.
READ, SPAN, MOST = 1 << 21, 1 << 19, 1 << 22
#: Windows of a block that are sorted at once, unless all have one more letter in common.
GROUP = 1 << 22
#: Of packed rows: their number, and the bytes of ``data`` when it is not compressed.
ROWS = "kind int, block int, rows int, size long, data binary"
HELD, ASKED, LOW, SEEN = range(4)
_CODES = 0x110000
_ODD = np.uint64(0x9E3779B97F4A7C15)
_known: dict[str, np.ndarray | list[Level]] = {}  # of this worker process


class Letters:
    """Windows of up to n letters as words: the nearest context first, its NEAR letters on top, the last character below.

    Letters are numbered from 1 in an alphabet, others have the number after its last; 0 is before a text's start or cut off.
    """

    def __init__(self, codes: list[int], n: int) -> None:
        self.n, self.bits = n, max(2, (len(codes) + 1).bit_length())
        self.mask = (1 << self.bits) - 1
        self.number = np.full(_CODES, len(codes) + 1, np.int64)
        self.number[codes] = np.arange(1, len(codes) + 1)
        each = 63 // self.bits
        self.first = min(each - 1, n - 1)
        self.runs = [range(1, self.first + 1), *(range(i, min(i + each, n)) for i in range(self.first + 1, n, each))]

    def words(self, letters: list[np.ndarray]) -> list[np.ndarray]:
        out = []
        for run in self.runs:
            word = letters[run[0]].copy()
            for j in run[1:]:
                word <<= self.bits
                word |= letters[j]
            out.append(word)
        out[0] <<= self.bits
        out[0] |= letters[0]
        return out

    def letter(self, words: list[np.ndarray], j: int) -> np.ndarray:
        if j == 0:
            return words[0] & self.mask
        i = next(i for i, run in enumerate(self.runs) if j in run)
        return (words[i] >> (self.bits * (self.runs[i][-1] - j + (i == 0)))) & self.mask

    def near(self, words: list[np.ndarray]) -> np.ndarray:
        return words[0] >> (self.bits * (self.first - NEAR + 1))

    def padded(self, codes: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return _padded(self.number[codes], edges, self.n)


def _padded(numbers: np.ndarray, edges: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(numbers with n zeros before each text, where each position lies there)."""
    at = np.arange(len(numbers)) + np.repeat(n * np.arange(1, len(edges)), np.diff(edges))
    out = np.zeros(len(numbers) + n * len(edges), np.int64)
    out[at] = numbers
    return out, at


def _starts(x: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.append(True, x[1:] != x[:-1])) if len(x) else np.zeros(0, np.int64)


def _sums(x: np.ndarray, starts: np.ndarray) -> np.ndarray:
    return np.add.reduceat(x, starts, dtype=np.int64) if len(starts) else np.zeros(0, np.int64)


def distinct(words: list[np.ndarray], cnt: np.ndarray | None = None) -> tuple[list[np.ndarray], np.ndarray]:
    """The distinct rows in order, and how often each occurs."""
    if cnt is None and len(words) == 1:
        top = np.sort(words[0])
        starts = _starts(top)
        return [top[starts]], np.diff(np.append(starts, len(top)))
    kind = None if cnt is None else "stable"  # what has counts comes in sorted runs
    order = np.argsort(words[0], kind=kind)
    top = words[0][order]
    for word in words[1:]:
        rank = np.zeros(len(top), np.int64)
        np.cumsum(top[1:] != top[:-1], out=rank[1:])
        room = int(word.max(initial=0)).bit_length()
        if len(top) and int(rank[-1]).bit_length() + room > 63:
            order = np.lexsort(words[::-1])
            break
        top = (rank << room) | word[order]
        again = np.argsort(top, kind=kind)
        order, top = order[again], top[again]
    rows = [word[order] for word in words]
    new = np.zeros(len(order), bool)
    new[:1] = True
    for row in rows:
        new[1:] |= row[1:] != row[:-1]
    starts = np.flatnonzero(new)
    return [row[starts] for row in rows], np.diff(np.append(starts, len(order))) if cnt is None else _sums(cnt[order], starts)


def _both(words: list[np.ndarray]) -> Iterator[tuple[list[np.ndarray], np.ndarray]]:
    """Distinct windows that fit in the first word, which are sorted alone, then the others."""
    if len(words) == 1:
        yield distinct(words)
        return
    more = words[1] != 0  # the further words are of letters farther away
    (first,), cnt = distinct([words[0][~more]])
    yield [first, *[np.zeros(len(first), np.int64) for _ in words[1:]]], cnt
    yield distinct([word[more] for word in words])


def _packed(columns: list[np.ndarray]) -> bytes:
    """Sorted rows as differences, byte by byte."""
    planes = []
    for i, column in enumerate(columns):
        column = column if i else np.diff(column, prepend=0)
        size = max(1, (int(column.max(initial=0)).bit_length() + 7) // 8) if column.min(initial=0) >= 0 else 8
        planes += [np.full(1, size, np.uint8), *((column >> (8 * b)).astype(np.uint8) for b in range(size))]
    return np.concatenate(planes).tobytes()


def _unpacked(rows: list[int], sizes: list[int], data: list[bytes], columns: int) -> list[np.ndarray]:
    found = [[] for _ in range(columns)]
    for n, size, x in zip(rows, sizes, data, strict=True):
        planes, at = np.frombuffer(pa.decompress(x, size, "zstd"), np.uint8), 0
        for i in range(columns):
            column = np.zeros(n, np.int64)
            for b in range(planes[at]):
                column |= planes[at + 1 + b * n : at + 1 + (b + 1) * n].astype(np.int64) << (8 * b)
            at += 1 + int(planes[at]) * n
            found[i].append(column if i else np.cumsum(column))
    return [np.concatenate(x) if x else np.zeros(0, np.int64) for x in found]


def _hashed(near: np.ndarray) -> np.ndarray:
    h = near.astype(np.uint64) * _ODD
    return (h ^ (h >> np.uint64(29))) * _ODD


def _slot(h: np.ndarray, bits: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(65 - (8 * len(bits)).bit_length())).astype(np.int64)


def _longer(h: np.ndarray, letter: np.ndarray) -> np.ndarray:
    h = (h ^ letter.astype(np.uint64)) * _ODD
    return h ^ (h >> np.uint64(31))


def _blocks(near: np.ndarray) -> np.ndarray:
    return (_hashed(near) >> np.uint64(65 - BLOCKS.bit_length())).astype(np.uint16)


def _dealt(kind: int, near: np.ndarray, columns: list[np.ndarray], blocks: int = BLOCKS) -> pa.RecordBatch:
    """A row of ROWS for each block."""
    of = _blocks(near) % np.uint16(blocks)
    order = np.argsort(of, kind="stable")
    edges = np.append(0, np.cumsum(np.bincount(of, minlength=blocks)))
    columns = [c[order] for c in columns]
    used = np.flatnonzero(np.diff(edges)).tolist()
    return _rows(kind, used, np.diff(edges)[used].tolist(), [_packed([c[edges[i] : edges[i + 1]] for c in columns]) for i in used])


def _rows(kind: int, block: list[int], rows: list[int], data: list[bytes]) -> pa.RecordBatch:
    columns = [pa.array([kind] * len(block), pa.int32()), pa.array(block, pa.int32()), pa.array(rows, pa.int32()), pa.array([len(x) for x in data], pa.int64())]
    return pa.RecordBatch.from_arrays([*columns, pa.array([pa.compress(x, "zstd", asbytes=True) for x in data], pa.binary())], names=[x.split()[0] for x in ROWS.split(", ")])


def _data(table: pa.Table, kind: int, columns: int) -> list[np.ndarray]:
    """The columns of all packed rows of a kind, one after the other."""
    table = table.filter(pc.equal(table["kind"], kind))
    return _unpacked(*(table[x].to_pylist() for x in ("rows", "size", "data")), columns)


def _parts(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Runs of rows of about READ bytes of text."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    lo = 0
    while lo < batch.num_rows:
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + READ, "right")))
        yield batch.slice(lo, hi - lo)
        lo = hi


def _lows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Grams of NEAR + 1 as (code points + 1 of the context, nearest on top; code point; count), by block."""
    kept, size = [], 0

    def merged() -> tuple:
        tables = [[*words, cnt] for words, cnt in kept]
        *words, cnt = (np.concatenate(column) for column in zip(*tables, strict=True))
        return distinct(words, cnt)

    for batch in batches:
        for part in _parts(batch):
            texts, edges = codes_of(part.column("text"))
            seen = np.zeros(_CODES, bool)
            seen[texts] = True
            chars = np.append(-1, np.flatnonzero(seen))
            number = np.zeros(_CODES, np.int32)
            number[chars[1:]] = np.arange(1, len(chars))
            padded, at = _padded(number[texts], edges, NEAR)
            bits = max(1, (len(chars) - 1).bit_length())
            near = np.zeros(len(at), np.int64)
            for j in range(1, NEAR + 1):
                near = (near << bits) | padded[at - j]
            if (NEAR + 1) * bits <= 63:
                (key,), cnt = distinct([(near << bits) | padded[at]])
                near, ch = key >> bits, key & ((1 << bits) - 1)
            else:
                (near, ch), cnt = distinct([near, padded[at]])
            letters = [(near >> (bits * (NEAR - j))) & ((1 << bits) - 1) for j in range(1, NEAR + 1)]
            near = np.zeros(len(ch), np.int64)
            for x in letters:
                near = (near << 21) | (chars[x] + 1)
            kept.append(([near, chars[ch]], cnt))
            size += len(ch)
            if size > MOST // 4:
                kept = [merged()]
                size = len(kept[0][1])
                if size > MOST // 8:
                    (near, ch), cnt = kept.pop()
                    size = 0
                    yield _dealt(LOW, near, [near, ch, cnt], LOW_BLOCKS)
    if kept:
        (near, ch), cnt = merged()
        yield _dealt(LOW, near, [near, ch, cnt], LOW_BLOCKS)


def _low(table: pa.Table) -> pa.Table:
    *words, cnt = _data(table, LOW, 3)
    (near, ch), cnt = distinct(words, cnt)
    return pa.table({"near": near, "ch": ch, "cnt": cnt})


def _low_windows(table: pa.Table) -> pa.Table:
    *words, cnt = _data(table, LOW, 3)
    (near, ch), cnt = distinct(words, cnt)
    codes = np.stack([*((near >> (21 * (NEAR - j))) & ((1 << 21) - 1) for j in range(NEAR, 0, -1)), ch + 1], axis=1)
    size = (codes > 0).sum(axis=1).tolist()
    text, end = np.maximum(codes - 1, 0).astype("<u4").tobytes().decode("utf-32-le"), NEAR + 1
    return pa.table({"w": pa.array([text[end * (i + 1) - n : end * (i + 1)] for i, n in enumerate(size)], pa.string()), "c": cnt})


def window_counts(docs: DataFrame) -> DataFrame:
    """(w, c): what ``counts.count_windows`` finds for windows of NEAR + 1 characters, counted in the tasks that read the texts."""
    ship(docs.sparkSession)
    rows = docs.where(F.length("text") > 0).select("text").mapInArrow(_lows, ROWS)
    return rows.groupBy("block").applyInArrow(_low_windows, "w string, c long")


def _asked(codes: list[int], n: int, every: int, key: str) -> Callable:
    """The samples by block, and the bits of their contexts."""

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, bits = Letters(codes, n), np.zeros(HASHED // 8, np.uint8)
        for batch in batches:
            for part in _parts(batch):
                texts, edges = codes_of(part.column("text"))
                row = np.repeat(np.arange(part.num_rows), np.diff(edges))
                pos = np.arange(len(texts)) - edges[row]
                which = np.flatnonzero((pos + 1) % every == 0)
                if not len(which):
                    continue
                padded, at = of.padded(texts, edges)
                letters = [padded[at[which] - j] for j in range(n)]
                words = of.words(letters)
                near = of.near(words)
                h, alive = _hashed(near), letters[NEAR] > 0
                for j in range(NEAR, n):
                    if j > NEAR:
                        h, alive = _longer(h, letters[j]), alive & (letters[j] > 0)
                    slot = _slot(h[alive], bits)
                    np.bitwise_or.at(bits, slot >> 3, (1 << (slot & 7)).astype(np.uint8))
                ids = part.column(key).to_numpy(zero_copy_only=False).astype(np.int64)[row[which]]
                order = np.argsort(words[0])
                yield _dealt(ASKED, near[order], [x[order] for x in (*words, ids)])
        size = HASHED // 8 // PARTS
        used = [i for i in range(PARTS) if bits[i * size : (i + 1) * size].any()]
        yield _rows(SEEN, used, [size] * len(used), [bits[i * size : (i + 1) * size].tobytes() for i in used])

    return apply


def _either(table: pa.Table) -> pa.Table:
    """One part of the bits of all tasks."""
    size = table["rows"][0].as_py()
    bits = np.zeros(size, np.uint8)
    for x in table["data"].to_pylist():
        bits |= np.frombuffer(pa.decompress(x, size, "zstd"), np.uint8)
    return pa.Table.from_batches([_rows(SEEN, table["block"][:1].to_pylist(), [size], [bits.tobytes()])])


def _bits_at(path: str) -> np.ndarray:
    if path not in _known:
        _known.clear()
        table = table_at(path)
        size = table["rows"][0].as_py() if len(table) else HASHED // 8 // PARTS
        bits = np.zeros(PARTS * size, np.uint8)
        for i, x in zip(table["block"].to_pylist(), table["data"].to_pylist(), strict=True):
            bits[i * size : (i + 1) * size] = np.frombuffer(pa.decompress(x, size, "zstd"), np.uint8)
        _known[path] = bits
    return _known[path]


def _shared(which: np.ndarray, h: np.ndarray, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Those whose context some sample has."""
    slot = _slot(h, bits)
    on = np.flatnonzero((bits[slot >> 3] >> (slot & 7).astype(np.uint8)) & 1)
    return which[on], h[on]


def _cut(padded: np.ndarray, lo: int, hi: int, of: Letters, bits: np.ndarray, left: bool) -> list[np.ndarray]:
    """Words of the windows that end from ``lo`` to ``hi``, as long as some sample's context; with ``left`` one letter more."""
    at = lo + np.flatnonzero(padded[lo:hi])
    letters = [padded[at - j] for j in range(NEAR + 1)]
    near = (letters[1] << (2 * of.bits)) | (letters[2] << of.bits) | letters[3]
    alive = np.flatnonzero(letters[NEAR])
    h = _hashed(near)[alive]
    for j in range(NEAR + 1, of.n):
        if left or j == NEAR + 1:
            alive, h = _shared(alive, h, bits)
        own = padded[at[alive] - j]
        h = _longer(h, own)  # of no sample's where the text begins
        if not left:
            on, h = _shared(np.arange(len(alive)), h, bits)
            alive, own = alive[on], own[on]
        letter = np.zeros(len(at), np.int64)
        letter[alive] = own
        letters.append(letter)
    return of.words(letters)


def _held(codes: list[int], n: int, path: str, left: bool) -> Callable:
    """The distinct cut windows with their counts, by block."""

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, bits = Letters(codes, n), _bits_at(path)
        kept: list[list[np.ndarray]] = []

        def out() -> Iterator[pa.RecordBatch]:
            words = [np.concatenate(column) for column in zip(*kept, strict=True)]
            kept.clear()
            for rows, cnt in _both(words):
                if len(cnt):
                    yield _dealt(HELD, of.near(rows), [*rows, cnt])

        for batch in batches:
            for part in _parts(batch):
                padded, _ = of.padded(*codes_of(part.column("text")))
                for lo in range(n, len(padded), SPAN):
                    kept.append(_cut(padded, lo, min(lo + SPAN, len(padded)), of, bits, left))
                    if sum(len(words[0]) for words in kept) >= MOST:
                        yield from out()
        if kept:
            yield from out()

    return apply


class Level:
    """Counts of what follows contexts of one length: raw, and of the different letters to their left."""

    def __init__(self, node: np.ndarray, ch: np.ndarray, left: np.ndarray, cnt: np.ndarray, bits: int) -> None:
        self.bits = bits
        (key,), cnt = distinct([(((node << bits) | ch) << bits) | left], cnt)
        gram = key >> bits
        of = _starts(gram)
        self.gram, self.c, self.kinds = gram[of], _sums(cnt, of), _sums((key & ((1 << bits) - 1)) > 0, of)
        ctx = self.gram >> bits
        of = _starts(ctx)
        self.ctx = ctx[of]
        self.stats = [_sums(self.c, of), np.diff(np.append(of, len(ctx))), _sums(self.kinds, of), _sums(self.kinds > 0, of)]

    def at(self, node: np.ndarray, ch: np.ndarray) -> tuple[list, list]:
        """(c, ext, num) of each, raw and by letters to the left."""

        def found(keys: np.ndarray, of: np.ndarray, *values: np.ndarray) -> list:
            if not len(keys):
                return [np.zeros(len(of), np.int64) for _ in values]
            j = np.minimum(np.searchsorted(keys, of), len(keys) - 1)
            return [np.where(keys[j] == of, v[j], 0) for v in values]

        c, kinds = found(self.gram, (node << self.bits) | ch, self.c, self.kinds)
        ext, num, left_ext, left_num = found(self.ctx, node, *self.stats)
        return [c, ext, num], [kinds, left_ext, left_num]


def _low_at(path: str, of: Letters) -> list[Level]:
    """Levels of the contexts of up to NEAR - 1 letters."""
    if path not in _known:
        _known.clear()
        table = table_at(path)
        near, ch, cnt = (table[x].to_numpy() for x in ("near", "ch", "cnt"))
        codes = [((near >> (21 * (NEAR - j))) & ((1 << 21) - 1)) - 1 for j in range(1, NEAR + 1)]
        letters = [np.where(x < 0, 0, of.number[x]) for x in codes]
        ch, node, levels = of.number[ch], np.zeros(len(ch), np.int64), []
        for j in range(NEAR):
            if j:
                node = (node << of.bits) | letters[j - 1]
            inside = np.flatnonzero(letters[j - 1]) if j else np.arange(len(ch))
            levels.append(Level(node[inside], ch[inside], letters[j][inside], cnt[inside], of.bits))
        _known[path] = levels
    return _known[path]


def _group(table: pa.Table, of: Letters, groups: int, g: int) -> list[np.ndarray]:
    """The windows whose letter after the nearest ones belongs to group ``g``."""
    rows, sizes, data = (table[x] for x in ("rows", "size", "data"))
    found = []
    for i in range(len(table)):
        part = _unpacked([rows[i].as_py()], [sizes[i].as_py()], [data[i].as_py()], len(of.runs) + 1)
        if groups > 1:
            own = np.flatnonzero(of.letter(part, NEAR + 1) % groups == g)
            part = [x[own] for x in part]
        found.append(part)
    return [np.concatenate(x) for x in zip(*found, strict=True)] if found else [np.zeros(0, np.int64)] * (len(of.runs) + 1)


def _deep(held: list[np.ndarray], cnt: np.ndarray, ch: np.ndarray, asked: list[np.ndarray], which: np.ndarray, of: Letters, raw: np.ndarray, mixed: np.ndarray) -> None:
    """Puts the counts of the orders after contexts of more than NEAR letters to the samples ``which``."""
    mine, nodes = np.arange(len(cnt)), of.near(held)
    node = of.near(asked)[which]
    last = of.letter(asked, 0)
    for j in range(NEAR + 1, of.n):
        far = of.letter(asked, j)[which]
        inside = np.flatnonzero(far)
        which, node = which[inside], (node[inside] << of.bits) | far[inside]
        nodes = (nodes << of.bits) | of.letter(held, j)[mine]
        if not len(which):
            return
        own, node = np.unique(node, return_inverse=True)
        found = np.minimum(np.searchsorted(own, nodes), len(own) - 1)
        known = np.flatnonzero(own[found] == nodes)
        mine, nodes = mine[known], found[known]
        left = of.letter(held, j + 1)[mine] if j + 1 < of.n else np.zeros(len(mine), np.int64)
        raw[j][:, which], mixed[j][:, which] = Level(nodes, ch[mine], left, cnt[mine], of.bits).at(node, last[which])


def counted(table: pa.Table, of: Letters, path: str, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(keys, raw, excl) of a block's samples, the last two as (order, sample, [c, ext, num]); zeros where a sample has no such order."""
    n = of.n
    *asked, ids = _data(table, ASKED, len(of.runs) + 1)
    raw, mixed = np.zeros((n, 3, len(ids)), np.int64), np.zeros((n, 3, len(ids)), np.int64)
    if not len(ids):
        return ids, raw, mixed
    inside = [np.flatnonzero(of.letter(asked, j)) for j in range(n)]
    last, near = of.letter(asked, 0), of.near(asked)
    for j, level in enumerate(_low_at(path, of)):
        which = inside[j]
        raw[j][:, which], mixed[j][:, which] = level.at(near[which] >> (of.bits * (NEAR - j)), last[which])
    table = table.filter(pc.equal(table["kind"], HELD))
    groups = 1 + int(pc.sum(table["rows"]).as_py() or 0) // most
    mine, shallow = of.letter(asked, NEAR + 1) % groups, []
    for g in range(groups):
        *held, cnt = _group(table, of, groups, g)
        held, cnt = distinct(held, cnt)
        ch, left = of.letter(held, 0), of.letter(held, NEAR + 1)
        (key,), sums = distinct([(((of.near(held) << of.bits) | ch) << of.bits) | left], cnt)
        shallow.append((key, sums))
        _deep(held, cnt, ch, asked, np.flatnonzero(mine == g), of, raw, mixed)
    key, sums = (np.concatenate(x) for x in zip(*shallow, strict=True))
    which = inside[NEAR]
    level = Level(key >> (2 * of.bits), (key >> of.bits) & of.mask, key & of.mask, sums, of.bits)
    raw[NEAR][:, which], mixed[NEAR][:, which] = level.at(near[which], last[which])
    mixed[n - 1] = raw[n - 1]
    return ids, raw, mixed


def _fold(method: str, parameter: float, counted_: np.ndarray, orders: list[int], alphabet: int) -> Iterator[tuple[int, np.ndarray]]:
    """(order, losses in bits), as ``smooth.fold`` has them."""
    p = np.full(counted_.shape[2], 1.0 / alphabet)
    for k in range(1, max(orders) + 1):
        on = np.flatnonzero(counted_[k - 1][1])
        c, ext, num = counted_[k - 1][:, on].astype(float)
        if method == "diversity":
            a, b = c / (ext + parameter * num), parameter * num / (ext + parameter * num)
        elif method == "dirichlet":
            a, b = c / (ext + parameter), parameter / (ext + parameter)
        elif method == "discount":
            a, b = np.maximum(c - parameter, 0.0) / ext, parameter * num / ext
        else:
            raise ValueError(method)
        p[on] = a + b * p[on]
        if k in orders:
            yield k, -np.log2(p)


MOMENTS = "n int, method string, mode string, parameter double, part long, samples long, mean double, m2 double"


def _moments(codes: list[int], n: int, path: str, cells: list[tuple], orders: list[int], modulus: int, alphabet: int) -> Callable[[pa.Table], pa.Table]:
    def apply(table: pa.Table) -> pa.Table:
        ids, raw, mixed = counted(table, Letters(codes, n), path, GROUP)
        parts = np.fmod(ids, modulus)
        out = []
        for part in np.unique(parts).tolist():
            own = parts == part
            of = {"raw": raw[:, :, own], "excl": mixed[:, :, own]}
            for method, mode, parameter in cells:
                for k, loss in _fold(method, parameter, of[mode], orders, alphabet):
                    mean = float(loss.mean())
                    out.append((k, method, mode, parameter, part, len(loss), mean, float(((loss - mean) ** 2).sum())))
        kinds = (pa.int32(), pa.string(), pa.string(), pa.float64(), pa.int64(), pa.int64(), pa.float64(), pa.float64())
        return pa.table([pa.array([row[i] for row in out], t) for i, t in enumerate(kinds)], names=[x.split()[0] for x in MOMENTS.split(", ")])

    return apply


def sample_losses(train: DataFrame, test: DataFrame, n: int, every: int, cells: list[tuple], orders: list[int] | None = None, *, modulus: int = 1, key: str = "doc_id", alphabet: int = smooth.ALPHABET) -> DataFrame:
    """MOMENTS of the losses in bits of every ``every``-th position of ``test`` under the counts of ``train``.

    A cell is (method, mode, parameter), its mode "raw", or "excl" for counts with update exclusion
    (``counts.mixed_counts``).  ``orders`` below n read the raw counts of n.  ``part`` is the key's rest modulo
    ``modulus``; keys are whole numbers.  There are several rows of each kind, for :func:`pooled`.
    """
    spark, orders = train.sparkSession, orders or [n]
    ship(spark)
    cells = [(method, mode, float(parameter)) for method, mode, parameter in cells]
    if any(mode == "excl" for _, mode, _ in cells) and orders != [n]:
        raise ValueError("with update exclusion every order has counts of its own")
    train, test = (docs.where(F.length("text") > 0) for docs in (train, test))
    if n > NEAR + 1:
        low = written(train.select("text").mapInArrow(_lows, ROWS).groupBy("block").applyInArrow(_low, "near long, ch long, cnt long"))
        codes = [r.ch for r in spark.read.schema("near long, ch long, cnt long").parquet(low).select("ch").distinct().orderBy("ch").collect()]
    if n <= NEAR + 1 or (len(codes) + 1).bit_length() > MOST_BITS:
        return _joined(train, test, n, every, cells, orders, modulus, key, alphabet)
    asked = written(test.select(key, "text").mapInArrow(_asked(codes, n, every, key), ROWS), "kind")
    asked = spark.read.schema(ROWS).parquet(asked)
    seen = written(asked.where(F.col("kind") == SEEN).groupBy("block").applyInArrow(_either, ROWS))
    held = train.select("text").mapInArrow(_held(codes, n, seen, any(mode == "excl" for _, mode, _ in cells)), ROWS)
    rows = held.unionByName(asked.where(F.col("kind") == ASKED)).groupBy("block")
    return rows.applyInArrow(_moments(codes, n, low, cells, orders, modulus, alphabet), MOMENTS)


def _joined(train: DataFrame, test: DataFrame, n: int, every: int, cells: list[tuple], orders: list[int], modulus: int, key: str, alphabet: int) -> DataFrame:
    """The same where an alphabet does not fit."""
    grams, sampled, out = counts.count_grams(train, n), counts.windows(test, n, key, every=every), None
    for method, mode, parameter in cells:
        f = smooth.features(sampled, grams if mode == "raw" else counts.mixed_counts(grams, n), key, "pos")
        rows = smooth.grid(f, method, (parameter,), orders, key).withColumn("part", F.col(key) % modulus)
        rows = rows.groupBy("n", "part").agg(F.count("*").alias("samples"), F.avg("loss").alias("mean"), (F.var_pop("loss") * F.count("*")).alias("m2"))
        rows = rows.select("n", F.lit(method).alias("method"), F.lit(mode).alias("mode"), F.lit(parameter).alias("parameter"), F.col("part").cast("long").alias("part"), "samples", "mean", "m2")
        out = rows if out is None else out.unionByName(rows)
    return out


def pooled(moments: DataFrame, *by: str) -> DataFrame:
    """(*by, samples, mean, sd) over all parts of MOMENTS."""
    total = moments.groupBy(*by).agg(F.sum("samples").alias("samples"), (F.sum(F.col("samples") * F.col("mean")) / F.sum("samples")).alias("mean"))
    gap = F.col("one.mean") - F.col("all.mean")
    rows = moments.alias("one").join(F.broadcast(total.alias("all")), [F.col(f"one.{c}").eqNullSafe(F.col(f"all.{c}")) for c in by])
    rows = rows.groupBy(*[F.col(f"all.{c}").alias(c) for c in by]).agg(F.max("all.samples").alias("samples"), F.max("all.mean").alias("mean"), F.sum(F.col("one.m2") + F.col("one.samples") * gap * gap).alias("m2"))
    return rows.select(*by, "samples", "mean", F.when(F.col("samples") > 1, F.sqrt(F.col("m2") / (F.col("samples") - 1))).alias("sd"))
