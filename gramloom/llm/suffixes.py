"""Exact removal of repeated byte strings, by bucket-pointer refinement.

A byte goes if it lies in a ``length``-byte string that also starts anywhere else.

* Buckets.  Every such string holds ``length - q + 1`` q-grams (``q = length / 2``); the one of
  least hash, the leftmost of equals, is its anchor, so equal strings have equal anchors.  A run of
  string starts with one anchor is a segment.  Anchors are the initial q-gram buckets, and a
  bucket with one segment repeats nothing.
* Equal segments of a bucket settle each other without a look at their bytes.
* Refinement.  The distinct segments of a bucket are sorted on the 8-byte words at later offsets
  from the anchor, and mirrored on those at earlier ones.  Where neighbours in an order part is
  the depth at which a bucket splits, so the bucket pointer of any depth is a running count of
  splits and is used again at all depths: a string that begins ``a`` bytes before the anchor is the
  pair of the pointers at depth ``a`` to the left and ``length - q - a`` to the right.
* A bucket of more than ``hot`` distinct segments is split first: its strings are dealt by the pair of
  the bucket identifiers at their own start and at the later offset ``length - q``, which is the same
  order with every pointer at once, and any number of tasks share the bucket.

Texts are named by their 64-bit hash; of a text that occurs twice all is repeated.  Equal buckets and
segments are told by 64-bit names, a split bucket's strings by two of them; the bytes decide inside a
refined bucket.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import in_runs, settle, ship
from gramloom.llm.jaccard import batches_from

HOT = 20_000
TWICE = 1 << 20
#: Bytes of text that a task works on at once; longer texts are cut, overlapping by a string less a byte.
SLICE = 512 << 10
_SEEN = 100_000
_MET_BITS = 18


class _Met:
    """Segments met by a task: a table of fixed size whose slots hold the latest, and how often it went out.

    A segment that has gone out twice has met itself in the shuffle already, so later equal ones settle
    themselves; of a segment in every document two rows a task are shuffled.
    """

    def __init__(self) -> None:
        self.name = np.zeros(1 << _MET_BITS, np.uint64)
        self.times = np.zeros(1 << _MET_BITS, np.int8)

    def settled(self, name: np.ndarray, twice: np.ndarray) -> np.ndarray:
        """Which of the (distinct) segments need no row of their own any more."""
        slot = (name >> np.uint64(64 - _MET_BITS)).astype(np.int64)
        known = self.name[slot] == name
        out = known & (self.times[slot] > 1)
        keep = np.unique(slot, return_index=True)[1]
        times = np.where(known | twice, 2, 1).astype(np.int8)
        self.name[slot[keep]], self.times[slot[keep]] = name[keep], times[keep]
        return out


def _pieces(column: pa.Array, length: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, int]]:
    """(first row, end row, bytes, offsets, place of the bytes in a text that is cut)."""
    for lo, hi, buf, offsets in bk.slices(column, SLICE):
        if hi - lo > 1 or len(buf) <= SLICE + length:
            yield lo, hi, buf, offsets, 0
            continue
        for at in range(0, len(buf) - length + 1, SLICE):
            part = buf[at : at + SLICE + length - 1]
            yield lo, hi, part, np.array([0, len(part)]), at


def _segments(length: int):
    q = length // 2
    wide = length - q + 1
    schema = pa.schema([("anchor", pa.int64()), ("seg", pa.int64()), ("th", pa.int64()), ("s0", pa.int64()), ("nw", pa.int32()), ("off", pa.int32())])

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        met = _Met()
        for batch in batches:
            names = batch.column("th").to_numpy()
            for lo, hi, buf, offsets, base in _pieces(batch.column("text"), length):
                fresh = np.ones(hi - lo, bool)
                if not base:
                    if len(seen) > _SEEN:
                        seen.clear()
                    for i, t in enumerate(names[lo:hi].tolist()):
                        fresh[i] = t not in seen
                        seen.add(t)
                    cut_off = not fresh[0]
                if base and cut_off:
                    continue
                n = len(buf)
                if n < length or not fresh.any():
                    continue
                gram = bk.window_hash(buf, q)
                key = (gram & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(gram), dtype=np.uint64)
                have = 1
                while have * 2 <= wide:
                    key = np.minimum(key[:-have], key[have:])
                    have *= 2
                if have < wide:
                    key = np.minimum(key[: len(key) - (wide - have)], key[wide - have :])
                place = (key & np.uint64(0xFFFFFFFF)).astype(np.int64)  # for each string start
                del key
                row = np.repeat(np.arange(hi - lo), np.diff(offsets))[: len(place)]
                inside = np.arange(len(place)) + length <= offsets[row + 1]
                starts = np.flatnonzero(inside & fresh[row])
                if not len(starts):
                    continue
                place, row = place[starts], row[starts]
                at = bk.group_starts(place, row)
                s0, p, r = starts[at], place[at], row[at]
                nw = np.diff(np.append(at, len(starts)))

                def string(s: np.ndarray, gram=gram) -> np.ndarray:
                    return bk.fold(bk.fold(gram[s], gram[s + (length - q) // 2]), gram[s + length - q])

                seg = bk.fold(string(s0), string(s0 + nw - 1)) ^ bk.mix(nw.astype(np.uint64))
                anchor, th, s0, off = gram[p], names[lo:hi][r], s0 - offsets[r] + base, p - s0
                # Equal segments of one slice, as in periodic text, settle each other here: one stands for
                # them, marked by TWICE, and the others only report themselves, dealt by place.
                order = np.lexsort((seg, anchor))
                same = np.zeros(len(order), bool)
                same[1:] = (anchor[order][1:] == anchor[order][:-1]) & (seg[order][1:] == seg[order][:-1])
                again = np.zeros(len(order), bool)
                again[order] = same
                stands = np.zeros(len(order), bool)
                stands[order[:-1]] = same[1:]
                stands &= ~again
                one = np.flatnonzero(~again)
                again[one[met.settled(bk.fold(anchor[one], seg[one]), stands[one])]] = True
                off = off + TWICE * (stands & ~again)
                anchor = np.where(again, bk.mix(th.view(np.uint64) + s0.astype(np.uint64)), anchor)
                nw = np.where(again, -nw, nw)
                yield from batches_from((bk.signed(anchor), bk.signed(seg), th, s0, nw.astype(np.int32), off.astype(np.int32)), schema)

    return apply


def _scan_segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows sorted by anchor and segment: those with an equal segment (whole), and one of each
    segment of anchors that have several (whole false).  Rows that are settled already pass as whole."""
    out = pa.schema([("whole", pa.bool_()), ("anchor", pa.int64()), ("seg", pa.int64()), ("th", pa.int64()), ("s0", pa.int64()), ("nw", pa.int32()), ("off", pa.int32())])
    names = ["anchor", "seg", "th", "s0", "nw", "off"]
    before = None  # the row before the first of ``cols``
    head = None  # the first segment of the run in progress
    held = None

    def work(cols: list[np.ndarray], last: bool) -> Iterator[pa.RecordBatch]:
        nonlocal before, head, held
        n, given = len(cols[0]), cols
        anchor, seg = cols[0], cols[1]
        prev_anchor, prev_seg = np.zeros(n, bool), np.zeros(n, bool)
        prev_anchor[1:] = anchor[1:] == anchor[:-1]
        prev_seg[1:] = prev_anchor[1:] & (seg[1:] == seg[:-1])
        if before is not None:
            prev_anchor[0] = before[0] == anchor[0]
            prev_seg[0] = prev_anchor[0] and before[1] == seg[0]
        next_anchor, next_seg = np.append(prev_anchor[1:], False), np.append(prev_seg[1:], False)
        at = np.maximum.accumulate(np.where(prev_anchor, -1, np.arange(n)))
        first = np.where(at >= 0, seg[np.maximum(at, 0)], 0 if head is None else head)
        twice = cols[5] >= TWICE
        whole = prev_seg | next_seg | twice
        cols = [*cols[:5], np.where(twice, cols[5] - TWICE, cols[5])]
        one = (~prev_seg & prev_anchor) | (~next_seg & next_anchor & (seg == first))
        done = n if last else n - 1
        for mask, flag in ((whole, True), (one, False)):
            pick = np.flatnonzero(mask[:done])
            if len(pick):
                yield from batches_from((np.full(len(pick), flag), *[c[pick] for c in cols]), out)
        if not last:
            head = first[n - 1]
            if n > 1:
                before = (anchor[n - 2], seg[n - 2])
            held = [c[n - 1 :] for c in given]

    for batch in batches:
        if batch.num_rows:
            cols = [batch.column(c).to_numpy(zero_copy_only=False) for c in names]
            settled = cols[4] < 0
            if settled.any():
                own = [c[settled] for c in cols]
                own[4] = -own[4]
                yield from batches_from((np.ones(len(own[0]), bool), *own), out)
                cols = [c[~settled] for c in cols]
                if not len(cols[0]):
                    continue
            yield from work([np.concatenate([a, b]) for a, b in zip(held, cols, strict=True)] if held else cols, False)
    if held:
        yield from work(held, True)


def _context(raw: np.ndarray, begin: np.ndarray, size: np.ndarray, depth: int, back: bool) -> np.ndarray:
    """A row of ``depth`` bytes after (or, mirrored, before) each place, padded with zeros."""
    step = np.arange(depth)
    place = begin[:, None] - 1 - step if back else begin[:, None] + step
    out = raw[np.clip(place, 0, len(raw) - 1)]
    out[step >= size[:, None]] = 0
    return out


def _splits(group: np.ndarray, context: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, depth at which each row parts from the one before it; -1 at a new group)."""
    k, depth = context.shape
    padded = np.zeros((k, -(-depth // 8) * 8), np.uint8)
    padded[:, :depth] = context
    words = padded.view(">u8")
    order = np.lexsort([*[words[:, j] for j in range(words.shape[1])][::-1], group])
    split = np.full(k, -1, np.int64)
    for lo in range(1, k, 16_384):
        hi = min(k, lo + 16_384)
        a, b = order[lo - 1 : hi - 1], order[lo:hi]
        differ = context[a] != context[b]
        where = np.where(differ.any(1), differ.argmax(1), depth)
        split[lo:hi] = np.where(group[a] == group[b], where, -1)
    return order, split


def refine(group: np.ndarray, left: np.ndarray, right: np.ndarray, off: np.ndarray, nw: np.ndarray) -> np.ndarray:
    """Which strings of each segment occur in another segment of its bucket; column s is start s."""
    k, depth = left.shape
    lo_order, lo_split = _splits(group, left)
    ro_order, ro_split = _splits(group, right)
    repeated = np.zeros((k, depth + 1), bool)
    pointer_left, pointer_right = np.empty(k, np.int64), np.empty(k, np.int64)
    for a in range(depth + 1):
        member = np.flatnonzero((off >= a) & (off - nw < a))
        if len(member) < 2:
            continue
        pointer_left[lo_order] = np.cumsum(lo_split < a)
        pointer_right[ro_order] = np.cumsum(ro_split < depth - a)
        code = pointer_left[member] * (k + 1) + pointer_right[member]
        order = np.argsort(code, kind="stable")
        same = code[order][1:] == code[order][:-1]
        hit = np.zeros(len(member), bool)
        hit[order[1:][same]] = True
        hit[order[:-1][same]] = True
        found = member[hit]
        repeated[found, off[found] - a] = True
    return repeated


def _intervals(repeated: np.ndarray, th: np.ndarray, s0: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    edge = np.diff(np.pad(repeated.astype(np.int8), ((0, 0), (1, 1))), axis=1)
    i, start = np.nonzero(edge == 1)
    _, end = np.nonzero(edge == -1)
    return th[i], s0[i] + start, s0[i] + end - 1 + length


def _span_schema() -> pa.Schema:
    return pa.schema([("th", pa.int64()), ("start", pa.int64()), ("stop", pa.int64())])


def _refine_table(length: int):
    q = length // 2
    depth = length - q

    def work(table: pa.Table) -> Iterator[pa.RecordBatch]:
        table = table.combine_chunks()
        cols = {c: table[c].to_numpy() for c in ("anchor", "th", "s0", "nw", "off")}
        data = table["bytes"].combine_chunks()
        raw = np.frombuffer(data.buffers()[2], np.uint8)
        offsets = np.frombuffer(data.buffers()[1], np.int32)[data.offset : data.offset + len(data) + 1].astype(np.int64)
        off, nw = cols["off"].astype(np.int64), cols["nw"].astype(np.int64)
        begin = offsets[:-1] + off
        left = _context(raw, begin, off, depth, True)
        right = _context(raw, begin + q, offsets[1:] - begin - q, depth, False)
        repeated = refine(cols["anchor"], left, right, off, nw)
        found = _intervals(repeated, cols["th"], cols["s0"], length)
        if len(found[0]):
            yield from batches_from(found, _span_schema())

    return work


def _strings(length: int):
    """(here, later, text, start) of every string of the given segments: the bucket identifiers at its
    start and at the offset ``length - q``."""
    schema = pa.schema([("here", pa.int64()), ("later", pa.int64()), ("th", pa.int64()), ("start", pa.int64())])
    q = length // 2

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            th, s0, nw = (batch.column(c).to_numpy() for c in ("th", "s0", "nw"))
            for lo, hi, buf, offsets in bk.slices(batch.column("bytes"), SLICE):
                gram = bk.window_hash(buf, q)
                n = nw[lo:hi].astype(np.int64)
                r = np.repeat(np.arange(hi - lo), n)
                s = np.arange(len(r)) - np.repeat(np.cumsum(n) - n, n)
                at = offsets[r] + s
                later = bk.fold(gram[at + (length - q) // 2], gram[at + length - q])
                yield from batches_from((bk.signed(gram[at]), bk.signed(later), th[lo:hi][r], s0[lo:hi][r] + s), schema)

    return apply


def merged(begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Overlapping and touching spans as one."""
    order = np.argsort(begin, kind="stable")
    begin, end = begin[order], np.maximum.accumulate(end[order])
    first = np.append(True, begin[1:] > end[:-1])
    return begin[first], end[np.append(np.flatnonzero(first)[1:] - 1, len(end) - 1)]


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Merge the spans of each text and take their bytes out."""
    for batch in batches:
        found = batch.column("spans")
        edge = np.asarray(found.offsets)
        begins, ends = (np.asarray(found.values.field(i)) for i in (0, 1))
        for lo, hi, buf, offsets in bk.slices(batch.column("text"), SLICE):
            rows = []
            for i in range(lo, hi):
                data = buf[offsets[i - lo] : offsets[i - lo + 1]]
                begin, end = merged(begins[edge[i] : edge[i + 1]], ends[edge[i] : edge[i + 1]])
                sides = [0, *np.stack([begin, end], 1).ravel().tolist(), len(data)]
                kept = b"".join(data[a:b].tobytes() for a, b in zip(sides[::2], sides[1::2], strict=True))
                rows.append((len(data), len(data) - len(kept), len(begin), hashlib.sha256(kept).hexdigest(), kept))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
            yield pa.RecordBatch.from_arrays(
                [batch.column("th").slice(lo, hi - lo), *(pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True))],
                names=["th", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"],
            )


def repeated_spans(texts: DataFrame, *, length: int = 200, hot: int = HOT) -> DataFrame:
    """(th, start, stop): byte spans to remove; ``texts`` has th (xxhash64 of text) and text, neither null.

    Texts shorter than ``length`` have none.  Rows may repeat; their spans may then come more than once,
    and overlap in any case.  An empty table gives none.
    """
    segments = texts.mapInArrow(_segments(length), "anchor long, seg long, th long, s0 long, nw int, off int")
    sorted_ = segments.repartition("anchor").sortWithinPartitions("anchor", "seg")
    scanned = settle(sorted_.mapInArrow(_scan_segments, "whole boolean, anchor long, seg long, th long, s0 long, nw int, off int"))
    equal = scanned.where("whole").select("th", F.col("s0").alias("start"), (F.col("s0") + F.col("nw") + F.lit(length - 1)).alias("stop"))
    single = scanned.where("not whole")
    cut = F.expr(f"substring(cast(text as binary), cast(s0 + 1 as int), nw + {length - 1})")
    unique = texts.groupBy("th").agg(F.first("text").alias("text"))
    placed = single.join(unique, "th").select("anchor", "th", "s0", "nw", "off", cut.alias("bytes"))
    crowded = single.groupBy("anchor").count().where(F.col("count") > hot).select("anchor")
    few = placed.join(crowded, "anchor", "left_anti")
    many = placed.join(crowded, "anchor", "left_semi")
    refined = in_runs(few, ["anchor"], [], _refine_table(length), "th long, start long, stop long")
    strings = many.mapInArrow(_strings(length), "here long, later long, th long, start long")
    twice = strings.groupBy("here", "later").count().where("count > 1").select("here", "later")
    rest = strings.join(twice, ["here", "later"]).select("th", "start", (F.col("start") + length).alias("stop"))
    return equal.unionByName(refined).unionByName(rest)


def remove_repeats(docs: DataFrame, *, length: int = 200, id_col: str = "doc_id", text_col: str = "text", hot: int = HOT) -> DataFrame:
    """Each row's text as bytes without those covered by a ``length``-byte string that also starts elsewhere.

    Returns (id_col, n_bytes, n_removed, n_spans, kept_sha256, kept): the UTF-8 length, the bytes
    removed, the maximal removed runs, the digest of what stays, and, if anything was removed, what
    stays (binary; else null).  Null texts are empty; texts shorter than ``length`` stay whole; all of
    a longer text goes if another row has it too, rows of one id included.  Matches never cross
    texts.  Ids may be null.  Only the two named columns are read.  Empty tables give none.
    """
    ship(docs.sparkSession)
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))
    texts = rows.where(F.octet_length("text") >= length).select("th", "text")
    copies = rows.groupBy("th").count().where("count > 1").select("th", F.lit(True).alias("copied"))
    spans = repeated_spans(texts, length=length, hot=hot).join(copies, "th", "left_anti").groupBy("th").agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    unique = texts.groupBy("th").agg(F.first("text").alias("text"))
    changed = unique.join(spans, "th").select("th", "text", "spans")
    done = changed.mapInArrow(_cut, "th long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
    n = F.octet_length("text").cast("long")
    plain = rows.select("id", "th", n.alias("n"), F.sha2("text", 256).alias("digest"))
    gone = F.col("copied").isNotNull() & (F.col("n") >= length)
    return (
        plain.join(done.select("th", "n_removed", "n_spans", "kept_sha256", "kept"), "th", "left")
        .join(copies, "th", "left")
        .select(
            F.col("id").alias(id_col),
            F.col("n").alias("n_bytes"),
            F.when(gone, F.col("n")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
            F.when(gone, F.lit(1)).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"),
            F.when(gone, F.sha2(F.lit(""), 256)).otherwise(F.coalesce("kept_sha256", "digest")).alias("kept_sha256"),
            F.when(gone, F.lit(b"")).otherwise(F.col("kept")).alias("kept"),
        )
    )
