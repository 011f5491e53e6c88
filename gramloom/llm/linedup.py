"""Line deduplication by pairwise alignment.

Documents that share rare lines are aligned by patience diff, and aligned common blocks go from the
later one.  A line's holder is its first document.  Every later document that has the line is paired
with the holder, so pairs grow with lines, never with the square of a group.  A line of a whole block's
words makes the pair at every frequency, and so does a run of shorter lines that reaches them: the
document is paired with the first that has the run.  A shorter line in more than ``common`` of all documents is not
rare: it makes a pair only together with a second shared line, as alone it is no block.
Documents with equal texts need no alignment: the later ones are one common block.

The first holder of a line keeps it, so each line of the corpus stays somewhere.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import settle, ship

BLOCK_WORDS = 10
COMMON = 0.02
#: Tasks at most over which the documents aligned with one holder are dealt.
SALTS = 64


def patience(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Aligned pairs of places of equal items, in order: common ends, then the longest rising run of
    items unique on both sides, and the same between them."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out.append((a1, b1))
        if a0 == a1 or b0 == b1:
            continue
        where: dict[int, int] = {}
        for j in range(b0, b1):
            where[b[j]] = -1 if b[j] in where else j
        count: dict[int, int] = {}
        for i in range(a0, a1):
            count[a[i]] = count.get(a[i], 0) + 1
        points = [(i, where[a[i]]) for i in range(a0, a1) if count[a[i]] == 1 and where.get(a[i], -1) >= 0]
        if not points:
            continue
        tops: list[int] = []
        piles: list[int] = []
        back: list[int] = []
        for k, (_, j) in enumerate(points):
            p = bisect.bisect_left(tops, j)
            back.append(piles[p - 1] if p else -1)
            if p == len(tops):
                tops.append(j)
                piles.append(k)
            else:
                tops[p], piles[p] = j, k
        chain, k = [], piles[-1]
        while k >= 0:
            chain.append(points[k])
            k = back[k]
        chain.reverse()
        out += chain
        edge_a, edge_b = a0, b0
        for i, j in [*chain, (a1, b1)]:
            todo.append((edge_a, i, edge_b, j))
            edge_a, edge_b = i + 1, j + 1
    return sorted(out)


def common_blocks(later: list[int], earlier: list[int], words: list[int], least: int) -> list[int]:
    """Places in ``later`` of aligned blocks of ``least`` words or more."""
    gone: list[int] = []
    block: list[int] = []
    last = None
    for i, j in [*patience(later, earlier), (-1, -1)]:
        if last is None or (i, j) != (last[0] + 1, last[1] + 1):
            if sum(words[k] for k in block) >= least:
                gone += block
            block = []
        block.append(i)
        last = (i, j)
    return gone


def line_runs(line: np.ndarray, words: np.ndarray, row: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of the shortest runs of two lines or more that start or end at a line and have ``least`` words.

    Every line of a common block of ``least`` words is in such a run inside the block.
    """
    n = len(line)
    total = np.append(0, np.cumsum(words))
    i = np.arange(n)
    end = np.searchsorted(total, total[:-1] + least)  # past the run's last line
    begin = np.searchsorted(total, total[1:] - least, side="right") - 1
    first, last = np.append(i, begin), np.append(end - 1, i)
    ok = (first >= 0) & (last < n) & (last > first)
    first, last = first[ok], last[ok]
    ok = row[first] == row[last]
    first, last = np.unique(np.stack([first[ok], last[ok]]), axis=1)
    key = np.zeros(len(first), np.uint64)
    for k in range(int((last - first).max(initial=-1)) + 1):
        inside = first + k <= last
        key[inside] = bk.mix(key[inside] * np.uint64(31) + line[first[inside] + k] + np.uint64(1))
    return row[first], key


def _signatures(least: int):
    return lambda batches: _signed(batches, least)


def _signed(batches: Iterator[pa.RecordBatch], least: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo, hi, buf, offsets in bk.slices(batch.column("text")):
            start, end, row = bk.lines(buf, offsets)
            w_start, w_end, _ = bk.words(buf, offsets)
            first, last = np.searchsorted(w_start, start), np.searchsorted(w_start, end)
            words = last - first
            full = words > 0
            line = np.zeros(len(row), np.uint64)  # from the first word to the last
            if full.any():
                line[full] = bk.span_hash(buf, w_start[first[full]], w_end[last[full] - 1])
            edge = pa.array(np.append(0, np.cumsum(np.bincount(row, minlength=hi - lo))).astype(np.int32))
            of, run = line_runs(line[full], words[full], row[full], least)
            order = np.argsort(of, kind="stable")
            run_edge = pa.array(np.append(0, np.cumsum(np.bincount(of, minlength=hi - lo))).astype(np.int32))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("id").slice(lo, hi - lo), batch.column("th").slice(lo, hi - lo),
                    pa.ListArray.from_arrays(edge, pa.array(bk.signed(line))), pa.ListArray.from_arrays(edge, pa.array(words.astype(np.int32))),
                    pa.ListArray.from_arrays(run_edge, pa.array(bk.signed(run[order]))),
                ],
                names=["id", "th", "lines", "words", "runs"],
            )


def _align(least: int):
    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            gone = []
            for later, words, earlier in zip(*(batch.column(c).to_pylist() for c in ("lines", "words", "other_lines")), strict=True):
                keep = [k for k, n in enumerate(words) if n]
                found = common_blocks([later[k] for k in keep], [x for x in earlier if x], [words[k] for k in keep], least)
                gone.append([keep[k] for k in found])
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("th"), pa.array(gone, pa.list_(pa.int32()))], names=["id", "th", "gone"])

    return apply


def repeated_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", block_words: int = BLOCK_WORDS, common: float = COMMON) -> DataFrame:
    """(id, th, all, gone): of each document that loses lines, the places to delete (``all``: the whole text).

    ``th`` is the xxhash64 of the text; id and th together name a document.
    """
    spark = docs.sparkSession
    ship(spark)
    texts = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).where("id is not null").withColumn("th", F.xxhash64("text"))
    kind = dict(texts.dtypes)["id"]
    signs = settle(texts.mapInArrow(_signatures(block_words), f"id {kind}, th long, lines array<long>, words array<int>, runs array<long>"))
    worded = F.expr("exists(words, w -> w > 0)")
    first = signs.where(worded).groupBy("th").agg(F.min("id").alias("first"), F.count("*").alias("copies"))
    copied = first.where("copies > 1")
    later = signs.where(worded).select("id", "th").join(copied, "th").where("id > first").select("id", "th", F.lit(True).alias("all"), F.expr("cast(array() as array<int>)").alias("gone"))

    one = signs.where(worded).join(first, "th").where("id = first").dropDuplicates(["id", "th"]).select("id", "th", "lines", "words", "runs")
    total = one.count()
    kinds = F.array_distinct(F.filter(F.transform("lines", lambda x, i: F.struct(x.alias("line"), (F.get("words", i) >= block_words).alias("whole"))), lambda x: x["line"] != 0))
    kinds = F.concat(kinds, F.transform(F.array_distinct("runs"), lambda x: F.struct(x.alias("line"), F.lit(True).alias("whole"))))
    places = one.select(F.struct("id", "th").alias("d"), F.inline(kinds))
    # settled, so that the join's two sides are shuffles of their own and a line of very many documents is split
    holders = settle(places.groupBy("line").agg(F.min("d").alias("h"), F.count("*").alias("docs"), F.max("whole").alias("whole")).where("docs > 1"))
    pairs = (
        places.drop("whole").join(holders, "line").where("d <> h").groupBy("d", "h")
        .agg(F.count("*").alias("shared"), F.max(F.col("whole") | (F.col("docs") <= max(2, common * total))).alias("rare"))
        .where("rare or shared > 1")
        .select("d.id", "d.th", F.col("h.id").alias("h_id"), F.col("h.th").alias("h_th"), F.pmod(F.xxhash64("d.id", "d.th"), F.lit(SALTS)).alias("salt"))
    )
    earlier = one.select(F.col("id").alias("h_id"), F.col("th").alias("h_th"), F.col("lines").alias("other_lines"))
    # one holder of a line that many share: its pairs are dealt over tasks
    earlier = pairs.select("h_id", "h_th", "salt").distinct().join(earlier, ["h_id", "h_th"])
    aligned = pairs.join(one, ["id", "th"]).join(earlier, ["h_id", "h_th", "salt"]).select("id", "th", "lines", "words", "other_lines")
    cut = aligned.mapInArrow(_align(block_words), f"id {kind}, th long, gone array<int>").where("size(gone) > 0")
    cut = cut.groupBy("id", "th").agg(F.array_distinct(F.flatten(F.collect_set("gone"))).alias("gone"))
    return later.unionByName(cut.select("id", "th", F.lit(False).alias("all"), "gone"))


def dedup_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **options: float) -> DataFrame:
    """``docs`` with three more columns: ``kept_text``, ``n_lines`` and ``n_deleted``.

    Lines end at newlines and are compared from their first word to their last; lines without words
    are never deleted or counted as shared.  A text whose lines all go becomes empty.  Rows with a null
    id or text stay as they are (``kept_text`` null for a null text), and so do rows that repeat an id
    together with its text, as neither is later.  Extra columns pass through; columns already named
    like the three new ones are an error.  Empty tables give none.
    """
    new = {"kept_text", "n_lines", "n_deleted"} & set(docs.columns)
    if new:
        raise ValueError(f"columns exist already: {sorted(new)}")
    found = repeated_lines(docs, id_col=id_col, text_col=text_col, **options).select(F.col("id").alias("__id"), F.col("th").alias("__th"), F.col("all").alias("__all"), F.col("gone").alias("__gone"))
    text = F.coalesce(F.col(text_col), F.lit(""))
    joined = docs.join(found, (docs[id_col] == F.col("__id")) & (F.xxhash64(text) == F.col("__th")), "left")
    parts = F.split(text, "\n", -1)
    rest = F.array_join(F.filter(parts, lambda x, i: ~F.array_contains("__gone", i)), "\n")
    kept = F.when(F.col(text_col).isNull() | F.col("__all").isNull(), F.col(text_col)).when(F.col("__all"), F.lit("")).otherwise(rest)
    deleted = F.when(F.col("__all").isNull(), F.lit(0)).when(F.col("__all"), F.size(parts)).otherwise(F.size("__gone"))
    return joined.select(*[docs[c] for c in docs.columns], kept.alias("kept_text"), F.size(parts).cast("long").alias("n_lines"), deleted.cast("long").alias("n_deleted"))
