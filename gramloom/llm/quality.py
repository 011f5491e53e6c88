"""Quality rules whose cutoffs come with a guarantee on false rejections.

One pass measures every whole text.  Each rule rejects texts beyond a cutoff of one measure.  Of
the labelled documents, one half proposes where a rule of a stratum (language) starts to pay, and
the other half, the holdout, certifies cutoffs: a cutoff stands only if the exact binomial bound
shows that it rejects at most ``risk`` of the stratum's good documents.  The error level is divided by
all tests made (strata x rules x cutoffs), so all guarantees hold at once with probability
``1 - error``.  A stratum with too few labels to certify anything rejects nothing beyond the base rule.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import settle, ship

#: The characters that count as symbols: fixed values.
SYMBOLS = "#*$%&|<>"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_marks")
BINS = 100
TRIES = 6

#: rule: (numerator, denominator, bins per unit)
RULES = {
    "symbols_per_word": ("n_symbols", "n_words", 20),
    "upper_share": ("n_upper", "word_chars", 100),
    "repeated_words": ("n_repeat_words", "n_words", 100),
    "repeated_lines": ("n_dup_lines", "n_lines", 100),
    "marks_per_word": ("n_marks", "n_words", 20),
    "word_length": ("word_chars", "n_words", 4),
}


def measure(buf: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """The counts of each text of one slice."""
    n = len(offsets) - 1
    start, end, row = bk.words(buf, offsets)
    space = bk.SPACE[buf]

    def per_row(mask: np.ndarray) -> np.ndarray:
        return np.diff(np.concatenate([[0], np.cumsum(mask)])[offsets])

    table = np.zeros(256, bool)
    table[[ord(c) for c in SYMBOLS]] = True
    marks = np.zeros(256, bool)
    marks[[c for c in range(33, 127) if not chr(c).isalnum()]] = True
    upper = np.zeros(256, bool)
    upper[ord("A") : ord("Z") + 1] = True
    # the capitals of two-byte Latin letters follow the byte 0xC3
    wide_upper = np.zeros(len(buf), bool)
    wide_upper[1:] = (buf[:-1] == 0xC3) & (buf[1:] >= 0x80) & (buf[1:] <= 0x9E)

    out = {
        "n_words": np.bincount(row, minlength=n),
        "word_chars": per_row(((buf & 0xC0) != 0x80) & ~space),
        "n_symbols": per_row(table[buf]),
        "n_upper": per_row(upper[buf] | wide_upper),
        "n_marks": per_row(marks[buf]),
    }
    l_start, l_end, l_row = bk.lines(buf, offsets)
    out["n_lines"] = np.bincount(l_row, minlength=n)
    solid = np.concatenate([[0], np.cumsum(~space)])
    full = solid[l_end] > solid[l_start]
    l_row, l_hash = l_row[full], bk.span_hash(buf, l_start[full], l_end[full])
    order = np.lexsort((l_hash, l_row))
    firsts = np.bincount(l_row[order][bk.group_starts(l_row[order], l_hash[order])], minlength=n) if len(order) else np.zeros(n, int)
    out["n_dup_lines"] = np.bincount(l_row, minlength=n) - firsts

    word = bk.span_hash(buf, start, end)
    twice = np.zeros(len(word), bool)
    if len(word) >= 3:
        inside = np.flatnonzero(row[2:] == row[:-2])
        triple = bk.sequence_hash(word, 3)[inside]
        order = np.lexsort((triple, row[inside]))
        at = bk.group_starts(row[inside][order], triple[order])
        size = np.diff(np.append(at, len(order)))
        hit = inside[order[np.repeat(size > 1, size)]]
        for k in range(3):
            twice[hit + k] = True
    out["n_repeat_words"] = np.bincount(row[twice], minlength=n)
    return {c: out[c].astype(np.int64) for c in COUNTS}


def measured(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id_col, *keep, the counts) of each row; null texts count as empty."""
    ship(docs.sparkSession)
    kept = docs.select(F.col(id_col), *keep, F.col(text_col).alias("__text"))

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rest = [batch.column(i) for i in range(batch.num_columns - 1)]
            parts = [measure(buf, offsets) for _, _, buf, offsets in bk.slices(batch.column(batch.num_columns - 1))]
            counts = [np.concatenate([p[c] for p in parts]) if parts else np.zeros(0, np.int64) for c in COUNTS]
            yield pa.RecordBatch.from_arrays([*rest, *map(pa.array, counts)], names=[*batch.schema.names[:-1], *COUNTS])

    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields[:-1]]
    return kept.mapInArrow(apply, ", ".join([*fields, *(f"{c} long" for c in COUNTS)]))


def binomial_tail(k: int, n: int, p: float) -> float:
    """P(X <= k) for n draws of probability p, exactly."""
    if k >= n:
        return 1.0
    if n == 0:
        return 1.0
    i = np.arange(k + 1)
    logs = np.array([math.lgamma(n + 1) - math.lgamma(j + 1) - math.lgamma(n - j + 1) for j in i]) + i * math.log(p) + (n - i) * math.log1p(-p)
    top = logs.max()
    return float(min(1.0, math.exp(top) * np.exp(logs - top).sum()))


def _bin(rule: str):
    num, den, scale = RULES[rule]
    return F.least(F.floor(F.col(num) * scale / F.greatest(F.col(den), F.lit(1))), F.lit(BINS)).cast("int")


def cutoffs(counts: DataFrame, labels: DataFrame, *, stratum: str = "lang", id_col: str = "doc_id", risk: float = 0.01, error: float = 0.05, gain: float = 0.8) -> dict[tuple[str, str], int]:
    """(stratum, rule): the bin from which the rule rejects.

    ``labels`` has id_col and quality (1 good).  Null ids and labels are passed over; contradicting
    labels of one id count as good.  The driver gets one row per stratum, rule, bin, label and half.
    """
    own = labels.where(F.col("quality").isNotNull() & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.max("quality").alias("__good"))
    half = F.pmod(F.crc32(F.concat(F.lit("half"), F.col(id_col).cast("string"))), F.lit(2)).alias("half")
    rows = counts.where(f"{_BASE} = false").join(own, id_col).select(F.coalesce(F.col(stratum).cast("string"), F.lit("")).alias("stratum"), half, F.col("__good").alias("good"), F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), _bin(r).alias("bin")) for r in RULES])).alias("x"))
    table: dict = defaultdict(lambda: np.zeros((2, 2, BINS + 1), np.int64))
    for r in rows.groupBy("stratum", "half", "good", "x.rule", "x.bin").count().toLocalIterator():
        table[r["stratum"], r["rule"]][r["half"], int(r["good"] == 1), r["bin"]] += r["count"]
    proposals = {}
    for key, h in table.items():
        beyond = h[..., ::-1].cumsum(-1)[..., ::-1]  # in or beyond each bin
        bad, good = beyond[0, 0], beyond[0, 1]
        pays = np.flatnonzero((bad > 0) & (bad >= gain * (bad + good)))
        if len(pays):
            b = int(pays[0])
            proposals[key] = sorted({min(BINS, round(b * f)) for f in (1, 1.15, 1.35, 1.6, 2, 3)})[:TRIES]
    tests = len(table) * TRIES
    chosen = {}
    for key, bins in proposals.items():
        good = table[key][1, 1]
        n = int(good.sum())
        for b in bins:
            if n and binomial_tail(int(good[b:].sum()), n, risk) <= error / tests:
                chosen[key] = b
                break
    return chosen


_BASE = "(n_words < 50 or 100 * n_repeat_words > 50 * n_words)"


def _verdict(chosen: dict[tuple[str, str], int], stratum: str) -> tuple:
    """(base rule, failed certified rules) as columns over the counts."""
    place = F.coalesce(F.col(stratum).cast("string"), F.lit(""))
    failed = F.array_compact(F.array(F.lit(None).cast("string"), *[F.when((place == s) & (_bin(r) >= b), F.lit(r)) for (s, r), b in sorted(chosen.items())]))
    return F.expr(_BASE), failed


def passing(docs: DataFrame, labels: DataFrame, *, stratum: str = "lang", id_col: str = "doc_id", text_col: str = "text", **options: float) -> DataFrame:
    """The rows of ``docs`` that :func:`quality_verdicts` keeps, with all their columns.

    Texts are measured twice (for the cutoffs, and as rows pass by), so that no text is shuffled.
    """
    names = [f"__c{i}" for i in range(len(docs.columns))]
    plain = docs.toDF(*names)
    own = dict(zip(docs.columns, names, strict=True))
    counts = settle(measured(plain, id_col=own[id_col], text_col=own[text_col], keep=(own[stratum],)))
    chosen = cutoffs(counts, labels.select(F.col(id_col).alias(own[id_col]), "quality"), stratum=own[stratum], id_col=own[id_col], **options)
    base, failed = _verdict(chosen, own[stratum])
    rest = tuple(n for n in names if n != own[id_col])
    out = measured(plain, id_col=own[id_col], text_col=own[text_col], keep=rest).where(~base & (F.size(failed) == 0))
    return out.select(*[F.col(n).alias(c) for c, n in own.items()])


def quality_verdicts(docs: DataFrame, labels: DataFrame, *, stratum: str = "lang", id_col: str = "doc_id", text_col: str = "text", **options: float) -> DataFrame:
    """(id_col, counts, base_failed, failed_rules, kept) of each row of ``docs``.

    The base rule fails texts of under 50 words or with over half of the words in repeated 3-word
    windows; the others are certified by :func:`cutoffs`.  Null and empty texts fail the base rule.
    A null stratum is one of its own.  Rows with one id are judged each by its own text.  Empty
    tables give none; without labels only the base rule acts.
    """
    named = docs.select(F.col(id_col).alias("__id"), F.col(stratum).alias("__stratum"), F.col(text_col).alias("__t"))
    counts = settle(measured(named, id_col="__id", text_col="__t", keep=("__stratum",)))
    tied = labels.select(F.col(id_col).alias("__id"), "quality")
    chosen = cutoffs(counts, tied, stratum="__stratum", id_col="__id", **options)
    base, failed = _verdict(chosen, "__stratum")
    return counts.select(
        F.col("__id").alias(id_col), *COUNTS, base.alias("base_failed"), failed.alias("failed_rules"), (~base & (F.size(failed) == 0)).alias("kept")
    )
