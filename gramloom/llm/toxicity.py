"""Toxicity scores by a factorization machine over hashed terms.

A text is the set of its hashed terms.  The score is the logistic of a bias, one weight a term and
the inner products of the terms' factor vectors, so a pair of terms can weigh more or less than
its parts.  Weights are trained here with per-coordinate steps and soft thresholding: terms that
tell nothing end at exactly zero, and scoring looks only at the others.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import ship

BITS = 20
FACTORS = 6
#: At most about so many labelled rows are gathered for training.
TRAIN_ROWS = 8_000

_TERM = np.ones(256, dtype=bool)
_TERM[:128] = [not chr(c).isalnum() for c in range(128)]
_TERM[128:] = False


def terms_of(buf: np.ndarray, offsets: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """(row, term number), sorted and distinct: lower-cased runs of letters and digits."""
    low = bk.LOWER[buf]
    # capitals of two-byte Latin letters, to lower case
    wide = np.flatnonzero((low[:-1] == 0xC3) & (low[1:] >= 0x80) & (low[1:] <= 0x9E) & (low[1:] != 0x97)) if len(low) > 1 else np.zeros(0, int)
    low[wide + 1] += 0x20
    start, end = bk._runs(~_TERM[low], offsets)
    row = np.searchsorted(offsets, start, side="right") - 1
    term = (bk.span_hash(low, start, end) >> np.uint64(64 - bits)).astype(np.int64)
    code = np.unique((row.astype(np.int64) << bits) | term)
    return code >> bits, code & ((1 << bits) - 1)


def _row_sums(values: np.ndarray, row: np.ndarray, n: int) -> np.ndarray:
    """Sums of the value rows of each row number; ``row`` is sorted."""
    out = np.zeros((n, values.shape[1]))
    if len(row):
        at = bk.group_starts(row)
        out[row[at]] = np.add.reduceat(values, at, axis=0)
    return out


class FactorizationMachine:
    """Sparse weights: ``term`` (sorted numbers), ``linear``, ``factor`` [term, k] and ``bias``.

    ``scale`` and ``shift`` calibrate: the score is the logistic of ``scale * raw + shift``.
    """

    def __init__(self, term: np.ndarray, linear: np.ndarray, factor: np.ndarray, bias: float, scale: float = 1.0, shift: float = 0.0) -> None:
        self.term, self.linear, self.factor, self.bias, self.scale, self.shift = term, linear, factor, bias, scale, shift

    @staticmethod
    def _raw(linear: np.ndarray, factor: np.ndarray, bias: float, col: np.ndarray, row: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        v = factor[col]
        sums = _row_sums(v, row, n)
        squares = np.bincount(row, weights=(v * v).sum(1), minlength=n)
        return bias + np.bincount(row, weights=linear[col], minlength=n) + 0.5 * ((sums * sums).sum(1) - squares), sums

    @classmethod
    def fit(cls, row: np.ndarray, term: np.ndarray, y: np.ndarray, *, k: int = FACTORS, least: int = 3, epochs: int = 10, batch: int = 128, rate: float = 0.15, l1: float = 2e-3, l2: float = 1e-4, calibrate: float = 0.2, seed: int = 3) -> FactorizationMachine:
        """From (row, term) pairs sorted by row and labels y of 0 and 1.

        Terms in under ``least`` rows are left out.  The share ``calibrate`` of the rows does not
        train the weights but fits the scale and shift of the score.
        """
        names, inverse, counts = np.unique(term, return_inverse=True, return_counts=True)
        keep = counts >= least
        to = np.cumsum(keep) - 1
        pick = keep[inverse]
        row, col, names = row[pick], to[inverse[pick]], names[keep]
        n, m = len(y), len(names)
        r = np.random.default_rng(seed)
        linear, factor = np.zeros(m), r.normal(0, 0.01, (m, k))
        share = (y.sum() + 1) / (n + 2)
        bias = float(np.log(share / (1 - share)))
        g_lin, g_fac = np.full(m, 1e-3), np.full((m, k), 1e-3)
        edge = np.searchsorted(row, np.arange(n + 1))
        size = np.diff(edge)
        shuffled = r.permutation(n)
        aside, rows = np.sort(shuffled[: int(n * calibrate)]), shuffled[int(n * calibrate) :]

        def pairs(part: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            local = np.repeat(np.arange(len(part)), size[part])
            at = np.arange(len(local)) - np.repeat(np.cumsum(size[part]) - size[part], size[part]) + np.repeat(edge[part], size[part])
            return local, col[at]

        for _ in range(epochs):
            order = r.permutation(rows)
            for lo in range(0, len(order), batch):
                part = order[lo : lo + batch]
                local, c = pairs(part)
                if not len(c):
                    continue
                raw, sums = cls._raw(linear, factor, bias, c, local, len(part))
                err = (1 / (1 + np.exp(-np.clip(raw, -30, 30))) - y[part]) / len(part)
                by = np.argsort(c, kind="stable")
                c, local = c[by], local[by]
                at = bk.group_starts(c)
                used = c[at]
                e = err[local]
                d_lin = np.add.reduceat(e, at) + l2 * linear[used]
                d_fac = np.add.reduceat(e[:, None] * (sums[local] - factor[c]), at, axis=0) + l2 * factor[used]
                g_lin[used] += d_lin * d_lin
                step = rate / np.sqrt(g_lin[used])
                moved = linear[used] - step * d_lin
                linear[used] = np.sign(moved) * np.maximum(0, np.abs(moved) - step * l1)
                g_fac[used] += d_fac * d_fac
                step = 0.2 * rate / np.sqrt(g_fac[used])
                moved = factor[used] - step * d_fac
                factor[used] = np.sign(moved) * np.maximum(0, np.abs(moved) - step * l1)
                bias -= 0.05 * float(err.sum())
        scale, shift = 1.0, 0.0
        if len(aside):
            local, c = pairs(aside)
            scale, shift = _calibration(cls._raw(linear, factor, bias, c, local, len(aside))[0], y[aside])
        live = (linear != 0) | (np.abs(factor).max(1, initial=0) > 1e-3)
        return cls(names[live], linear[live], factor[live], bias, scale, shift)

    def score(self, row: np.ndarray, term: np.ndarray, n: int) -> np.ndarray:
        raw = np.full(n, self.bias)
        if len(self.term):
            at = np.minimum(np.searchsorted(self.term, term), len(self.term) - 1)
            known = self.term[at] == term
            raw, _ = self._raw(self.linear, self.factor, self.bias, at[known], row[known], n)
        return 1 / (1 + np.exp(-np.clip(self.scale * raw + self.shift, -30, 30)))


def _calibration(raw: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Scale and shift of a logistic fit of labels on raw scores, by damped Newton steps; targets are
    smoothed by the class sizes, so that separable scores keep finite values."""
    up, down = (y.sum() + 1) / (y.sum() + 2), 1 / (len(y) - y.sum() + 2)
    target = np.where(y > 0, up, down)
    mean, spread = raw.mean(), raw.std() + 1e-9
    x = np.stack([(raw - mean) / spread, np.ones_like(raw)], 1)
    w = np.array([1.0, 0.0])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        hessian = (x * (p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(2)
        step = np.linalg.solve(hessian, x.T @ (p - target) + 1e-3 * w)
        w -= np.clip(step, -1, 1)
    if w[0] <= 0:  # scores that tell nothing stay as they are
        return 1.0, 0.0
    return float(w[0] / spread), float(w[1] - w[0] * mean / spread)


def _featured(rows: DataFrame) -> DataFrame:
    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, buf, offsets in bk.slices(batch.column("text")):
                row, term = terms_of(buf, offsets)
                data = [x.astype("<i4").tobytes() for x in np.split(term, np.searchsorted(row, np.arange(1, hi - lo)))]
                yield pa.RecordBatch.from_arrays([batch.column("y").slice(lo, hi - lo), pa.array(data, pa.binary())], names=["y", "terms"])

    return rows.select("y", "text").mapInArrow(apply, "y int, terms binary")


def fit(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", most: int = TRAIN_ROWS) -> FactorizationMachine:
    """Train on labelled rows; ``labels`` has id_col and toxic.  Rows with nulls there are passed over.

    Of more than ``most`` labelled rows a share is drawn by a hash of the id, so that about ``most`` stay.
    """
    ship(docs.sparkSession)
    own = labels.where(F.col(id_col).isNotNull() & F.col("toxic").isNotNull()).groupBy(id_col).agg(F.max("toxic").cast("int").alias("y"))
    n = own.count()
    if n > most:
        own = own.where(F.pmod(F.xxhash64(F.lit(29), id_col), F.lit(1_000_000)) < 1_000_000 * most // n)
    rows = docs.select(id_col, F.col(text_col).alias("text")).join(F.broadcast(own), id_col)
    got = sorted((r["y"], bytes(r["terms"])) for r in _featured(rows).collect())
    lists = [np.frombuffer(t, "<i4") for _, t in got]
    row = np.repeat(np.arange(len(lists)), [len(x) for x in lists]) if lists else np.zeros(0, np.int64)
    term = np.concatenate(lists).astype(np.int64) if lists else np.zeros(0, np.int64)
    return FactorizationMachine.fit(row, term, np.array([y for y, _ in got], float))


def toxicity(docs: DataFrame, model: FactorizationMachine, *, threshold: float = 0.7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, score, predicted) of each row's whole text; null and empty texts score as the bias alone.

    Ids may be null or repeated.  Only the two named columns are read.  Empty tables give none.
    """
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((model.term, model.linear, model.factor, model.bias, model.scale, model.shift))

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = FactorizationMachine(*shared.value)
        for batch in batches:
            for lo, hi, buf, offsets in bk.slices(batch.column("text")):
                row, term = terms_of(buf, offsets)
                score = machine.score(row, term, hi - lo)
                yield pa.RecordBatch.from_arrays([batch.column("id").slice(lo, hi - lo), pa.array(score), pa.array((score >= threshold).astype(np.int32))], names=["id", "score", "predicted"])

    out = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return out.mapInArrow(apply, "id long, score double, predicted int").withColumnRenamed("id", id_col)


def learn_and_score(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.7) -> DataFrame:
    """(id_col, held_out, score, predicted); labels of rows with ``crc32(id as text) mod 3 = 1`` are not learned from.

    A null id counts as the empty text and has no label.  Labels that contradict each other count as toxic;
    rows of one id are learned from each, with the one label.  Otherwise as :func:`toxicity`.
    """

    def held():
        return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit(""))), F.lit(3)) == 1

    model = fit(docs, labels.where(~held()), id_col=id_col, text_col=text_col)
    return toxicity(docs, model, threshold=threshold, id_col=id_col, text_col=text_col).select(id_col, held().alias("held_out"), "score", "predicted")
