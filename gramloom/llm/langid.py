"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads every byte of a text in both directions, labels every position, and a
document's probabilities are the mean of its positions'.  Texts are cut into windows that are
read side by side, so a long text is one more row of the same matrix work.  The weights are
trained here, in numpy, by backpropagation through time, on a bounded sample of labelled rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import ship

HIDDEN = 8
SPAN = 128
SIDE_BY_SIDE = 2048
#: Bounds of the training sample: texts of each language and characters of each.
TEXTS_PER_LANGUAGE = 600
CHARS_PER_TEXT = 160


class BiGRU:
    """Two gated recurrent layers, one a direction, and a softmax at each position."""

    def __init__(self, weights: dict[str, np.ndarray], labels: list[str]) -> None:
        self.w, self.labels = weights, labels

    @classmethod
    def fresh(cls, labels: list[str], hidden: int = HIDDEN, seed: int = 5) -> BiGRU:
        r = np.random.default_rng(seed)
        w = {}
        for d in "fb":
            w[f"x{d}"] = r.normal(0, 0.3, (256, 3 * hidden))
            w[f"u{d}"] = r.normal(0, 0.35, (hidden, 2 * hidden))
            w[f"c{d}"] = r.normal(0, 0.35, (hidden, hidden))
        w["o"] = r.normal(0, 0.3, (2 * hidden, len(labels)))
        w["ob"] = np.zeros(len(labels))
        return cls({k: v.astype(np.float32) for k, v in w.items()}, labels)

    def states(self, x: np.ndarray, d: str, tape: list | None = None) -> np.ndarray:
        """Hidden states [time, row, unit] of the byte matrix x [time, row], in its own time order."""
        table, u, c = self.w[f"x{d}"], self.w[f"u{d}"], self.w[f"c{d}"]
        h_size = c.shape[0]
        steps, rows = x.shape
        out = np.empty((steps, rows, h_size), np.float32)
        h = np.zeros((rows, h_size), np.float32)
        for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
            g = table[x[t]]
            a = g[:, : 2 * h_size] + h @ u
            a *= 0.5
            np.tanh(a, out=a)
            a += 1
            a *= 0.5
            z, reset = a[:, :h_size], a[:, h_size:]
            cand = g[:, 2 * h_size :] + (reset * h) @ c
            np.tanh(cand, out=cand)
            new = h - cand
            new *= z
            new += cand
            if tape is not None:
                tape.append((t, h, z, reset, cand))
            h = out[t] = new
        return out

    def positions(self, x: np.ndarray) -> np.ndarray:
        """Probabilities [time, row, label]."""
        both = np.concatenate([self.states(x, "f"), self.states(x, "b")], axis=2)
        logits = both.reshape(-1, both.shape[2]) @ self.w["o"] + self.w["ob"]
        logits -= logits.max(1, keepdims=True)
        np.exp(logits, out=logits)
        logits /= logits.sum(1, keepdims=True)
        return logits.reshape(*x.shape, -1)

    def gradients(self, x: np.ndarray, y: np.ndarray, mask: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean position loss and its gradients, by backpropagation through time."""
        tapes: dict[str, list] = {"f": [], "b": []}
        hs = {d: self.states(x, d, tapes[d]) for d in "fb"}
        size = hs["f"].shape[2]
        both = np.concatenate([hs["f"], hs["b"]], 2)
        logits = both @ self.w["o"] + self.w["ob"]
        logits -= logits.max(2, keepdims=True)
        p = np.exp(logits)
        p /= p.sum(2, keepdims=True)
        weight = mask / mask.sum()
        picked = np.take_along_axis(p, np.broadcast_to(y[None, :, None], (*x.shape, 1)), 2)[..., 0]
        loss = float(-(np.log(picked + 1e-9) * weight).sum())
        p[:, np.arange(len(y)), y] -= 1
        p *= weight[..., None]
        g = {k: np.zeros_like(v) for k, v in self.w.items()}
        g["o"] = both.reshape(-1, 2 * size).T @ p.reshape(-1, p.shape[2])
        g["ob"] = p.sum((0, 1))
        back = p @ self.w["o"].T
        for k, d in enumerate("fb"):
            above, u, c = back[..., k * size : (k + 1) * size], self.w[f"u{d}"], self.w[f"c{d}"]
            carry = np.zeros_like(above[0])
            for t, h, z, reset, cand in reversed(tapes[d]):
                dh = above[t] + carry
                d_cand = dh * (1 - z) * (1 - cand * cand)
                d_z = dh * (h - cand) * z * (1 - z)
                through = d_cand @ c.T
                d_reset = through * h * reset * (1 - reset)
                gates = np.concatenate([d_z, d_reset], 1)
                g[f"c{d}"] += (reset * h).T @ d_cand
                g[f"u{d}"] += h.T @ gates
                np.add.at(g[f"x{d}"], x[t], np.concatenate([gates, d_cand], 1))
                carry = dh * z + through * reset + gates @ u.T
        return loss, g

    def train(self, texts: list[bytes], labels: np.ndarray, *, span: int = 40, rows: int = 160, steps: int = 260, rate: float = 0.02, seed: int = 11) -> BiGRU:
        r = np.random.default_rng(seed)
        m = {k: np.zeros_like(v) for k, v in self.w.items()}
        v = {k: np.zeros_like(x) for k, x in self.w.items()}
        by = [np.flatnonzero(labels == k) for k in range(len(self.labels))]
        by = [b for b in by if len(b)]
        for step in range(1, steps + 1):
            pick = np.concatenate([r.choice(b, max(1, rows // len(by))) for b in by])
            x, mask = np.zeros((span, len(pick)), np.uint8), np.zeros((span, len(pick)), np.float32)
            for j, i in enumerate(pick):
                at = int(r.integers(0, max(1, len(texts[i]) - span + 1)))
                part = np.frombuffer(texts[i][at : at + span], np.uint8)
                x[: len(part), j] = part
                mask[: len(part), j] = 1
            _, g = self.gradients(x, labels[pick], mask)
            norm = np.sqrt(sum(float((a * a).sum()) for a in g.values()))
            scale = min(1.0, 1.0 / (norm + 1e-9))
            lr = rate * (1 - 0.9 * step / steps)
            for k in self.w:
                d = g[k] * scale
                m[k] = 0.9 * m[k] + 0.1 * d
                v[k] = 0.99 * v[k] + 0.01 * d * d
                self.w[k] -= (lr * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
        return self

    def pooled(self, buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Mean position probabilities of each text of one slice; rows of empty texts are zero."""
        sizes = np.diff(offsets)
        windows = -(-sizes // SPAN)
        row = np.repeat(np.arange(len(sizes)), windows)
        start = offsets[:-1][row] + (np.arange(len(row)) - np.repeat(np.cumsum(windows) - windows, windows)) * SPAN
        length = np.minimum(SPAN, offsets[1:][row] - start)
        total = np.zeros((len(sizes), len(self.labels)), np.float64)
        order = np.argsort(length, kind="stable")
        for lo in range(0, len(order), SIDE_BY_SIDE):
            part = order[lo : lo + SIDE_BY_SIDE]
            steps = np.arange(int(length[part].max()))[:, None]
            inside = steps < length[part]
            x = buf[np.minimum(start[part] + steps, len(buf) - 1)]
            x[~inside] = 0
            p = self.positions(x)
            p *= inside[..., None]
            np.add.at(total, row[part], p.sum(0))
        return total / np.maximum(sizes, 1)[:, None]


def fit(rows: DataFrame, *, texts: int = TEXTS_PER_LANGUAGE, chars: int = CHARS_PER_TEXT, key: str = "__key") -> BiGRU | None:
    """A network trained on a sample of ``rows`` (text, lang, key); None if no row has a language.

    The driver gets about ``texts`` windows of ``chars`` characters a language, chosen by a hash of
    the row's key; a window lies at a hashed place of its text.
    """
    usable = rows.where(F.col("lang").isNotNull() & (F.length("text") > 0))
    sizes = {r["lang"]: r["count"] for r in usable.groupBy("lang").count().collect()}
    if not sizes:
        return None
    labels = sorted(sizes)
    share = F.create_map(*[F.lit(x) for lang, n in sizes.items() for x in (lang, min(1.0, 1.2 * texts / n))])
    drawn = F.pmod(F.xxhash64(F.lit(17), key), F.lit(1_000_000)) < share[F.col("lang")] * 1_000_000
    at = F.pmod(F.xxhash64(F.lit(3), key), F.greatest(F.length("text") - chars + 1, F.lit(1))).cast("int") + 1
    sample = usable.where(drawn).select("lang", F.substring("text", at, F.lit(chars)).alias("part"), F.xxhash64(F.lit(17), key).alias("h")).collect()
    sample.sort(key=lambda r: (r["lang"], r["h"], r["part"]))
    index = {lang: k for k, lang in enumerate(labels)}
    return BiGRU.fresh(labels).train([r["part"].encode() for r in sample], np.array([index[r["lang"]] for r in sample]))


def identify(docs: DataFrame, model: BiGRU | None, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, lang_pred, score) of each row's whole text.

    Null texts, and texts without a letter, are ``und`` with score 0, as is all without a model.
    Ids may be null or repeated.  Only the two named columns are read.  Empty tables give none.
    """
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((model.w, model.labels) if model else None)
    schema = pa.schema([("id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())])

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = BiGRU(*shared.value) if shared.value else None
        for batch in batches:
            for lo, hi, buf, offsets in bk.slices(batch.column("text"), 1 << 20):
                some = np.asarray(batch.column("letters").slice(lo, hi - lo).to_numpy(zero_copy_only=False), dtype=bool)
                if net is None:
                    best, score, some = np.zeros(hi - lo, int), np.zeros(hi - lo), np.zeros(hi - lo, bool)
                    labels = [""]
                else:
                    p = net.pooled(buf, offsets)
                    best, labels = p.argmax(1), net.labels
                    score = np.clip(p.max(1), 0, 1)
                names = [labels[b] if s else "und" for b, s in zip(best, some, strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column("id").slice(lo, hi - lo), pa.array(names, pa.string()), pa.array(np.where(some, score, 0.0))], schema=schema)

    out = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), F.coalesce(F.col(text_col).rlike(r"\p{L}"), F.lit(False)).alias("letters"))
    return out.mapInArrow(apply, "id long, lang_pred string, score double").withColumnRenamed("id", id_col)


def learn_and_identify(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """(id_col, held_out, lang_pred, score); rows with ``crc32(id as text) mod 5 = 0`` are held out of training.

    Rows with a null text or language are not learned from; a null id counts as the empty text, and rows
    of one id are held out together.  Of languages with equal probability the first by name is predicted.
    Otherwise as :func:`identify`.
    """
    held = F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit(""))), F.lit(5)) == 0
    rows = docs.where(~held).select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang"), F.col(id_col).alias("__key"))
    return identify(docs, fit(rows), id_col=id_col, text_col=text_col).select(id_col, held.alias("held_out"), "lang_pred", "score")
