"""Personal data: candidate spans, boosted trees and calibrated thresholds, in DataFrame functions only.

Base spans follow fixed patterns and checks and always stay.  High-recall generators propose further,
overlapping candidates (contacts, long numbers, secrets).  Boosted trees score each by its format
and context, and a threshold per kind, calibrated on held-out documents, selects what is added.

There are no labels of personal data, so the trees learn from weak ones: a candidate counts as
positive if it overlaps a base span, or is a secret assigned in strict form.  They learn from
counts of equal feature vectors over all documents; a vector has few values, so what reaches the driver
is bounded.  Candidates are looked for where no base span lies.  Scoring is a sum of CASE expressions inside array functions: no
Python runs on executors and nothing is shuffled.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Kinds of base spans in their order, with patterns of the contract's meaning.  Possessive quantifiers and
#: start conditions change no match; they keep the work linear on long runs.
_LOCAL = "A-Za-z0-9._%+-"
BASE = {
    "email": rf"(?:\G|(?<![{_LOCAL}]))[{_LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9]){12,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
GENERATORS = {
    "contact": r"(?<![\w.])[\w.+-]{1,64}+\s?(?:@|\[at\]|\(at\)|\sat\s)\s?[\w-]{1,63}(?:\s?(?:\.|\[dot\]|\(dot\)|\sdot\s)\s?[\w-]{2,63}+){1,8}+",
    "number": r"[+(]?[0-9](?:[\x20().-]{0,2}[0-9]){6,}+",
    "secret": r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}+",
}
#: Words before a candidate that tell what it is: fixed values.
CONTEXT = {
    1: r"(?i)\b(?:phone|tel|call|mobile|fax|dial)\b[^\n]{0,12}$",
    2: r"(?i)\b(?:e-?mail|contact|write)\b[^\n]{0,12}$",
    3: r"(?i)\b(?:card|visa|account|iban|payment)\b[^\n]{0,12}$",
    4: r"(?i)\b(?:ip|host|server|address)\b[^\n]{0,12}$",
    5: r"(?i)\b(?:token|secret|password|passwd|api[_-]?key|key)\b[^\n]{0,6}$",
}
_STRICT_SECRET = r"(?i)\b(?:token|secret|password|api[_-]?key|key)\s?[=:]\s?[\"']$"
PRECISION = 0.95
ROUNDS = 24
FEATURES = ("kind", "length", "digit_share", "separators", "plus", "at", "dots", "context", "glued_left", "glued_right", "mixed")

_SPANS = "array<struct<kind:string,start:int,stop:int,value:string,left:string,right:string>>"
_MASK = "\u0001"
_CHUNK = 64
_CELL = 64


def _none() -> Column:
    return F.array().cast(_SPANS)


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once, however often it is used."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _total(x: Column) -> Column:
    return F.aggregate(x, F.lit(0), lambda a, b: a + b)


def _sums_before(x: Column, levels: int = 2) -> Column:
    """For each element the sum of those before it: by chunks, and chunks of chunks, so that the work
    grows in proportion to the elements."""
    if not levels:
        return F.transform(x, lambda v, i: _total(F.slice(x, F.lit(1), i)))

    def of(chunks: Column) -> Column:
        def spread(before: Column) -> Column:
            return F.flatten(F.transform(chunks, lambda chunk, c: F.transform(chunk, lambda v, i: F.get(before, c) + _total(F.slice(chunk, F.lit(1), i)))))

        return _let(_let(F.transform(chunks, _total), lambda totals: _sums_before(totals, levels - 1)), spread)

    last = F.floor((F.greatest(F.size(x), F.lit(1)) - 1) / _CHUNK).cast("int")
    return _let(F.transform(F.sequence(F.lit(0), last), lambda c: F.slice(x, c * _CHUNK + 1, F.lit(_CHUNK))), of)


def _parts(text: Column, pattern: str, body: Callable[[Column, Column], Column], empty: Column) -> Column:
    """``body`` of the leftmost non-overlapping matches and of the text between them; ``empty`` without a match."""
    values = F.filter(F.array(F.regexp_extract_all(text, F.lit(pattern), F.lit(0))), lambda m: F.size(m) > 0)
    both = F.transform(values, lambda m: F.struct(m.alias("values"), F.split(text, pattern, -1).alias("pieces")))
    return F.coalesce(F.get(F.transform(both, lambda x: body(x["values"], x["pieces"])), F.lit(0)), empty)


def _found(text: Column, pattern: str, kind: str) -> Column:
    """Matches with their places and what stands right before and after them."""

    def places(values: Column, pieces: Column) -> Column:
        lengths = F.transform(values, lambda v, i: F.length(v) + F.length(F.get(pieces, i)))

        def span(before: Column, v: Column, i: Column) -> Column:
            start = F.get(before, i) + F.length(F.get(pieces, i))
            left, right = F.substring(F.get(pieces, i), F.lit(-24), F.lit(24)), F.substring(F.get(pieces, i + 1), F.lit(1), F.lit(1))
            return F.struct(F.lit(kind).alias("kind"), start.alias("start"), (start + F.length(v)).alias("stop"), v.alias("value"), left.alias("left"), right.alias("right"))

        return _let(lengths, lambda n: _let(_sums_before(n), lambda before: F.transform(values, lambda v, i: span(before, v, i)))).cast(_SPANS)

    return _parts(text, pattern, places, _none())


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(value: Column) -> Column:
    digits = F.reverse(_digits(value))

    def add(total: Column, i: Column) -> Column:
        d = F.substring(digits, i, F.lit(1)).cast("int") * F.when(i % 2 == 0, 2).otherwise(1)
        return total + F.when(d > 9, d - 9).otherwise(d)

    n = F.length(digits)
    return F.when((n >= 13) & (n <= 19), F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10 == 0).otherwise(F.lit(False))


def _small(part: Column) -> Column:
    own = F.regexp_replace(part, "^0+(?=[0-9])", "")
    return F.when(F.length(own) <= 3, own.cast("int") <= 255).otherwise(F.lit(False))


CHECKS = {
    "email": lambda s: F.lit(True),
    "ip": lambda s: F.forall(F.split(s["value"], r"\."), _small),
    "card": lambda s: _luhn(s["value"]),
    "phone": lambda s: F.length(_digits(s["value"])).between(9, 15),
}
_NEEDS = {"email": "@", "ip": ".", "phone": "+"}


def base_spans(text: Column, kind: str) -> Column:
    """Checked base spans of one kind, by start; failing matches are dropped without a retry."""
    found = F.filter(_found(text, BASE[kind], kind), CHECKS[kind])
    return F.when(F.contains(text, F.lit(_NEEDS[kind])), found).otherwise(_none()) if kind in _NEEDS else found


def masked(text: Column) -> Column:
    """``text`` with a mark in place of each character of what some kind's pattern and check accept, so
    that no candidate lies there."""

    def part(pieces: Column, v: Column, i: Column) -> Column:
        sure = F.lit(False)
        for kind, check in CHECKS.items():
            sure = sure | (F.contains(v, F.lit("@")) if kind == "email" else check(F.struct(v.alias("value"))))
        return F.concat(F.get(pieces, i), F.when(F.coalesce(sure, F.lit(False)), F.repeat(F.lit(_MASK), F.length(v))).otherwise(v))

    def whole(values: Column, pieces: Column) -> Column:
        return F.concat(F.array_join(F.transform(values, lambda v, i: part(pieces, v, i)), ""), F.get(pieces, F.size(values)))

    return _parts(text, "|".join(BASE.values()), whole, text)


def candidates(text: Column) -> Column:
    contact = F.when(text.rlike(r"@|[\[(]at[\])]|\sat\s[\w-]{1,63}\s?(?:\.|\sdot\s)"), _found(text, GENERATORS["contact"], "contact")).otherwise(_none())
    return F.concat(contact, _found(text, GENERATORS["number"], "number"), _found(text, GENERATORS["secret"], "secret"))


def _features(s: Column) -> dict[str, Column]:
    value, n, left = s["value"], F.length(s["value"]), s["left"]
    digits = F.length(_digits(value))

    def steps(x: Column, edges: tuple[int, ...]) -> Column:
        out = F.lit(0)
        for e in edges:
            out = out + (x >= e).cast("int")
        return out

    context = F.coalesce(*[F.when(left.rlike(p), F.lit(k)) for k, p in CONTEXT.items()], F.lit(0))
    return {
        "kind": F.when(s["kind"] == "contact", 0).when(s["kind"] == "number", 1).otherwise(2),
        "length": steps(n, (8, 12, 16, 20, 33, 48)),
        "digit_share": F.floor(4 * digits / n).cast("int"),
        "separators": steps(n - F.length(F.regexp_replace(value, r"[\x20().-]", "")), (1, 2, 3, 4)),
        "plus": F.startswith(value, F.lit("+")).cast("int"),
        "at": F.contains(value, F.lit("@")).cast("int"),
        "dots": steps(n - F.length(F.regexp_replace(value, r"\.", "")), (1, 2, 3)),
        "context": context,
        "glued_left": left.rlike(r"\w$").cast("int"),
        "glued_right": s["right"].rlike(r"^\w").cast("int"),
        "mixed": value.rlike(r"[0-9][^0-9]*[A-Za-z]|[A-Za-z][^A-Za-z]*[0-9]").cast("int"),
    }


class BoostedTrees:
    """Gradient-boosted trees of depth two on small integer features, kept as a table of leaves."""

    def __init__(self) -> None:
        self.base = 0.0
        self.trees: list[tuple] = []

    def fit(self, x: np.ndarray, pos: np.ndarray, neg: np.ndarray, rounds: int = ROUNDS, rate: float = 0.4, ridge: float = 2.0) -> BoostedTrees:
        self.base = float(np.log((pos.sum() + 1) / (neg.sum() + 1)))
        raw = np.full(len(x), self.base)
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-raw))
            grad, hess = pos - (pos + neg) * p, (pos + neg) * p * (1 - p)

            def best(rows: np.ndarray) -> tuple[float, int, int]:
                top = (1e-6, -1, 0)
                whole = grad[rows].sum() ** 2 / (hess[rows].sum() + ridge)
                for f in range(x.shape[1]):
                    for t in np.unique(x[rows, f])[:-1]:
                        low = rows[x[rows, f] <= t]
                        high = rows[x[rows, f] > t]
                        gain = grad[low].sum() ** 2 / (hess[low].sum() + ridge) + grad[high].sum() ** 2 / (hess[high].sum() + ridge) - whole
                        if gain > top[0]:
                            top = (float(gain), f, int(t))
                return top

            def leaf(rows: np.ndarray) -> float:
                value = float(rate * grad[rows].sum() / (hess[rows].sum() + ridge))
                raw[rows] += value
                return value

            rows = np.arange(len(x))
            _, f, t = best(rows)
            if f < 0:
                break
            sides = []
            for side in (rows[x[:, f] <= t], rows[x[:, f] > t]):
                _, g, u = best(side)
                sides.append((g, u, leaf(side[x[side, g] <= u]), leaf(side[x[side, g] > u])) if g >= 0 else (-1, 0, leaf(side), 0.0))
            self.trees.append((f, t, *sides))
        return self

    def predict(self, x: np.ndarray) -> np.ndarray:
        raw = np.full(len(x), self.base)
        for f, t, low, high in self.trees:
            for pick, (g, u, a, b) in ((x[:, f] <= t, low), (x[:, f] > t, high)):
                raw[pick] += a if g < 0 else np.where(x[pick, g] <= u, a, b)
        return 1 / (1 + np.exp(-raw))

    def column(self, names: list[Column]) -> Column:
        def side(s: tuple) -> Column:
            return F.lit(s[2]) if s[0] < 0 else F.when(names[s[0]] <= s[1], F.lit(s[2])).otherwise(F.lit(s[3]))

        raw = F.lit(self.base)
        for f, t, low, high in self.trees:
            raw = raw + F.when(names[f] <= t, side(low)).otherwise(side(high))
        return 1 / (1 + F.exp(-raw))


def _cells(s: Column) -> Column:
    return F.explode(F.sequence(F.floor(s["start"] / _CELL), F.floor((s["stop"] - 1) / _CELL))).alias("cell")


def train(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", precision: float = PRECISION) -> tuple[BoostedTrees, dict[str, float]]:
    """(trees, threshold of each generator's kind) from all documents, equal texts once.

    Half of the texts, by a hash, train and half calibrate: a threshold is the least score from which the held-out
    candidates are weakly positive with ``precision``; 2 (never) if there is none.
    """
    text = F.col(text_col)
    key = F.pmod(F.xxhash64(F.lit(41), text), F.lit(1_000_000))
    whole = docs.where(text.isNotNull()).select(text.alias("text"), (key % 2).alias("half"))
    texts = whole.groupBy(F.xxhash64("text").alias("key")).agg(F.first("text").alias("text"), F.first("half").alias("half"))
    t = F.col("text")
    each = texts.select("key", "half", F.posexplode(candidates(t)).alias("n", "s"))
    base = texts.select("key", F.explode(F.concat(*[base_spans(t, k) for k in BASE])).alias("b"))
    s, b = F.col("s"), F.col("b")
    over = each.select("key", "n", s["start"].alias("start"), s["stop"].alias("stop"), _cells(s)).join(base.select("key", b["start"].alias("b0"), b["stop"].alias("b1"), _cells(b)), ["key", "cell"])
    over = over.where("b0 < stop and start < b1").select("key", "n", F.lit(True).alias("over")).distinct()
    strict = (s["kind"] == "secret") & s["left"].rlike(_STRICT_SECRET)
    rows = each.join(over, ["key", "n"], "left").select("half", (F.coalesce("over", F.lit(False)) | strict).alias("y"), *[c.alias(f"f{i}") for i, c in enumerate(_features(s).values())])
    table = rows.groupBy(*[c for c in rows.columns if c != "y"]).agg(F.sum(F.col("y").cast("long")).alias("pos"), F.count("*").alias("n")).collect()
    trees = BoostedTrees()
    never = dict.fromkeys(GENERATORS, 2.0)
    if not table:
        return trees, never
    x = np.array([[r[f"f{i}"] for i in range(len(FEATURES))] for r in table])
    half, pos = np.array([r["half"] for r in table]), np.array([float(r["pos"]) for r in table])
    neg = np.array([float(r["n"]) for r in table]) - pos
    own = half == 0
    if not pos[own].sum() or not neg[own].sum():
        return trees, never
    trees.fit(x[own], pos[own], neg[own])
    score = np.round(trees.predict(x), 9)
    limits = dict(never)
    for k, kind in enumerate(GENERATORS):
        held = np.flatnonzero((half == 1) & (x[:, 0] == k))
        held = held[np.argsort(-score[held], kind="stable")]
        up, all_ = np.cumsum(pos[held]), np.cumsum(pos[held] + neg[held])
        ends = np.append(score[held][1:] != score[held][:-1], True) if len(held) else np.zeros(0, bool)
        good = np.flatnonzero(ends & (up >= precision * all_))
        if len(good):
            limits[kind] = float(score[held[good[-1]]])
    return trees, limits


def find_personal_data(docs: DataFrame, model: tuple[BoostedTrees, dict[str, float]], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, text, spans, base) of each row: all spans by kind and start, and how many are base spans.

    A span is (kind, start, stop, value); places are code points and stop is exclusive.  Null texts
    are empty and have none.  Ids may be null or repeated.  Only the two named columns are read.
    Empty tables give no rows.
    """
    trees, limits = model
    rows = docs.select(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")).alias("__text"))
    text = F.col("__text")
    base = F.concat(*[base_spans(text, k) for k in BASE])
    found = rows.select(id_col, text, base.alias("base")).withColumn("__rest", F.when(F.size("base") > 0, masked(text)).otherwise(text))
    found = found.select(id_col, text, "base", candidates(F.col("__rest")).alias("found"))

    def measured(s: Column) -> Column:
        return F.struct(*[s[c].alias(c) for c in ("kind", "start", "stop", "value", "left", "right")], F.struct(*[c.alias(n) for n, c in _features(s).items()]).alias("x"))

    def chosen(s: Column) -> Column:
        score = F.round(trees.column([s["x"][n] for n in FEATURES]), 9)
        limit = F.lit(2.0)
        for kind, v in limits.items():
            limit = F.when(s["kind"] == kind, F.lit(v)).otherwise(limit)
        return score >= limit

    added = F.when(F.size("found") > 0, F.filter(F.transform("found", measured), chosen)).otherwise(F.transform(_none(), measured))

    def plain(spans: Column) -> Column:
        return F.transform(spans, lambda s: F.struct(*[s[c].alias(c) for c in ("kind", "start", "stop", "value")]))

    return found.select(id_col, text.alias("text"), F.concat(plain(F.col("base")), plain(added)).alias("spans"), F.size("base").alias("base"))


def redacted(text: Column, spans: Column) -> Column:
    """``text`` with its spans, or the parts that earlier ones leave of them, as [KIND]."""

    def step(acc: Column, s: Column) -> Column:
        mark = F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]"))
        piece = F.concat(acc["out"], F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), mark)
        return F.when(s["stop"] <= acc["at"], acc).otherwise(F.struct(s["stop"].alias("at"), F.when(s["start"] >= acc["at"], piece).otherwise(acc["out"]).alias("out")))

    ordered = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), s["kind"].alias("kind"))))
    zero = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    return F.aggregate(ordered, zero, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text))))


def digest(found: DataFrame, *, id_col: str = "doc_id") -> DataFrame:
    """The contract's columns: counts of base spans, their digest, and all spans as a string."""

    def joined(spans: Column) -> Column:
        return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))))

    base = F.slice("spans", F.lit(1), F.col("base"))

    def count(kind: str) -> Column:
        return F.size(F.filter(base, lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    counts = [count(k) for k in BASE]
    return found.select(id_col, *counts, F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
