"""Held-out estimates: every sampled character is scored with counts as they were before it.

Occurrences and probes of the sampled grams are one table, and a running sum over the stream's
offsets gives each probe the counts before it.  Only grams that a sample asks for take part.
Long histories are summed by blocks first, so no task holds a frequent gram's whole history.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gramloom.operators.counts import windows
from gramloom.sources.corpus import with_offsets

BLOCK = 1 << 16
#: Orders that are made at every position.
LOW = 8


def stream(docs: DataFrame, n: int) -> DataFrame:
    """(off, w): every position of the training stream, documents in order of id."""
    return windows(with_offsets(docs.select("doc_id", "text")), n, "start_off").select((F.col("start_off") + F.col("pos") + 1).alias("off"), "w")


def _before(events: DataFrame, key: list[str]) -> DataFrame:
    """Per probe, how many events came before: block totals, then the rest inside the probe's block."""
    block = F.floor(F.col("off") / BLOCK)
    placed = events.withColumn("__b", block)
    totals = placed.groupBy(*key, "__b").agg(F.sum("add").alias("__t"))
    runs = Window.partitionBy(*key).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.withColumn("__base", F.coalesce(F.sum("__t").over(runs), F.lit(0)))
    inside = Window.partitionBy(*key, "__b").orderBy("off", F.col("probe").desc()).rowsBetween(Window.unboundedPreceding, -1)
    rows = placed.withColumn("__in", F.coalesce(F.sum("add").over(inside), F.lit(0))).where("probe = 1")
    return rows.join(totals, [*key, "__b"]).select("off", "k", (F.col("__base") + F.col("__in")).alias("v"))


def asof_features(positions: DataFrame, every: int = 1, *, probe: Column | None = None) -> DataFrame:
    """(off, f) of each sampled position: counts of all its orders before the position itself.

    Sampled is every ``every``-th position, or where ``probe`` holds.  Orders beyond ``LOW`` are made only
    at positions whose last ``LOW`` characters of context some sample has too.
    """
    sampled = positions.where(F.col("off") % every == 0 if probe is None else probe)

    def spread(rows: DataFrame, least: int = 1) -> DataFrame:
        out = rows.where(F.length("w") >= least).select("off", "w", F.explode(F.sequence(F.lit(least), F.length("w"))).alias("k"))
        return out.select("off", "k", F.expr("right(w, k)").alias("gram")).withColumn("ctx", F.expr("left(gram, k - 1)"))

    def near(rows: DataFrame) -> DataFrame:
        return rows.where(F.length("w") > LOW).withColumn("__near", F.expr(f"left(right(w, {LOW + 1}), {LOW})"))

    probes = spread(sampled)
    contexts = probes.select("k", "ctx").distinct()
    low = spread(positions.select("off", F.expr(f"right(w, {LOW})").alias("w")))
    high = spread(near(positions).join(near(sampled).select("__near").distinct(), "__near", "left_semi").select("off", "w"), LOW + 1)
    seen = low.unionByName(high).join(contexts, ["k", "ctx"], "left_semi")
    first = seen.groupBy("k", "ctx", "gram").agg(F.min("off").alias("off"))

    def events(rows: DataFrame, *key: str) -> DataFrame:
        return rows.select("off", "k", *key, F.lit(1).alias("add"), F.lit(0).alias("probe")).unionByName(probes.select("off", "k", *key, F.lit(0).alias("add"), F.lit(1).alias("probe")))

    wanted = seen.join(probes.select("k", "gram").distinct(), ["k", "gram"], "left_semi")
    c = _before(events(wanted, "gram"), ["k", "gram"]).withColumnRenamed("v", "c")
    ext = _before(events(seen, "ctx"), ["k", "ctx"]).withColumnRenamed("v", "ext")
    num = _before(events(first, "ctx"), ["k", "ctx"]).withColumnRenamed("v", "num")
    rows = c.join(ext, ["off", "k"]).join(num, ["off", "k"])
    return rows.groupBy("off").agg(F.sort_array(F.collect_list(F.struct("k", F.col("c").cast("long").alias("c"), F.col("ext").cast("long").alias("ext"), F.col("num").cast("long").alias("num")))).alias("f"))


def marked(positions: DataFrame, marks: list[int], per_point: int) -> tuple[DataFrame, Column]:
    """``positions`` with the checkpoint that each belongs to, and which are sampled: about ``per_point``
    evenly between a checkpoint and the one before, so the samples do not grow with the corpus."""
    mark, step = F.lit(None).cast("long"), F.lit(None).cast("long")
    for lo, hi in reversed(list(zip([0, *marks[:-1]], marks, strict=True))):
        inside = F.col("off") <= hi
        mark, step = F.when(inside, F.lit(hi).cast("long")).otherwise(mark), F.when(inside, F.lit(max(1, (hi - lo) // per_point))).otherwise(step)
    return positions.withColumn("mark", mark), (mark - F.col("off")) % step == 0


def decayed_mean(losses: DataFrame, decay: float = 0.999) -> DataFrame:
    """(n, parameter, mean): of all losses, each weighted by ``decay`` to the power of the samples since."""
    placed = losses.withColumn("__b", F.floor(F.col("off") / BLOCK))
    inside = Window.partitionBy("n", "parameter", "__b").orderBy(F.desc("off"))
    weighted = placed.withColumn("__w", F.pow(F.lit(decay), F.count("*").over(inside).cast("double") - 1))
    blocks = weighted.groupBy("n", "parameter", "__b").agg(F.sum(F.col("__w") * F.col("loss")).alias("__x"), F.sum("__w").alias("__w"), F.count("*").alias("__n"))
    later = F.coalesce(F.sum("__n").over(Window.partitionBy("n", "parameter").orderBy(F.desc("__b")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    blocks = blocks.withColumn("__s", F.pow(F.lit(decay), later.cast("double")))
    return blocks.groupBy("n", "parameter").agg((F.sum(F.col("__s") * F.col("__x")) / F.sum(F.col("__s") * F.col("__w"))).alias("mean"))


def climb(loss_at: Callable[[float], float], start: float = 4.0, factor: float = 2.0, rounds: int = 12) -> float:
    """The parameter where hill climbing on its logarithm stops; the step halves where neither side is better."""
    best, value = start, loss_at(start)
    for _ in range(rounds):
        sides = [(loss_at(p), p) for p in (best * factor, best / factor)]
        low, p = min(sides)
        if low < value:
            best, value = p, low
        else:
            factor = factor**0.5
    return best


def queue_mean(losses: DataFrame, size: int = 10_000) -> DataFrame:
    """Adds ``mean``: of the last ``size`` losses of each order and parameter."""
    own = Window.partitionBy("n", "parameter").orderBy("off").rowsBetween(-(size - 1), 0)
    return losses.withColumn("mean", F.avg("loss").over(own))


def running_mean(losses: DataFrame) -> DataFrame:
    """Adds ``mean``: of all losses so far of each order and parameter."""
    own = Window.partitionBy("n", "parameter").orderBy("off").rowsBetween(Window.unboundedPreceding, 0)
    return losses.withColumn("mean", F.avg("loss").over(own))


def best(means: DataFrame, *by: str) -> DataFrame:
    """(*by, best): the parameter of least mean."""
    return means.groupBy(*by).agg(F.min_by("parameter", F.struct("mean", "parameter")).alias("best"))


def checkpoints(most: int) -> list[int]:
    """1-2-5 marks of the training size up to ``most``."""
    out, unit = [], 10_000
    while unit <= most:
        out += [x for x in (unit, 2 * unit, 5 * unit) if x <= most]
        unit *= 10
    return out
