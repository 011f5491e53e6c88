"""Substring counters.

Every position gives one end-anchored window of up to n characters, and the grams are the suffixes of
the windows.  Windows are keyed by a shard, the last ``m`` characters of their context: a gram longer
than ``m``, its context's statistics, its backoff chain down to ``m`` and the grams that decide its
exclusion count all lie in one shard, so one exchange on the shard serves them all.  Equal windows
are combined before that exchange.  Orders up to ``m`` form a small table of their own.

Texts are cut into overlapping pieces first, as a substring deep in a long text costs its depth.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PIECE = 200
SHARD = 2


def pieces(docs: DataFrame, n: int, *keep: str, text: str = "text", size: int = PIECE) -> DataFrame:
    """(*keep, piece, lead, first): text pieces, each with up to n - 1 characters of lead."""
    of = F.sequence(F.lit(0), F.floor((F.length(text) - 1) / size).cast("int"))
    cut = docs.where(F.length(text) > 0).select(*keep, text, F.explode(of).alias("__j"))
    lead = F.least(F.col("__j") * size, F.lit(n - 1))
    return cut.select(*keep, F.substring(F.col(text), F.col("__j") * size - lead + 1, lead + size).alias("piece"), lead.alias("lead"), (F.col("__j") * size).alias("first"))


#: Signs around the texts of a bounded model; they must not occur in texts.
START, END = "\u0002", "\u0003"


def bounded(docs: DataFrame, *, text: str = "text") -> DataFrame:
    """``docs`` with a start and an end sign around each text, for windows of a bounded model."""
    return docs.withColumn(text, F.concat(F.lit(START), F.col(text), F.lit(END)))


def windows(docs: DataFrame, n: int, *keep: str, text: str = "text", every: int = 1, boundary: str = "process") -> DataFrame:
    """(*keep, pos, w): the window of up to n characters that ends at each position (from 0).

    With ``boundary`` "bounded" texts have a start sign, which is context and never estimated, and an end
    sign, which is estimated like a character; the alphabet has one more outcome then.

    With ``every`` = r only positions whose 1-based number is a multiple of r are made.
    """
    if boundary not in ("process", "bounded"):
        raise ValueError(boundary)
    if boundary == "bounded":
        return windows(bounded(docs, text=text), n, *keep, text=text, every=every).where("pos > 0")
    cut = pieces(docs, n, *keep, text=text)
    first = (-(F.col("first") + 1)) % every if every > 1 else F.lit(0)
    first = F.pmod(first, F.lit(every))
    last = F.length("piece") - F.col("lead") - 1
    spots = F.when(first <= last, F.sequence(first.cast("int"), last.cast("int"), F.lit(every))).otherwise(F.array().cast("array<int>"))
    at = cut.select(*keep, "piece", "lead", "first", F.explode(spots).alias("__i"))
    end = F.col("lead") + F.col("__i") + 1
    size = F.least(end, F.lit(n))
    return at.select(*keep, (F.col("first") + F.col("__i")).alias("pos"), F.substring(F.col("piece"), end - size + 1, size).alias("w"))


def _suffix(k: Column) -> Column:
    return F.substring(F.col("w"), F.length("w") - k + 1, k)


def count_windows(docs: DataFrame, n: int, *by: str, text: str = "text", boundary: str = "process") -> DataFrame:
    """(*by, w, c): distinct windows with their counts, combined before the exchange."""
    return windows(docs, n, *by, text=text, boundary=boundary).groupBy(*by, "w").agg(F.count("*").alias("c"))


def grams_of(counted: DataFrame, *by: str, m: int = SHARD) -> DataFrame:
    """(*by, k, gram, cnt) from counted windows: one exchange on the shard, and a small one for short orders."""
    n = F.length("w")
    shard = F.substring(F.col("w"), n - m, F.lit(m))
    long_ = counted.where(n > m).withColumn("shard", shard).repartition(*by, "shard")
    high = long_.select(*by, "shard", "c", "w", F.explode(F.sequence(F.lit(m + 1), n)).alias("k")).select(*by, "shard", "k", _suffix(F.col("k")).alias("gram"), "c")
    high = high.groupBy(*by, "shard", "k", "gram").agg(F.sum("c").alias("cnt")).select(*by, "k", "gram", "cnt")
    low = counted.select(*by, "c", "w", F.explode(F.sequence(F.lit(1), F.least(n, F.lit(m)))).alias("k")).select(*by, "k", _suffix(F.col("k")).alias("gram"), "c")
    low = low.groupBy(*by, "k", "gram").agg(F.sum("c").alias("cnt"))
    return low.unionByName(high)


def count_grams(docs: DataFrame, n: int, *by: str, text: str = "text", m: int = SHARD, boundary: str = "process") -> DataFrame:
    """(*by, k, gram, cnt): exact counts of every substring of up to n characters."""
    return grams_of(count_windows(docs, n, *by, text=text, boundary=boundary), *by, m=m)


def with_context(grams: DataFrame, *by: str, m: int = SHARD) -> DataFrame:
    """Adds ext and num of each gram's context, inside the shards and without a join."""
    ctx = F.substring(F.col("gram"), F.lit(1), F.col("k") - 1)
    shard = F.substring(ctx, F.col("k") - m, F.lit(m))
    own = Window.partitionBy(*by, "__shard", "k", "__ctx")
    rows = grams.withColumn("__ctx", ctx).withColumn("__shard", F.when(F.col("k") > m, shard).otherwise(ctx)).repartition(*by, "__shard")
    return rows.withColumn("ext", F.sum("cnt").over(own)).withColumn("num", F.count("*").over(own)).drop("__ctx", "__shard")


def context_stats(grams: DataFrame, *by: str) -> DataFrame:
    """(*by, k, ctx, ext, num) of each context that was extended; k is the context's length."""
    ctx = F.substring(F.col("gram"), F.lit(1), F.col("k") - 1)
    return grams.groupBy(*by, (F.col("k") - 1).alias("k"), ctx.alias("ctx")).agg(F.sum("cnt").alias("ext"), F.count("*").alias("num"))


def extensions(grams: DataFrame, ctx: str) -> DataFrame:
    """(ch, cnt) of what followed a context, in character order."""
    n = len(ctx)
    return grams.where((F.col("k") == n + 1) & F.startswith("gram", F.lit(ctx))).select(F.substring(F.col("gram"), n + 1, 1).alias("ch"), "cnt").orderBy("ch")


def prune(grams: DataFrame, least: int) -> DataFrame:
    return grams.where(F.col("cnt") >= least)


def scale(grams: DataFrame, divisor: int = 2) -> DataFrame:
    """Divide all counts and drop those that vanish."""
    return grams.withColumn("cnt", F.floor(F.col("cnt") / divisor)).where("cnt > 0")


def scale_local(grams: DataFrame, cap: int = 255) -> DataFrame:
    """Halve only the extensions of contexts whose largest count exceeds ``cap``, as often as needed."""
    own = Window.partitionBy("k", F.substring(F.col("gram"), F.lit(1), F.col("k") - 1))
    top = F.max("cnt").over(own)
    halvings = F.greatest(F.lit(0), F.ceil(F.log2((top + 1) / (cap + 1)))).cast("int")
    return grams.withColumn("__h", halvings).withColumn("cnt", F.expr("shiftright(cnt, __h)")).drop("__h").where("cnt > 0")


def exclusion_counts(grams: DataFrame, counted: DataFrame | None = None) -> DataFrame:
    """(k, gram, cnt): how many different characters came before each gram.

    With the counted windows given, occurrences at a text's start count as well, as they do when the
    counts are updated online.
    """
    before = grams.where("k > 1").select((F.col("k") - 1).alias("k"), F.substring(F.col("gram"), F.lit(2), F.col("k") - 1).alias("gram"), F.lit(1).cast("long").alias("cnt"))
    if counted is not None:
        top = grams.agg(F.max("k").alias("n"))
        starts = counted.crossJoin(F.broadcast(top)).where(F.length("w") < F.col("n")).select(F.length("w").alias("k"), F.col("w").alias("gram"), F.col("c").alias("cnt"))
        before = before.unionByName(starts)
    return before.groupBy("k", "gram").agg(F.sum("cnt").alias("cnt"))


def mixed_counts(grams: DataFrame, n: int) -> DataFrame:
    """Raw counts at order n, exclusion counts below: what smoothing with update exclusion uses."""
    return exclusion_counts(grams).where(F.col("k") < n).unionByName(grams.where(F.col("k") == n))


def merge(*tables: DataFrame) -> DataFrame:
    """Counts of several models as one."""
    out = tables[0]
    for t in tables[1:]:
        out = out.unionByName(t)
    return out.groupBy("k", "gram").agg(F.sum("cnt").alias("cnt"))


def relative_frequency(a: DataFrame, b: DataFrame) -> DataFrame:
    """(k, gram, freq_a, freq_b): shares among all grams of the order, 0 where unseen."""

    def shares(t: DataFrame, name: str) -> DataFrame:
        totals = t.groupBy("k").agg(F.sum("cnt").alias("__n"))
        return t.join(F.broadcast(totals), "k").select("k", "gram", (F.col("cnt") / F.col("__n")).alias(name))

    return shares(a, "freq_a").join(shares(b, "freq_b"), ["k", "gram"], "full_outer").select("k", "gram", F.coalesce("freq_a", F.lit(0.0)).alias("freq_a"), F.coalesce("freq_b", F.lit(0.0)).alias("freq_b"))


def collocations(grams: DataFrame, k: int) -> DataFrame:
    """(gram, cnt, pmi, llr, chi2): order-k grams against independence of their first part and last character."""
    total = grams.where("k = 1").agg(F.sum("cnt").alias("total"))
    of = grams.where(F.col("k") == k).select("gram", "cnt", F.substring(F.col("gram"), 1, k - 1).alias("head"), F.substring(F.col("gram"), k, 1).alias("tail"))
    heads = grams.where(F.col("k") == k - 1).select(F.col("gram").alias("head"), F.col("cnt").alias("h"))
    tails = grams.where("k = 1").select(F.col("gram").alias("tail"), F.col("cnt").alias("t"))
    rows = of.join(heads, "head").join(F.broadcast(tails), "tail").crossJoin(F.broadcast(total))
    n, a = F.col("total").cast("double"), F.col("cnt").cast("double")
    b, c = F.col("h") - a, F.col("t") - a
    d = n - a - b - c

    def part(o: Column, r: Column, s: Column) -> Column:
        return F.when(o > 0, o * F.log(o * n / (r * s))).otherwise(0.0)

    h, t = F.col("h").cast("double"), F.col("t").cast("double")
    llr = 2 * (part(a, h, t) + part(b, h, n - t) + part(c, n - h, t) + part(d, n - h, n - t))
    chi2 = n * (a * d - b * c) * (a * d - b * c) / (h * t * (n - h) * (n - t))
    return rows.select("gram", "cnt", F.log2(a * n / (h * t)).alias("pmi"), llr.alias("llr"), chi2.alias("chi2"))


def needed_only(docs: DataFrame, needed: DataFrame, n: int) -> DataFrame:
    """(k, gram, cnt) of only the grams that a test asks for: ``needed`` has gram."""
    spread = count_windows(docs, n).select("c", "w", F.explode(F.sequence(F.lit(1), F.length("w"))).alias("k")).select("k", _suffix(F.col("k")).alias("gram"), "c")
    return spread.join(needed.select("gram").distinct(), "gram", "left_semi").groupBy("k", "gram").agg(F.sum("c").alias("cnt"))
