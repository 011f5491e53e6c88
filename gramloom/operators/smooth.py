"""Estimators of the next character as folds over the orders.

Every smoother is a pair (a, b) per order: P_k = a + b * P_(k-1), starting at the uniform 1 / A.  A
sampled position carries one array of (k, c, ext, num), fetched once; any smoother, parameter and
top order is a fold over it, so a whole grid costs no further look-up.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gramloom.operators.counts import SHARD

ALPHABET = 256
BROADCAST_ROWS = 200_000
GRID = tuple(0.25 * 2**i for i in range(8))
DISCOUNTS = (0.3, 0.5, 0.6, 0.7, 0.8, 0.9)


def features(sampled: DataFrame, grams: DataFrame, *keys: str) -> DataFrame:
    """(*keys, f): for rows with a window ``w``, the counts of each order as an array sorted by order.

    Orders whose context was never extended have ext and num 0.  The lowest orders, whose few contexts
    every position shares, are looked up in a broadcast table if there are at most ``BROADCAST_ROWS`` of them.
    """
    spread = sampled.select(*keys, "w", F.explode(F.sequence(F.lit(1), F.length("w"))).alias("k")).select(*keys, "k", F.substring(F.col("w"), F.length("w") - F.col("k") + 1, F.col("k")).alias("gram"))
    spread = spread.withColumn("ctx", F.substring(F.col("gram"), F.lit(1), F.col("k") - 1))
    stats = grams.groupBy("k", F.substring(F.col("gram"), F.lit(1), F.col("k") - 1).alias("ctx")).agg(F.sum("cnt").alias("ext"), F.count("*").alias("num"))
    common = F.col("k") <= SHARD

    def found(rows: DataFrame, wrap: Callable[[DataFrame], DataFrame]) -> DataFrame:
        return rows.join(wrap(stats.where(common)), ["k", "ctx"], "left").join(wrap(grams.where(common)), ["k", "gram"], "left")

    small = grams.where(common).limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    low = found(spread.where(common), F.broadcast if small else lambda t: t)
    high = spread.where(~common).join(stats.where(~common), ["k", "ctx"], "left").join(grams.where(~common), ["k", "gram"], "left")
    zero = F.lit(0).cast("long")
    one = F.struct("k", F.coalesce("cnt", zero).alias("c"), F.coalesce("ext", zero).alias("ext"), F.coalesce("num", zero).alias("num"))
    columns = [*keys, one.alias("x")]
    return low.select(*columns).unionByName(high.select(*columns)).groupBy(*keys).agg(F.sort_array(F.collect_list("x")).alias("f"))


def step(method: str, x: Column, parameter: Column) -> tuple[Column, Column]:
    """(a, b) of one order with an extended context."""
    c, ext, num = (x[n].cast("double") for n in ("c", "ext", "num"))
    if method == "diversity":
        return c / (ext + parameter * num), parameter * num / (ext + parameter * num)
    if method == "dirichlet":
        return c / (ext + parameter), parameter / (ext + parameter)
    if method == "discount":
        return F.greatest(c - parameter, F.lit(0.0)) / ext, parameter * num / ext
    if method == "likelihood":
        return c / ext, F.lit(0.0)
    raise ValueError(method)


def fold(f: Column, method: str, parameter: Column, alphabet: int = ALPHABET) -> Column:
    """P from the feature array; orders without an extended context pass the lower estimate on."""

    def add(p: Column, x: Column) -> Column:
        a, b = step(method, x, parameter)
        return F.when(x["ext"] > 0, a + b * p).otherwise(p)

    return F.aggregate(f, F.lit(1.0 / alphabet), add)


def fold_per_order(f: Column, parameters: list[float], alphabet: int = ALPHABET) -> Column:
    """Diversity with a parameter of its own for each order."""
    table = F.array(*[F.lit(float(p)) for p in parameters])

    def add(p: Column, x: Column) -> Column:
        a, b = step("diversity", x, F.get(table, x["k"] - 1))
        return F.when(x["ext"] > 0, a + b * p).otherwise(p)

    return F.aggregate(f, F.lit(1.0 / alphabet), add)


def fold_backoff(f: Column, discount: float = 0.7, alphabet: int = ALPHABET) -> Column:
    """Backoff: a seen gram's discounted estimate alone, else the left-over mass times the lower estimate."""
    d = F.lit(discount)

    def add(p: Column, x: Column) -> Column:
        c, ext, num = (x[n].cast("double") for n in ("c", "ext", "num"))
        return F.when(x["ext"] <= 0, p).when(x["c"] > 0, (c - d) / ext).otherwise(d * num / ext * p)

    return F.aggregate(f, F.lit(1.0 / alphabet), add)


def leave_one_out(f: Column) -> Column:
    """The features of a trained position as they were without its own occurrence."""
    return F.transform(f, lambda x: F.struct(x["k"].alias("k"), F.greatest(x["c"] - 1, F.lit(0)).alias("c"), F.greatest(x["ext"] - 1, F.lit(0)).alias("ext"), (x["num"] - (x["c"] == 1).cast("long")).alias("num")))


def upto(f: Column, n: int) -> Column:
    return F.filter(f, lambda x: x["k"] <= n)


def grid(rows: DataFrame, method: str, parameters: tuple[float, ...], orders: list[int], *keep: str) -> DataFrame:
    """(*keep, n, parameter, loss): losses in bits of each row for each top order and parameter."""
    each = rows.select(*keep, "f", F.explode(F.array(*[F.lit(float(p)) for p in parameters])).alias("parameter"))
    cells = [F.struct(F.lit(n).alias("n"), (-F.log2(fold(upto(F.col("f"), n), method, F.col("parameter")))).alias("loss")) for n in orders]
    return each.select(*keep, "parameter", F.explode(F.array(*cells)).alias("x")).select(*keep, "x.n", "parameter", "x.loss")
