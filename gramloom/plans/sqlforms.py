"""The model's functions in SQL text, and small forms of joins and aggregates around them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gramloom.functions.lm import register_functions
from gramloom.operators import counts, heldout, smooth
from gramloom.plans.catalog import _MARKS, _STREAM, ALL, ASOF, TEST, TRAIN, _asof_losses, features, gr, grams, newest, prob, register, trained, whole_marks, win
from gramloom.sources import corpus

_FOLD = "lm_{name}(get(f, {i}).c, get(f, {i}).ext, get(f, {i}).num, {p}D, {lower})"


def folded(name: str, parameter: float, orders: int) -> str:
    """SQL text of the estimate of a feature array ``f``."""
    out = "1D / 256"
    for i in range(orders):
        out = _FOLD.format(name=name, i=i, p=parameter, lower=out)
    return out


for _name, _value in (("diversity", 4.0), ("dirichlet", 16.0), ("discount", 0.8)):

    @register(f"sql_{_name}", f"{trained(3)} SELECT doc_id, pos, round(p, 6) AS p, round(-log2(p), 5) AS bits FROM ({prob(_name, f'{_value}::DOUBLE')})")
    def _(spark, d, name=_name, value=_value):
        """Estimates by the SQL functions."""
        register_functions(spark)
        features(spark, d, 3).createOrReplaceTempView("lm_features")
        return spark.sql(f"SELECT doc_id, cast(pos AS bigint) AS pos, round(p, 6) AS p, round(lm_bits(p), 5) AS bits FROM (SELECT doc_id, pos, {folded(name, value, 3)} AS p FROM lm_features)")


@register("sql_grams", f"WITH {gr(3, 'true', 'gr', 'nation', 'n_name', 'n_nationkey')} SELECT k, gram, cnt FROM gr")
def _(spark, d):
    """Grams of nations' names by the table function, joined laterally."""
    register_functions(spark)
    corpus.load(spark, d, "nation").createOrReplaceTempView("lm_nation")
    return spark.sql("SELECT g.k, g.gram, count(*) AS cnt FROM lm_nation, LATERAL lm_grams(n_name, 3) g GROUP BY g.k, g.gram")


@register("sql_queue", f"WITH {_STREAM}, q AS (SELECT *, row_number() OVER (PARTITION BY n, parameter ORDER BY off DESC) AS i FROM lo) SELECT n, parameter, round(avg(loss), 5) AS mean FROM q WHERE i <= 1000 GROUP BY n, parameter")
def _(spark, d):
    """The mean of the last 1000 held-out losses by the aggregate function."""
    register_functions(spark)
    _asof_losses(spark, d).where(F.col("off") > newest(spark, d) - 1000 * ASOF).createOrReplaceTempView("lm_losses")
    return spark.sql("SELECT n, parameter, round(lm_queue(off, loss), 5) AS mean FROM lm_losses GROUP BY n, parameter")


@register("approx_types", f"WITH {gr(5, ALL)} SELECT k, count(*) AS types, true AS close FROM gr GROUP BY k")
def _(spark, d):
    """Types by order, and whether a sketch of the occurrences comes within five percent of them."""
    spread = counts.windows(corpus.load(spark, d), 5, "doc_id").select(F.explode(F.sequence(F.lit(1), F.length("w"))).alias("k"), "w").select("k", F.expr("right(w, k)").alias("gram"))
    sketch = spread.groupBy("k").agg(F.approx_count_distinct("gram", 0.015).alias("about"))
    return grams(spark, d, 5, ALL).groupBy("k").agg(F.count("*").alias("types")).join(sketch, "k").select("k", "types", (F.abs(F.col("about") / F.col("types") - 1) < 0.05).alias("close"))


@register(
    "samples_in_intervals",
    f"WITH {_MARKS}, iv AS (SELECT mark AS hi, coalesce(lag(mark) OVER (ORDER BY mark), 0) AS lo FROM c), of AS (SELECT doc_id, length(text) AS len, (coalesce(sum(length(text)) OVER (ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS so FROM documents) SELECT hi, count(*) AS documents, sum(len)::BIGINT AS chars FROM of JOIN iv ON so >= lo AND so < hi GROUP BY hi",
)
def _(spark, d):
    """Documents that start between two checkpoints: a range join with the few intervals, broadcast."""
    docs = corpus.load(spark, d).select("doc_id", "text")
    marks = whole_marks(docs)
    intervals = spark.createDataFrame(list(zip([0, *marks[:-1]], marks, strict=True)), "lo long, hi long")
    starts = corpus.with_offsets(docs)
    rows = starts.join(F.broadcast(intervals), (F.col("start_off") >= F.col("lo")) & (F.col("start_off") < F.col("hi")))
    return rows.groupBy("hi").agg(F.count("*").alias("documents"), F.sum(F.length("text").cast("long")).alias("chars"))


# ---- noisy channel ------------------------------------------------------------------------------

_WORDS = "SELECT doc_id, unnest(regexp_extract_all(text, '[a-z]{5,12}')) AS word FROM documents"
_NOISE = "concat(left(word, length(word) // 2), right(word, length(word) - length(word) // 2 - 1))"


@register(
    "correct_words",
    f"""WITH w AS ({_WORDS}), vo AS (SELECT word, count(*) AS c FROM w WHERE {TRAIN} GROUP BY word HAVING count(*) >= 5), sx AS (SELECT word AS u, concat(chr(2), word, chr(3)) AS text, c FROM vo),
    wn AS (SELECT * FROM ({win(4, 'true', 'u, c', 'sx')}) WHERE pos > 0),
    gr AS (SELECT k::INT AS k, right(w, k::INT) AS gram, sum(c)::BIGINT AS cnt FROM (SELECT w, c, unnest(range(1, length(w) + 1)) AS k FROM wn) GROUP BY ALL),
    st AS (SELECT (k - 1)::INT AS k, left(gram, k - 1) AS ctx, sum(cnt)::BIGINT AS ext, count(*) AS num FROM gr GROUP BY ALL),
    fe AS (SELECT u, pos, x.k, coalesce(g.cnt, 0) AS c, coalesce(s.ext, 0) AS ext, coalesce(s.num, 0) AS num FROM (SELECT u, pos, w, unnest(range(1, length(w) + 1))::INT AS k FROM wn) x
      LEFT JOIN gr g ON g.k = x.k AND g.gram = right(x.w, x.k) LEFT JOIN st s ON s.k = x.k - 1 AND s.ctx = left(right(x.w, x.k), x.k - 1)),
    sc AS (SELECT u AS word, round(sum(log2(p)), 4) AS s FROM ({prob('diversity', '4::DOUBLE', 'u, pos').replace('/ 256', '/ 257')}) GROUP BY u),
    de AS (SELECT DISTINCT word, concat(left(word, i - 1), right(word, length(word) - i)) AS noisy FROM (SELECT word, unnest(range(1, length(word) + 1)) AS i FROM vo)),
    te AS (SELECT word AS truth, {_NOISE} AS noisy, count(*) AS c FROM w WHERE {TEST} GROUP BY ALL),
    be AS (SELECT noisy, arg_max(word, (s, word)) AS best FROM de JOIN sc USING (word) GROUP BY noisy)
    SELECT sum(c)::BIGINT AS words, sum(c) FILTER (best IS NOT NULL)::BIGINT AS answered, sum(c) FILTER (best = truth)::BIGINT AS corrected FROM te LEFT JOIN be USING (noisy)""",
)
def _(spark, d):
    """Words that lost their middle letter: the vocabulary's words one deletion away, by a bounded model of it."""
    words = corpus.load(spark, d).select("doc_id", F.explode(F.regexp_extract_all("text", F.lit("[a-z]{5,12}"), F.lit(0))).alias("word"))
    vocabulary = words.where(TRAIN).groupBy("word").agg(F.count("*").alias("c")).where("c >= 5").persist()
    rows = counts.windows(vocabulary.withColumn("u", F.col("word")), 4, "u", "c", text="word", boundary="bounded")
    g = counts.grams_of(rows.groupBy("w").agg(F.sum("c").alias("c"))).persist()
    f = smooth.features(rows, g, "u", "pos")
    score = f.groupBy(F.col("u").alias("word")).agg(F.round(F.sum(F.log2(smooth.fold(F.col("f"), "diversity", F.lit(4.0), 257))), 4).alias("s"))
    deleted = vocabulary.select("word", F.explode(F.expr("array_distinct(transform(sequence(1, length(word)), i -> concat(left(word, i - 1), right(word, length(word) - i))))")).alias("noisy"))
    best = deleted.join(score, "word").groupBy("noisy").agg(F.max_by("word", F.struct("s", "word")).alias("best"))
    noise = F.expr("concat(left(word, length(word) div 2), right(word, length(word) - length(word) div 2 - 1))")
    tests = words.where(TEST).groupBy(F.col("word").alias("truth"), noise.alias("noisy")).agg(F.count("*").alias("c"))
    c = F.col("c")
    return tests.join(best, "noisy", "left").agg(F.sum(c).alias("words"), F.sum(F.when(F.col("best").isNotNull(), c)).alias("answered"), F.sum(F.when(F.col("best") == F.col("truth"), c)).alias("corrected"))
