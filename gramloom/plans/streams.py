"""Streaming runs that read all that is there and stop, so that each equals a batch query."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gramloom.operators import compiled, smooth
from gramloom.plans.catalog import N, _STREAM, asof, fe, gr, model, prob, register, st, win
from gramloom.plans.store import scratch
from gramloom.sources import corpus
from gramloom.streaming import online

PARTS = 4


def arriving(spark: SparkSession, d: str, name: str, part: str, keep: list[str]) -> DataFrame:
    """A stream of a table that arrives in PARTS batches, by the expression ``part`` from 0 on."""

    def build() -> str:
        folder = scratch(spark)
        for i in range(PARTS):
            corpus.load(spark, d, name).select(*keep).where(f"({part}) = {i}").coalesce(1).write.parquet(f"{folder}/batch={i}")
        return folder

    key = (spark.sparkContext.applicationId, d, name, part, *keep)
    if key not in _folders:
        _folders[key] = build()
    schema = corpus.load(spark, d, name).select(*keep).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{_folders[key]}/batch=*")


def in_batches(spark: SparkSession, d: str, each: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """Documents that arrive in PARTS batches, each written by as many tasks as read it, and handled as one batch."""
    folder, docs = scratch(spark), corpus.load(spark, d).select("doc_id", "text")
    for i in range(PARTS):
        docs.where(f"{QUARTERS} = {i}").write.parquet(f"{folder}/batch={i}")
        online.drain(spark.readStream.schema(docs.schema).parquet(f"{folder}/batch=*"), each, checkpoint)


_folders: dict[tuple, str] = {}
QUARTERS = f"doc_id % {PARTS}"


@register("stream_gram_totals", f"WITH {gr(3, 'true')} SELECT k, count(*) AS types, sum(cnt)::BIGINT AS tokens FROM gr GROUP BY k")
def _(spark, d):
    """Grams counted batch by batch and merged."""
    folder = scratch(spark)
    in_batches(spark, d, online.trainer(folder, 3), f"{folder}/checkpoint")
    return online.committed(spark, folder, PARTS).groupBy("k").agg(F.count("*").alias("types"), F.sum("cnt").alias("tokens"))


def _then_sql(b: int) -> str:
    if not b:
        return f"SELECT 0 AS batch, n, par AS parameter, count(*) AS samples, 8.0::DOUBLE AS loss FROM ({win(3, f'{QUARTERS} = 0')}), (SELECT unnest([2, 3])::INT AS n), (SELECT unnest([1, 4, 16])::DOUBLE AS par) WHERE (pos + 1) % 25 = 0 GROUP BY n, par"
    return f"""SELECT * FROM (WITH {gr(3, f'{QUARTERS} < {b}')}, {st()}, {fe(3, te=f"SELECT * FROM ({win(3, f'{QUARTERS} = {b}')}) WHERE (pos + 1) % 25 = 0")},
      nn AS (SELECT fe.*, n, par FROM fe, (SELECT unnest([2, 3])::INT AS n), (SELECT unnest([1, 4, 16])::DOUBLE AS par) WHERE k <= n), pr AS ({prob('diversity', 'par', 'doc_id, pos, n, par', 'nn')})
      SELECT {b} AS batch, n, par AS parameter, count(*) AS samples, round(avg(-log2(p)), 5) AS loss FROM pr GROUP BY n, par)"""


@register("stream_test_then_train", " UNION ALL ".join(_then_sql(b) for b in range(PARTS)))
def _(spark, d):
    """Each batch scored by the model of those before it, then trained."""
    folder = scratch(spark)
    each = online.tester_then_trainer(folder, 3, 25, (1.0, 4.0, 16.0), [2, 3])
    in_batches(spark, d, each, f"{folder}/checkpoint")
    return spark.read.parquet(f"{folder}/losses/*").groupBy("batch", "n", "parameter").agg(F.count("*").alias("samples"), F.round(F.avg("loss"), 5).alias("loss"))


@register(
    "stream_loss_queues",
    f"""WITH {_STREAM}, q AS (SELECT *, avg(loss) OVER (PARTITION BY n, parameter ORDER BY off ROWS BETWEEN 499 PRECEDING AND CURRENT ROW) AS mean, count(*) OVER (PARTITION BY n, parameter) AS seen FROM lo)
    SELECT n, parameter, seen, round(mean, 5) AS mean FROM q WHERE off = (SELECT max(off) FROM lo)""",
)
def _(spark, d):
    """Queues of the last 500 held-out losses, kept as state between batches."""
    folder = scratch(spark)
    samples = asof(spark, d)
    last = samples.agg(F.max("off")).first()[0] or 1
    for i in range(PARTS):
        samples.where(f"off > {last * i // PARTS} and off <= {last * (i + 1) // PARTS}").write.parquet(f"{folder}/in/batch={i}")
        stream = spark.readStream.schema(samples.schema).parquet(f"{folder}/in/batch=*")
        losses = smooth.grid(stream, "diversity", smooth.GRID, [2, 3, 4], "off")
        online.drain(online.loss_queues(losses, 500), lambda rows, i: rows.write.mode("overwrite").parquet(f"{folder}/out/{i}"), f"{folder}/checkpoint", "update")
    out = spark.read.parquet(f"{folder}/out/*").groupBy("n", "parameter").agg(F.max("seen").alias("seen"), F.max_by("mean", "seen").alias("mean"))
    return out.select("n", "parameter", "seen", F.round("mean", 5).alias("mean"))


EVENT = ["event_id", "ts", "user_id", "event_type"]
BY_TIME = f"least({PARTS - 1}, cast((dayofmonth(ts) - 1) / 8 as int))"


@register("stream_event_bigrams", "WITH x AS (SELECT event_type AS nxt, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events) SELECT prev, nxt, count(*) AS cnt FROM x WHERE prev IS NOT NULL GROUP BY prev, nxt")
def _(spark, d):
    """A bigram model of event types: the last symbol of each user is state."""
    folder = scratch(spark)
    pairs = online.symbol_pairs(arriving(spark, d, "events", BY_TIME, EVENT))
    online.drain(pairs, lambda rows, i: rows.groupBy("prev", "nxt").agg(F.count("*").alias("cnt")).write.mode("overwrite").parquet(f"{folder}/out/{i}"), f"{folder}/checkpoint")
    return spark.read.parquet(f"{folder}/out/*").groupBy("prev", "nxt").agg(F.sum("cnt").alias("cnt"))


@register(
    "stream_event_windows",
    """SELECT start::BIGINT AS start, event_type, count(*) AS cnt FROM (SELECT event_type, epoch(time_bucket(INTERVAL '15 minutes', ts))::BIGINT - 900 * unnest([0, 1, 2, 3]) AS start FROM events) GROUP BY ALL""",
)
def _(spark, d):
    """Sliding windows of an hour every quarter of one, kept under a watermark while events arrive in order."""
    folder = scratch(spark)
    rows = online.windowed(arriving(spark, d, "events", BY_TIME, EVENT), "1 hour", "15 minutes", "30 minutes")
    online.drain(rows, lambda out, i: out.write.mode("overwrite").parquet(f"{folder}/out/{i}"), f"{folder}/checkpoint", "update")
    return spark.read.parquet(f"{folder}/out/*").groupBy("start", "event_type").agg(F.max("cnt").alias("cnt"))


@register("event_windows_sliding", "SELECT start::BIGINT AS start, event_type, count(*) AS cnt FROM (SELECT event_type, epoch(time_bucket(INTERVAL '15 minutes', ts))::BIGINT - 900 * unnest([0, 1, 2, 3]) AS start FROM events) GROUP BY ALL")
def _(spark, d):
    return online.windowed(corpus.load(spark, d, "events"), "1 hour", "15 minutes")


#: Every 97th event comes with the last batch, however old it is.
SHUFFLED = f"if(event_id % 97 = 0, {PARTS - 1}, {BY_TIME})"


@register(
    "stream_late_events",
    f"""WITH e AS (SELECT *, CASE WHEN event_id % 97 = 0 THEN {PARTS - 1} ELSE least({PARTS - 1}, (day(ts) - 1) // 8) END AS part, epoch(time_bucket(INTERVAL '1 hour', ts))::BIGINT AS start FROM events),
    m AS (SELECT max(epoch(ts)) - 1800 AS mark FROM e WHERE part < {PARTS - 2}) SELECT start, event_type, count(*) AS cnt FROM e, m WHERE part < {PARTS - 1} OR start + 3600 > mark GROUP BY ALL""",
)
def _(spark, d):
    """Hourly counts under a watermark: rows are dropped whose window had closed before the batch ahead of them."""
    folder = scratch(spark)
    rows = online.windowed(arriving(spark, d, "events", SHUFFLED, EVENT), "1 hour", None, "30 minutes")
    online.drain(rows, lambda out, i: out.write.mode("overwrite").parquet(f"{folder}/out/{i}"), f"{folder}/checkpoint", "update")
    return spark.read.parquet(f"{folder}/out/*").groupBy("start", "event_type").agg(F.max("cnt").alias("cnt"))


@register("stream_first_texts", "SELECT lang, count(*) AS texts, sum(n)::BIGINT AS chars FROM (SELECT lang, text, length(text) AS n, row_number() OVER (PARTITION BY text ORDER BY doc_id) AS i FROM documents) WHERE i = 1 GROUP BY lang")
def _(spark, d):
    """Each text once, under the language of its document of least id, in whatever order they arrive."""
    folder = scratch(spark)
    rows = online.first_texts(arriving(spark, d, "documents", QUARTERS, ["doc_id", "text", "lang"]))
    online.drain(rows, lambda out, i: out.write.mode("overwrite").parquet(f"{folder}/out/{i}"), f"{folder}/checkpoint", "update")
    firsts = spark.read.parquet(f"{folder}/out/*").groupBy("digest").agg(F.min("first").alias("first"))
    return firsts.groupBy("first.lang").agg(F.count("*").alias("texts"), F.sum("first.chars").alias("chars"))


_TURNS = "SELECT conv_id * 1000 + turn AS doc_id, text, role FROM conversations"


@register(
    "stream_scores",
    f"""WITH {gr(N)}, {st()}, cv AS ({_TURNS}), {fe(N, te=win(N, 'true', 'doc_id', 'cv'))}, pr AS ({prob('diversity', '4::DOUBLE')})
    SELECT role, count(*) AS chars, round(sum(log2(p)), 1) AS log2p FROM pr JOIN cv USING (doc_id) GROUP BY role""",
)
def _(spark, d):
    """Arriving turns scored by a compiled model of documents."""
    folder = scratch(spark)
    m = model(spark, d)
    turns = arriving(spark, d, "conversations", f"conv_id % {PARTS}", ["conv_id", "turn", "role", "text"])

    def each(batch: DataFrame, i: int) -> None:
        docs = batch.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "role", "text")
        got = compiled.score_compiled(docs, m).join(docs.select("doc_id", "role", F.length("text").cast("long").alias("chars")), "doc_id")
        got.write.mode("overwrite").parquet(f"{folder}/out/{i}")

    online.drain(turns, each, f"{folder}/checkpoint")
    return spark.read.parquet(f"{folder}/out/*").groupBy("role").agg(F.sum("chars").alias("chars"), F.round(F.sum("log2p"), 1).alias("log2p"))
