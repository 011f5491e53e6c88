"""Learning curves, held-out tuning and the workloads whose parameters must not be chosen on what they report."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gramloom.operators import asof, compiled, counts, heldout, needed, prequential, smooth
from gramloom.plans.catalog import _NODES, ALL, N, SMOOTHERS, TEST, deep_losses, features, flagship, fe, gr, grams, model, prob, register, st, trained, win
from gramloom.plans.store import shared
from gramloom.sources import corpus

ORDERS = (2, 3, 4, 5, 6, 7, 8, 12, 32)
#: Samples between two checkpoints, evenly spaced, whatever the size of the corpus.
PER_POINT = 500
DEDUP = "SELECT * FROM documents WHERE lang = 'en' QUALIFY row_number() OVER (PARTITION BY md5(text) ORDER BY doc_id) = 1"


# ---- learning curves ----------------------------------------------------------------------------


def _spread_sql(src: str, least: int) -> str:
    return f"SELECT off, k, right(w, k) AS gram, left(right(w, k), k - 1) AS ctx FROM (SELECT off, w, unnest(range({least}, length(w) + 1))::INT AS k FROM {src} WHERE length(w) >= {least})"


def stream_sql(source: str, top: int, probe: str, marks: str = "") -> str:
    """CTEs up to ``fe`` (off, k, c, ext, num): counts before each probe of a stream of documents."""
    low = heldout.LOW
    return f"""dc AS ({source}), of AS (SELECT doc_id, text, (coalesce(sum(length(text)) OVER (ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS so FROM dc),
  ps AS MATERIALIZED (SELECT so + pos + 1 AS off, w FROM ({win(top, 'true', 'so', 'of')})), {marks}
  pp AS MATERIALIZED ({probe}), pb AS MATERIALIZED ({_spread_sql('pp', 1)}),
  c8 AS (SELECT DISTINCT left(right(w, {low + 1}), {low}) AS c FROM pp WHERE length(w) > {low}),
  lw AS (SELECT off, right(w, {low}) AS w FROM ps), hw AS (SELECT off, w FROM ps WHERE length(w) > {low} AND left(right(w, {low + 1}), {low}) IN (SELECT c FROM c8)),
  sp AS ({_spread_sql('lw', 1)} UNION ALL {_spread_sql('hw', low + 1)}),
  sn AS MATERIALIZED (SELECT sp.* FROM sp SEMI JOIN pb ON pb.k = sp.k AND pb.ctx = sp.ctx),
  fi AS (SELECT k, ctx, gram, min(off) AS off FROM sn GROUP BY ALL),
  ev AS (SELECT k, ctx, off, sum(CASE WHEN kind = 1 THEN 1 ELSE 0 END) OVER w AS ext, sum(CASE WHEN kind = 2 THEN 1 ELSE 0 END) OVER w AS num, kind FROM
    (SELECT k, ctx, off, 1 AS kind FROM sn UNION ALL SELECT k, ctx, off, 2 FROM fi UNION ALL SELECT k, ctx, off, 0 FROM pb) WINDOW w AS (PARTITION BY k, ctx ORDER BY off, kind ROWS UNBOUNDED PRECEDING)),
  eg AS (SELECT k, gram, off, sum(kind) OVER (PARTITION BY k, gram ORDER BY off, kind ROWS UNBOUNDED PRECEDING) AS c, kind FROM
    (SELECT sn.k, sn.gram, off, 1 AS kind FROM sn SEMI JOIN pb ON pb.k = sn.k AND pb.gram = sn.gram UNION ALL SELECT k, gram, off, 0 FROM pb)),
  fe AS MATERIALIZED (SELECT ev.off, ev.k, eg.c, ev.ext, ev.num FROM (SELECT * FROM ev WHERE kind = 0) ev JOIN (SELECT * FROM eg WHERE kind = 0) eg USING (off, k))"""


_CURVE_MARKS = f"""tt AS (SELECT sum(length(text))::BIGINT AS n FROM dc),
  mk AS (SELECT mark, lo, greatest(1, (mark - lo) // {PER_POINT}) AS step FROM (SELECT mark, coalesce(lag(mark) OVER (ORDER BY mark), 0) AS lo FROM
    (SELECT b * (10 ** e)::BIGINT AS mark FROM (SELECT unnest([1, 2, 5]) AS b), (SELECT unnest(range(4, 17)) AS e), tt WHERE b * (10 ** e)::BIGINT <= n UNION SELECT n FROM tt))),"""


def _curve_sql(source: str, orders: tuple[int, ...] = ORDERS) -> str:
    """CTEs up to ``cv``: (n, mark, parameter, samples, mean, sd), and ``tu``: each point with the parameter
    that was best at the point before."""
    probe = "SELECT off, w, mark FROM ps JOIN mk ON off > lo AND off <= mark WHERE (mark - off) % step = 0"
    return f"""WITH {stream_sql(source, max(orders), probe, _CURVE_MARKS)},
  nn AS (SELECT fe.*, n, par FROM fe, (SELECT unnest({list(orders)})::INT AS n), (SELECT unnest([0.25, 0.5, 1, 2, 4, 8, 16, 32])::DOUBLE AS par) WHERE k <= n),
  pr AS ({prob('diversity', 'par', 'off, n, par', 'nn')}),
  cv AS (SELECT n, mark, par AS parameter, count(*) AS samples, avg(-log2(p)) AS mean, stddev_samp(-log2(p)) AS sd FROM pr JOIN (SELECT off, mark FROM pp) USING (off) GROUP BY n, mark, par),
  be AS (SELECT n, mark, arg_min(parameter, (round(mean, 7), parameter)) AS best, min(mean) AS best_entropy FROM cv GROUP BY n, mark),
  tu AS (SELECT *, coalesce(lag(best) OVER (PARTITION BY n ORDER BY mark), 4.0) AS tuned FROM be)"""


_CURVE_ROWS = "SELECT n, mark, samples, tuned, round(mean, 5) AS entropy, round(sd, 5) AS deviation, round(sd / sqrt(samples), 5) AS stderr, round(1.96 * sd / sqrt(samples), 5) AS ci95, best, round(best_entropy, 5) AS best_entropy FROM tu JOIN cv USING (n, mark) WHERE parameter = tuned"


def curve(spark: SparkSession, d: str, name: str, docs: DataFrame) -> DataFrame:
    """(n, mark, parameter, samples, mean, sd): losses of samples between checkpoints up to the whole stream."""

    def build() -> DataFrame:
        total = docs.agg(F.sum(F.length("text").cast("long"))).first()[0] or 0
        marks = sorted({*heldout.checkpoints(total), total})
        f = asof.asof_features(docs, max(ORDERS), asof.Marked(marks, PER_POINT))
        rows = heldout.marked(f, marks, PER_POINT)[0]
        losses = smooth.grid(rows, "diversity", smooth.GRID, list(ORDERS), "off", "mark")
        return losses.groupBy("n", "mark", "parameter").agg(F.count("*").alias("samples"), F.avg("loss").alias("mean"), F.stddev_samp("loss").alias("sd"))

    return shared(spark, ("curve", d, name), build)


def tuned(points: DataFrame) -> DataFrame:
    """Each point with the parameter that was best between the two checkpoints before."""
    best = points.groupBy("n", "mark").agg(F.min_by("parameter", F.struct(F.round("mean", 7), "parameter")).alias("best"), F.min("mean").alias("best_entropy"))
    before = F.lag("best").over(Window.partitionBy("n").orderBy("mark"))
    rows = best.withColumn("tuned", F.coalesce(before, F.lit(4.0))).join(points, ["n", "mark"]).where("parameter = tuned")
    error = F.col("sd") / F.sqrt("samples")
    return rows.select("n", "mark", "samples", "tuned", F.round("mean", 5).alias("entropy"), F.round("sd", 5).alias("deviation"), F.round(error, 5).alias("stderr"), F.round(1.96 * error, 5).alias("ci95"), "best", F.round("best_entropy", 5).alias("best_entropy"))


def _whole(spark, d):
    return curve(spark, d, "all", corpus.load(spark, d).select("doc_id", "text"))


def _unique(spark, d):
    return curve(spark, d, "unique", corpus.deduplicated(corpus.load(spark, d).where("lang = 'en'")).select("doc_id", "text"))


@register("entropy_curve_all", f"{_curve_sql('SELECT doc_id, text FROM documents')} {_CURVE_ROWS}")
def _(spark, d):
    """Cross-entropy by order and training size, the parameter tuned on what came before."""
    return tuned(_whole(spark, d))


@register("entropy_curve_dedup", f"{_curve_sql(DEDUP)} {_CURVE_ROWS}")
def _(spark, d):
    """The same on English documents without repeated texts."""
    return tuned(_unique(spark, d))


@register("best_k_by_order", f"{_curve_sql('SELECT doc_id, text FROM documents')} SELECT n, mark, best FROM be")
def _(spark, d):
    """The best parameter of each order at each training size."""
    return _whole(spark, d).groupBy("n", "mark").agg(F.min_by("parameter", F.struct(F.round("mean", 7), "parameter")).alias("best"))


@register("entropy_variance_by_size", f"{_curve_sql('SELECT doc_id, text FROM documents', (2, 4, 8))} SELECT n, mark, samples, round(sd * sd, 4) AS variance, round(sd, 4) AS deviation FROM tu JOIN cv USING (n, mark) WHERE parameter = tuned")
def _(spark, d):
    """Variance of the loss per character by order and training size."""
    rows = _whole(spark, d)
    of = tuned(rows.where("n in (2, 4, 8)")).select("n", "mark", F.col("tuned").alias("parameter"))
    return rows.join(of, ["n", "mark", "parameter"]).select("n", "mark", "samples", F.round(F.col("sd") * F.col("sd"), 4).alias("variance"), F.round("sd", 4).alias("deviation"))


@register("entropy_pivot", f"{_curve_sql('SELECT doc_id, text FROM documents')} SELECT mark, " + ", ".join(f"max(round(mean, 5)) FILTER (n = {n} AND parameter = 4) AS n{n}" for n in ORDERS) + " FROM cv GROUP BY mark")
def _(spark, d):
    """Entropy at parameter 4: a row a training size, a column an order."""
    return _whole(spark, d).where("parameter = 4").groupBy("mark").pivot("n", list(ORDERS)).agg(F.max(F.round("mean", 5))).select("mark", *[F.col(str(n)).alias(f"n{n}") for n in ORDERS])


#: One in so many characters is scored; 1 is the whole stream, which the others are held against.
RATES = (1, 25, 100, 500, 1000, 2500, 10_000)


def _rates_sql() -> str:
    def column(k: int, name: str, none: int) -> str:
        return f"coalesce(max({name}) FILTER (k = {k} AND ext > 0), {none})::DOUBLE AS {name}{k}"

    columns = ", ".join(column(k, name, none) for k in (1, 2, 3, 4) for name, none in (("c", 0), ("ext", 0), ("num", 1)))
    p, steps = "1 / 256::DOUBLE", ""
    for k in (1, 2, 3, 4):
        steps += f", p{k} AS (SELECT *, (c{k} + par * num{k} * {p}) / (ext{k} + par * num{k}) AS p{k} FROM {f'p{k - 1}' if k > 1 else 'x'})"
        p = f"p{k}"
    return f"""WITH of AS (SELECT doc_id, text, (coalesce(sum(length(text)) OVER (ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS so FROM documents),
      sp AS (SELECT off, k, right(w, k) AS gram, left(right(w, k), k - 1) AS ctx FROM (SELECT so + pos + 1 AS off, w, unnest(range(1, length(w) + 1))::INT AS k FROM ({win(4, 'true', 'so', 'of')}))),
      cn AS (SELECT off, k, ctx, row_number() OVER (PARTITION BY k, gram ORDER BY off) - 1 AS c, row_number() OVER (PARTITION BY k, ctx ORDER BY off) - 1 AS ext FROM sp),
      fe AS (SELECT off, k, c, ext, sum((c = 0)::INT) OVER (PARTITION BY k, ctx ORDER BY off ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS num FROM cn),
      x AS (SELECT * FROM (SELECT off, {columns} FROM fe GROUP BY off), (SELECT unnest([0.25, 0.5, 1, 2, 4, 8, 16, 32])::DOUBLE AS par)){steps},
      r AS (SELECT every, par, avg(-log2(p2)) AS m2, avg(-log2(p3)) AS m3, avg(-log2(p4)) AS m4 FROM p4, (SELECT unnest({list(RATES)}) AS every) WHERE off % every = 0 GROUP BY every, par),
      m AS (SELECT every, par, unnest([2, 3, 4])::INT AS n, unnest([m2, m3, m4]) AS mean FROM r)
      SELECT every::INT AS every, n, arg_min(par, (round(mean, 7), par)) AS best, round(min(mean), 4) AS entropy FROM m GROUP BY every, n"""


@register("sample_rate_ablation", _rates_sql())
def _(spark, d):
    """The best parameter and its loss by the rate at which the stream is sampled, every character included."""
    means = prequential.rate_losses(corpus.load(spark, d), RATES, [2, 3, 4], smooth.GRID)
    return means.groupBy("n", "every").agg(F.min_by("parameter", F.struct(F.round("mean", 7), "parameter")).alias("best"), F.round(F.min("mean"), 4).alias("entropy"))


# ---- tuning that does not see what it reports ---------------------------------------------------

#: One half of the held-out documents tunes, the other reports.
TUNE, REPORT = "doc_id % 20 = 0", "doc_id % 20 = 10"


def _tuned_sql(n: int, chosen: tuple) -> str:
    parts = []
    for method, mode, values in chosen:
        parts.append(f"""SELECT * FROM ({trained(n, mode)}, g AS (SELECT fe.*, par::DOUBLE AS par FROM fe, (SELECT unnest({list(values)})::DOUBLE AS par)), pr AS ({prob(method, 'par', 'doc_id, pos, par', 'g')}),
          m AS (SELECT par, avg(-log2(p)) FILTER ({TUNE}) AS tune, avg(-log2(p)) FILTER ({REPORT}) AS e, count(*) FILTER ({REPORT}) AS samples FROM pr GROUP BY par)
          SELECT {n} AS n, '{method}' AS method, '{mode}' AS mode, par AS parameter, samples, round(e, 5) AS entropy FROM m ORDER BY round(tune, 7), par LIMIT 1)""")
    return " UNION ALL ".join(parts)


def _tuned_deep(spark, d, n: int, chosen: tuple) -> DataFrame:
    """The same from moments by half: a document's id modulo 20 is 0 or 10."""
    half = F.when(F.col("part") == 0, "tune").otherwise("report").alias("half")
    rows = deep_losses(spark, d, n, [(method, mode, p) for method, mode, values in chosen for p in values], modulus=20).select("*", half)
    means = needed.pooled(rows, "method", "mode", "parameter", "half")

    def of(name: str, when: str):
        return F.max(F.when(F.col("half") == when, F.col(name)))

    means = means.groupBy("method", "mode", "parameter").agg(of("mean", "tune").alias("tune"), of("mean", "report").alias("e"), F.coalesce(of("samples", "report"), F.lit(0)).alias("samples"))
    least = F.struct(F.col("tune").isNull(), F.round("tune", 7), "parameter")
    best = means.groupBy("method", "mode").agg(F.min_by(F.struct("parameter", "samples", "e"), least).alias("x"))
    return best.select(F.lit(n).alias("n"), "method", "mode", "x.parameter", "x.samples", F.round("x.e", 5).alias("entropy"))


def _tuned_grid(spark, d, n: int, chosen: tuple) -> DataFrame:
    if n > 8:
        return _tuned_deep(spark, d, n, chosen)
    out = None
    for method, mode, values in chosen:
        losses = smooth.grid(features(spark, d, n, mode), method, tuple(values), [n], "doc_id")
        means = losses.groupBy("parameter").agg(F.avg(F.expr(f"if({TUNE}, loss, null)")).alias("tune"), F.avg(F.expr(f"if({REPORT}, loss, null)")).alias("e"), F.count_if(F.expr(REPORT)).alias("samples"))
        row = means.orderBy(F.round("tune", 7), "parameter").limit(1).select(F.lit(n).alias("n"), F.lit(method).alias("method"), F.lit(mode).alias("mode"), "parameter", "samples", F.round("e", 5).alias("entropy"))
        out = row if out is None else out.unionByName(row)
    return out


FAVOURED = SMOOTHERS[:4] + SMOOTHERS[5:]

for _n in (5, 8, 12):
    register("smoothing_12" if _n == 12 else f"smoothing_{_n}_tuned", _tuned_sql(_n, FAVOURED))(lambda spark, d, n=_n: _tuned_grid(spark, d, n, FAVOURED))


@register("tuning_ablation")
def _(spark, d):
    """One parameter for all orders against parameters fixed from low orders to high ones, and against a
    search over each: chosen on one half of the held-out documents, reported on the other."""
    rows = features(spark, d).select("f", F.expr(TUNE).alias("own")).persist()

    def entropies(columns: list) -> list[tuple[float, float]]:
        """(on the half that tunes, on the other) of each, in one pass."""
        cells = [F.avg(F.when(F.col("own") == side, -F.log2(c))) for c in columns for side in (True, False)]
        got = rows.agg(*cells).first()
        return [(got[2 * i], got[2 * i + 1]) for i in range(len(columns))]

    def best(columns: list) -> int:
        return min((e, i) for i, (e, _) in enumerate(entropies(columns)))[1]

    grid = list(smooth.GRID)
    one = grid[best([smooth.fold(F.col("f"), "diversity", F.lit(k)) for k in grid])]
    fixed: list[float] = []
    for n in range(1, N + 1):
        fixed.append(grid[best([smooth.fold_per_order(smooth.upto(F.col("f"), n), [*fixed, k]) for k in grid])])
    free = [one] * N
    for n in range(N):
        free[n] = grid[best([smooth.fold_per_order(F.col("f"), [*free[:n], k, *free[n + 1 :]]) for k in grid])]
    climbed = heldout.climb(lambda k: entropies([smooth.fold(F.col("f"), "diversity", F.lit(k))])[0][0], 4.0, rounds=6)
    schemes = {"global": [one] * N, "low_to_high": fixed, "independent": free, "hill_climbing": [climbed] * N}
    out = entropies([smooth.fold_per_order(F.col("f"), p) for p in schemes.values()])
    rows.unpersist()
    return spark.createDataFrame([(s, float(e), [float(x) for x in p]) for (s, p), (_, e) in zip(schemes.items(), out, strict=True)], "scheme string, entropy double, parameters array<double>")


_GRID_SQL = f"""{trained()}, g AS (SELECT fe.*, n, par FROM fe, (SELECT unnest(range(1, {N} + 1))::INT AS n), (SELECT unnest([0.25, 0.5, 1, 2, 4, 8, 16, 32])::DOUBLE AS par) WHERE k <= n),
  pr AS ({prob('diversity', 'par', 'doc_id, pos, n, par', 'g')}) SELECT n, par AS parameter, count(*) AS samples, round(avg(-log2(p)), 5) AS entropy FROM pr GROUP BY n, par"""


@register("entropy_by_order_and_k", _GRID_SQL)
def _(spark, d):
    return flagship(spark, d)


@register(
    "decayed_mean",
    f"""WITH {stream_sql('SELECT doc_id, text FROM documents', 4, 'SELECT off, w FROM ps WHERE off % 500 = 0')}, nn AS (SELECT fe.*, n, par FROM fe, (SELECT unnest([2, 3, 4])::INT AS n), (SELECT unnest([0.25, 0.5, 1, 2, 4, 8, 16, 32])::DOUBLE AS par) WHERE k <= n),
    pr AS ({prob('diversity', 'par', 'off, n, par', 'nn')}), x AS (SELECT n, par, -log2(p) AS loss, pow(0.999::DOUBLE, count(*) OVER (PARTITION BY n, par) - count(*) OVER (PARTITION BY n, par ORDER BY off)) AS w FROM pr)
    SELECT n, par AS parameter, round(sum(w * loss) / sum(w), 5) AS mean FROM x GROUP BY n, par""",
)
def _(spark, d):
    """Exponentially decayed means of the held-out losses at the end of the stream."""
    from gramloom.plans.catalog import _asof_losses

    return heldout.decayed_mean(_asof_losses(spark, d)).select("n", "parameter", F.round("mean", 5).alias("mean"))


# ---- compiled models ----------------------------------------------------------------------------

_TOY = "documents AS (SELECT c_custkey AS doc_id, c_name AS text FROM customer)"


@register("compiled_toy", _NODES.replace("WITH RECURSIVE ", f"WITH RECURSIVE {_TOY}, "))
def _(spark, d):
    """A small 3-gram model: of all customers' names."""
    toy = corpus.load(spark, d, "customer").select(F.col("c_custkey").alias("doc_id"), F.col("c_name").alias("text"))
    m = compiled.compile_model(counts.count_grams(toy, 3).persist(), 3, 4.0)
    return m.select("idx", "depth", "gram", "suf", F.round("logp", 5).alias("logp"), F.round("log1ml", 5).alias("log1ml"), "dtr")


_WALK = f"WITH {gr(N)}, {st()}, {fe(N, te=win(N, ALL))}, h AS (SELECT doc_id, pos, max(k) FILTER (ext > 0) AS top, coalesce(max(k) FILTER (c > 0), 0) AS hit FROM fe GROUP BY doc_id, pos)"


@register("backoff_stats", f"{_WALK} SELECT count(*) AS chars, sum(top - greatest(hit, 1) + 1)::BIGINT AS lookups, sum(top - greatest(hit, 1))::BIGINT AS backoffs FROM h")
def _(spark, d):
    """Look-ups and backoffs of the walk over all documents; backoffs never exceed characters."""
    docs = corpus.load(spark, d)
    got = compiled.score_compiled(docs, model(spark, d))
    chars = docs.agg(F.sum(F.length("text").cast("long")).alias("chars"))
    return got.agg(F.sum("lookups").alias("lookups"), F.sum("backoffs").alias("backoffs")).crossJoin(chars)


@register("positions_by_hit_order", f"{_WALK} SELECT hit::INT AS hit_order, count(*) AS positions, sum(top - greatest(hit, 1))::BIGINT AS backoffs FROM h GROUP BY hit")
def _(spark, d):
    """Per-position scores of the walk, by the order that answered."""
    rows = compiled.score_positions(corpus.load(spark, d), model(spark, d))
    return rows.groupBy("hit_order").agg(F.count("*").alias("positions"), F.sum("backoffs").alias("backoffs"))


_QUANTISED = f"""WITH {gr(N)}, {st()}, {fe(N, te=win(N, TEST))}, h AS (SELECT doc_id, pos, coalesce(max(k) FILTER (c > 0), 0) AS hit FROM fe GROUP BY doc_id, pos),
  lo AS (SELECT fe.* FROM fe JOIN h USING (doc_id, pos) WHERE k <= hit), pr AS ({prob('diversity', '4::DOUBLE', src='lo')}),
  up AS (SELECT doc_id, pos, bits, sum(round(log2(4.0::DOUBLE * num / (ext + 4.0::DOUBLE * num)) * 2 ** bits) / 2 ** bits) AS l FROM fe JOIN h USING (doc_id, pos), (SELECT unnest([1, 2, 4, 8]) AS bits) WHERE k > hit AND ext > 0 GROUP BY ALL)
  SELECT bits::INT AS bits, round(-sum(coalesce(l, 0) + CASE WHEN hit = 0 THEN -8 ELSE round(log2(p) * 2 ** bits) / 2 ** bits END) / count(*), 4) AS entropy
  FROM h CROSS JOIN (SELECT unnest([1, 2, 4, 8]) AS bits) LEFT JOIN pr USING (doc_id, pos) LEFT JOIN up USING (doc_id, pos, bits) GROUP BY bits"""


@register("quantized_scores", _QUANTISED)
def _(spark, d):
    """Entropy of the whole held-out fold by the binary places of the model's logarithms."""
    docs, m = corpus.load(spark, d).where(TEST), model(spark, d)
    chars = docs.agg(F.sum(F.length("text")).alias("chars"))
    out = None
    for bits in (1, 2, 4, 8):
        rows = compiled.score_compiled(docs, compiled.quantized(m, bits)).agg(F.sum("log2p").alias("t")).crossJoin(chars).select(F.lit(bits).alias("bits"), F.round(-F.col("t") / F.col("chars"), 4).alias("entropy"))
        out = rows if out is None else out.unionByName(rows)
    return out


@register("compiled_pruned", f"WITH {gr(3)}, gk AS (SELECT * FROM gr WHERE cnt >= 4), {st('gk')}, d AS (SELECT k AS depth, count(*) AS nodes FROM gk GROUP BY k UNION ALL SELECT 0, 1) SELECT depth::INT AS depth, nodes, coalesce((SELECT count(*) FROM st WHERE st.k = depth AND depth < 3), 0) AS contexts FROM d")
def _(spark, d):
    """A model pruned to counts of four or more, compiled, saved and read back: nodes and contexts by depth."""
    from gramloom.plans.store import scratch

    path = scratch(spark)
    compiled.write_model(compiled.compile_model(grams(spark, d, 3), 3, 4.0, least=4), path)
    return compiled.read_model(spark, path).groupBy("depth").agg(F.count("*").alias("nodes"), F.count("dtr").alias("contexts"))


# ---- the model surface --------------------------------------------------------------------------

_NAMES = "SELECT DISTINCT c_mktsegment AS u, concat(chr(2), c_mktsegment, chr(3)) AS text FROM customer UNION SELECT n_name, concat(chr(2), n_name, chr(3)) FROM nation"


@register(
    "bounded_scores",
    f"""WITH sx AS ({_NAMES}), wn AS (SELECT * FROM ({win(4, 'true', 'u', 'sx')}) WHERE pos > 0),
    gr AS (SELECT k::INT AS k, right(w, k::INT) AS gram, count(*) AS cnt FROM (SELECT w, unnest(range(1, length(w) + 1)) AS k FROM wn) GROUP BY ALL), {st()}, {fe(4, te='SELECT * FROM wn', key='u, pos')},
    pr AS ({prob('diversity', '4::DOUBLE', 'u, pos').replace('/ 256', '/ 257')}) SELECT u, count(*) AS outcomes, round(sum(log2(p)), 5) AS log2p FROM pr GROUP BY u""",
)
def _(spark, d):
    """A bounded model of order 4 of whole names: the end sign is estimated, the start sign never is."""
    names = corpus.load(spark, d, "customer").select(F.col("c_mktsegment").alias("text")).union(corpus.load(spark, d, "nation").select("n_name")).distinct().withColumn("u", F.col("text"))
    g = counts.count_grams(names, 4, boundary="bounded").persist()
    f = smooth.features(counts.windows(names, 4, "u", boundary="bounded"), g, "u", "pos")
    return f.groupBy("u").agg(F.count("*").alias("outcomes"), F.round(F.sum(F.log2(smooth.fold(F.col("f"), "diversity", F.lit(4.0), 257))), 5).alias("log2p"))


@register(
    "next_characters",
    f"""WITH {gr(N)}, {st()}, cx AS (SELECT gram AS ctx FROM gr WHERE k = 4 ORDER BY cnt DESC, gram LIMIT 10), al AS (SELECT gram AS ch FROM gr WHERE k = 1),
    te AS (SELECT ctx AS doc_id, ch AS pos, ctx || ch AS w FROM cx, al), {fe(N, te='SELECT * FROM te')} SELECT doc_id AS ctx, pos AS ch, round(p, 7) AS p FROM ({prob('diversity', '4::DOUBLE')})""",
)
def _(spark, d):
    """The whole distribution over seen characters after the ten most frequent contexts."""
    g = grams(spark, d)
    ctx = g.where("k = 4").orderBy(F.desc("cnt"), "gram").limit(10).select(F.col("gram").alias("ctx"))
    rows = ctx.crossJoin(F.broadcast(g.where("k = 1").select(F.col("gram").alias("ch")))).withColumn("w", F.concat("ctx", "ch")).withColumnRenamed("ctx", "given")
    return smooth.features(rows, g, "given", "ch").select(F.col("given").alias("ctx"), "ch", F.round(smooth.fold(F.col("f"), "diversity", F.lit(4.0)), 7).alias("p"))


_CLASSES = ("classify_lang", "classify_toxic", "classify_quality", "classify_role")


def _measures_sql(confusion: str) -> str:
    return f"""WITH cm AS (SELECT truth::VARCHAR AS truth, predicted::VARCHAR AS predicted, cnt FROM ({confusion})), y AS (SELECT truth AS y FROM cm UNION SELECT predicted FROM cm)
      SELECT y, (SELECT round(sum(cnt) FILTER (truth = predicted) / sum(cnt), 6) FROM cm) AS accuracy, round(coalesce(sum(cnt) FILTER (truth = y AND predicted = y), 0) / nullif(sum(cnt) FILTER (predicted = y), 0), 6) AS precision,
      round(coalesce(sum(cnt) FILTER (truth = y AND predicted = y), 0) / nullif(sum(cnt) FILTER (truth = y), 0), 6) AS recall FROM y, cm GROUP BY y"""


def _register_measures() -> None:
    from gramloom.plans.catalog import ORACLES, QUERIES

    for name in _CLASSES:

        def measures(spark, d, of=QUERIES[name]) -> DataFrame:
            """Accuracy, and precision and recall of each class."""
            cm = of(spark, d).select(F.col("truth").cast("string").alias("truth"), F.col("predicted").cast("string").alias("predicted"), "cnt").persist()
            classes = cm.select(F.col("truth").alias("y")).union(cm.select("predicted")).distinct()
            t, p, y = F.col("truth"), F.col("predicted"), F.col("y")

            def total(where):
                return F.sum(F.when(where, F.col("cnt")))

            both = F.coalesce(total((t == y) & (p == y)), F.lit(0))
            accuracy = cm.agg(F.round(F.sum(F.when(t == p, F.col("cnt"))) / F.sum("cnt"), 6).alias("accuracy"))
            rows = classes.crossJoin(F.broadcast(cm)).groupBy("y").agg(F.round(both / total(p == y), 6).alias("precision"), F.round(both / total(t == y), 6).alias("recall"))
            return rows.crossJoin(F.broadcast(accuracy))

        register(f"{name}_measures", _measures_sql(ORACLES[name]))(measures)


_register_measures()
