"""Steps of the methods as small relational queries, each with SQL that DuckDB can run: scans, joins, windows, maps, measures."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from pdftree.functions import pdfs, sqlfuncs
from pdftree.functions.portable import fold_of
from pdftree.operators import evaluate
from pdftree.operators.method_queries import (
    _LINE_T, _PROBS, _TOP, _U, ATTRS, LANGS, LINES, ORACLES as _METHOD_SQL, PARTS, SAMPLES, TYPES, best_sql, cost_one_round, counts_sql, endpoints_union, parts, score_sql, small_tree,
)
from pdftree.operators.predict import predict
from pdftree.operators.tree import StopRules, build_tree, prepared
from pdftree.plans.bestsplit import Level, Plan, best_split, top_splits as best_of_node
from pdftree.plans.schema import Box, UncertainSchema
from pdftree.sources import datasets as ds
from pdftree.sources.tables import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


def _view(spark, sf_dir):
    parts(spark, sf_dir).createOrReplaceTempView("parts_as_distributions")
    sqlfuncs.register(spark)


# --- scans, joins, windows -------------------------------------------------------------------------------------------

@query("SELECT l_partkey AS tid, min(l_quantity) AS a, max(l_quantity) AS b FROM lineitem WHERE l_discount >= 0.05 GROUP BY l_partkey")
def scan_pruned_endpoints(spark, sf_dir):
    """End-points need two columns and the filter: both reach the scan."""
    li = load(spark, sf_dir, "lineitem", "l_partkey", "l_quantity", "l_discount").filter("l_discount >= 0.05")
    return li.groupBy(F.col("l_partkey").alias("tid")).agg(F.min("l_quantity").alias("a"), F.max("l_quantity").alias("b"))


@query(f"WITH {PARTS} SELECT tid, round(coalesce(sum(p) FILTER (attr = 0 AND x > 10 AND x <= 25), 0), 6) AS mass, round(sum(x * p) FILTER (attr = 2), 9) AS mean FROM pts GROUP BY tid")
def sql_pdf_mass(spark, sf_dir):
    _view(spark, sf_dir)
    return spark.sql("SELECT tid, round(pdf_mass(quantity, CAST(:lo AS DOUBLE), CAST(:hi AS DOUBLE)), 6) AS mass, round(pdf_mean(discount), 9) AS mean FROM parts_as_distributions", args={"lo": 10, "hi": 25})


@query(f"WITH {PARTS} SELECT tid, x, round(p, 6) AS p FROM pts WHERE attr = 2")
def lateral_samples(spark, sf_dir):
    _view(spark, sf_dir)
    return spark.sql("SELECT tid, e.x, round(e.p, 6) AS p FROM parts_as_distributions, LATERAL inline(discount.pts) AS e")


@query(f"WITH {PARTS}, iv(lo, hi) AS (VALUES (5.0, 10.0), (20.0, 30.0)) SELECT tid, x FROM pts WHERE attr = 0 AND EXISTS (SELECT 1 FROM iv WHERE x > lo AND x <= hi)")
def surviving_samples(spark, sf_dir):
    """Sample points inside surviving intervals: a semi join against a few broadcast intervals."""
    iv = spark.createDataFrame([(5.0, 10.0), (20.0, 30.0)], "lo double, hi double")
    rows = parts(spark, sf_dir).select("tid", F.explode("quantity.pts.x").alias("x"))
    return rows.join(F.broadcast(iv), F.expr("x > lo and x <= hi"), "left_semi")


_ENDS = f"""WITH {SAMPLES}, q AS (SELECT DISTINCT attr, x AS q FROM s WHERE is_end), ranked AS (SELECT *, row_number() OVER w AS rk, count(*) OVER (PARTITION BY attr) AS n FROM q WINDOW w AS (PARTITION BY attr ORDER BY q))"""


def _sampled_ends(spark, sf_dir):
    whole = Window.partitionBy("attr")
    ends = endpoints_union(spark, sf_dir)
    return ends, ends.withColumns({"rk": F.row_number().over(whole.orderBy("q")), "n": F.count("*").over(whole)}).filter("(rk - 1) % 10 = 0 or rk = n").select("attr", "q")


@query(f"{_ENDS} SELECT attr, q FROM ranked WHERE (rk - 1) % 10 = 0 OR rk = n")
def endpoint_sample(spark, sf_dir):
    """Every tenth end-point of an attribute, its first and last always."""
    return _sampled_ends(spark, sf_dir)[1]


@query(f"{_ENDS} SELECT attr, q FROM ranked WHERE NOT ((rk - 1) % 10 = 0 OR rk = n)")
def uncached_endpoints(spark, sf_dir):
    """End-points whose scores are not known from the first round: an anti join."""
    ends, sample = _sampled_ends(spark, sf_dir)
    return ends.join(sample, ["attr", "q"], "left_anti")


@query(f"""WITH {counts_sql(SAMPLES, TYPES)}, sc AS (SELECT attr, x AS z, {score_sql(6)} AS score FROM c WHERE x < x_last)
SELECT attr, z, round(score, 6) AS score, row_number() OVER (ORDER BY round(score, 9), attr, z) AS place FROM sc QUALIFY place <= 5""")
def top_splits(spark, sf_dir):
    """The five best candidates of the root."""
    level = Level(prepared(parts(spark, sf_dir), ds.PARTS_SCHEMA, "dist"), [Box(0)], ds.PARTS_SCHEMA, TYPES, Plan(strategy="exhaustive"))
    return best_of_node(level.search()[0], 5).select("attr", "z", F.round("score", 6).alias("score"), F.col("place").cast("long").alias("place"))


@query(f"""WITH {counts_sql(SAMPLES, TYPES)}, sc AS (SELECT attr, x AS z, {score_sql(6)} AS score FROM c WHERE x < x_last)
SELECT attr, z FROM sc WHERE score <= (SELECT min(score) FROM sc WHERE attr = 0) + 0.0002""")
def bounded_by_scalar_threshold(spark, sf_dir):
    """Candidates of all attributes nearly as good as the best of the first: a scalar subquery as threshold."""
    level = Level(prepared(parts(spark, sf_dir), ds.PARTS_SCHEMA, "dist"), [Box(0)], ds.PARTS_SCHEMA, TYPES, Plan(strategy="exhaustive"))
    level.points().filter("candidate").select("attr", F.col("x").alias("z"), "score").createOrReplaceTempView("candidates_of_root")
    return spark.sql("SELECT attr, z FROM candidates_of_root WHERE score <= (SELECT min(score) FROM candidates_of_root WHERE attr = 0) + 0.0002D")


@query("SELECT 0 AS different, true AS grown")
def tree_diff_empty(spark, sf_dir):
    """Whole trees by two strategies have the same nodes: a difference of two sets."""
    df = ds.documents_by_lines(spark, sf_dir).persist()
    one, two = (build_tree(df, ds.LINES_SCHEMA, plan=Plan(strategy=s), stop=StopRules(max_depth=4, min_weight=8)).table(spark).select("depth", "attr", F.round("z", 9).alias("z"), F.round("weight", 6).alias("weight")) for s in ("skip_flat", "sampled_ends"))
    df.unpersist()
    return one.exceptAll(two).union(two.exceptAll(one)).agg(F.count("*").cast("int").alias("different")).withColumn("grown", F.lit(two.count() > 1))


# --- features and scalar functions ------------------------------------------------------------------------------------

@query(f"WITH {LINES} SELECT tid, count(*) AS n_lines, max(chars) AS longest, round(sum(words), 4) AS words, round(max(v / chars), 4) AS vowels FROM f GROUP BY tid")
def doc_line_features(spark, sf_dir):
    rows = ds.line_features(load(spark, sf_dir, "documents", "doc_id", "text"), "doc_id", "text")
    return rows.groupBy(F.col("doc_id").alias("tid")).agg(F.count("*").alias("n_lines"), F.max("chars").alias("longest"), F.round(F.sum("words"), 4).alias("words"), F.max("vowels").alias("vowels"))


@query("SELECT CAST(date_diff('day', DATE '1992-01-01', CAST(l_shipdate AS DATE)) AS INTEGER) AS day, count(*) AS n FROM lineitem GROUP BY 1")
def ship_day_attribute(spark, sf_dir):
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("day")
    return load(spark, sf_dir, "lineitem", "l_shipdate").groupBy(day).agg(F.count("*").alias("n"))


@query(f"WITH {PARTS}, g AS (SELECT CAST(i AS INTEGER) AS i FROM generate_series(1, 10) t(i)) SELECT tid, i, round(coalesce(sum(p) FILTER (x <= 5 * i), 0), 6) AS cdf FROM pts, g WHERE attr = 0 GROUP BY tid, i")
def pdf_cdf_arrays(spark, sf_dir):
    """Running shares at ten places, by array functions."""
    at = F.transform(F.sequence(F.lit(1), F.lit(10)), lambda i: F.struct(i.alias("i"), F.round(pdfs.cdf_at("quantity", i * F.lit(5.0)), 6).alias("cdf")))
    return parts(spark, sf_dir).select("tid", F.inline(at))


@query(f"""WITH {PARTS}, k AS (SELECT tid, flag, count(*) / sum(count(*)) OVER (PARTITION BY tid) AS share FROM r GROUP BY tid, flag)
SELECT tid, flag, round(share / sum(share) OVER (PARTITION BY tid), 6) AS share FROM k WHERE share >= 0.3""")
def map_pdf_ops(spark, sf_dir):
    """Rare categories cut off and shares scaled up again, by map functions."""
    kept = F.map_filter("flags", lambda _, v: v >= 0.3)
    total = F.aggregate(F.map_values(kept), F.lit(0.0), lambda a, x: a + x)
    return parts(spark, sf_dir).select("tid", F.explode(F.transform_values(kept, lambda _, v: F.round(v / total, 6))).alias("flag", "share"))


@query("SELECT lang, round(avg(CASE WHEN trim(coalesce(text, '')) = '' OR length(text) < 60 THEN 1.0 ELSE 0.0 END), 6) AS missing FROM documents GROUP BY lang")
def missing_pdf_share(spark, sf_dir):
    """Share of documents too short for a distribution."""
    short = F.when((F.trim(F.coalesce("text", F.lit(""))) == "") | (F.length("text") < 60), 1.0).otherwise(0.0)
    return load(spark, sf_dir, "documents", "lang", "text").groupBy("lang").agg(F.round(F.avg(short), 6).alias("missing"))


@query("""SELECT user_id, CAST(start AS TIMESTAMP) AS start, count(*) AS n, round(avg(value), 4) AS mean FROM (
SELECT user_id, value, unnest([time_bucket(INTERVAL '12 hours', CAST(ts AS TIMESTAMP)), time_bucket(INTERVAL '12 hours', CAST(ts AS TIMESTAMP)) - INTERVAL '12 hours']) AS start FROM events) GROUP BY ALL""")
def windowed_pdf_sliding(spark, sf_dir):
    ev = load(spark, sf_dir, "events", "ts", "user_id", "value")
    w = ev.groupBy("user_id", F.window("ts", "1 day", "12 hours").alias("w")).agg(F.count("*").alias("n"), F.round(F.avg("value"), 4).alias("mean"))
    return w.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n", "mean")


# --- measures ------------------------------------------------------------------------------------------------------------

_MEAN_TREE = f"""{_PROBS}, mu AS (SELECT tid, round(sum(x * p) FILTER (attr = 4), 9) AS n, round(sum(x * p) FILTER (attr = 3), 9) AS v FROM pts GROUP BY tid),
each AS (SELECT d.doc_id AS tid, d.lang AS label, {_TOP} AS dist, CASE WHEN n <= 0.02 THEN 'en' WHEN v <= 0.4 THEN 'de' ELSE 'fr' END AS mean FROM pr JOIN mu USING (tid) JOIN documents d ON d.doc_id = tid),
z AS (SELECT tid, label, 'dist' AS method, (dist = label)::INT AS ok FROM each UNION ALL SELECT tid, label, 'mean', (mean = label)::INT FROM each)"""


def _both_ways(spark, sf_dir):
    """(tid, label, method, ok): documents classified as distributions, and as points at their means by the same tree."""
    docs = ds.documents_by_lines(spark, sf_dir)
    tree = small_tree()
    one = lambda df, m: predict(df, tree).select("tid", "label", F.lit(m).alias("method"), F.col("correct").cast("int").alias("ok"))
    return one(docs, "dist").union(one(prepared(docs, ds.LINES_SCHEMA, "mean"), "mean"))


@query(f"WITH {_MEAN_TREE} SELECT method, round(avg(ok), 6) AS accuracy, round(1 - avg(ok), 6) AS error_rate, count(*) AS tuples FROM z GROUP BY method")
def accuracy_mean_vs_dist(spark, sf_dir):
    both = _both_ways(spark, sf_dir).withColumn("correct", F.col("ok") == 1)
    out = [evaluate.accuracy(both.filter(F.col("method") == m)).withColumn("method", F.lit(m)) for m in ("dist", "mean")]
    return out[0].union(out[1]).select("method", F.round("accuracy", 6).alias("accuracy"), F.round("error_rate", 6).alias("error_rate"), "tuples")


@query(f"WITH {_MEAN_TREE}, acc AS (SELECT label, method, avg(ok) AS accuracy FROM z GROUP BY label, method) SELECT d.label, round(d.accuracy, 6) AS accuracy, round(m.accuracy, 6) AS baseline, round(d.accuracy - m.accuracy, 6) AS difference, d.accuracy < m.accuracy AS worse FROM acc d JOIN acc m ON d.label = m.label AND d.method = 'dist' AND m.method = 'mean'")
def accuracy_marks(spark, sf_dir):
    """Wins and losses against the baseline, by class."""
    results = _both_ways(spark, sf_dir).groupBy("label", "method").agg(F.avg("ok").alias("accuracy"))
    out = evaluate.compare_with_baseline(results, ["label"])
    return out.select("label", *[F.round(c, 6).alias(c) for c in ("accuracy", "baseline", "difference")], "worse")


@query(f"WITH {_MEAN_TREE} SELECT label, round(avg(ok), 6) AS recall, count(*) AS tuples FROM z WHERE method = 'dist' GROUP BY label")
def class_recalls(spark, sf_dir):
    both = _both_ways(spark, sf_dir).filter("method = 'dist'").withColumn("correct", F.col("ok") == 1)
    return evaluate.recalls(both).select("label", F.round("recall", 6).alias("recall"), "tuples")


_CV = f"""{_MEAN_TREE}, cv AS (SELECT method, CAST(floor({_U('tid', 'cv')} * 10) AS INTEGER) AS fold, avg(ok) AS accuracy FROM z GROUP BY ALL)"""


def _by_fold(spark, sf_dir):
    return _both_ways(spark, sf_dir).groupBy("method", fold_of("tid", salt="cv").alias("fold")).agg(F.avg("ok").alias("accuracy"))


@query(f"WITH {_CV} SELECT method, fold, round(accuracy, 6) AS accuracy FROM cv")
def cv_accuracy(spark, sf_dir):
    return _by_fold(spark, sf_dir).withColumn("accuracy", F.round("accuracy", 6))


@query(f"WITH {_CV} SELECT method, round(avg(accuracy), 6) AS mean, round(avg(accuracy) - 2.262 * stddev_samp(accuracy) / sqrt(10), 6) AS low, round(avg(accuracy) + 2.262 * stddev_samp(accuracy) / sqrt(10), 6) AS high, count(*) AS n FROM cv GROUP BY method")
def accuracy_ci(spark, sf_dir):
    """Mean accuracy over ten folds with its 95 % interval."""
    return evaluate.confidence_interval(_by_fold(spark, sf_dir), ["method"]).select("method", *[F.round(c, 6).alias(c) for c in ("mean", "low", "high")], "n")


@query(f"WITH {_CV} SELECT method, max(accuracy) AS best FROM (SELECT method, fold, round(accuracy, 6) AS accuracy FROM cv) GROUP BY method")
def best_case(spark, sf_dir):
    """The best setting of each method: here the fold stands for a setting."""
    return _by_fold(spark, sf_dir).groupBy("method").agg(F.round(F.max("accuracy"), 6).alias("best"))


_COSTS = f"costs AS ({_METHOD_SQL['cost_one_round']})"


@query(f"WITH {_COSTS} SELECT strategy, round(evaluations / (SELECT evaluations FROM costs WHERE strategy = 'exhaustive'), 6) AS share, round(1 - evaluations / (SELECT evaluations FROM costs WHERE strategy = 'exhaustive'), 6) AS pruned FROM costs")
def pruning_shares(spark, sf_dir):
    """What each strategy prunes of the exhaustive evaluations."""
    return evaluate.pruning_effectiveness(cost_one_round(spark, sf_dir)).select("strategy", F.round("share", 6).alias("share"), F.round("pruned", 6).alias("pruned"))


@query(f"WITH {_COSTS}, l AS (SELECT strategy, 'end' AS part, endpoint_scores AS n FROM costs UNION ALL SELECT strategy, 'bound', bound_scores FROM costs UNION ALL SELECT strategy, 'inner', interior_scores FROM costs) SELECT strategy, part, sum(n)::BIGINT AS n FROM l GROUP BY CUBE (strategy, part)")
def cost_cube(spark, sf_dir):
    costs = cost_one_round(spark, sf_dir).toDF("strategy", "end", "bound", "inner", "evaluations").drop("evaluations")
    return costs.unpivot("strategy", ["end", "bound", "inner"], "part", "n").cube("strategy", "part").agg(F.sum("n").alias("n"))


# --- other data ------------------------------------------------------------------------------------------------------------

SIZE = UncertainSchema(("size",))
_UNBOUNDED = f"""r AS (SELECT (max(p_size) - min(p_size)) * 0.1 / 4 AS sigma FROM part),
qs(i, q) AS (VALUES {', '.join(f'({i}, {q!r})' for i, q in enumerate(pdfs._normal_quantiles(20)))}),
s AS (SELECT 0 AS attr, round(p_size + sigma * q, 9) AS x, 0.05 AS m, p_type AS label, true AS is_end FROM part, r, qs)"""


def _sizes(spark, sf_dir, pdf):
    p = load(spark, sf_dir, "part", "p_partkey", "p_size", "p_type")
    at = p.crossJoin(F.broadcast(pdfs.attr_ranges(p, ["p_size"]).select("p_size_range")))
    return at.select(F.col("p_partkey").alias("tid"), F.col("p_type").alias("label"), F.lit(1.0).alias("w"), pdf.alias("size"))


@query(best_sql(_UNBOUNDED, TYPES))
def best_split_unbounded(spark, sf_dir):
    """Gaussians without bounds, as their equal-probability quantiles; percentiles of the classes stand for end-points."""
    df = _sizes(spark, sf_dir, pdfs.analytic_pdf("p_size", F.lit(0.1) * F.col("p_size_range"), "unbounded"))
    points = df.withColumn("size", pdfs.sampled("size", 20))
    points = points.withColumn("size", pdfs.from_points(F.transform("size.pts", lambda e: F.struct(F.round(e["x"], 9).alias("x"), e["p"].alias("p"), e["cdf"].alias("cdf")))))
    return best_split(points, SIZE, TYPES, strategy="bound_global", endpoints="percentile")[0].select("attr", "z", F.round("score", 6).alias("score"))


_QUANTISED = f"""g AS (SELECT p_size - 0.5 AS a, p_size + 0.5 AS b, p_type AS label FROM part), q AS (SELECT a AS x FROM g UNION SELECT b FROM g),
m AS (SELECT q.x, label, sum(least(greatest(x - a, 0), 1)) AS k, count(*) AS t FROM q, g GROUP BY ALL),
c AS (SELECT 0 AS attr, x, {', '.join(f"coalesce(sum(k) FILTER (label = '{c}'), 0) AS c{i}, coalesce(sum(t) FILTER (label = '{c}'), 0) AS t{i}" for i, c in enumerate(TYPES))}, max(x) OVER () AS x_last FROM m GROUP BY x)"""


@query(f"WITH {_QUANTISED}, sc AS (SELECT attr, x AS z, {score_sql(6)} AS score FROM c WHERE x < x_last) SELECT attr, z, round(score, 6) AS score FROM sc ORDER BY round(score, 9), attr, z LIMIT 1")
def best_split_quantised(spark, sf_dir):
    """Whole numbers as uniform distributions over one unit: end-points alone hold the best split."""
    df = _sizes(spark, sf_dir, pdfs.quantised_pdf("p_size", 1.0))
    return best_split(df, SIZE, TYPES, strategy="uniform_ends")[0].select("attr", "z", F.round("score", 6).alias("score"))


FLAGS = ["A", "N", "R"]
_ITEMS = """r AS (SELECT l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag AS label FROM lineitem),
s AS (SELECT 0 AS attr, l_quantity AS x, 1.0 AS m, label, true AS is_end FROM r UNION ALL SELECT 1, l_extendedprice, 1.0, label, true FROM r UNION ALL SELECT 2, l_discount, 1.0, label, true FROM r UNION ALL SELECT 3, l_tax, 1.0, label, true FROM r)"""


@query(best_sql(_ITEMS, FLAGS))
def best_split_items_points(spark, sf_dir):
    """Raw points at size: all line items, coarse intervals of points bounded as one."""
    li = load(spark, sf_dir, "lineitem", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag")
    df = li.select(F.col("l_returnflag").alias("label"), F.lit(1.0).alias("w"), *[pdfs.point_pdf(c).alias(a) for c, a in zip(("l_quantity", "l_extendedprice", "l_discount", "l_tax"), ATTRS, strict=True)])
    return best_split(df, ds.ITEMS_SCHEMA, FLAGS, strategy="sampled_ends", endpoint_frac=0.01)[0].select("attr", "z", F.round("score", 6).alias("score"))


# --- one split at a hundred points a distribution, by every strategy ------------------------------------------------------

BANDS = ["c0", "c1", "c2", "c3"]
_ORDERS = f"""o AS (SELECT o_totalprice::DOUBLE AS total, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::DOUBLE AS day FROM orders),
e AS (SELECT min(total) AS tl, max(total) - min(total) AS tr, min(day) AS dl, max(day) - min(day) AS dr FROM o),
b AS (SELECT total, day, tr, dr, (total - tl) / tr AS a1, (day - dl) / dr AS a2 FROM o, e),
lab AS (SELECT *, 'c' || ((least(floor(a1 * 2), 1) * 2 + least(floor(a2 * 1.3 * 2), 1) + (a1 > 0.75)::INT) % 4)::INT AS label FROM b),
g(i, t, p) AS (VALUES {', '.join(f'({i}, {t!r}, {p!r})' for i, (t, p, _) in enumerate(pdfs.grid_shares('gaussian', 100)))}),
s AS (SELECT 0 AS attr, total + (0.1 * tr) * t AS x, p AS m, label, i IN (0, 99) AS is_end FROM lab, g UNION ALL SELECT 1, day + (0.1 * dr) * t, p, label, i IN (0, 99) FROM lab, g)"""


def _orders_split(strategy):
    def run(spark, sf_dir):
        best = best_split(ds.priced_centres(spark, sf_dir), ds.PRICED_SCHEMA, BANDS, strategy=strategy, shapes=ds.priced_shapes(spark, sf_dir))[0]
        return best.select("attr", F.round("z", 6).alias("z"), F.round("score", 6).alias("score"))

    return run


for _s in ("exhaustive", "skip_flat", "bound_local", "bound_global", "sampled_ends"):
    QUERIES[f"split100_{_s}"] = _orders_split(_s)
    ORACLES[f"split100_{_s}"] = best_sql(_ORDERS, BANDS).replace("SELECT attr, z, round(score, 6)", "SELECT attr, round(z, 6) AS z, round(score, 6)")


@query(None)
def split100_mean(spark, sf_dir):
    """The baseline: the same orders at their means."""
    df = ds.priced_orders(spark, sf_dir).persist()
    best = best_split(prepared(df, ds.PRICED_SCHEMA, "mean"), ds.PRICED_SCHEMA, BANDS, strategy="exhaustive")[0]
    df.unpersist()
    return best.select("attr", F.round("z", 6).alias("z"), F.round("score", 6).alias("score"))


__all__ = ["ORACLES", "QUERIES", "LANGS", "_LINE_T"]
