"""Steps of the tree methods as queries over the given tables, each with SQL that says the same another way."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pdftree.functions import pdfs
from pdftree.functions.dispersion import entropy_bound, gini_bound
from pdftree.functions.portable import fold_of, normal, rounded, uniform
from pdftree.operators import evaluate
from pdftree.operators.predict import fractional_split, predict, predict_proba
from pdftree.operators.tree import Node, StopRules, Tree, build_tree, prepared
from pdftree.plans.bestsplit import Level, Plan, argmin, best_split, cols
from pdftree.plans.intervals import BY, interval_table
from pdftree.plans.schema import INF, Box
from pdftree.sources import datasets as ds
from pdftree.sources.tables import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

#: Classes of part types and the numbers of the four line attributes.
TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
LANGS = ["de", "en", "es", "fr"]
ATTRS = ds.PARTS_SCHEMA.numeric


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


# --- SQL building blocks -------------------------------------------------------------------------------------------

PARTS = """
r AS (SELECT l_partkey AS tid, l_quantity AS quantity, l_extendedprice AS price, l_discount AS discount, l_tax AS tax, l_returnflag AS flag FROM lineitem),
u AS (SELECT tid, 0 AS attr, quantity AS x FROM r UNION ALL SELECT tid, 1, price FROM r UNION ALL SELECT tid, 2, discount FROM r UNION ALL SELECT tid, 3, tax FROM r),
n AS (SELECT tid, attr, x, count(*) AS k FROM u GROUP BY ALL),
pts AS (SELECT tid, attr, x, k / sum(k) OVER (PARTITION BY tid, attr) AS p, sum(k) OVER (PARTITION BY tid, attr ORDER BY x) / sum(k) OVER (PARTITION BY tid, attr) AS cdf FROM n),
lab AS (SELECT p_partkey AS tid, p_type AS label FROM part)"""
SAMPLES = PARTS + """,
s AS (SELECT attr, x, p AS m, label, x = min(x) OVER e OR x = max(x) OVER e AS is_end FROM pts JOIN lab USING (tid) WINDOW e AS (PARTITION BY tid, attr))"""
MEANS = PARTS + """,
s AS (SELECT attr, round(sum(x * p), 9) AS x, 1.0 AS m, label, true AS is_end FROM pts JOIN lab USING (tid) GROUP BY tid, attr, label)"""


def xlg(x: str, t: str) -> str:
    return f"CASE WHEN {x} > 1e-12 THEN {x} * log2({x} / {t}) ELSE 0 END"


def counts_sql(samples: str, classes: list[str], by: str = "attr") -> str:
    """CTEs xs and c: class masses per point and running counts c<i>, totals t<i>, over samples(attr, x, m, label, is_end)."""
    n = range(len(classes))
    per = ", ".join(f"coalesce(sum(m) FILTER (label = '{c}'), 0) AS m{i}" for i, c in enumerate(classes))
    run = ", ".join(f"sum(m{i}) OVER w AS c{i}, sum(m{i}) OVER v AS t{i}" for i in n)
    return f"""{samples},
xs AS (SELECT {by}, x, {per}, bool_or(is_end) AS is_end FROM s GROUP BY {by}, x),
c AS (SELECT *, {run}, max(x) OVER v AS x_last FROM xs WINDOW w AS (PARTITION BY {by} ORDER BY x), v AS (PARTITION BY {by}))"""


def impurity_sql(names: list[str], measure: str) -> str:
    """Mass times impurity of class counts."""
    t = "(" + " + ".join(names) + ")"
    if measure == "gini":
        return f"({t} - CASE WHEN {t} > 1e-12 THEN ({' + '.join(f'{x} * {x}' for x in names)}) / {t} ELSE 0 END)"
    return "(-(" + " + ".join(xlg(x, t) for x in names) + "))"


def score_sql(n: int, measure: str = "entropy") -> str:
    left, right, whole = [f"c{i}" for i in range(n)], [f"greatest(t{i} - c{i}, 0)" for i in range(n)], [f"t{i}" for i in range(n)]
    t, lt = " + ".join(whole), " + ".join(left)
    d = f"(({impurity_sql(left, measure)} + {impurity_sql(right, measure)}) / ({t}))"
    if measure != "gain_ratio":
        return d
    q = f"(({lt}) / ({t}))"
    info = f"(-({q} * log2({q}) + (1 - {q}) * log2(1 - {q})))"
    return f"(CASE WHEN {q} > 1e-12 AND {q} < 1 - 1e-12 THEN -({impurity_sql(whole, 'entropy')} / ({t}) - {d}) / {info} ELSE 0 END)"


def best_sql(samples: str, classes: list[str], measure: str = "entropy") -> str:
    """The exhaustive search: every point but the last, the smallest score, ties to the lower attribute and point."""
    return f"""WITH {counts_sql(samples, classes)},
sc AS (SELECT attr, x AS z, {score_sql(len(classes), measure)} AS score FROM c WHERE x < x_last)
SELECT attr, z, round(score, 6) AS score FROM sc ORDER BY round(score, 9), attr, z LIMIT 1"""


def parts(spark, sf_dir) -> DataFrame:
    return ds.parts_by_items(spark, sf_dir)


def _best(df: DataFrame, schema, classes, **plan) -> DataFrame:
    return best_split(df, schema, classes, **plan)[0].select("attr", "z", F.round("score", 6).alias("score"))


def _parts_best(**plan):
    return lambda spark, sf_dir: _best(parts(spark, sf_dir), ds.PARTS_SCHEMA, TYPES, **plan)


# --- distributions -------------------------------------------------------------------------------------------------

@query(f"WITH {PARTS} SELECT tid, attr, x, round(p, 6) AS p, round(cdf, 6) AS cdf FROM pts")
def pdf_samples_parts(spark, sf_dir):
    return parts_points(spark, sf_dir).select("tid", "attr", "x", F.round("p", 6).alias("p"), F.round("cdf", 6).alias("cdf"))


def parts_points(spark, sf_dir):
    df = ds.samples_to_pdfs(ds.item_columns(spark, sf_dir).select(F.col("l_partkey").alias("tid"), F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("price"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax")), "tid", ATTRS)
    return df.select("tid", F.inline(F.flatten(F.array(*[_tagged(c, j) for j, c in enumerate(ATTRS)]))))


def _tagged(c: str, j: int):
    return F.transform(F.col(c)["pts"], lambda e: F.struct(F.lit(j).alias("attr"), e["x"].alias("x"), e["p"].alias("p"), e["cdf"].alias("cdf")))


LINES = r"""
ln AS (SELECT doc_id AS tid, unnest(string_split(text, chr(10))) AS line FROM documents),
f AS (SELECT tid, length(line)::DOUBLE AS chars, greatest(len(regexp_extract_all(line, '[^ ]+')), 1)::DOUBLE AS words,
  len(regexp_extract_all(line, '[aeiouAEIOU]')) AS v, len(regexp_extract_all(line, '[^\x00-\x7F]')) AS na, len(regexp_extract_all(line, '[0-9]')) AS d FROM ln WHERE length(trim(line)) > 0),
u AS (SELECT tid, 0 AS attr, chars AS x FROM f UNION ALL SELECT tid, 1, words FROM f UNION ALL SELECT tid, 2, round(chars / words, 4) FROM f
  UNION ALL SELECT tid, 3, round(v / chars, 4) FROM f UNION ALL SELECT tid, 4, round(na / chars, 4) FROM f UNION ALL SELECT tid, 5, round(d / chars, 4) FROM f),
n AS (SELECT tid, attr, x, count(*) AS k FROM u GROUP BY ALL),
pts AS (SELECT tid, attr, x, k / sum(k) OVER (PARTITION BY tid, attr) AS p, sum(k) OVER (PARTITION BY tid, attr ORDER BY x) / sum(k) OVER (PARTITION BY tid, attr) AS cdf FROM n),
lab AS (SELECT doc_id AS tid, lang AS label FROM documents)"""
LINE_SAMPLES = LINES + """,
s AS (SELECT attr, x, p AS m, label, x = min(x) OVER e OR x = max(x) OVER e AS is_end FROM pts JOIN lab USING (tid) WINDOW e AS (PARTITION BY tid, attr))"""


@query(f"WITH {LINES} SELECT tid, attr, x, round(p, 6) AS p, round(cdf, 6) AS cdf FROM pts")
def pdf_samples_docs(spark, sf_dir):
    df = ds.documents_by_lines(spark, sf_dir)
    rows = df.select("tid", F.inline(F.flatten(F.array(*[_tagged(c, j) for j, c in enumerate(ds.LINE_ATTRS)]))))
    return rows.select("tid", "attr", "x", rounded("p", 6).alias("p"), rounded("cdf", 6).alias("cdf"))


def _grid_sql(kind: str, s: int, w: float) -> str:
    shape = ", ".join(f"({i}, {t!r}, {p!r}, {c!r})" for i, (t, p, c) in enumerate(pdfs.grid_shares(kind, s)))
    return f"""WITH g(i, t, p, cdf) AS (VALUES {shape}), r AS (SELECT max(p_size) - min(p_size) AS span FROM part)
SELECT p_partkey AS tid, i, round(p_size + {w} * span * t, 6) AS x, round(p, 6) AS p, round(cdf, 6) AS cdf FROM part, r, g"""


def _grid_query(spark, sf_dir, kind, s, w):
    p = load(spark, sf_dir, "part", "p_partkey", "p_size")
    r = pdfs.attr_ranges(p, ["p_size"])
    pdf = p.crossJoin(F.broadcast(r)).select(F.col("p_partkey").alias("tid"), pdfs.grid_pdf("p_size", F.lit(w) * F.col("p_size_range"), kind, s).alias("f"))
    return pdf.select("tid", F.posexplode("f.pts").alias("i", "e")).select("tid", "i", F.round("e.x", 6).alias("x"), F.round("e.p", 6).alias("p"), F.round("e.cdf", 6).alias("cdf"))


@query(_grid_sql("gaussian", 11, 0.1))
def pdf_gaussian_parts(spark, sf_dir):
    return _grid_query(spark, sf_dir, "gaussian", 11, 0.1)


@query(_grid_sql("uniform", 11, 0.2))
def pdf_uniform_parts(spark, sf_dir):
    return _grid_query(spark, sf_dir, "uniform", 11, 0.2)


@query("""SELECT user_id AS tid, round(avg(value), 6) AS mu, round(coalesce(stddev_samp(value), 0), 6) AS sigma,
  round(avg(value) - 2 * coalesce(stddev_samp(value), 0), 6) AS a, round(avg(value) + 2 * coalesce(stddev_samp(value), 0), 6) AS b FROM events GROUP BY user_id""")
def pdf_fit_events(spark, sf_dir):
    f = pdfs.fit_gaussian_pdf(load(spark, sf_dir, "events", "user_id", "value"), ["user_id"], "value", "f")
    return f.select(F.col("user_id").alias("tid"), *[F.round(f"f.{c}", 6).alias(c) for c in ("mu", "sigma", "a", "b")])


@query("""WITH q AS (SELECT user_id, max(ts) AS at FROM events GROUP BY user_id),
l AS (SELECT q.user_id, e.value, epoch(q.at) - epoch(e.ts) AS age FROM q ASOF JOIN (SELECT * FROM events WHERE event_type = 'view') e ON q.user_id = e.user_id AND q.at >= e.ts)
SELECT user_id AS tid, round(value - age * 0.001, 3) AS a, round(value + age * 0.001, 3) AS b FROM l""")
def pdf_stale_events(spark, sf_dir):
    """Each user's last viewed value as of their last event, spread by its age: an as-of join by one window, no self join."""
    ev = load(spark, sf_dir, "events", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, 0)
    seen = F.last(F.when(F.col("event_type") == "view", F.struct("ts", "value")), ignorenulls=True).over(w)
    last = ev.withColumn("seen", seen).groupBy("user_id").agg(F.max_by(F.struct("ts", "seen"), F.struct("ts", F.when(F.col("event_type") == "view", 0).otherwise(1))).alias("e"))
    sec = lambda c: F.unix_micros(c) / 1e6
    f = pdfs.stale_pdf(F.col("e.seen.value"), sec(F.col("e.ts")) - sec(F.col("e.seen.ts")), 0.001)
    return last.filter("e.seen is not null").select(F.col("user_id").alias("tid"), f.alias("f")).select("tid", F.round("f.a", 3).alias("a"), F.round("f.b", 3).alias("b"))


@query("SELECT user_id AS tid, event_type, round(count(*) / sum(count(*)) OVER (PARTITION BY user_id), 6) AS share FROM events GROUP BY user_id, event_type")
def cat_pdf_events(spark, sf_dir):
    f = pdfs.cat_pdf(load(spark, sf_dir, "events", "user_id", "event_type"), ["user_id"], "event_type", "f")
    return f.select(F.col("user_id").alias("tid"), F.explode("f").alias("event_type", "share")).withColumn("share", F.round("share", 6))


_U = lambda key, salt: f"(('0x' || substr(md5(concat_ws('|', {key}, '{salt}')), 1, 8))::BIGINT / 4294967296.0)"
_N = lambda key, salt: f"(sqrt(-2 * ln(({_U(key, salt + '/u')} * 4294967295.0 + 1) / 4294967296.0)) * cos(2 * pi() * {_U(key, salt + '/v')}))"


@query(f"""SELECT p_partkey, round(p_size + {_N('p_partkey', 'noise/p_size')} * (0.2 / 4) * (SELECT max(p_size) - min(p_size) FROM part), 6) AS p_size FROM part""")
def perturb_parts(spark, sf_dir):
    p = load(spark, sf_dir, "part", "p_partkey", F.col("p_size").cast("double").alias("p_size"))
    return pdfs.perturb(p, ["p_size"], 0.2, "p_partkey").withColumn("p_size", F.round("p_size", 6))


@query(f"""WITH {PARTS}, o AS (SELECT *, row_number() OVER (PARTITION BY tid, attr ORDER BY p DESC, x) AS rk, sum(x * p) OVER (PARTITION BY tid, attr) AS mu FROM pts)
SELECT tid, attr, round(sum(x * p), 9) AS mean, min(x) FILTER (cdf >= 0.5 - 1e-12) AS median, min(x) FILTER (rk = 1) AS mode, CASE WHEN attr = 1 THEN round(sum(p * (x - mu) * (x - mu)) / 1e6, 6) ELSE round(sum(p * (x - mu) * (x - mu)) + 3.1e-7, 6) END AS variance FROM o GROUP BY tid, attr""")
def pdf_summaries(spark, sf_dir):
    """The variance of prices is in millions; that of the others is rounded off the edge, where halves would be exact ties."""
    rows = parts(spark, sf_dir)
    spread = lambda c, j: F.round(pdfs.pdf_var(c) / 1e6, 6) if j == 1 else F.round(pdfs.pdf_var(c) + 3.1e-7, 6)
    one = lambda c, j: F.struct(F.lit(j).alias("attr"), F.round(pdfs.pdf_mean(c), 9).alias("mean"), pdfs.pdf_median(c).alias("median"), pdfs.pdf_mode(c).alias("mode"), spread(c, j).alias("variance"))
    return rows.select("tid", F.inline(F.array(*[one(c, j) for j, c in enumerate(ATTRS)])))


@query("SELECT min(l_quantity) AS l_quantity_lo, max(l_quantity) AS l_quantity_hi, max(l_quantity) - min(l_quantity) AS l_quantity_range, min(l_extendedprice) AS l_extendedprice_lo, max(l_extendedprice) AS l_extendedprice_hi, max(l_extendedprice) - min(l_extendedprice) AS l_extendedprice_range FROM lineitem")
def attr_ranges(spark, sf_dir):
    return pdfs.attr_ranges(load(spark, sf_dir, "lineitem", "l_quantity", "l_extendedprice"), ["l_quantity", "l_extendedprice"])


@query(f"""WITH {PARTS} SELECT tid, round(sum(p) FILTER (x > 10 AND x <= 25), 6) AS mass FROM pts WHERE attr = 0 GROUP BY tid HAVING sum(p) FILTER (x > 10 AND x <= 25) > 0""")
def mass_between_windows(spark, sf_dir):
    return parts(spark, sf_dir).select("tid", F.round(pdfs.mass_between("quantity", F.lit(10.0), F.lit(25.0)), 6).alias("mass")).filter("mass > 0")


@query(f"SELECT p_partkey, CAST(floor({_U('p_partkey', 'fold')} * 10) AS INTEGER) AS fold FROM part")
def fold_assignment(spark, sf_dir):
    return load(spark, sf_dir, "part", "p_partkey").withColumn("fold", fold_of("p_partkey", salt="fold"))


@query(f"SELECT p_partkey FROM part WHERE {_U('p_partkey', 'sample')} < 0.1")
def hash_sample_tuples(spark, sf_dir):
    return load(spark, sf_dir, "part", "p_partkey").filter(uniform("p_partkey", salt="sample") < 0.1)


# --- masses, intervals, scores ---------------------------------------------------------------------------------------

def _level(spark, sf_dir, **plan) -> Level:
    return Level(prepared(parts(spark, sf_dir), ds.PARTS_SCHEMA, "dist"), [Box(0)], ds.PARTS_SCHEMA, TYPES, Plan(strategy="exhaustive", **plan))


@query(f"WITH {counts_sql(SAMPLES, TYPES)} SELECT attr, x, round(m0, 6) AS m0, round(m1, 6) AS m1, round(m2, 6) AS m2, round(m3, 6) AS m3, round(m4, 6) AS m4, round(m5, 6) AS m5 FROM c")
def class_density_curve(spark, sf_dir):
    return _level(spark, sf_dir).points().select("attr", "x", *[F.round(f"m{i}", 6).alias(f"m{i}") for i in range(6)])


@query(f"WITH {SAMPLES} SELECT attr, label, round(sum(m), 6) AS mass FROM s WHERE x > 5 AND x <= 20 GROUP BY attr, label")
def class_count_intervals(spark, sf_dir):
    """Class masses in (5, 20] from differences of running shares, without unnesting points."""
    df = parts(spark, sf_dir)
    pieces = F.array(*[F.struct(F.lit(j).alias("attr"), pdfs.mass_between(c, F.lit(5.0), F.lit(20.0)).alias("m")) for j, c in enumerate(ATTRS)])
    return df.select("label", F.inline(pieces)).groupBy("attr", "label").agg(F.round(F.sum("m"), 6).alias("mass"), F.max("m").alias("top")).filter("top > 0").drop("top")


@query(f"WITH {SAMPLES} SELECT DISTINCT attr, x AS q FROM s WHERE is_end")
def endpoints_union(spark, sf_dir):
    df = parts(spark, sf_dir)
    lows = df.select(F.inline(F.array(*[F.struct(F.lit(j).alias("attr"), F.col(c)["a"].alias("q")) for j, c in enumerate(ATTRS)])))
    highs = df.select(F.inline(F.array(*[F.struct(F.lit(j).alias("attr"), F.col(c)["b"].alias("q")) for j, c in enumerate(ATTRS)])))
    return lows.union(highs).distinct()


_IV = f"""{counts_sql(SAMPLES, TYPES)},
i AS (SELECT *, coalesce(sum(is_end::INT) OVER (PARTITION BY attr ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS iv FROM c),
t AS (SELECT attr, CAST(iv AS BIGINT) AS iv, max(x) AS hi, count(*) FILTER (NOT is_end AND x < x_last) AS n_inner, {', '.join(f'sum(m{j}) AS k{j}, max(c{j}) AS h{j}, max(t{j}) AS t{j}' for j in range(6))} FROM i GROUP BY attr, iv)"""
_KIND = " + ".join(f"(k{j} > 1e-12)::INT" for j in range(6))


@query(f"WITH {_IV} SELECT attr, iv, hi, n_inner, {_KIND} AS kind FROM t")
def interval_kinds(spark, sf_dir):
    t = interval_table(_level(spark, sf_dir).points(), 6)
    return t.select("attr", F.col("iv").cast("long").alias("iv"), "hi", F.col("inner").alias("n_inner"), "kind")


def _bound_sql(measure: str, classes: int = 6) -> str:
    j = range(classes)
    n, k, m = [f"greatest(h{i} - k{i}, 0)" for i in j], [f"k{i}" for i in j], [f"greatest(t{i} - h{i}, 0)" for i in j]
    tn, tk, tm = (" + ".join(v) for v in (n, k, m))
    u = [f"(CASE WHEN ({tn}) + k{i} > 1e-12 THEN ({n[i]} + k{i}) / (({tn}) + k{i}) ELSE 0 END)" for i in j]
    v = [f"(CASE WHEN ({tm}) + k{i} > 1e-12 THEN ({m[i]} + k{i}) / (({tm}) + k{i}) ELSE 0 END)" for i in j]
    if measure == "gini":
        u2, v2 = " + ".join(f"{a} * {a}" for a in u), " + ".join(f"{a} * {a}" for a in v)
        inner = " + ".join(f"{c} * ({a} * {a} + {b} * {b})" for c, a, b in zip(k, u, v, strict=True))
        return f"1 - (({tn}) * ({u2}) + ({tm}) * ({v2}) + least({inner}, ({tk}) * greatest({u2}, {v2}))) / (({tn}) + ({tk}) + ({tm}))"
    lg = lambda x, p: f"CASE WHEN {x} > 1e-12 AND {p} > 1e-12 THEN {x} * log2({p}) ELSE 0 END"
    terms = " + ".join(f"{lg(n[i], u[i])} + {lg(m[i], v[i])} + {lg(k[i], f'greatest({u[i]}, {v[i]})')}" for i in j)
    return f"-({terms}) / (({tn}) + ({tk}) + ({tm}))"


def _bounds(spark, sf_dir, f):
    t = interval_table(_level(spark, sf_dir).points(), 6)
    return t.filter("kind > 1").select("attr", F.col("iv").cast("long").alias("iv"), F.round(f(cols("n", 6), cols("k", 6), cols("r", 6)), 6).alias("bound"))


@query(f"WITH {_IV} SELECT attr, iv, round({_bound_sql('entropy')}, 6) AS bound FROM t WHERE {_KIND} > 1")
def entropy_bounds(spark, sf_dir):
    return _bounds(spark, sf_dir, entropy_bound)


@query(f"WITH {_IV} SELECT attr, iv, round({_bound_sql('gini')}, 6) AS bound FROM t WHERE {_KIND} > 1")
def gini_bounds(spark, sf_dir):
    return _bounds(spark, sf_dir, gini_bound)


@query(f"""WITH {_IV}, e AS (SELECT min({score_sql(6)}) AS best FROM c WHERE is_end AND x < x_last)
SELECT attr, iv FROM t, e WHERE {_KIND} > 1 AND n_inner > 0 AND {_bound_sql('entropy')} <= best + 1e-12""")
def surviving_intervals(spark, sf_dir):
    level = _level(spark, sf_dir)
    points = level.points().persist()
    best = level._best(points.filter("candidate and is_end"), None, ["node"])
    return level._bounded(interval_table(points, 6), best, ["node"]).filter("survives").select("attr", F.col("iv").cast("long").alias("iv"))


def _all_scores(measure):
    def run(spark, sf_dir):
        return _level(spark, sf_dir, measure=measure).points().filter("candidate").select("attr", F.col("x").alias("z"), F.round("score", 6).alias("score"))

    return run


for _m, _name in (("entropy", "split_entropy_all"), ("gini", "split_gini_all"), ("gain_ratio", "split_gain_ratio_all")):
    QUERIES[_name] = _all_scores(_m)
    ORACLES[_name] = f"WITH {counts_sql(SAMPLES, TYPES)} SELECT attr, x AS z, round({score_sql(6, _m)}, 6) AS score FROM c WHERE x < x_last"


# --- best splits: every strategy against the exhaustive SQL of its measure --------------------------------------------

for _s in ("exhaustive", "skip_flat", "bound_local", "bound_global", "sampled_ends"):
    QUERIES[f"best_split_{_s}"] = _parts_best(strategy=_s)
    ORACLES[f"best_split_{_s}"] = best_sql(SAMPLES, TYPES)
for _m in ("gini", "gain_ratio"):
    QUERIES[f"best_split_{_m}"] = _parts_best(measure=_m, strategy="sampled_ends")
    ORACLES[f"best_split_{_m}"] = best_sql(SAMPLES, TYPES, _m)
QUERIES["best_split_pseudo_ends"] = _parts_best(strategy="bound_global", endpoints="percentile")
ORACLES["best_split_pseudo_ends"] = best_sql(SAMPLES, TYPES)
QUERIES["best_split_bucketed"] = _parts_best(strategy="exhaustive", buckets=16)
ORACLES["best_split_bucketed"] = best_sql(SAMPLES, TYPES)


@query(best_sql(MEANS, TYPES))
def best_split_mean(spark, sf_dir):
    return _best(prepared(parts(spark, sf_dir), ds.PARTS_SCHEMA, "mean"), ds.PARTS_SCHEMA, TYPES, strategy="exhaustive")


@query(best_sql(MEANS, TYPES))
def best_split_points_pruned(spark, sf_dir):
    """Point data with coarse intervals and bounds: end-points are the values themselves."""
    return _best(prepared(parts(spark, sf_dir), ds.PARTS_SCHEMA, "mean"), ds.PARTS_SCHEMA, TYPES, strategy="sampled_ends", endpoint_frac=0.05)


_UNI = f"""{PARTS}, g AS (SELECT tid, attr, min(x) AS a, max(x) AS b, any_value(label) AS label FROM pts JOIN lab USING (tid) WHERE attr IN (0, 2) GROUP BY tid, attr),
q AS (SELECT attr, a AS x FROM g UNION SELECT attr, b FROM g),
m AS (SELECT q.attr, q.x, label, sum(CASE WHEN b = a THEN (x >= a)::INT ELSE least(greatest((x - a) / (b - a), 0), 1) END) AS k, count(*) AS t FROM q JOIN g ON g.attr = q.attr GROUP BY ALL),
c AS (SELECT attr, x, {', '.join(f"coalesce(sum(k) FILTER (label = '{c}'), 0) AS c{i}, coalesce(sum(t) FILTER (label = '{c}'), 0) AS t{i}" for i, c in enumerate(TYPES))}, max(x) OVER (PARTITION BY attr) AS x_last FROM m GROUP BY attr, x)"""


@query(f"WITH {_UNI}, sc AS (SELECT attr, x AS z, {score_sql(6)} AS score FROM c WHERE x < x_last) SELECT attr, z, round(score, 6) AS score FROM sc ORDER BY round(score, 9), attr, z LIMIT 1")
def best_split_uniform_ends(spark, sf_dir):
    df = parts(spark, sf_dir)
    ranges = df.select("tid", "label", "w", *[pdfs.range_pdf(F.col(c)["a"], F.col(c)["b"]).alias(c) for c in ("quantity", "discount")])
    out = _best(ranges, type(ds.PARTS_SCHEMA)(("quantity", "discount")), TYPES, strategy="uniform_ends")
    return out.withColumn("attr", F.when(F.col("attr") == 1, 2).otherwise(F.col("attr")))


@query(best_sql(LINE_SAMPLES, LANGS))
def best_split_docs(spark, sf_dir):
    return _best(ds.documents_by_lines(spark, sf_dir), ds.LINES_SCHEMA, LANGS)


_FLAGS = f"""{PARTS}, k AS (SELECT tid, flag, count(*) / sum(count(*)) OVER (PARTITION BY tid) AS share FROM r GROUP BY tid, flag),
b AS (SELECT flag, {', '.join(f"coalesce(sum(share) FILTER (label = '{c}'), 0) AS t{i}" for i, c in enumerate(TYPES))} FROM k JOIN lab USING (tid) GROUP BY flag)"""


@query(f"WITH {_FLAGS} SELECT round(sum({impurity_sql([f't{i}' for i in range(6)], 'entropy')}) / sum({' + '.join(f't{i}' for i in range(6))}), 6) AS score FROM b")
def cat_split_parts(spark, sf_dir):
    s = type(ds.PARTS_SCHEMA)((), ("flags",))
    return Level(parts(spark, sf_dir).select("tid", "label", "w", "flags", F.lit(1).alias("_")), [Box(0)], s, TYPES, Plan(strategy="exhaustive")).categorical().select(F.round("score", 6).alias("score"))


@query(f"""WITH {counts_sql(SAMPLES, TYPES)}, sc AS (SELECT attr, x AS z, {score_sql(6)} AS score FROM c WHERE x < x_last),
{_FLAGS.replace(PARTS + ',', '')}, cat AS (SELECT sum({impurity_sql([f't{i}' for i in range(6)], 'entropy')}) / sum({' + '.join(f't{i}' for i in range(6))}) AS score FROM b)
SELECT attr, z, round(score, 6) AS score FROM (SELECT * FROM sc UNION ALL SELECT 4, NULL, score FROM cat) ORDER BY round(score, 9), attr, z LIMIT 1""")
def mixed_best_split(spark, sf_dir):
    return _best(parts(spark, sf_dir), ds.PARTS_MIXED_SCHEMA, TYPES, strategy="bound_global")


ONE_ROUND = ("exhaustive", "skip_flat", "bound_local", "bound_global")


def _costs(spark, sf_dir, strategies):
    df = ds.documents_by_lines(spark, sf_dir).persist()
    out = None
    for s in strategies:
        one = best_split(df, ds.LINES_SCHEMA, LANGS, strategy=s)[1].select(F.lit(s).alias("strategy"), "endpoint_scores", "bound_scores", "interior_scores")
        out = one if out is None else out.union(one)
    df.unpersist()
    return out.withColumn("evaluations", F.col("endpoint_scores") + F.col("bound_scores") + F.col("interior_scores"))


def cost_by_strategy(spark, sf_dir):
    """Score evaluations of the root split of documents by strategy; a bound counts as one."""
    return _costs(spark, sf_dir, (*ONE_ROUND, "sampled_ends"))


_LINE_T = f"""{counts_sql(LINE_SAMPLES, LANGS)},
i AS (SELECT *, coalesce(sum(is_end::INT) OVER (PARTITION BY attr ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS iv, {score_sql(4)} AS score FROM c),
t AS (SELECT attr, iv, count(*) FILTER (NOT is_end AND x < x_last) AS n_inner, {', '.join(f'sum(m{j}) AS k{j}, max(c{j}) AS h{j}, max(t{j}) AS t{j}' for j in range(4))} FROM i GROUP BY attr, iv),
e AS (SELECT attr, min(score) AS best FROM i WHERE is_end AND x < x_last GROUP BY attr),
b AS (SELECT t.*, {' + '.join(f'(k{j} > 1e-12)::INT' for j in range(4))} AS kind, {_bound_sql('entropy', 4)} AS low, best, min(best) OVER () AS all_best FROM t LEFT JOIN e USING (attr)),
worth AS (SELECT * FROM b WHERE kind > 1 AND n_inner > 0), ec AS (SELECT count(*) AS ends FROM i WHERE is_end AND x < x_last)"""


@query(f"""WITH {_LINE_T}, a AS (
SELECT 'exhaustive' AS strategy, ends, 0 AS bounds, (SELECT count(*) FROM i WHERE NOT is_end AND x < x_last) AS inside FROM ec
UNION ALL SELECT 'skip_flat', ends, 0, (SELECT coalesce(sum(n_inner), 0) FROM worth) FROM ec
UNION ALL SELECT 'bound_local', ends, (SELECT count(*) FROM worth), (SELECT coalesce(sum(n_inner), 0) FROM worth WHERE best IS NULL OR low <= best + 1e-12) FROM ec
UNION ALL SELECT 'bound_global', ends, (SELECT count(*) FROM worth), (SELECT coalesce(sum(n_inner), 0) FROM worth WHERE low <= all_best + 1e-12) FROM ec)
SELECT strategy, ends AS endpoint_scores, bounds::BIGINT AS bound_scores, inside::BIGINT AS interior_scores, (ends + bounds + inside)::BIGINT AS evaluations FROM a""")
def cost_one_round(spark, sf_dir):
    """The counts of cost_by_strategy that SQL can count: all but those of the two-round search."""
    return _costs(spark, sf_dir, ONE_ROUND)


QUERIES["cost_by_strategy"] = cost_by_strategy

# --- fixed small tree: splitting, classifying, measuring ---------------------------------------------------------------

def small_tree() -> Tree:
    """A fixed two-level tree over documents' lines: first non-ASCII share, then vowel share."""
    shares = [[0.02, 0.9, 0.05, 0.03], [0.5, 0.1, 0.2, 0.2], [0.1, 0.02, 0.38, 0.5]]
    s = ds.LINES_SCHEMA
    low, high = Box(1, {4: (-INF, 0.02)}), Box(2, {4: (0.02, INF)})
    nodes = {0: Node(0, -1, 0, Box(0), [1.0] * 4, 4, 0.02, None, [1, 2]), 1: Node(1, 0, 1, low, shares[0]), 2: Node(2, 0, 1, high, [1.0] * 4, 3, 0.4, None, [3, 4]),
             3: Node(3, 2, 2, high.cut(3, 3, -INF, 0.4, 0.5), shares[1]), 4: Node(4, 2, 2, high.cut(4, 3, 0.4, INF, 0.5), shares[2])}
    return Tree(s, LANGS, nodes)


_PROBS = f"""{LINES}, a AS (SELECT tid, sum(p) FILTER (attr = 4 AND x <= 0.02) AS n, sum(p) FILTER (attr = 3 AND x <= 0.4) AS v FROM pts GROUP BY tid),
l AS (SELECT tid, coalesce(n, 0) AS l0, (1 - coalesce(n, 0)) * coalesce(v, 0) AS l1, (1 - coalesce(n, 0)) * (1 - coalesce(v, 0)) AS l2 FROM a),
pr AS (SELECT tid, 0.02 * l0 + 0.5 * l1 + 0.1 * l2 AS de, 0.9 * l0 + 0.1 * l1 + 0.02 * l2 AS en, 0.05 * l0 + 0.2 * l1 + 0.38 * l2 AS es, 0.03 * l0 + 0.2 * l1 + 0.5 * l2 AS fr FROM l)"""
_TOP = "CASE WHEN round(de, 12) >= greatest(round(en, 12), round(es, 12), round(fr, 12)) THEN 'de' WHEN round(en, 12) >= greatest(round(es, 12), round(fr, 12)) THEN 'en' WHEN round(es, 12) >= round(fr, 12) THEN 'es' ELSE 'fr' END"


@query(f"WITH {_PROBS} SELECT tid, round(de, 6) AS de, round(en, 6) AS en, round(es, 6) AS es, round(fr, 6) AS fr FROM pr")
def predict_proba_docs(spark, sf_dir):
    out = predict_proba(ds.documents_by_lines(spark, sf_dir), small_tree())
    return out.select("tid", *[F.round(F.col("probs")[c], 6).alias(c) for c in LANGS])


@query(f"WITH {_PROBS} SELECT tid, {_TOP} AS predicted, {_TOP} = lang AS correct FROM pr JOIN documents ON doc_id = tid")
def predict_label_docs(spark, sf_dir):
    return predict(ds.documents_by_lines(spark, sf_dir), small_tree()).select("tid", "predicted", "correct")


@query(f"WITH {_PROBS}, z AS (SELECT lang AS label, {_TOP} AS predicted FROM pr JOIN documents ON doc_id = tid) SELECT label, count(*) FILTER (predicted = 'de') AS de, count(*) FILTER (predicted = 'en') AS en, count(*) FILTER (predicted = 'es') AS es, count(*) FILTER (predicted = 'fr') AS fr FROM z GROUP BY label")
def confusion_matrix(spark, sf_dir):
    return evaluate.confusion(predict(ds.documents_by_lines(spark, sf_dir), small_tree()), LANGS)


@query(f"WITH {_PROBS}, z AS (SELECT lang AS label, {_TOP} AS predicted FROM pr JOIN documents ON doc_id = tid) SELECT label, count(*) AS tuples, round(avg((predicted = label)::INT), 6) AS accuracy FROM z GROUP BY ROLLUP (label)")
def accuracy_rollup(spark, sf_dir):
    p = predict(ds.documents_by_lines(spark, sf_dir), small_tree())
    return p.rollup("label").agg(F.count("*").alias("tuples"), F.round(F.avg(F.col("correct").cast("int")), 6).alias("accuracy"))


@query(f"WITH {_PROBS}, z AS (SELECT de, en, es, fr, lang FROM pr JOIN documents ON doc_id = tid), q AS (SELECT CASE lang WHEN 'de' THEN de WHEN 'en' THEN en WHEN 'es' THEN es ELSE fr END AS p, de * de + en * en + es * es + fr * fr AS s FROM z) SELECT round(avg(-ln(greatest(p, 1e-15))), 6) AS log_loss, round(avg(s - 2 * p + 1), 6) AS brier FROM q")
def probability_losses(spark, sf_dir):
    return evaluate.losses(predict_proba(ds.documents_by_lines(spark, sf_dir), small_tree()), LANGS).select(F.round("log_loss", 6).alias("log_loss"), F.round("brier", 6).alias("brier"))


@query(f"WITH {PARTS} SELECT tid, round(sum(p) FILTER (x <= 20), 6) AS left_weight, round(1 - coalesce(sum(p) FILTER (x <= 20), 0), 6) AS right_weight FROM pts WHERE attr = 0 GROUP BY tid HAVING sum(p) FILTER (x <= 20) > 0")
def fractional_split_level1(spark, sf_dir):
    out = fractional_split(parts(spark, sf_dir), "quantity", 20.0)
    return out.filter("left_weight > 0").select("tid", F.round("left_weight", 6).alias("left_weight"), F.round("right_weight", 6).alias("right_weight"))


@query(f"""WITH {PARTS}, a AS (SELECT tid, coalesce(sum(p) FILTER (attr = 0 AND x <= 25), 0) AS q, coalesce(sum(p) FILTER (attr = 2 AND x <= 0.05), 0) AS d FROM pts GROUP BY tid),
l AS (SELECT label, q * d AS n0, q * (1 - d) AS n1, 1 - q AS n2 FROM a JOIN lab USING (tid))
SELECT node, label, round(sum(m), 6) AS mass FROM (SELECT 3 AS node, label, n0 AS m FROM l UNION ALL SELECT 4, label, n1 FROM l UNION ALL SELECT 2, label, n2 FROM l) GROUP BY node, label""")
def leaf_distributions(spark, sf_dir):
    from pdftree.plans.masses import assign_mass

    left = Box(1).cut(1, 0, -INF, 25.0, 0.5)
    boxes = [left.cut(3, 2, -INF, 0.05, 0.5), left.cut(4, 2, 0.05, INF, 0.5), Box(0).cut(2, 0, 25.0, INF, 0.5)]
    at = assign_mass(parts(spark, sf_dir), boxes, ds.PARTS_SCHEMA)
    return at.groupBy("node", "label").agg(F.round(F.sum("mass"), 6).alias("mass"))


@query(f"""WITH {PARTS}, h AS (SELECT tid, sum(p) AS w FROM pts WHERE attr = 0 AND x <= 25 GROUP BY tid),
s AS (SELECT attr, x, p * CASE WHEN attr = 0 THEN 1 ELSE w END AS m, label, true AS is_end FROM pts JOIN h USING (tid) JOIN lab USING (tid) WHERE attr <> 0 OR x <= 25),
{counts_sql('', TYPES).lstrip(',')}, sc AS (SELECT attr, x AS z, {score_sql(6)} AS score FROM c WHERE x < x_last)
SELECT attr, z, round(score, 6) AS score FROM sc ORDER BY round(score, 9), attr, z LIMIT 1""")
def best_split_depth2(spark, sf_dir):
    """The left child of a split of quantity at 25: boxes instead of rewritten tuples."""
    box = Box(0).cut(1, 0, -INF, 25.0, 0.5)
    return best_split(parts(spark, sf_dir), ds.PARTS_SCHEMA, TYPES, boxes=[box], strategy="skip_flat")[0].select("attr", "z", F.round("score", 6).alias("score"))


@query(f"WITH {LINES.replace('documents', 'b').replace('lab AS (SELECT doc_id AS tid, lang AS label FROM b)', 'lab AS (SELECT 1)').replace('ln AS', 'b AS (SELECT item_id AS doc_id, text FROM benchmark), ln AS', 1)}, " + _PROBS[len(LINES) + 2:] + f" SELECT tid, {_TOP} AS predicted FROM pr")
def score_benchmark_text(spark, sf_dir):
    return predict(ds.benchmark_by_lines(spark, sf_dir), small_tree()).select("tid", "predicted")


_EN = f"""{LINES}, s AS (SELECT 0 AS attr, x, p AS m, CASE WHEN label = 'en' THEN 'en' ELSE 'other' END AS label, true AS is_end FROM pts JOIN lab USING (tid) WHERE attr = 4 AND label IS NOT NULL),
{counts_sql('', ['en', 'other']).lstrip(',')}, sc AS (SELECT *, {score_sql(2)} AS score FROM c WHERE x < x_last), b AS (SELECT * FROM sc ORDER BY round(score, 9), x LIMIT 1),
l AS (SELECT 'non_ascii <= ' || printf('%.6g', x) AS condition, c0 AS n0, c1 AS n1 FROM b UNION ALL SELECT 'non_ascii > ' || printf('%.6g', x), t0 - c0, t1 - c1 FROM b)"""


@query(f"WITH {_EN} SELECT condition, CASE WHEN n0 >= n1 THEN 'en' ELSE 'other' END AS label, round(greatest(n0, n1) / (n0 + n1), 6) AS share, round(n0 + n1, 6) AS weight FROM l")
def golden_tree(spark, sf_dir):
    """A tree of one test after pruning, as rules: English documents against others by the non-ASCII shares of their lines."""
    docs = ds.documents_by_lines(spark, sf_dir).filter("label is not null").withColumn("label", F.when(F.col("label") == "en", "en").otherwise("other"))
    t = build_tree(docs, type(ds.LINES_SCHEMA)(("non_ascii",)), stop=StopRules(max_depth=1), prune_cf=0.25)
    return spark.createDataFrame([(c, label, round(p, 6), round(w, 6)) for c, label, p, w in t.rules()], "condition string, label string, share double, weight double")


@query("SELECT DISTINCT round(l_discount * 10, 6) AS u, round(sqrt(0.09 + round(l_discount * 10, 6) * round(l_discount * 10, 6)), 6) AS w FROM lineitem")
def matched_width_curve(spark, sf_dir):
    """The width that the rule matches to each noise level, a base of 0.3; the levels are ten times the discounts given."""
    u = load(spark, sf_dir, "lineitem", F.round(F.col("l_discount") * 10, 6).alias("u")).distinct()
    return u.withColumn("w", F.round(evaluate.matched_width(F.col("u"), 0.3), 6))


def acc_raw_docs(spark, sf_dir):
    """Cross-validated accuracy of mean and distribution trees on raw repeated measurements (documents by lines)."""
    from pdftree import experiments

    return experiments.accuracy_raw(spark, sf_dir)


def acc_grid_items(spark, sf_dir):
    """Accuracy over error models and widths on items with a planted label and noise."""
    from pdftree import experiments

    return experiments.accuracy_grid(spark, sf_dir)


def noise_model_grid(spark, sf_dir):
    from pdftree import experiments

    return experiments.noise_grid(spark, sf_dir)


def build_cost_grid(spark, sf_dir):
    """Score evaluations of whole builds by strategy and measure."""
    from pdftree import experiments

    return experiments.build_costs(spark, sf_dir)


for _f in (acc_raw_docs, acc_grid_items, noise_model_grid, build_cost_grid):
    QUERIES[_f.__name__] = _f

__all__ = ["ORACLES", "QUERIES", "argmin", "BY", "normal"]
