"""Relational operators that work around the tree methods needs, as queries with SQL twins."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from pdftree.sources import datasets as ds
from pdftree.sources.tables import load, register_views

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str):
    def keep(f):
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = sql
        return f

    return keep


@query("SELECT (SELECT count(*) FROM documents) AS documents, count(*) AS labelled, count(d.doc_id) AS with_text FROM labels l LEFT JOIN documents d ON d.doc_id = l.doc_id")
def labels_coverage(spark, sf_dir):
    d, lab = load(spark, sf_dir, "documents", "doc_id"), load(spark, sf_dir, "labels", "doc_id")
    joined = lab.join(d.withColumn("hit", F.lit(1)), "doc_id", "left").agg(F.count("*").alias("labelled"), F.count("hit").alias("with_text"))
    return d.agg(F.count("*").alias("documents")).crossJoin(joined)


@query("SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 48 AND l_discount > 0.08)")
def parts_without_extremes(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem", "l_partkey", "l_quantity", "l_discount").filter("l_quantity > 48 and l_discount > 0.08")
    return load(spark, sf_dir, "part", "p_partkey").join(li, F.col("p_partkey") == F.col("l_partkey"), "left_anti")


@query("SELECT l_returnflag, l_linestatus, grouping(l_returnflag) + 0 AS g1, grouping(l_linestatus) + 0 AS g2, round(sum(l_quantity), 2) AS mass, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def mass_cube(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem", "l_returnflag", "l_linestatus", "l_quantity")
    return li.cube("l_returnflag", "l_linestatus").agg(F.grouping("l_returnflag").cast("int").alias("g1"), F.grouping("l_linestatus").cast("int").alias("g2"), F.round(F.sum("l_quantity"), 2).alias("mass"), F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def mass_grouping_sets(spark, sf_dir):
    register_views(spark, sf_dir)
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


@query("SELECT attr, count(*) AS n, count(DISTINCT x) AS points, count(DISTINCT x) - 1 AS candidates FROM (SELECT 'quantity' AS attr, l_quantity AS x FROM lineitem UNION ALL SELECT 'discount', l_discount FROM lineitem UNION ALL SELECT 'tax', l_tax FROM lineitem) GROUP BY attr")
def candidate_counts(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem", "l_quantity", "l_discount", "l_tax").toDF("quantity", "discount", "tax")
    long = li.unpivot([], ["quantity", "discount", "tax"], "attr", "x")
    return long.groupBy("attr").agg(F.count("*").alias("n"), F.count_distinct("x").alias("points"), (F.count_distinct("x") - 1).alias("candidates"))


@query("SELECT user_id, event_type FROM (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY count(*) DESC, event_type) AS rk FROM events GROUP BY user_id, event_type) WHERE rk = 1")
def cat_mode_events(spark, sf_dir):
    counts = load(spark, sf_dir, "events", "user_id", "event_type").groupBy("user_id", "event_type").count()
    return counts.groupBy("user_id").agg(F.min_by("event_type", F.struct(-F.col("count"), "event_type")).alias("event_type"))


@query("SELECT user_id, date_trunc('day', ts) AS day, count(*) AS n, round(avg(value), 4) AS mean FROM events GROUP BY ALL")
def windowed_pdf_tumbling(spark, sf_dir):
    ev = load(spark, sf_dir, "events", "ts", "user_id", "value")
    w = ev.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"), F.round(F.avg("value"), 4).alias("mean"))
    return w.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("day"), "n", "mean")


@query("""WITH s AS (SELECT user_id, ts, value, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
n AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM s) SELECT user_id, session, count(*) AS n, round(sum(value), 3) AS total FROM n GROUP BY ALL""")
def windowed_pdf_session(spark, sf_dir):
    ev = load(spark, sf_dir, "events", "ts", "user_id", "value")
    w = Window.partitionBy("user_id").orderBy("ts")
    fresh = F.when(F.col("ts") - F.lag("ts").over(w) <= F.expr("interval 6 hours"), 0).otherwise(1)
    n = ev.withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return n.groupBy("user_id", "session").agg(F.count("*").alias("n"), F.round(F.sum("value"), 3).alias("total"))


@query("SELECT user_id, event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 4) AS mean5 FROM events")
def sliding_measurements(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return load(spark, sf_dir, "events", "event_id", "ts", "user_id", "value").select("user_id", "event_id", F.round(F.avg("value").over(w), 4).alias("mean5"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def json_measurements(spark, sf_dir):
    return load(spark, sf_dir, "events", "event_id", "props").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("SELECT page_id % 25 AS grp, suffix, round(count(*) / sum(count(*)) OVER (PARTITION BY page_id % 25), 6) AS share FROM (SELECT page_id, regexp_extract(url, '//[^/]+\\.([a-z]+)[:/]', 1) AS suffix FROM pages) GROUP BY page_id % 25, suffix")
def url_suffix_pdf(spark, sf_dir):
    p = load(spark, sf_dir, "pages", "page_id", "url").select((F.col("page_id") % 25).alias("grp"), F.regexp_extract("url", r"//[^/]+\.([a-z]+)[:/]", 1).alias("suffix"))
    c = p.groupBy("grp", "suffix").count()
    return c.select("grp", "suffix", F.round(F.col("count") / F.sum("count").over(Window.partitionBy("grp")), 6).alias("share"))


_PATHS = """WITH RECURSIVE c AS (SELECT n_regionkey AS r, r_name, c_nationkey AS n, n_name, c_mktsegment AS seg, dense_rank() OVER (ORDER BY c_mktsegment) AS k
  FROM (SELECT DISTINCT c_nationkey, c_mktsegment FROM customer) d JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
t AS (SELECT 0 AS node, -1 AS parent, 'root' AS test UNION ALL SELECT DISTINCT CAST(1 + r AS INT), 0, concat('region = ', r_name) FROM c
  UNION ALL SELECT DISTINCT CAST(100 + n AS INT), CAST(1 + r AS INT), concat('nation = ', n_name) FROM c UNION ALL SELECT CAST(1000 + 100 * n + k AS INT), CAST(100 + n AS INT), concat('segment = ', seg) FROM c),
p(node, path, depth) AS (SELECT node, test, 0 FROM t WHERE parent = -1 UNION ALL SELECT t.node, p.path || ' / ' || t.test, p.depth + 1 FROM t JOIN p ON t.parent = p.node)
SELECT node, path, depth FROM p"""


@query(_PATHS)
def tree_paths(spark, sf_dir):
    """Paths of a tree of categorical tests over customers (region, nation, segment), by recursion over its rows."""
    load(spark, sf_dir, "nation").createOrReplaceTempView("nation")
    load(spark, sf_dir, "region").createOrReplaceTempView("region")
    load(spark, sf_dir, "customer", "c_nationkey", "c_mktsegment").createOrReplaceTempView("customer")
    return spark.sql(_PATHS)


@query("SELECT a.user_id AS a, b.user_id AS b, round(least(a.hi, b.hi) - greatest(a.lo, b.lo), 4) AS overlap FROM (SELECT user_id, quantile_cont(value, 0.25) AS lo, quantile_cont(value, 0.75) AS hi FROM events GROUP BY user_id) a JOIN (SELECT user_id, quantile_cont(value, 0.25) AS lo, quantile_cont(value, 0.75) AS hi FROM events GROUP BY user_id) b ON a.user_id < b.user_id AND a.lo <= b.hi AND b.lo <= a.hi AND b.user_id = a.user_id + 1")
def pdf_pair_overlap(spark, sf_dir):
    """Overlap of the middle halves of consecutive users' values."""
    q = load(spark, sf_dir, "events", "user_id", "value").groupBy("user_id").agg(F.percentile("value", 0.25).alias("lo"), F.percentile("value", 0.75).alias("hi"))
    b = q.select((F.col("user_id") - 1).alias("a"), F.col("user_id").alias("b"), F.col("lo").alias("blo"), F.col("hi").alias("bhi"))
    j = q.withColumnRenamed("user_id", "a").join(b, "a").filter("lo <= bhi and blo <= hi")
    return j.select("a", "b", F.round(F.least("hi", "bhi") - F.greatest("lo", "blo"), 4).alias("overlap"))


@query("SELECT c.c_custkey AS tid, c_mktsegment AS label, round(c_acctbal - 100, 4) AS a, round(c_acctbal + 100, 4) AS b, n_name AS nation, r_name AS region FROM customer c JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def calibrated_customers(spark, sf_dir):
    df = ds.customers(spark, sf_dir)
    return df.select("tid", "label", F.round("balance.a", 4).alias("a"), F.round("balance.b", 4).alias("b"), F.map_keys("nation")[0].alias("nation"), F.map_keys("region")[0].alias("region"))


@query("SELECT o_orderkey AS tid, o_orderstatus AS label, round(o_totalprice, 2) AS total, round(avg(l_quantity), 6) AS quantity FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL")
def mixed_orders(spark, sf_dir):
    from pdftree.functions.pdfs import pdf_mean

    return ds.orders_by_items(spark, sf_dir).select("tid", "label", F.round("total.mu", 2).alias("_"), F.round(pdf_mean("total"), 2).alias("total"), F.round(pdf_mean("quantity"), 6).alias("quantity")).drop("_")


@query("SELECT l_partkey AS tid, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY l_partkey HAVING min(l_quantity) <= 3 AND max(l_quantity) >= 49")
def filter_support_overlap(spark, sf_dir):
    return load(spark, sf_dir, "lineitem", "l_partkey", "l_quantity").groupBy(F.col("l_partkey").alias("tid")).agg(F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi")).filter("lo <= 3 and hi >= 49")


@query("SELECT round(quantile_cont(l_extendedprice, 0.1), 2) AS p10, round(quantile_cont(l_extendedprice, 0.5), 2) AS p50, round(quantile_cont(l_extendedprice, 0.9), 2) AS p90 FROM lineitem")
def pseudo_endpoints(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem", "l_extendedprice")
    return li.agg(*[F.round(F.percentile("l_extendedprice", q), 2).alias(n) for q, n in ((0.1, "p10"), (0.5, "p50"), (0.9, "p90"))])


@query("SELECT n_name AS name FROM nation WHERE n_nationkey IN (SELECT c_nationkey FROM customer) EXCEPT SELECT n_name FROM nation WHERE n_nationkey IN (SELECT s_nationkey FROM supplier WHERE s_acctbal < 0)")
def nations_without_debt(spark, sf_dir):
    """Nations of customers none of whose suppliers is in debt."""
    n = load(spark, sf_dir, "nation", "n_nationkey", "n_name")
    have = lambda t, k: n.join(t, F.col("n_nationkey") == F.col(k), "left_semi").select(F.col("n_name").alias("name"))
    return have(load(spark, sf_dir, "customer", "c_nationkey"), "c_nationkey").exceptAll(have(load(spark, sf_dir, "supplier", "s_nationkey", "s_acctbal").filter("s_acctbal < 0"), "s_nationkey"))


def approx_endpoints(spark, sf_dir):
    """Distinct end-points and percentile cuts by sketches: what very large attributes use instead of exact sorts."""
    li = load(spark, sf_dir, "lineitem", "l_extendedprice")
    return li.agg(F.approx_count_distinct("l_extendedprice").alias("points"), F.percentile_approx("l_extendedprice", [0.1, 0.5, 0.9], 10000).alias("cuts"))


QUERIES["approx_endpoints"] = approx_endpoints
