"""Queries against DuckDB on the smallest tables, experiments, streams, plans."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from pdftree import catalog, experiments
from pdftree.operators import evaluate
from pdftree.sources.tables import TABLES

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")
#: Every query with SQL, but those of the corpus operators (tests/llm) and the larger splits, of which one strategy is run here.
CHECKED = sorted(k for k in catalog.oracles() if not k.startswith("split100_") or k == "split100_bound_global")


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return con


def rows(frame):
    say = lambda v: "%.6g" % (v + 0.0) if isinstance(v, float) else str(v)
    return sorted(tuple(say(v) for v in r) for r in frame[sorted(frame.columns)].itertuples(index=False))


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, db, name):
    assert rows(entry.queries()[name](spark, SF).toPandas()) == rows(db.execute(entry.oracle_sql()[name]).df())


def test_all_attributes_are_returned(spark):
    for name in ("class_density_curve", "entropy_bounds", "gini_bounds", "split_entropy_all", "split_gini_all", "split_gain_ratio_all", "pdf_summaries"):
        assert {r.attr for r in entry.queries()[name](spark, SF).select("attr").distinct().collect()} == {0, 1, 2, 3}, name


def test_entry_without_the_corpus_operators(tmp_path):
    """The folders of the corpus operators may be deleted: with or without the pipeline's file, everything else is there."""
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.abspath(entry.__file__))
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert len(q) > 60 and 'pipeline' not in q and not any(k.startswith('op') and k[2].isdigit() for k in [*q, *o])"
    for with_pipeline in (True, False):
        at = tmp_path / str(with_pipeline)
        shutil.copytree(f"{root}/pdftree", at / "pdftree", ignore=shutil.ignore_patterns("llm", "__pycache__"))
        for f in ("__spark_entry__.py", "corpus_pipeline.py")[: 1 + with_pipeline]:
            if os.path.exists(f"{root}/{f}"):
                shutil.copy(f"{root}/{f}", at)
        done = subprocess.run([sys.executable, "-c", code], cwd=at, capture_output=True, text=True, env={**os.environ, "PYTHONPATH": str(at)}, check=False)
        assert done.returncode == 0, done.stderr[-800:]


def test_entry(spark):
    assert entry.entry(spark).count() == 1


def test_experiments(spark):
    raw = {(r.dataset, r.method): r.accuracy for r in experiments.accuracy_raw(spark, SF).collect()}
    assert raw["documents/lang", "dist"] > 0.8
    cost = {(r.measure, r.strategy, r.method): r for r in experiments.build_costs(spark, SF).collect()}
    for m in ("entropy", "gini", "gain_ratio"):
        ladder = [cost[m, s, "dist"].evaluations for s in ("exhaustive", "bound_global")]
        assert ladder[0] > ladder[1]
        assert len({cost[m, s, "dist"].accuracy for s in ("exhaustive", "skip_flat", "bound_local", "bound_global", "sampled_ends")}) == 1
    grid = {(r.u, r.w): r.accuracy for r in experiments.noise_grid(spark, SF, us=(0.0, 0.4), ws=(0.0, 0.2), folds=2).collect()}
    assert grid[0.0, 0.0] > grid[0.4, 0.0]


def test_trials_beyond_one_task(spark, monkeypatch):
    """Above MOST_TUPLES the same trials go through build_tree and predict, with the same results."""
    parts = experiments.planted_parts(spark, SF, folds=3).persist()
    trials = experiments.settings("parts", [1], method=["mean"], u=[0.3]) + experiments.settings("parts", [0], kind=["gaussian"], w=[0.1], u=[0.3], trial=[1])
    docs = experiments.as_trial_data(experiments.ds.documents_by_lines(spark, SF), experiments.ds.LINE_ATTRS, 1).persist()
    jobs = [(parts, trials, 2), (docs, experiments.settings("docs", [-1], method=["median", "dist"]), 6)]
    say = lambda r: sorted((x.dataset, x.method, x.w, x.fold, x.trial, x.tuples, x.correct, x.evaluations, x.nodes) for x in r.collect())
    inside = [say(experiments.run_trials(*j)) for j in jobs]
    monkeypatch.setattr(experiments, "MOST_TUPLES", 50)
    assert [say(experiments.run_trials(*j)) for j in jobs] == inside


def test_trials_differ(spark):
    """Another trial has other folds and other noise, the same in one task and in Spark expressions."""
    from pdftree.functions.portable import fold_number, fold_of, normal, normal_of

    t = spark.range(50).select("id", fold_of("id", folds=3, salt="cv/2").alias("f"), normal("id", salt="z0/2").alias("z")).collect()
    assert [r.f for r in t] == [fold_number(r.id, 3, "cv/2") for r in t] and [r.z for r in t] == pytest.approx([normal_of(r.id, "z0/2") for r in t])
    parts = experiments.planted_parts(spark, SF, folds=3)
    trials = experiments.settings("parts", range(3), kind=["gaussian"], w=[0.1], u=[0.3], trial=[0, 1, 2, 3])
    right = {r.trial: r.n for r in experiments.run_trials(parts, trials, 2).groupBy("trial").agg(F.sum("correct").alias("n")).collect()}
    assert len(right) == 4 and len(set(right.values())) > 1


def test_intervals_of_trials(spark):
    t = spark.createDataFrame([(w, a) for w, m in ((0.0, 0.8), (0.1, 0.9), (0.2, 0.9), (0.4, 0.7)) for a in (m - 0.01, m, m + 0.01)], "w double, accuracy double")
    assert evaluate.estimate_base_width(t) == pytest.approx(0.15)
    ci = {r.w: r for r in evaluate.confidence_interval(t, ["w"]).collect()}
    assert ci[0.1].high - ci[0.1].mean == pytest.approx(4.303 * 0.01 / 3**0.5, rel=1e-3)


def test_plans_prune_and_do_not_shuffle(spark):
    from pdftree.operators.method_queries import small_tree
    from pdftree.operators.predict import predict_proba
    from pdftree.sources.datasets import documents_by_lines
    from pdftree.sources.tables import load

    data = documents_by_lines(spark, SF).persist()
    data.count()
    plan = predict_proba(data, small_tree())._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan.split("InMemoryTableScan")[0]
    scan = load(spark, SF, "lineitem", "l_quantity").filter("l_quantity > 5")._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_quantity:double>" in scan and "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,5.0)]" in scan


def test_streams_equal_batch(spark, tmp_path):
    from pdftree.streaming import live

    ev = spark.read.parquet(f"{SF}/events.parquet").select(F.col("ts").cast("timestamp").alias("ts"), "user_id", "value")
    ev.repartition(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(ev.schema).parquet(str(tmp_path / "in"))

    def run(df, mode, name):
        q = df.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination(120)
        return spark.table(name)

    windows = run(live.windowed_pdfs(stream, "user_id", "value", length="1 day"), "append", "w")
    assert windows.count() > 0
    assert windows.select(F.max(F.abs(F.aggregate("pdf.pts", F.lit(0.0), lambda s, e: s + e["p"]) - 1))).first()[0] < 1e-9
    hist = run(live.running_histograms(stream, "user_id", "value", 0.0, 500.0, 16, idle_ms=None), "update", "h")
    last = hist.groupBy("key").agg(F.max("n").alias("n"))
    assert last.agg(F.sum("n")).first()[0] == ev.count()
    assert run(live.once_each(stream, ["user_id", "ts"]), "append", "o").count() == ev.dropDuplicates(["user_id", "ts"]).count()


def test_live_windows_late_rows_joins_and_classes(spark, tmp_path):
    """Late rows are left out, windows equal batch, labels join readings within their interval, live tuples are classified as in batch."""
    from datetime import datetime, timedelta

    from pdftree.operators.method_queries import small_tree
    from pdftree.operators.predict import predict
    from pdftree.sources.datasets import documents_by_lines
    from pdftree.streaming import live

    t0 = datetime(2024, 1, 1)
    at = lambda m: t0 + timedelta(minutes=m)
    files = [[(1, 1.0, at(1)), (1, 1.0, at(2)), (1, 3.0, at(50)), (2, 5.0, at(10))], [(1, 9.0, at(400))], [(2, 6.0, at(390))], [(1, 7.0, at(3))], [(2, 1.0, at(900))], [(2, 1.0, at(1500))]]
    schema = "k bigint, v double, ts timestamp"

    def stream(name, parts, kind):
        for i, f in enumerate(parts):
            spark.createDataFrame(f, kind).coalesce(1).write.parquet(str(tmp_path / name / f"{i}"))
        return spark.readStream.schema(kind).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / name))

    def run(df, name):
        q = df.writeStream.outputMode("append").format("memory").queryName(name).option("checkpointLocation", str(tmp_path / f"{name}-state")).trigger(availableNow=True).start()
        q.awaitTermination(180)
        return spark.table(name).collect()

    got = {(r.k, r.window.start): [(p.x, round(p.p, 6), round(p.cdf, 6)) for p in r.pdf.pts] for r in run(live.windowed_pdfs(stream("in", files, schema), "k", "v", length="1 hour", late="30 minutes"), "win")}
    first = got[1, got and min(w for k, w in got if k == 1)]
    assert first == [(1.0, 0.666667, 0.666667), (3.0, 0.333333, 1.0)]  # 7.0 came six hours late
    labels = stream("labels", [[(1, "a", at(20))], [(2, "b", at(500))], [(1, "c", at(1500))]], "k bigint, label string, label_ts timestamp")
    joined = run(live.join_labels(stream("again", files, schema), labels, "k", within="1 hour", late="1 day"), "joined")
    assert {(r.k, r.v, r.label) for r in joined} >= {(1, 1.0, "a")} and all(0 <= (r.label_ts - r.ts).total_seconds() <= 3600 for r in joined)
    docs = documents_by_lines(spark, SF).persist()
    docs.write.parquet(str(tmp_path / "docs"))
    seen = {r.tid: r.predicted for r in run(live.classify_stream(spark.readStream.schema(docs.schema).parquet(str(tmp_path / "docs")), small_tree()), "classes")}
    assert seen == {r.tid: r.predicted for r in predict(docs, small_tree()).collect()}


def test_rounding_is_that_of_sql(spark):
    """57 / 800 = 0.07125 is a half in decimal text but not once scaled; so are 41 / 640 at six digits and others."""
    from pdftree.functions.portable import rounded

    sql = "SELECT a, b, round(a::DOUBLE / b, 4) AS r4, round(a::DOUBLE / b, 6) AS r6 FROM range(1, 330) t(a), (VALUES (640), (800), (1280), (7)) u(b) ORDER BY a, b"
    want = [tuple(map(float, r)) for r in duckdb.sql(sql).fetchall()]
    at = spark.range(1, 330).select(F.col("id").alias("a"), F.explode(F.array(*[F.lit(b) for b in (640, 800, 1280, 7)])).alias("b"))
    got = at.select("a", "b", rounded(F.col("a") / F.col("b"), 4), rounded(F.col("a") / F.col("b"), 6)).orderBy("a", "b").collect()
    assert [tuple(map(float, r)) for r in got] == want


def test_paths_widths_and_rules_come_from_given_tables(spark):
    made = {n: entry.queries()[n](spark, SF) for n in ("tree_paths", "matched_width_curve", "golden_tree")}
    assert {f.rsplit("/", 1)[-1] for f in made["tree_paths"].inputFiles()} == {"customer.parquet", "nation.parquet", "region.parquet"}
    assert [f.rsplit("/", 1)[-1] for f in made["matched_width_curve"].inputFiles()] == ["lineitem.parquet"]
    rules = made["golden_tree"].collect()
    assert [r.condition.split()[0] for r in rules] == ["non_ascii"] * 2 and sum(r.weight for r in rules) == spark.read.parquet(f"{SF}/documents.parquet").filter("length(trim(text)) > 0 and lang is not null").count()


def test_equal_orders_are_one_tuple(spark, tmp_path):
    """Copies of all orders under other keys add weight, not tuples, and change no split."""
    from pdftree.plans.bestsplit import best_split
    from pdftree.sources import datasets as ds

    o = spark.read.parquet(f"{SF}/orders.parquet").limit(40)
    o.unionByName(o.withColumn("o_orderkey", F.col("o_orderkey") + 10_000_000)).write.parquet(f"{tmp_path}/twice/orders.parquet")
    o.write.parquet(f"{tmp_path}/once/orders.parquet")
    once, twice = (ds.priced_orders(spark, f"{tmp_path}/{k}", s=10) for k in ("once", "twice"))
    assert twice.count() == once.count() and twice.agg(F.sum("w")).first()[0] == 80
    found = [best_split(d, ds.PRICED_SCHEMA, ["c0", "c1", "c2", "c3"], strategy="bound_global")[0].first() for d in (once, twice)]
    assert (found[0].attr, found[0].z) == (found[1].attr, found[1].z) and found[0].score == pytest.approx(found[1].score)


def test_trials_of_many_tuples_run_side_by_side(spark, monkeypatch):
    """More than 60,000 tuples: still one task a trial, each in a partition of its own, not one trial after the other."""
    def never(*_):
        raise AssertionError("one trial after the other")

    monkeypatch.setattr(experiments, "distributed_trial", never)
    ids = spark.range(61_000).select(F.col("id").alias("tid"), (F.col("id") % 997).cast("double").alias("v"))
    data = ids.select("tid", F.when(F.col("v") < 400, "a").otherwise("b").alias("label"), (F.col("tid") % 2).cast("int").alias("fold"), F.array("v").alias("xs0"), F.array(F.lit(1.0)).alias("ps0"))
    trials = experiments.settings("many", range(2), kind=["gaussian"], w=[0.0, 0.02])
    assert {(r.w, r.accuracy > 0.97, r.tuples) for r in experiments.run_trials(data, trials, 1).collect()} == {(0.0, True, 30_500), (0.02, True, 30_500)}
    for n in (1, 7, 45):
        keys = experiments._apart(spark, n)
        assert len(set(keys)) == n == spark.createDataFrame([(k,) for k in keys], "id int").select(F.pmod(F.hash("id"), F.lit(n))).distinct().count()


@pytest.mark.parametrize("least", [13, 211])
def test_trials_stay_apart_among_more_partitions(spark, monkeypatch, least):
    """A session that deals keys to at least so many partitions still gives each trial one of its own."""
    monkeypatch.setattr(type(spark.range(0)), "repartition", lambda self, n, *c, f=type(spark.range(0)).repartition: f(self, max(n, least), *c))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", least)
    try:
        for trials in (5, 15, 18):
            dealt = experiments._side_by_side(spark.range(2).withColumnRenamed("id", "tid"), experiments.settings("some", range(trials)))
            found = dealt.withColumn("at", F.spark_partition_id()).groupBy("number").agg(F.collect_set("at").alias("at")).collect()
            assert len(found) == trials == len({r.at[0] for r in found}) and {len(r.at) for r in found} == {1}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_trials_share_rows_packed_once(spark):
    """Rows become blocks once a form, not once a trial: mean and median trials get one number a distribution, noisy ones all points; every trial finds what it finds in the rows themselves."""
    import numpy as np
    import pyarrow as pa

    from pdftree.operators.tree import StopRules

    r = np.random.default_rng(3)
    rows = []
    for t in range(240):
        x = [sorted(r.normal((t % 3) * s, 1, r.integers(1, 6)).tolist()) for s in (1.0, 0.3)]
        x[1] = None if t % 19 == 0 else [] if t % 23 == 0 else x[1]
        rows.append((t, None if t % 41 == 0 else "abc"[t % 3], t % 2, x[0], [1 / len(x[0])] * len(x[0]), x[1], x[1] and [1 / len(x[1])] * len(x[1]), float(r.normal()), float(r.normal())))
    data = spark.createDataFrame(rows, "tid bigint, label string, fold int, xs0 array<double>, ps0 array<double>, xs1 array<double>, ps1 array<double>, z0 double, z1 double").repartition(3)
    trials = experiments.settings("few", range(2), method=["mean", "median", "dist"], u=[0.0, 0.4])
    blocks = {f: pa.concat_tables([pa.ipc.open_stream(b.block).read_all() for b in found]) for f in ("mean", "median", "points") if (found := experiments._packed(data, trials, 2).filter(F.col("form") == f).collect())}
    assert {f: b.num_rows for f, b in blocks.items()} == {"mean": 240, "median": 240, "points": 240}
    assert {f: max(v or 0 for v in b.column("xs0").combine_chunks().value_lengths().to_pylist()) for f, b in blocks.items()} == {"mean": 1, "median": 1, "points": 5}
    stop, plain = StopRules(max_depth=3, min_weight=4), data.toArrow()
    say = lambda r: (r["method"], r["u"], r["fold"], r["correct"], r["tuples"], r["evaluations"], r["nodes"])
    got = sorted(say(r.asDict()) for r in experiments.run_trials(data, trials, 2, stop).collect())
    assert got == sorted(say(experiments.run_trial(plain, t, 2, stop)) for t in trials) and len(got) == 12
