"""Tuples whose distributions have one shape: searched from their centres, without a table of points."""

import numpy as np
import pytest

import __spark_entry__ as entry
from pdftree.functions import pdfs
from pdftree.plans import shaped
from pdftree.plans.bestsplit import Plan, best_split
from pdftree.plans.schema import UncertainSchema
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
STRATEGIES = ("exhaustive", "skip_flat", "bound_local", "bound_global", "sampled_ends")


@pytest.fixture(scope="module")
def centres(spark):
    """Tied centres, weights, absent numbers, classes that overlap."""
    r = np.random.default_rng(11)
    label = r.integers(0, 3, 260)
    x, y = np.round(r.normal(label * 1.1, 1), 1), np.round(r.normal(label * 0.3, 1), 2)
    rows = [(i, "abc"[c], float(1 + i % 3), float(a), None if i % 29 == 0 else float(b)) for i, (c, a, b) in enumerate(zip(label, x, y, strict=True))]
    df = spark.createDataFrame(rows, "tid bigint, label string, w double, x double, y double").repartition(3).persist()
    yield df
    df.unpersist()


@pytest.mark.parametrize("measure", ["entropy", "gain_ratio"])
def test_splits_and_costs_are_those_of_listed_points(spark, centres, measure, monkeypatch):
    """Every strategy, by one slab an attribute, by several, and in small blocks: the split of the listed points, and their evaluations."""
    schema, g = UncertainSchema(("x", "y")), np.array(pdfs.grid_shares("gaussian", 12))
    listed = centres.select("tid", "label", "w", *[pdfs.grid_pdf(c, width, "gaussian", 12).alias(c) for c, width in (("x", 1.5), ("y", 0.4))]).persist()
    shapes = [(width * g[:, 0], g[:, 1]) for width in (1.5, 0.4)]
    for s in STRATEGIES:
        want, spent = (d.first() for d in best_split(listed, schema, ["a", "b", "c"], Plan(measure, s)))
        for slabs, cell in ((1, 250_000), (1, 60), (5, 60)):
            monkeypatch.setattr(shaped, "CELL", cell)
            best, cost = shaped.search(centres, "label", "w", ("x", "y"), shapes, ["a", "b", "c"], Plan(measure, s), slabs)
            (_, attr, z, score, origin), (_, *parts) = best[0], cost[0]
            assert (attr, z, origin) == (want.attr, want.z, want.origin) and score == pytest.approx(want.score, abs=1e-9), (s, slabs)
            if s != "sampled_ends" or slabs == 1:
                assert parts == [spent.endpoint_scores, spent.bound_scores, spent.interior_scores], (s, slabs, cell)
    listed.unpersist()


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_orders_are_split_without_a_table_of_points(spark, strategy, monkeypatch):
    """No distribution is listed, kept or shuffled, and nothing stays in memory."""
    def never(*_, **__):
        raise AssertionError("points are listed")

    monkeypatch.setattr(pdfs, "grid_pdf", never)
    held = spark.sparkContext._jsc.sc().getPersistentRDDs().size()
    got = entry.queries()[f"split100_{strategy}"](spark, SF).collect()
    assert spark.sparkContext._jsc.sc().getPersistentRDDs().size() == held
    import duckdb

    db = duckdb.connect()
    db.execute(f"CREATE VIEW orders AS SELECT * FROM '{SF}/orders.parquet'")
    assert [tuple(r) for r in got] == [pytest.approx(r) for r in db.execute(entry.oracle_sql()[f"split100_{strategy}"]).fetchall()]


def test_odd_inputs(spark, centres):
    """No tuple, one tuple, one place, no width."""
    shapes = [(np.array([0.0, 0.0]), np.array([0.5, 0.5])), (np.array([-0.5, 0.5]), np.array([0.5, 0.5]))]
    for s in STRATEGIES:
        ask = lambda df, s=s: shaped.search(df, "label", "w", ("x", "y"), shapes, ["a", "b", "c"], Plan("entropy", s))[0]
        assert ask(centres.limit(0)) == []
        one = ask(centres.filter("tid = 1"))
        assert [b[1] for b in one] == [1]  # two points of y, one of x
        assert ask(centres.select("tid", "label", "w", F.lit(1.0).alias("x"), F.lit(None).cast("double").alias("y"))) == []


def test_a_million_numbers_are_one_task_a_trial(spark, monkeypatch):
    """More than 300,000 tuples: still side by side, one task a trial."""
    from pdftree import experiments

    def never(*_):
        raise AssertionError("one trial after the other")

    monkeypatch.setattr(experiments, "distributed_trial", never)
    ids = spark.range(310_000).select(F.col("id").alias("tid"), (F.col("id") % 997).cast("double").alias("v"))
    data = ids.select("tid", F.when(F.col("v") < 400, "a").otherwise("b").alias("label"), (F.col("tid") % 2).cast("int").alias("fold"), F.array("v").alias("xs0"), F.array(F.lit(1.0)).alias("ps0"))
    found = experiments.run_trials(data, experiments.settings("many", range(2), kind=["gaussian"], w=[0.02]), 1).collect()
    assert [(r.tuples, r.accuracy > 0.97) for r in found] == [(155_000, True)] * 2


def test_points_inside_are_searched_in_blocks(monkeypatch):
    """No more than a block of points of surviving cells is listed at once: the same split and evaluations."""
    from pdftree.plans import local
    from pdftree.plans.schema import Box

    r = np.random.default_rng(5)
    g, label = np.array(pdfs.grid_shares("gaussian", 15)), r.integers(0, 3, 400)
    centre, rows = r.normal(label * 0.2, 1), np.arange(400)
    data, most = local.Tuples(label, np.ones(400), [local.Shifted(centre, 1.5 * g[:, 0], g[:, 1])], [], 3), [0]
    inside = local.Shifted.inside

    def counted(*args):
        found = inside(*args)
        most.append(len(found[0]))
        return found

    monkeypatch.setattr(local.Shifted, "inside", counted)
    ask = lambda: local.sampled_search(data, rows, Box(0), np.ones(400), [np.ones(400)], [], Plan(endpoint_frac=0.05))
    want, whole = ask(), max(most)
    most.clear()
    monkeypatch.setattr(local, "BLOCK", 500)
    (best, cost), (best_, cost_) = ask(), want
    assert cost == cost_ and best[0] == pytest.approx(best_[0], abs=1e-9) and best[1:] == best_[1:] and 0 < max(most) < whole
