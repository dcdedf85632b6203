"""Distributions: construction, questions, checks."""

import math

import pytest
from pyspark.sql import functions as F

from pdftree.functions import pdfs, sqlfuncs
from pdftree.functions.portable import normal, uniform


def one(spark, col):
    return spark.range(1).select(col.alias("v")).first().v


def ask(spark, pdf, *questions):
    """Answers about a distribution held as a plain column, as in tables: nested expressions would be repeated in every question."""
    df = spark.createDataFrame([(one(spark, pdf),)], f"f {pdfs.PDF}")
    row = df.select(*[q("f").alias(f"a{i}") for i, q in enumerate(questions)]).first()
    return list(row) if len(questions) > 1 else row[0]


def test_grid_and_moments(spark):
    mean, mode, var = ask(spark, pdfs.grid_pdf(F.lit(5.0), 2.0, "gaussian", 101), pdfs.pdf_mean, pdfs.pdf_mode, pdfs.pdf_var)
    assert (mean, mode) == pytest.approx((5.0, 5.0)) and var == pytest.approx(0.25 * 0.774, rel=0.03)  # a normal clipped at two deviations
    assert ask(spark, pdfs.grid_pdf(F.lit(5.0), 2.0, "uniform", 4), pdfs.pdf_median) == pytest.approx(5 - 1 / 3)


def test_closed_forms(spark):
    at = lambda z: lambda f: pdfs.cdf_at(f, F.lit(z))
    assert ask(spark, pdfs.range_pdf(F.lit(2.0), F.lit(6.0)), lambda f: pdfs.mass_between(f, F.lit(3.0), F.lit(5.0))) == pytest.approx(0.5)
    assert ask(spark, pdfs.analytic_pdf(F.lit(0.0), 4.0, "unbounded"), at(1.0)) == pytest.approx(0.5 * (1 + math.erf(1 / math.sqrt(2))), abs=2e-7)
    assert ask(spark, pdfs.analytic_pdf(F.lit(0.0), 4.0, "gaussian"), at(-2.0), at(0.0), at(2.0)) == pytest.approx([0, 0.5, 1], abs=1e-6)
    assert one(spark, sqlfuncs.normal_cdf_exact(F.lit(1.0))) == pytest.approx(one(spark, pdfs.normal_cdf(F.lit(1.0))), abs=2e-7)
    assert ask(spark, pdfs.quantised_pdf(F.lit(3), 1.0), pdfs.pdf_var) == pytest.approx(1 / 12)
    assert one(spark, pdfs.stale_pdf(F.lit(10.0), F.lit(3.0), 2.0)).a == pytest.approx(4.0)
    assert one(spark, pdfs.calibration_pdf(F.lit(10.0), 0.5)).b == pytest.approx(10.5)


def test_resampling_keeps_mass_and_mean(spark):
    r = ask(spark, pdfs.grid_pdf(F.lit(1.0), 4.0, "gaussian", 50), lambda f: pdfs.resample_pdf(f, 20))
    assert sum(e.p for e in r.pts) == pytest.approx(1.0) and sum(e.x * e.p for e in r.pts) == pytest.approx(1.0, abs=0.15)


def test_samples_and_fits(spark):
    df = spark.createDataFrame([(1, 2.0), (1, 2.0), (1, 4.0), (2, None), (2, 7.0)], "k int, v double")
    got = {r.k: r.f for r in pdfs.pdf_from_samples(df, ["k"], "v", "f").collect()}
    assert [(e.x, round(e.p, 4), round(e.cdf, 4)) for e in got[1].pts] == [(2.0, 0.6667, 0.6667), (4.0, 0.3333, 1.0)] and got[2].a == 7.0
    fit = {r.k: r.f for r in pdfs.fit_gaussian_pdf(df, ["k"], "v", "f").collect()}
    assert fit[1].mu == pytest.approx(8 / 3) and fit[2].sigma == 0


def test_faults(spark):
    bad = pdfs.from_points(F.array(*[F.struct(F.lit(x).alias("x"), F.lit(p).alias("p"), F.lit(1.0).alias("cdf")) for x, p in ((1.0, 0.5), (0.5, 0.6))]))
    assert set(ask(spark, bad, pdfs.pdf_faults)) == {"total", "order", "support", "ends"}
    assert ask(spark, pdfs.grid_pdf(F.lit(1.0), 1.0, "uniform", 5), pdfs.pdf_faults) == []


def test_sql_functions(spark):
    sqlfuncs.register(spark)
    spark.createDataFrame([(one(spark, pdfs.grid_pdf(F.lit(5.0), 4.0, "uniform", 5)),)], f"f {pdfs.PDF}").createOrReplaceTempView("one_pdf")
    r = spark.sql("SELECT pdf_mean(f) AS m, pdf_mass(f, 3.5D, 5D) AS k, pdf_cdf(f, 9D) AS c FROM one_pdf").first()
    assert (r.m, r.k, r.c) == pytest.approx((5.0, 0.4, 1.0))
    assert spark.sql("SELECT count(*) AS n FROM one_pdf, LATERAL unfold_pdf(f)").first().n == 5


def test_draws(spark):
    df = spark.range(4000).select(uniform("id", salt="s").alias("u"), normal("id", salt="s").alias("z"))
    r = df.agg(F.avg("u").alias("u"), F.avg("z").alias("z"), F.stddev("z").alias("d")).first()
    assert abs(r.u - 0.5) < 0.02 and abs(r.z) < 0.05 and abs(r.d - 1) < 0.05


def test_cdf_lookup_of_a_batch(spark):
    """The Arrow look-up equals the expression, for points outside, ties, empty and missing arrays."""
    from pdftree.functions.sqlfuncs import cdf_lookup

    rows = [([1.0, 2.0, 4.0], [0.25, 0.5, 1.0], z) for z in (0.0, 1.0, 3.0, 4.0, 9.0)] + [([], [], 1.0), (None, None, 1.0), ([1.0], [1.0], None), ([5.0], [1.0], 5.0)]
    got = [r[0] for r in spark.createDataFrame(rows, "x array<double>, c array<double>, z double").coalesce(1).select(cdf_lookup("x", "c", "z")).collect()]
    assert got == [0.0, 0.25, 0.5, 1.0, 1.0, 0.0, None, None, 1.0]
