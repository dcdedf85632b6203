"""Probability distributions as struct columns, and what can be asked of them.

A distribution is struct<kind, a, b, mu, sigma, pts>. Sampled ones hold pts, an array of (x, p, cdf) in rising x. Closed forms
(kind uniform, gaussian or unbounded) hold no points; masses come from their distribution functions.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pdftree.functions.portable import normal

POINT = "struct<x:double,p:double,cdf:double>"
PDF = f"struct<kind:string,a:double,b:double,mu:double,sigma:double,pts:array<{POINT}>>"
NULL = "cast(null as double)"


def _c(col) -> Column:
    return F.col(col) if isinstance(col, str) else col


def make_pdf(kind: str, a, b, mu=None, sigma=None, pts: Column | None = None) -> Column:
    none = F.lit(None).cast("double")
    return F.struct(
        F.lit(kind).alias("kind"), a.cast("double").alias("a"), b.cast("double").alias("b"), (mu if mu is not None else none).alias("mu"),
        (sigma if sigma is not None else none).alias("sigma"), (pts if pts is not None else F.lit(None)).cast(f"array<{POINT}>").alias("pts"),
    ).cast(PDF)


def from_points(pts: Column) -> Column:
    """A sampled distribution from an array of (x, p, cdf) in rising x."""
    return make_pdf("sample", F.get(pts, F.lit(0))["x"], F.element_at(pts, -1)["x"], pts=pts)


def point_pdf(value) -> Column:
    """All mass on one value; null stays null."""
    v = _c(value).cast("double")
    pts = F.array(F.struct(v.alias("x"), F.lit(1.0).alias("p"), F.lit(1.0).alias("cdf")))
    return F.when(v.isNotNull(), from_points(pts))


def pdf_from_samples(df: DataFrame, keys: list[str], value, name: str) -> DataFrame:
    """(keys, name) with a histogram of equal weights over the rows of each key; equal values merge.

    Counting first keeps the shuffle to one row a distinct value; running shares come from a window per key.
    """
    counts = df.select(*keys, _c(value).cast("double").alias("x")).filter("x is not null").groupBy(*keys, "x").count()
    whole = Window.partitionBy(*keys)
    upto = whole.orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
    rows = counts.withColumns({"n": F.sum("count").over(whole), "c": F.sum("count").over(upto)})
    point = F.struct("x", (F.col("count") / F.col("n")).alias("p"), (F.col("c") / F.col("n")).alias("cdf"))
    return rows.groupBy(*keys).agg(F.array_sort(F.collect_list(point)).alias("pts")).select(*keys, from_points(F.col("pts")).alias(name))


def grid_shares(kind: str, s: int) -> list[tuple[float, float, float]]:
    """(offset in widths, share, running share) of s even points over [-1/2, 1/2]; a Gaussian has a quarter of the width as deviation."""
    at = [i / (s - 1) - 0.5 if s > 1 else 0.0 for i in range(s)]
    raw = [math.exp(-0.5 * (4 * t) ** 2) if kind == "gaussian" else 1.0 for t in at]
    total, run, out = math.fsum(raw), 0.0, []
    for i, (t, r) in enumerate(zip(at, raw, strict=True)):
        run = 1.0 if i == s - 1 else run + r / total
        out.append((t, r / total, run))
    return out


def grid_pdf(value, width, kind: str = "gaussian", s: int = 100) -> Column:
    """s points over value +- width / 2. Shares are the same for all rows, so they are literals and only x is computed."""
    v, w = _c(value).cast("double"), width if isinstance(width, Column) else F.lit(float(width))
    shape = F.array(*[F.struct(F.lit(t).alias("t"), F.lit(p).alias("p"), F.lit(c).alias("c")) for t, p, c in grid_shares(kind, s)])
    pts = F.transform(shape, lambda e: F.struct((v + w * e["t"]).alias("x"), e["p"].alias("p"), e["c"].alias("cdf")))
    # A width of zero has all points in one place; they merge into one.
    return F.when(v.isNull(), None).when(w <= 0, point_pdf(v)).otherwise(from_points(pts))


def gaussian_pdf(value, w: float, s: int, span) -> Column:
    """Gaussian error of width w times the attribute's range, clipped at both ends and renormalised."""
    return grid_pdf(value, F.lit(w) * span, "gaussian", s)


def uniform_pdf(value, w: float, s: int, span) -> Column:
    return grid_pdf(value, F.lit(w) * span, "uniform", s)


def analytic_pdf(value, width, kind: str = "uniform") -> Column:
    """Closed form over value +- width / 2; kind unbounded is a Gaussian without clipping."""
    v, w = _c(value).cast("double"), width if isinstance(width, Column) else F.lit(float(width))
    return F.when(v.isNotNull(), make_pdf(kind, v - w / 2, v + w / 2, v, w / 4))


def fit_gaussian_pdf(df: DataFrame, keys: list[str], value, name: str) -> DataFrame:
    """A Gaussian with each key's sample mean and deviation (0 for a single row), clipped at two deviations."""
    v = _c(value).cast("double")
    stats = df.groupBy(*keys).agg(F.avg(v).alias("m"), F.coalesce(F.stddev_samp(v), F.lit(0.0)).alias("d"))
    return stats.select(*keys, make_pdf("gaussian", F.col("m") - 2 * F.col("d"), F.col("m") + 2 * F.col("d"), F.col("m"), F.col("d")).alias(name))


def calibration_pdf(value, error, kind: str = "uniform") -> Column:
    """A maker's plus-minus error."""
    e = error if isinstance(error, Column) else F.lit(float(error))
    return analytic_pdf(value, 2 * e, kind)


def quantised_pdf(value, unit: float = 1.0) -> Column:
    """Uniform over one unit of resolution."""
    return analytic_pdf(value, unit, "uniform")


def range_pdf(lo, hi) -> Column:
    """Uniform over an answer given as a range, or over a range that hides a value."""
    lo, hi = _c(lo).cast("double"), _c(hi).cast("double")
    return F.when(lo.isNotNull() & hi.isNotNull(), make_pdf("uniform", F.least(lo, hi), F.greatest(lo, hi), (lo + hi) / 2, F.abs(hi - lo) / 4))


def stale_pdf(value, age, speed) -> Column:
    """Uniform around the last reading; it may have moved age times speed either way."""
    return analytic_pdf(value, 2 * _c(age) * (speed if isinstance(speed, Column) else F.lit(float(speed))), "uniform")


def cat_pdf(df: DataFrame, keys: list[str], value: str, name: str) -> DataFrame:
    """(keys, name map<string,double>): shares of repeated observations of a category."""
    counts = df.filter(F.col(value).isNotNull()).groupBy(*keys, value).count()
    shares = counts.withColumn("share", F.col("count") / F.sum("count").over(Window.partitionBy(*keys)))
    return shares.groupBy(*keys).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct(value, "share")))).alias(name))


# --- questions ---------------------------------------------------------------------------------------------------

def normal_cdf(z: Column) -> Column:
    """Standard normal distribution function by the complementary error function's rational form (error below 1.2e-7)."""
    x = F.abs(z) / math.sqrt(2.0)
    t = 1.0 / (1.0 + 0.5 * x)
    coef = [1.00002368, 0.37409196, 0.09678418, -0.18628806, 0.27886807, -1.13520398, 1.48851587, -0.82215223, 0.17087277]  # fixed values
    poly = F.lit(coef[-1])
    for c in reversed(coef[:-1]):
        poly = F.lit(c) + t * poly
    half = 0.5 * t * F.exp(-x * x - 1.26551223 + t * poly)
    return F.when(z >= 0, 1.0 - half).otherwise(half)


def cdf_at(pdf, z) -> Column:
    """Mass at or below z."""
    f, z = _c(pdf), z if isinstance(z, Column) else F.lit(float(z))
    a, b, mu, sigma = f["a"], f["b"], f["mu"], f["sigma"]
    clip = F.lit(2 * 0.4772498680518208)  # mass of a Gaussian within two deviations
    below = F.element_at(F.filter(f["pts"], lambda e: e["x"] <= z), -1)["cdf"]
    return (
        F.when(f["kind"] == "sample", F.when(z < a, 0.0).when(z >= b, 1.0).otherwise(F.coalesce(below, F.lit(0.0))))
        .when(f["kind"] == "unbounded", F.when(sigma > 0, normal_cdf((z - mu) / sigma)).otherwise(F.when(z >= mu, 1.0).otherwise(0.0)))
        .when(z < a, 0.0).when(z >= b, 1.0)
        .when(f["kind"] == "uniform", (z - a) / (b - a))
        .otherwise((normal_cdf((z - mu) / sigma) - (1 - clip) / 2) / clip)
    )


def cdf_at_points(pdf, z) -> Column:
    """cdf_at for sampled distributions only: a short expression for inner loops."""
    z = z if isinstance(z, Column) else F.lit(float(z))
    below = F.try_element_at(F.filter(_c(pdf)["pts"], lambda e: e["x"] <= z), F.lit(-1))["cdf"]
    return F.coalesce(below, F.lit(0.0))


def mass_between(pdf, lo, hi) -> Column:
    """Mass in (lo, hi]."""
    return cdf_at(pdf, hi) - cdf_at(pdf, lo)


def pdf_mean(pdf) -> Column:
    f = _c(pdf)
    return F.when(f["pts"].isNotNull(), F.aggregate(f["pts"], F.lit(0.0), lambda s, e: s + e["x"] * e["p"])).otherwise(f["mu"])


def pdf_var(pdf) -> Column:
    f = _c(pdf)
    start = F.struct(F.lit(0.0).alias("w"), F.lit(0.0).alias("mean"), F.lit(0.0).alias("square"))

    def more(acc, e):  # mean and squares about it, brought up to date point by point: nothing cancels
        w = acc["w"] + e["p"]
        gap = e["x"] - acc["mean"]
        step = F.when(w > 0, gap * e["p"] / w).otherwise(0.0)
        return F.struct(w.alias("w"), (acc["mean"] + step).alias("mean"), (acc["square"] + e["p"] * gap * (e["x"] - acc["mean"] - step)).alias("square"))

    return (
        F.when(f["pts"].isNotNull(), F.aggregate(f["pts"], start, more)["square"])
        .when(f["kind"] == "uniform", F.pow(f["b"] - f["a"], F.lit(2.0)) / 12).otherwise(F.pow(f["sigma"], F.lit(2.0)))
    )


def pdf_median(pdf) -> Column:
    """The smallest point with half of the mass at or below it."""
    f = _c(pdf)
    return F.when(f["pts"].isNotNull(), F.get(F.filter(f["pts"], lambda e: e["cdf"] >= 0.5 - 1e-12), F.lit(0))["x"]).otherwise(f["mu"])


def pdf_mode(pdf) -> Column:
    """The likeliest point, the smallest of several."""
    f = _c(pdf)
    top = F.array_max(F.transform(f["pts"], lambda e: e["p"]))
    return F.when(f["pts"].isNotNull(), F.get(F.filter(f["pts"], lambda e: e["p"] >= top), F.lit(0))["x"]).otherwise(f["mu"])


def sampled(pdf, s: int = 100) -> Column:
    """Closed forms as s sample points (even grid over the support; unbounded ones over their s equal-probability quantiles)."""
    f = _c(pdf)
    quantiles = F.array(*[F.lit(q) for q in _normal_quantiles(s)])
    unbounded = F.transform(quantiles, lambda q, i: F.struct((f["mu"] + f["sigma"] * q).alias("x"), F.lit(1.0 / s).alias("p"), ((i + 1) / F.lit(float(s))).alias("cdf")))
    grid = lambda kind: grid_pdf((f["a"] + f["b"]) / 2, f["b"] - f["a"], kind, s)
    return (
        F.when(f["pts"].isNotNull(), f).when(f["kind"] == "uniform", grid("uniform")).when(f["kind"] == "gaussian", grid("gaussian"))
        .when(f["kind"] == "unbounded", from_points(unbounded))
    )


def _normal_quantiles(s: int) -> list[float]:
    from statistics import NormalDist

    return [NormalDist().inv_cdf((i + 0.5) / s) for i in range(s)]


def resample_pdf(pdf, s: int) -> Column:
    """s even points over the support; each takes the mass of its cell."""
    f = _c(pdf)
    cell = (f["b"] - f["a"]) / s
    edge = lambda i: f["a"] + cell * i
    pts = F.transform(F.sequence(F.lit(1), F.lit(s)), lambda i: F.struct(
        (edge(i) - cell / 2).alias("x"), (cdf_at(f, edge(i)) - F.when(i == 1, F.lit(0.0)).otherwise(cdf_at(f, edge(i - 1)))).alias("p"),
        F.when(i == s, F.lit(1.0)).otherwise(cdf_at(f, edge(i))).alias("cdf")))
    return F.when(f["b"] <= f["a"], f).otherwise(from_points(F.filter(pts, lambda e: e["p"] > 0)))


def pdf_faults(pdf) -> Column:
    """Names of the rules a distribution breaks; empty if it is sound."""
    f = _c(pdf)
    pts = f["pts"]
    total = F.aggregate(pts, F.lit(0.0), lambda s, e: s + e["p"])
    rising = F.forall(F.sequence(F.lit(1), F.greatest(F.size(pts) - 1, F.lit(1))), lambda i: (i >= F.size(pts)) | (F.get(pts, i)["x"] > F.get(pts, i - 1)["x"]))
    rules = {
        "negative": F.exists(pts, lambda e: e["p"] < 0), "total": F.abs(total - 1) > 1e-6, "order": ~rising,
        "support": F.exists(pts, lambda e: (e["x"] < f["a"]) | (e["x"] > f["b"])), "empty": F.size(pts) == 0,
        "ends": f["a"] > f["b"],
    }
    return F.filter(F.array(*[F.when(F.coalesce(bad, F.lit(False)), F.lit(name)) for name, bad in rules.items()]), lambda x: x.isNotNull())


def attr_ranges(df: DataFrame, cols: list[str]) -> DataFrame:
    """One row with <col>_lo, <col>_hi, <col>_range of each column."""
    ends = df.agg(*[f(c).cast("double").alias(f"{c}_{n}") for c in cols for n, f in (("lo", F.min), ("hi", F.max))])
    return ends.select("*", *[(F.col(f"{c}_hi") - F.col(f"{c}_lo")).alias(f"{c}_range") for c in cols])


def perturb(df: DataFrame, cols: list[str], u: float, *key, salt: str = "noise") -> DataFrame:
    """Add normal noise with deviation u times a quarter of the column's range."""
    r = attr_ranges(df, cols)
    out = df.crossJoin(F.broadcast(r.select(*[f"{c}_range" for c in cols])))
    return out.withColumns({c: F.col(c) + normal(*key, salt=f"{salt}/{c}") * (u / 4) * F.col(f"{c}_range") for c in cols}).drop(*[f"{c}_range" for c in cols])
