"""Accuracy and cost measures, confidence intervals and the width rule."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: 97.5 % points of Student's t for 1 to 30 degrees of freedom.
T975 = (12.706, 4.303, 3.182, 2.776, 2.571, 2.447, 2.365, 2.306, 2.262, 2.228, 2.201, 2.179, 2.160, 2.145, 2.131, 2.120, 2.110, 2.101, 2.093, 2.086, 2.080, 2.074, 2.069, 2.064, 2.060, 2.056, 2.052, 2.048, 2.045, 2.042)


def accuracy(scored: DataFrame) -> DataFrame:
    """One row: share of tuples whose likeliest class is right, the error rate, their number."""
    return scored.agg(F.avg(F.col("correct").cast("int")).alias("accuracy"), (1 - F.avg(F.col("correct").cast("int"))).alias("error_rate"), F.count("*").alias("tuples"))


def confusion(scored: DataFrame, classes: list[str]) -> DataFrame:
    """Rows by label, one column a predicted class."""
    return scored.groupBy("label").pivot("predicted", classes).count().na.fill(0, classes)


def recalls(scored: DataFrame) -> DataFrame:
    return scored.groupBy("label").agg(F.avg(F.col("correct").cast("int")).alias("recall"), F.count("*").alias("tuples"))


def losses(proba: DataFrame, classes: list[str]) -> DataFrame:
    """Mean log loss and Brier score of probs against label."""
    p = F.coalesce(F.try_element_at("probs", F.col("label")), F.lit(0.0))
    squares = sum(F.pow(F.col("probs")[c], F.lit(2.0)) for c in classes)
    return proba.agg(F.avg(-F.ln(F.greatest(p, F.lit(1e-15)))).alias("log_loss"), F.avg(squares - 2 * p + 1).alias("brier"))


def confidence_interval(trials: DataFrame, by: list[str], value: str = "accuracy") -> DataFrame:
    """Mean and 95 % interval of a value over trials (Student's t)."""
    t = F.array(*[F.lit(x) for x in T975])
    s = trials.groupBy(*by).agg(F.avg(value).alias("mean"), F.coalesce(F.stddev_samp(value), F.lit(0.0)).alias("sd"), F.count("*").alias("n"))
    half = F.when(F.col("n") > 1, F.when(F.col("n") <= 31, F.get(t, (F.col("n") - 2).cast("int"))).otherwise(1.96) * F.col("sd") / F.sqrt("n")).otherwise(0.0)
    return s.select(*by, "mean", (F.col("mean") - half).alias("low"), (F.col("mean") + half).alias("high"), "n")


def matched_width(u, base: float) -> Column:
    """Width that matches an inherent noise of width base plus an injected one of u."""
    u = u if isinstance(u, Column) else F.lit(float(u))
    return F.sqrt(F.lit(base) ** 2 + u * u)


def estimate_base_width(trials: DataFrame) -> float:
    """Middle of the widths w whose interval overlaps that of the best, from trials (w, accuracy) without injected noise."""
    ci = confidence_interval(trials, ["w"])
    best = ci.orderBy(F.desc("mean"), "w").limit(1).select(F.col("low").alias("best_low"), F.col("high").alias("best_high"))
    near = ci.crossJoin(F.broadcast(best)).filter("low <= best_high and high >= best_low")
    return near.agg(((F.min("w") + F.max("w")) / 2).alias("m")).first().m


def pruning_effectiveness(costs: DataFrame) -> DataFrame:
    """costs(strategy, evaluations, ...) with each strategy's share of the exhaustive evaluations and what it prunes."""
    whole = costs.filter("strategy = 'exhaustive'").select(F.col("evaluations").alias("all"))
    return costs.crossJoin(F.broadcast(whole)).withColumn("share", F.col("evaluations") / F.col("all")).withColumn("pruned", 1 - F.col("share")).drop("all")


def compare_with_baseline(results: DataFrame, by: list[str]) -> DataFrame:
    """results(by..., method, accuracy) with the mean tree's accuracy, the difference, and whether it lost."""
    base = results.filter("method = 'mean'").select(*by, F.col("accuracy").alias("baseline"))
    return results.filter("method <> 'mean'").join(F.broadcast(base), by).withColumns({"difference": F.col("accuracy") - F.col("baseline"), "worse": F.col("accuracy") < F.col("baseline")})
