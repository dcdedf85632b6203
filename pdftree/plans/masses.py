"""Weights of tuples at nodes, and the class masses of sample points.

A node is a box, and attributes are independent, so a tuple's weight there is its own weight times one factor an
attribute: no distribution is ever rewritten on the way down a tree.
"""

from __future__ import annotations

from functools import reduce
from operator import mul

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pdftree.functions.pdfs import cdf_at, cdf_at_points
from pdftree.plans.schema import INF, Box, UncertainSchema

TINY = 1e-12


def frontier(spark: SparkSession, boxes: list[Box], schema: UncertainSchema) -> DataFrame:
    """One row a box: its bounds per numeric attribute, its values per categorical one, its shares of missing values."""
    k, n = len(schema.numeric), len(schema.attributes)
    rows = [(b.node, [b.bounds.get(j, (-INF, INF))[0] for j in range(k)], [b.bounds.get(j, (-INF, INF))[1] for j in range(k)], [b.cats.get(j) for j in range(k, n)], [b.missing.get(j, 1.0) for j in range(n)]) for b in boxes]
    return spark.createDataFrame(rows, "node int, lo array<double>, hi array<double>, cat array<string>, miss array<double>")


def numeric_factor(pdf: str, lo: Column, hi: Column, miss: Column, points: bool = False) -> Column:
    """Mass of a distribution in (lo, hi]; the node's share for a missing one. Free bounds skip the lookups."""
    at = cdf_at_points if points else cdf_at
    upper = F.when(hi == INF, 1.0).otherwise(at(pdf, hi))
    lower = F.when(lo == -INF, 0.0).otherwise(at(pdf, lo))
    return F.when((lo == -INF) & (hi == INF), 1.0).when(F.col(pdf).isNull(), miss).otherwise(upper - lower)


def categorical_factor(shares: str, value: Column, miss: Column) -> Column:
    """Share of a value; for a missing map, or one with none of the values met in training, the node's share."""
    return F.when(value.isNull(), 1.0).when(F.col(shares).isNull(), miss).otherwise(F.coalesce(F.try_element_at(F.col(shares), value), F.lit(0.0)))


def assign_mass(df: DataFrame, boxes: list[Box], schema: UncertainSchema, points: bool = False) -> DataFrame:
    """df's tuples at every box they reach: node, mass and the factor f<j> of each numeric attribute added.

    The boxes are one tree level and are broadcast; tuples without mass at a box leave. Set points if all distributions are sampled.
    """
    at = df.crossJoin(F.broadcast(frontier(df.sparkSession, boxes, schema)))
    k = len(schema.numeric)
    factors = {f"f{j}": numeric_factor(c, F.col("lo")[j], F.col("hi")[j], F.col("miss")[j], points) for j, c in enumerate(schema.numeric)}
    cats = [categorical_factor(c, F.col("cat")[j], F.col("miss")[k + j]) for j, c in enumerate(schema.categorical)]
    at = at.withColumns(factors)
    return at.withColumn("mass", reduce(mul, [F.col(f) for f in factors] + cats, F.col(schema.weight))).filter(F.col("mass") > TINY)


def class_sums(classes: list[str], label: Column, mass: Column, prefix: str) -> list[Column]:
    return [F.sum(F.when(label == c, mass).otherwise(0.0)).alias(f"{prefix}{i}") for i, c in enumerate(classes)]


def node_totals(at: DataFrame, classes: list[str], schema: UncertainSchema) -> DataFrame:
    """(node, t0, t1, ...): class masses of each node."""
    return at.groupBy("node").agg(*class_sums(classes, F.col(schema.label), F.col("mass"), "t"), F.count("*").alias("tuples"))


SAMPLES = "array<struct<attr:int,x:double,m:double,is_end:boolean>>"


def _inside(pdf: str, j: int) -> Column:
    """Attribute j's points inside the box."""
    lo, hi = F.col("lo")[j], F.col("hi")[j]
    return F.when((lo == -INF) & (hi == INF), F.col(pdf)["pts"]).otherwise(F.filter(F.col(pdf)["pts"], lambda e: (e["x"] > lo) & (e["x"] <= hi)))


def _samples(j: int) -> Column:
    """Attribute j's points inside the box with their masses at the node."""
    weight, first, last = F.col(f"_w{j}"), F.col(f"_a{j}"), F.col(f"_b{j}")
    rows = F.transform(F.col(f"_in{j}"), lambda e: F.struct(
        F.lit(j).alias("attr"), e["x"].alias("x"), (e["p"] * weight).alias("m"), ((e["x"] == first) | (e["x"] == last)).alias("is_end")))
    return F.coalesce(rows, F.array().cast(SAMPLES))


def explode_masses(at: DataFrame, schema: UncertainSchema) -> DataFrame:
    """(node, label, attr, x, m, is_end): every sample point with mass at a node; is_end marks a tuple's first and last.

    Each attribute's points are cut to the box once, in a projection of their own: inside the lambda they would be cut again for every point.
    """
    k = range(len(schema.numeric))
    at = at.select("node", F.col(schema.label).alias("label"), *[_inside(c, j).alias(f"_in{j}") for j, c in enumerate(schema.numeric)], *[(F.col("mass") / F.col(f"f{j}")).alias(f"_w{j}") for j in k])
    at = at.withColumns({f"_a{j}": F.get(F.col(f"_in{j}"), F.lit(0))["x"] for j in k} | {f"_b{j}": F.try_element_at(F.col(f"_in{j}"), F.lit(-1))["x"] for j in k})
    return at.select("node", "label", F.inline(F.concat(*[_samples(j) for j in k]))).filter("m > 0")


def point_masses(samples: DataFrame, classes: list[str]) -> DataFrame:
    """(node, attr, x, m0, m1, ..., is_end): class masses per distinct sample point, summed before the shuffle."""
    return samples.groupBy("node", "attr", "x").agg(*class_sums(classes, F.col("label"), F.col("m"), "m"), F.max("is_end").alias("is_end"))
