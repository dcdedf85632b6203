"""Connected components of an edge table by rounds of contraction.

Each round hooks every node on its best neighbour (most links first, so stars fold at once; then a new hash each round, so long
paths shrink by a constant factor), relabels the edges and drops loops. Rounds are written to the shared folder, never collected.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pdftree.llm.common import materialise


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges(a bigint, b bigint) -> (node, root) for every node with an edge. Roots are arbitrary members."""
    edges = materialise(edges.select(F.col("a").alias("u"), F.col("b").alias("v")).filter("u <> v").distinct(), "edges")
    label = None
    for turn in range(max_rounds):
        if edges.isEmpty():
            break
        both = edges.union(edges.select("v", "u"))
        degree = materialise(both.groupBy(F.col("u").alias("node")).agg(F.count("*").alias("degree")), "degrees")
        rank = lambda node, degree: F.struct((-F.col(degree)).alias("d"), F.xxhash64(F.col(node), F.lit(turn)).alias("h"), F.col(node).alias("node"))  # noqa: E731, B023
        ends = both.join(degree.withColumnRenamed("node", "v"), "v")
        hook = ends.groupBy(F.col("u").alias("node")).agg(F.min(rank("v", "degree")).alias("best"), F.count("*").alias("own"))
        hook = materialise(hook.select("node", F.least("best", rank("node", "own"))["node"].alias("up")), "hooks")
        edges = materialise(
            edges.join(hook.withColumnsRenamed({"node": "u", "up": "x"}), "u").join(hook.withColumnsRenamed({"node": "v", "up": "y"}), "v")
            .select(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v")).filter("u <> v").distinct(),
            "edges",
        )
        if label is None:
            label = hook.withColumnRenamed("up", "root")
        else:
            label = materialise(
                label.join(hook.withColumnRenamed("node", "root"), "root", "left").select(F.col("node"), F.coalesce("up", "root").alias("root")), "labels"
            )
    else:
        raise RuntimeError("components did not settle")
    return label if label is not None else edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
