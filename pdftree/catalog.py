"""Named queries of the tree engine and their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def queries() -> dict:
    from pdftree import experiments
    from pdftree.operators import gallery, method_queries, steps

    sweeps = {f.__name__: f for f in (experiments.sweep_samples, experiments.sweep_width, experiments.ablate_endpoint_fraction, experiments.model_curve)}
    return method_queries.QUERIES | gallery.QUERIES | steps.QUERIES | sweeps


def oracles() -> dict[str, str]:
    from pdftree.operators import gallery, method_queries, steps

    return method_queries.ORACLES | gallery.ORACLES | steps.ORACLES


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best root split of documents by their lines, by sampled end-points."""
    return queries()["best_split_docs"](spark, sf_dir)
