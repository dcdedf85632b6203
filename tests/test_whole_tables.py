"""Grids read the whole of the tables that they name."""

from pyspark.sql import functions as F

import __spark_entry__ as entry
from pdftree import experiments

SF = "/root/testdata/sf0.001"


def test_the_accuracy_grid_is_on_all_line_items(spark, monkeypatch):
    """Every line item and all four numbers reach every setting, each item once over the folds."""
    seen, run = {}, experiments.run_trials

    def kept(data, trials, attrs, stop=None):
        seen.update(rows=data.count(), attrs=attrs, trials=len(trials), sums=data.agg(*[F.sum(F.col(f"xs{j}")[0]).alias(f"s{j}") for j in range(4)]).first())
        seen["results"] = run(data, trials, attrs, stop)
        return seen["results"]

    monkeypatch.setattr(experiments, "run_trials", kept)
    grid = entry.queries()["acc_grid_items"](spark, SF).collect()
    li = spark.read.parquet(f"{SF}/lineitem.parquet")
    n = li.count()
    assert (seen["rows"], seen["attrs"], seen["trials"]) == (n, 4, 45)
    want = li.agg(*[F.sum(F.col(c).cast("double")) for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax")]).first()
    assert all(abs(a - b) < 1e-6 * abs(b) for a, b in zip(seen["sums"], want, strict=True))
    assert {r.tuples for r in seen["results"].groupBy("method", "kind", "w").agg(F.sum("tuples").alias("tuples")).collect()} == {n}
    assert len(grid) == 9 and {r.dataset for r in grid} == {"items"} and all(0.5 < r.accuracy < 1 for r in grid)
