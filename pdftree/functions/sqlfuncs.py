"""SQL functions over distributions: plain SQL expressions, so the optimizer sees through them; Arrow twins for closed forms and fast lookups."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, StructField, StructType

from pdftree.functions.pdfs import PDF

_SAMPLED = "CASE WHEN z < f.a THEN 0D WHEN z >= f.b THEN 1D ELSE coalesce(try_element_at(filter(f.pts, e -> e.x <= z), -1).cdf, 0D) END"


def register(spark: SparkSession) -> None:
    """pdf_cdf(f, z), pdf_mass(f, lo, hi), pdf_mean(f), pdf_point(x) for sampled distributions, as temporary functions."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION pdf_cdf(f {PDF}, z DOUBLE) RETURNS DOUBLE RETURN {_SAMPLED}")
    both = [_SAMPLED.replace("z", z) for z in ("hi", "lo")]
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION pdf_mass(f {PDF}, lo DOUBLE, hi DOUBLE) RETURNS DOUBLE RETURN ({both[0]}) - ({both[1]})")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION pdf_mean(f {PDF}) RETURNS DOUBLE RETURN aggregate(f.pts, 0D, (s, e) -> s + e.x * e.p)")
    spark.udtf.register("unfold_pdf", UnfoldPdf)


@pandas_udf(DoubleType())
def normal_cdf_exact(z: pd.Series) -> pd.Series:
    """Standard normal distribution function to full precision."""
    from math import erf, sqrt

    return z.map(lambda v: 0.5 * (1 + erf(v / sqrt(2))), na_action="ignore")


@pandas_udf(DoubleType())
def cdf_lookup(xs: pd.Series, cdf: pd.Series, z: pd.Series) -> pd.Series:
    """Mass at or below z, from arrays of points (rising) and running shares: one comparison of all points of a batch, no loop over rows."""
    import numpy as np

    known = (xs.notna() & cdf.notna() & z.notna()).to_numpy()
    out = np.full(len(z), np.nan)
    sizes = np.array([len(x) for x in xs[known]], int)
    if sizes.sum():
        points, shares = np.concatenate(xs[known].to_numpy()).astype(float), np.concatenate(cdf[known].to_numpy()).astype(float)
        of = np.repeat(np.arange(len(sizes)), sizes)
        below = np.bincount(of[points <= z[known].to_numpy(float)[of]], minlength=len(sizes))
        first = np.cumsum(sizes) - sizes
        out[known] = np.where(below > 0, shares[np.minimum(first + np.maximum(below, 1) - 1, len(shares) - 1)], 0.0)
    elif known.any():
        out[known] = 0.0
    return pd.Series(out).where(pd.Series(known), None)


@udtf(returnType=StructType([StructField(c, DoubleType()) for c in ("x", "p", "cdf")]))
class UnfoldPdf:
    """Rows (x, p, cdf) of a sampled distribution."""

    def eval(self, f):
        if f is not None and f["pts"] is not None:
            for e in f["pts"]:
                yield e["x"], e["p"], e["cdf"]
