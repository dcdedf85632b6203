"""Running class counts over sample points, end-points, intervals and their kinds."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

TINY = 1e-12
BY = ["node", "attr"]


def bucket_cuts(points: DataFrame, n: int, buckets: int) -> DataFrame:
    """(node, attr, cuts, x_last, t0, t1, ...): approximate quantiles of x, as a table of fixed rows, one an attribute of a node.

    They are computed once, here: quantile sketches merged in another order give other cuts, and counts below a bucket must be of the same cuts as those inside.
    """
    found = points.groupBy(*BY).agg(F.percentile_approx("x", [i / buckets for i in range(1, buckets)], 1000).alias("cuts"), F.max("x").alias("x_last"), *[F.sum(f"m{i}").alias(f"t{i}") for i in range(n)])
    return points.sparkSession.createDataFrame(found.collect(), found.schema)


def cumulate(points: DataFrame, n: int, buckets: int = 0, cuts: DataFrame | None = None) -> DataFrame:
    """points with c0, c1, ... (class masses at or below x), t0, ... (of the attribute), x_last (largest x) and iv (end-points below x).

    Interval i is (i-th end, next end]; 0 lies up to the first. With buckets, x is first cut at approximate quantiles: sums within
    buckets and over the few bucket totals replace one sort of a whole attribute, which for the root is the whole column. cuts: bucket_cuts of
    the same points, if they are known.
    """
    points = points.drop("iv", "x_last", *[f"{p}{i}" for i in range(n) for p in "ct"]).withColumn("_e", F.col("is_end").cast("int"))
    whole = Window.partitionBy(*BY)
    sums = {f"c{i}": F.sum(f"m{i}") for i in range(n)} | {"iv": F.sum("_e")}
    if buckets < 2:  # one bucket has no cuts
        upto = whole.orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
        run = points.withColumns({k: v.over(upto) for k, v in sums.items()} | {"x_last": F.max("x").over(whole)} | {f"t{i}": F.sum(f"m{i}").over(whole) for i in range(n)})
        return run.withColumn("iv", F.col("iv") - F.col("_e")).drop("_e")
    cuts = bucket_cuts(points, n, buckets) if cuts is None else cuts
    cut = points.join(F.broadcast(cuts), BY).withColumn("_b", F.size(F.filter("cuts", lambda q: q < F.col("x")))).drop("cuts")
    per = cut.groupBy(*BY, "_b").agg(*[v.alias(f"_{k}") for k, v in sums.items()])
    before = whole.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per.select(*BY, "_b", *[F.coalesce(F.sum(f"_{k}").over(before), F.lit(0)).alias(f"_{k}") for k in sums])
    upto = Window.partitionBy(*BY, "_b").orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
    run = cut.join(F.broadcast(offsets), [*BY, "_b"]).withColumns({k: F.col(f"_{k}") + v.over(upto) for k, v in sums.items()})
    return run.withColumn("iv", F.col("iv") - F.col("_e")).drop("_e", "_b", *[f"_{k}" for k in sums])


def percentile_ends(points: DataFrame, n: int, steps: int = 9) -> DataFrame:
    """points with is_end set where a class's running count first reaches a (steps + 1)-quantile: stand-ins for end-points of unbounded distributions."""
    parts = steps + 1
    place = lambda c, t: F.least(F.floor(parts * c / t + 1e-9), F.lit(steps))
    hit = [F.when(F.col(f"t{i}") > TINY, place(F.col(f"c{i}"), F.col(f"t{i}")) > place(F.col(f"c{i}") - F.col(f"m{i}"), F.col(f"t{i}"))).otherwise(F.lit(False)) for i in range(n)]
    return points.withColumn("is_end", F.array_contains(F.array(*hit), True))


def interval_table(points: DataFrame, n: int, iv: str = "iv", end: str = "is_end", keys: tuple[str, ...] = ()) -> DataFrame:
    """One row an interval: lo, hi, n<i>/k<i>/r<i> (class masses below, inside, above), kind and the number of inner points.

    kind: 0 empty, 1 homogeneous, 2 or more heterogeneous (classes with mass). The last point of an attribute is no candidate.
    """
    inner = (~F.col(end)) & (F.col("x") < F.col("x_last"))
    sums = points.groupBy(*BY, iv, *keys).agg(
        F.min("x").alias("x_first"), F.max("x").alias("hi"), F.sum(inner.cast("int")).alias("inner"),
        *[F.sum(f"m{i}").alias(f"k{i}") for i in range(n)],
        *[F.max(f"c{i}").alias(f"hi_c{i}") for i in range(n)], *[F.first(f"t{i}").alias(f"t{i}") for i in range(n)],
    )
    lo = F.lag("hi").over(Window.partitionBy(*BY).orderBy(iv))
    table = sums.withColumn("lo", lo).withColumns({f"n{i}": F.greatest(F.col(f"hi_c{i}") - F.col(f"k{i}"), F.lit(0.0)) for i in range(n)} | {f"r{i}": F.greatest(F.col(f"t{i}") - F.col(f"hi_c{i}"), F.lit(0.0)) for i in range(n)})
    kind = sum(F.when(F.col(f"k{i}") > TINY, 1).otherwise(0) for i in range(n))
    return table.withColumn("kind", kind).drop(*[f"hi_c{i}" for i in range(n)])


def endpoint_sample(points: DataFrame, fraction: float) -> DataFrame:
    """points with is_coarse and wide: about a fraction of the end-points in order, the first and last of each attribute always, and the
    number of coarse end-points below x. Both follow from iv, the number of end-points below, without another sort."""
    step = max(1, round(1 / fraction))
    ends, rank = F.col("is_end"), F.col("iv")
    last = points.filter("is_end").groupBy(*BY).agg(F.max("iv").alias("_last"))
    coarse = ends & ((rank % step == 0) | (rank == F.col("_last")))
    # Ends 0, step, 2 step, ... lie below a point with iv ends below it; the very last has nothing above.
    wide = F.ceil(rank / F.lit(step)).cast("long")
    return points.join(F.broadcast(last), BY).withColumns({"is_coarse": coarse, "wide": wide}).drop("_last")
