"""Live distributions from measurement streams, last readings with staleness, and classification of live tuples.

State is bounded: a histogram on a fixed grid per key, or one reading per key, both with time-outs; windows close by watermark.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pdftree.functions import pdfs
from pdftree.operators.predict import class_probabilities, top_label
from pdftree.operators.tree import Tree


def windowed_pdfs(events: DataFrame, key: str, value: str, ts: str = "ts", length: str = "1 hour", slide: str | None = None, late: str = "1 hour", decimals: int = 1) -> DataFrame:
    """(window, key, pdf): one distribution per key and window.

    Readings are counted by window, key and rounded value first, so state holds one number a distinct value, not the readings; a
    second aggregation over the closed windows puts the counts together. On a stream this needs the append mode.
    """
    w = F.window(ts, length, slide) if slide else F.window(ts, length)
    counts = events.withWatermark(ts, late).groupBy(w.alias("window"), key, F.round(value, decimals).alias("x")).agg(F.count("*").alias("n"))
    values = counts.filter("x is not null").groupBy("window", key).agg(F.array_sort(F.collect_list(F.struct("x", "n"))).alias("v"), F.sum("n").alias("total"))
    # Points with running counts, one step a distinct value.
    start = F.struct(F.lit(0).cast("bigint").alias("run"), F.array().cast("array<bigint>").alias("runs"))
    runs = F.aggregate("v", start, lambda a, e: F.struct((a["run"] + e["n"]).alias("run"), F.array_append(a["runs"], a["run"] + e["n"]).alias("runs")))["runs"]
    pts = F.zip_with("v", runs, lambda e, run: F.struct(e["x"].alias("x"), (e["n"] / F.col("total")).alias("p"), (run / F.col("total")).alias("cdf")))
    return values.select("window", key, pdfs.from_points(pts).alias("pdf"))


def session_pdfs(events: DataFrame, key: str, value: str, ts: str = "ts", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(session, key, mean, deviation, readings) of readings at most gap apart."""
    return events.withWatermark(ts, late).groupBy(F.session_window(ts, gap).alias("session"), key).agg(F.avg(value).alias("mean"), F.stddev_pop(value).alias("deviation"), F.count("*").alias("readings"))


def once_each(events: DataFrame, keys: list[str], ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Repeated deliveries dropped within the watermark."""
    return events.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def running_histograms(events: DataFrame, key: str, value: str, lo: float, hi: float, bins: int = 32, idle_ms: int | None = 86_400_000) -> DataFrame:
    """(key, n, counts) after each micro-batch: a histogram of all readings so far on a fixed grid; dropped when a key is idle (never, if idle_ms is None)."""
    def update(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        counts = list(state.get[0]) if state.exists else [0] * bins
        for f in frames:
            place = ((f["value"] - lo) / (hi - lo) * bins).clip(0, bins - 1).astype(int)
            for i, c in place.value_counts().items():
                counts[i] += int(c)
        state.update((counts,))
        if idle_ms is not None:
            state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame({"key": [k[0]], "n": [sum(counts)], "counts": [counts]})

    kind = dict(events.dtypes)[key]
    rows = events.select(F.col(key).alias("key"), F.col(value).cast("double").alias("value"))
    return rows.groupBy("key").applyInPandasWithState(update, f"key {kind}, n bigint, counts array<bigint>", "counts array<bigint>", "update", GroupStateTimeout.NoTimeout if idle_ms is None else GroupStateTimeout.ProcessingTimeTimeout)


def histogram_pdf(counts, lo: float, hi: float, bins: int = 32):
    """A histogram column as a sampled distribution at bin middles."""
    c = F.col(counts) if isinstance(counts, str) else counts
    total = F.aggregate(c, F.lit(0).cast("bigint"), lambda s, x: s + x)
    step = (hi - lo) / bins
    pts = F.transform(c, lambda x, i: F.struct((F.lit(lo) + (i + 0.5) * step).alias("x"), (x / total).alias("p"), (F.aggregate(F.slice(c, 1, i + 1), F.lit(0).cast("bigint"), lambda s, y: s + y) / total).alias("cdf")))
    return pdfs.from_points(F.filter(pts, lambda e: e["p"] > 0))


def classify_stream(tuples: DataFrame, tree: Tree) -> DataFrame:
    """Live tuples with probs and predicted; expressions only, so no state and no shuffle."""
    keep = [c for c in tuples.columns if c not in tree.schema.attributes]
    return tuples.select(*keep, class_probabilities(tree).alias("probs")).withColumn("predicted", top_label(F.col("probs")))


def join_labels(readings: DataFrame, labels: DataFrame, key: str, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Readings (key, ts) joined to labels (key, label_ts) that follow within an interval: both sides are bounded by watermarks."""
    r = readings.withWatermark("ts", late)
    lab = labels.withColumnRenamed(key, "_key").withWatermark("label_ts", late)
    return r.join(lab, F.expr(f"{key} = _key and label_ts >= ts and label_ts <= ts + interval {within}")).drop("_key")
