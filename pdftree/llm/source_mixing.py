"""Mixing sources to target weights by iterative proportional fitting, in DataFrame functions only.

Token totals of (source, language, topic) cells are raked in turn to the three target marginals. The ratio of a cell's
fitted to its own weight, times the wished share of all tokens, is the expected number of copies of each of its documents:
its whole part always, one more when a number drawn from a hash of the id is below the rest, so samples are reproducible and
nested in the rate, and ratios above 1 are met by copies.

targets may state a dimension's weights by key ({"source": {"web": 3, "books": 1}, ...}); keys left out get none. Dimensions
not stated get tempered shares (share ** temper, normalised): large sources are cut, small ones lifted. Raking goes on to a stated
residual (sample_mixed), or for a fixed number of rounds (the query, whose SQL does the same).

Cells are the keys met, not rows. While their counted number is within max_cells one task holds them and no round shuffles;
beyond it a round's three sums are shuffled by key. Totals of all cells are one-row sums, joined to the cells.

Defined results: null sources, languages and topics form cells of their own, named (none); null or empty text has no tokens and
keeps its cell's ratio; cells without tokens have ratio 1; repeated ids share their draw; extra columns are left alone, whatever their names.
"""

from __future__ import annotations

import warnings

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pdftree.llm.common import broadcast_if_small, materialise, scratch, unit_draw

DIMENSIONS = ("source", "lang", "topic")
NONE = "(none)"
#: Rounds of raking in one plan (10 is a multiple): every window of a plan is code that the driver makes and keeps.
PER_PLAN = 5


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def topic_of(text: Column) -> Column:
    """A coarse topic by what the text holds."""
    t = F.coalesce(text, F.lit(""))
    return (
        F.when(F.contains(t, F.lit("icense")), "license").when(F.contains(t, F.lit("@")), "contact")
        .when(F.contains(t, F.lit("***")), "markup").when(F.length(t) < 600, "note").when(F.length(t) < 6000, "article").otherwise("book")
    )


def described(docs: DataFrame, topic: Column | None = None) -> DataFrame:
    """(row, _source, _lang, _topic, _tokens): docs' columns as one struct, out of reach of the working columns."""
    name = lambda c: F.coalesce(c.cast("string"), F.lit(NONE))
    return docs.select(
        F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), name(F.col("source")).alias("_source"), name(F.col("lang")).alias("_lang"),
        name(topic if topic is not None else topic_of(F.col("text"))).alias("_topic"), word_count(F.col("text")).alias("_tokens"),
    )


def _one_task(cells: DataFrame, max_cells: int) -> DataFrame:
    """While cells are few one task has them all: windows over them need no exchange."""
    return cells.coalesce(1) if cells.count() <= max_cells else cells


def _farthest(cells: DataFrame) -> float:
    """Greatest distance of a marginal from its target, relative to the target (or, where that is 0, to all tokens)."""
    gaps = []
    for d in DIMENSIONS:
        target = F.col(f"target_{d}")
        gaps.append(F.abs(F.sum("x").over(Window.partitionBy(f"_{d}")) - target) / F.when(target > 0, target).otherwise(F.col("total")))
    return cells.select(F.greatest(*gaps).alias("gap")).agg(F.max("gap")).first()[0] or 0.0


def _with_targets(cells: DataFrame, tempers: dict[str, float], targets: dict[str, dict[str, float]]) -> DataFrame:
    """cells(own) with total and target_<dimension>, the tokens that the dimension's key is to have.

    Each dimension's keys are summed from the cells as they were read, so the plan grows by a piece a dimension, not by a factor.
    """
    total = cells.agg(F.sum("own").alias("total"))
    out = cells.crossJoin(F.broadcast(total))
    for d in DIMENSIONS:
        keys = cells.groupBy(f"_{d}").agg(F.sum("own").alias("m")).crossJoin(F.broadcast(total.withColumnRenamed("total", "t")))
        if d in targets:
            stated = F.create_map(*[x for k, v in targets[d].items() for x in (F.lit(k), F.lit(float(v)))]) if targets[d] else F.create_map().cast("map<string,double>")
            keys = keys.withColumn("p", F.coalesce(F.try_element_at(stated, F.col(f"_{d}")), F.lit(0.0)))
        else:
            keys = keys.withColumn("p", F.pow(F.col("m") / F.col("t"), F.lit(tempers[d])))
        keys = keys.crossJoin(F.broadcast(keys.agg(F.sum("p").alias("all"))))
        share = F.when(F.col("all") > 0, F.col("p") / F.col("all")).otherwise(0.0)
        out = out.join(keys.select(f"_{d}", (share * F.col("t")).alias(f"target_{d}")), f"_{d}")
    return out


def fitted_cells(
    rows: DataFrame, tempers: dict[str, float], rate: float, rounds: int, max_cells: int = 1_000_000, residual: float | None = None,
    targets: dict[str, dict[str, float]] | None = None,
) -> DataFrame:
    """(_source, _lang, _topic, ratio) of each cell: expected copies of its documents.

    With a residual, raking goes on after rounds until no marginal is farther than that from its target. Targets that the cells
    met cannot reach (the distance falls by less than 5 % in ten rounds) are reported by a warning.
    """
    cells = materialise(rows.groupBy("_source", "_lang", "_topic").agg(F.sum("_tokens").cast("double").alias("own")), "cells").filter("own > 0")
    cells = _one_task(materialise(_with_targets(cells, tempers, targets or {}).withColumn("x", F.col("own")), "targets"), max_cells)
    turn, gap = 0, None
    while True:
        if turn >= rounds and turn % 10 == 0:
            if residual is None:
                break
            last, gap = gap, _farthest(cells)
            if gap <= residual:
                break
            if last is not None and gap > 0.95 * last:
                warnings.warn(f"source mixing: marginals stay up to {gap:.3g} from their targets after {turn} rounds", stacklevel=2)
                break
        elif turn >= rounds and residual is None:
            break
        for d in DIMENSIONS:
            have = F.sum("x").over(Window.partitionBy(f"_{d}"))
            cells = cells.withColumn("x", F.when(have > 0, F.col("x") * F.col(f"target_{d}") / have).otherwise(0.0))
        turn += 1
        if turn % PER_PLAN == 0:
            cells = _one_task(materialise(cells, "raked"), max_cells)
    return cells.select("_source", "_lang", "_topic", (F.lit(rate) * F.col("x") / F.col("own")).alias("ratio"))


def mixed(
    docs: DataFrame, rate: float = 0.8, tempers: dict[str, float] | None = None, rounds: int = 20, salt: str = "mix", topic: Column | None = None,
    residual: float | None = None, targets: dict[str, dict[str, float]] | None = None,
) -> DataFrame:
    """(row, _source, _lang, _topic, _tokens, _ratio, _probability, _draw, _kept, _copies): every row of docs, as a struct, with its weight."""
    rows = described(docs, topic)
    with scratch(docs.sparkSession):
        cells = fitted_cells(rows, {"source": 0.7, "lang": 0.8, "topic": 0.9} | (tempers or {}), rate, rounds, residual=residual, targets=targets)
        cells = materialise(cells.withColumnRenamed("ratio", "_ratio"), "ratios", keep=True)
    out = rows.join(broadcast_if_small(cells), ["_source", "_lang", "_topic"], "left").withColumn("_ratio", F.coalesce("_ratio", F.lit(1.0)))
    out = out.withColumns({"_probability": F.least(F.col("_ratio"), F.lit(1.0)), "_draw": unit_draw(F.col("row.doc_id"), salt=salt)})
    whole = F.floor("_ratio")
    return out.withColumns({"_kept": F.col("_draw") < F.col("_probability"), "_copies": (whole + (F.col("_draw") < F.col("_ratio") - whole).cast("int")).cast("int")})


def mixing_query(docs: DataFrame) -> DataFrame:
    return mixed(docs).select(
        F.col("row.doc_id").alias("doc_id"), F.col("_source").alias("source"), F.col("_lang").alias("lang"), F.col("_topic").alias("topic"), F.col("_tokens").alias("n_tokens"),
        F.round("_ratio", 6).alias("ratio"), F.round("_probability", 6).alias("probability"), F.col("_kept").alias("kept"), F.col("_copies").alias("copies"),
    )


def sample_mixed(docs: DataFrame, residual: float = 1e-6, **params) -> DataFrame:
    """The sample: each row of docs as often as its ratio says; same columns."""
    return mixed(docs, residual=residual, **params).withColumn("_copy", F.explode(F.array_repeat(F.lit(0), F.col("_copies")))).select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns])
