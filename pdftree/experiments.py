"""Experiment workloads: accuracy and cost over error models, widths, noise, sample counts, strategies and measures.

One trial (a fold of a setting) builds and tests one tree. A repeated trial draws its folds and its noise anew, by a salt of its number. Up to MOST_TUPLES tuples, MOST_VALUES of their numbers and MOST_POINTS given points it does so
inside one task that holds the whole dataset (made error models are never listed there), so a grid of trials runs in parallel; larger data go through build_tree and predict, one trial after the other.
"""

from __future__ import annotations

import json
import time
from collections.abc import Iterable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pdftree.functions import pdfs
from pdftree.functions.portable import fold_number, fold_of, normal, normal_of
from pdftree.operators import evaluate
from pdftree.operators.predict import classified_by_join
from pdftree.operators.tree import StopRules, build_tree
from pdftree.plans.bestsplit import Plan
from pdftree.plans.schema import Box, UncertainSchema
from pdftree.plans.shaped import apart as _apart
from pdftree.sources import datasets as ds
from pdftree.sources.tables import load

MOST_TUPLES = 2_400_000
MOST_VALUES = 4_800_000  # tuples times attributes
MOST_POINTS = 5_000_000
RESULT = (
    "dataset string, method string, kind string, measure string, strategy string, w double, u double, s int, frac double, fold int, trial int, tuples bigint, correct bigint, "
    "accuracy double, evaluations bigint, nodes int, seconds double"
)
KINDS = {"string": pa.string(), "double": pa.float64(), "int": pa.int32(), "bigint": pa.int64()}
ARROW_RESULT = pa.schema([(name, KINDS[kind]) for name, kind in (c.split() for c in RESULT.split(","))])


def as_trial_data(df: DataFrame, attrs: tuple[str, ...], folds: int, salt: str = "cv") -> DataFrame:
    """(tid, label, fold, xs0, ps0, xs1, ...) of distributions, the form trials read."""
    points = lambda c, f: F.transform(F.col(c)["pts"], lambda e: e[f])
    return df.select("tid", "label", fold_of("tid", folds=folds, salt=salt).alias("fold"), *[x for j, c in enumerate(attrs) for x in (points(c, "x").alias(f"xs{j}"), points(c, "p").alias(f"ps{j}"))])


def settings(dataset: str, folds: Iterable[int], **grid) -> list[dict]:
    """All combinations of the lists in grid for every fold; a fold of -1 trains and tests on everything."""
    out = [{}]
    for k, vs in grid.items():
        out = [{**o, k: v} for o in out for v in vs]
    base = {"dataset": dataset, "method": "dist", "kind": "raw", "measure": "entropy", "strategy": "sampled_ends", "w": 0.0, "u": 0.0, "s": 20, "frac": 0.1, "trial": 0}
    return [{**base, **o, "fold": f} for o in out for f in folds]


def run_trials(data: DataFrame, trials: list[dict], attrs: int, stop: StopRules | None = None) -> DataFrame:
    """Results of the trials on data, which run at once; each trial is one group of data's rows, and one task, while these fit."""
    stop, spark = stop or StopRules(max_depth=6, min_weight=4, min_gain=0.01), data.sparkSession
    data = data.persist()
    try:
        size = data.agg(F.count("*").alias("tuples"), *[F.sum(F.coalesce(F.array_size(f"xs{j}"), F.lit(0))).alias(f"n{j}") for j in range(attrs)]).first()
        if size.tuples > MOST_TUPLES or size.tuples * attrs > MOST_VALUES or sum(size[f"n{j}"] or 0 for j in range(attrs)) > MOST_POINTS:
            return spark.createDataFrame([distributed_trial(data, t, attrs, stop) for t in trials], RESULT)

        def one(table: pa.Table) -> pa.Table:
            rows = pa.concat_tables([pa.ipc.open_stream(b.as_buffer()).read_all() for b in table.column("block")])
            return pa.Table.from_pylist([run_trial(rows, json.loads(table.column("setting")[0].as_py()), attrs, stop)], ARROW_RESULT)

        return spark.createDataFrame(_side_by_side(_packed(data, trials, attrs), trials).groupBy("number").applyInArrow(one, RESULT).collect(), RESULT)
    finally:
        data.unpersist()


def _form(t: dict) -> str:
    """What a trial reads of the given distributions: their means or medians, where no noise is injected first, or all points."""
    return t["method"] if t["method"] in ("mean", "median") and not t["u"] else "points"


def _packed(data: DataFrame, trials: list[dict], attrs: int) -> DataFrame:
    """(form, block): data's rows in blocks of Arrow bytes, once for each form that trials read. Rows are turned into arrays, middles taken and folds of repeated trials (fold<n>) drawn once, not once a trial."""
    forms = sorted({_form(t) for t in trials})

    def pack(batches: Iterable[pa.RecordBatch]) -> Iterable[pa.RecordBatch]:
        for batch in batches:
            for form in forms:
                table = pa.Table.from_batches([batch])
                for j in range(attrs if form != "points" else 0):
                    of, x = _arrays(table, f"xs{j}")
                    first, ends = np.flatnonzero(np.diff(of, prepend=-1)), np.zeros(len(batch) + 1, np.int32)
                    ends[1:] = np.cumsum(np.bincount(of[first], minlength=len(batch)))
                    for name, v in ((f"xs{j}", _middles(form, x, _arrays(table, f"ps{j}")[1], first)), (f"ps{j}", np.ones(len(first)))):
                        table = table.set_column(table.schema.get_field_index(name), name, pa.ListArray.from_arrays(pa.array(ends), pa.array(v, pa.float64())))
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, table.schema) as out:
                    out.write_table(table)
                yield pa.RecordBatch.from_arrays([pa.array([form]), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["form", "block"])

    again = sorted({t["trial"] for t in trials if t["trial"]})
    if again:
        folds = (data.agg(F.max("fold")).first()[0] or 0) + 1
        data = data.withColumns({f"fold{n}": fold_of("tid", folds=folds, salt=f"cv/{n}") for n in again})
    return data.mapInArrow(pack, "form string, block binary")


def _middles(method: str, x: np.ndarray, p: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Means or medians of distributions listed one after the other, from their first places."""
    if len(first) == len(x) and (p == 1).all():
        return np.round(x, 9) if method == "mean" else x
    each = list(zip(first.tolist(), [*first[1:].tolist(), len(x)], strict=False))
    if method == "mean":
        return np.round(np.array([np.dot(x[a:b], p[a:b]) for a, b in each], float), 9)
    return np.array([x[a + np.cumsum(p[a:b]).searchsorted(0.5 - 1e-12)] for a, b in each], float)


def _side_by_side(data: DataFrame, trials: list[dict]) -> DataFrame:
    """data's rows (of a trial's form, if they have forms) for every trial, each trial in a partition of its own: among as many partitions as the session shuffles to, if it has fewer trials."""
    spark = data.sparkSession
    parts = max(len(trials), int(spark.conf.get("spark.sql.shuffle.partitions")))
    plan = F.broadcast(spark.createDataFrame([(key, json.dumps(t), _form(t)) for key, t in zip(_apart(spark, parts), trials, strict=False)], "number int, setting string, form string"))
    return (data.join(plan, "form") if "form" in data.columns else data.crossJoin(plan.drop("form"))).repartition(parts, "number")


def _column(frame: pd.DataFrame, j: int, t: dict, span: float) -> list:
    xs, ps = frame[f"xs{j}"], frame[f"ps{j}"]
    if t["method"] in ("mean", "median"):
        mid = [None if x is None else float(np.round(np.dot(x, p), 9)) if t["method"] == "mean" else float(x[np.searchsorted(np.cumsum(p), 0.5 - 1e-12)]) for x, p in zip(xs, ps, strict=True)]
        return [None if v is None else ([v], [1.0]) for v in mid]
    if t["kind"] in ("gaussian", "uniform") and t["w"] > 0:
        g = np.array(pdfs.grid_shares(t["kind"], t["s"]))
        return [None if x is None else (x[0] + t["w"] * span * g[:, 0], g[:, 1]) for x in xs]
    return [None if x is None else (x, p) for x, p in zip(xs, ps, strict=True)]


def _spans(data: DataFrame, attrs: int) -> list[float]:
    r = data.agg(*[(F.max(F.array_max(f"xs{j}")) - F.min(F.array_min(f"xs{j}"))).alias(f"s{j}") for j in range(attrs)]).first()
    return [float(x or 0.0) for x in r]


def _distributions(data: DataFrame, t: dict, attrs: int) -> DataFrame:
    """(tid, label, fold, w, a0, a1, ...): the distributions that a trial's setting makes of data."""
    if t["trial"]:
        folds = (data.agg(F.max("fold")).first()[0] or 0) + 1
        noise = {f"z{j}": normal("tid", salt=f"z{j}/{t['trial']}") for j in range(attrs)} if t["u"] > 0 else {}
        data = data.withColumns({"fold": fold_of("tid", folds=folds, salt=f"cv/{t['trial']}"), **noise})
    if t["u"] > 0:
        spans = _spans(data.select(*[F.slice(f"xs{j}", 1, 1).alias(f"xs{j}") for j in range(attrs)]), attrs)
        data = data.withColumns({f"xs{j}": F.array(F.col(f"xs{j}")[0] + F.col(f"z{j}") * t["u"] / 4 * spans[j]) for j in range(attrs)})
    spans = _spans(data, attrs)

    def made(frames: Iterable[pd.DataFrame]) -> Iterable[pd.DataFrame]:
        for frame in frames:
            out = frame[["tid", "label", "fold"]].copy()
            for j in range(attrs):
                column = _column(frame, j, t, spans[j])
                out[f"x{j}"] = pd.Series([None if c is None else np.asarray(c[0], float) for c in column], frame.index, object)
                out[f"p{j}"] = pd.Series([None if c is None else np.asarray(c[1], float) for c in column], frame.index, object)
                out[f"c{j}"] = pd.Series([None if c is None else np.append(np.cumsum(c[1])[:-1], 1.0) for c in column], frame.index, object)
            yield out

    plain = data.mapInPandas(made, f"tid {dict(data.dtypes)['tid']}, label string, fold int, " + ", ".join(f"{k}{j} array<double>" for j in range(attrs) for k in "xpc"))
    pdf = lambda j: F.when(F.col(f"x{j}").isNotNull(), pdfs.from_points(F.arrays_zip(F.col(f"x{j}").alias("x"), F.col(f"p{j}").alias("p"), F.col(f"c{j}").alias("cdf"))))
    return plain.select("tid", "label", "fold", F.lit(1.0).alias("w"), *[pdf(j).cast(pdfs.PDF).alias(f"a{j}") for j in range(attrs)])


def distributed_trial(data: DataFrame, t: dict, attrs: int, stop: StopRules) -> tuple:
    """run_trial for data of any size: its tree is grown by build_tree and tested on a broadcast table of its leaves."""
    rows = _distributions(data, t, attrs).persist()
    try:
        train = test = rows
        if t["fold"] >= 0:
            tested = F.col("fold") == t["fold"]
            train, test = rows.filter(~tested), rows.filter(tested)
        began = time.perf_counter()
        tree = build_tree(train, UncertainSchema(tuple(f"a{j}" for j in range(attrs))), plan=Plan(t["measure"], t["strategy"], t["frac"]), stop=stop)
        seconds = time.perf_counter() - began
        right, tuples = classified_by_join(test, tree).filter("correct").count(), test.count()
    finally:
        rows.unpersist()
    said = tuple(t[k] for k in ("dataset", "method", "kind", "measure", "strategy", "w", "u", "s", "frac", "fold", "trial"))
    return (*said, tuples, right, right / max(1, tuples), tree.evaluations, len(tree.nodes), seconds)


def _arrays(table: pa.Table, name: str) -> tuple[np.ndarray, np.ndarray]:
    """(tuple, value) of the elements of a list column."""
    lists = table.column(name).combine_chunks()
    sizes = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
    return np.repeat(np.arange(len(sizes)), sizes), lists.flatten().to_numpy(zero_copy_only=False)


def run_trial(table: pa.Table, t: dict, attrs: int, stop: StopRules) -> dict:
    from pdftree.plans.local import Points, Shifted, Tuples, grow, votes

    table = table.sort_by("tid")
    tuples, fold, points = table.num_rows, table.column("fold").to_numpy(), []
    if t["trial"]:
        ids = table.column("tid").to_pylist()
        folds, drawn = int(fold.max()) + 1, f"fold{t['trial']}"
        fold = table.column(drawn).to_numpy() if drawn in table.column_names else np.array([fold_number(i, folds, f"cv/{t['trial']}") for i in ids])
    for j in range(attrs):
        of, x = _arrays(table, f"xs{j}")
        p = _arrays(table, f"ps{j}")[1]
        first = np.flatnonzero(np.diff(of, prepend=-1))
        if t["u"] > 0:  # injected noise travels as standard normal numbers z<j>
            z = np.array([normal_of(i, f"z{j}/{t['trial']}") for i in ids]) if t["trial"] else table.column(f"z{j}").to_numpy()
            of, x, p = of[first], x[first] + z[of[first]] * t["u"] / 4 * np.ptp(x[first]), np.ones(len(first))
            first = np.arange(len(of))
        if t["method"] in ("mean", "median"):
            points.append(Points(of[first], _middles(t["method"], x, p, first), np.ones(len(first)), tuples))
        elif t["kind"] in ("gaussian", "uniform") and t["w"] > 0:
            g, centre = np.array(pdfs.grid_shares(t["kind"], t["s"])), np.full(tuples, np.nan)
            centre[of[first]] = x[first]
            points.append(Shifted(centre, t["w"] * float(np.ptp(x)) * g[:, 0], g[:, 1]))
        else:
            points.append(Points(of, x, p, tuples))
    labels = table.column("label").combine_chunks().dictionary_encode()
    classes = sorted(c for c in labels.dictionary.to_pylist() if c is not None)
    place = np.array([classes.index(c) for c in labels.dictionary.to_pylist()] + [-1])
    label = place[labels.indices.fill_null(len(place) - 1).to_numpy(zero_copy_only=False)]
    del table, labels
    data = Tuples(label, np.ones(tuples), points, [], len(classes))
    test = fold == t["fold"] if t["fold"] >= 0 else np.ones(tuples, bool)
    train = (~test if t["fold"] >= 0 else test) & (data.label >= 0)
    began = time.perf_counter()
    nodes = grow(data, Box(0), Plan(t["measure"], t["strategy"], t["frac"]), stop, rows=np.flatnonzero(train))
    seconds = time.perf_counter() - began
    probe = np.flatnonzero(test)
    right = int((np.round(votes(data, nodes, probe), 12).argmax(1) == data.label[probe]).sum())
    cost = sum(sum(n["cost"].values()) for n in nodes if n["cost"])
    out = {k: t[k] for k in ("dataset", "method", "kind", "measure", "strategy", "w", "u", "s", "frac", "fold", "trial")}
    return {**out, "tuples": len(probe), "correct": right, "accuracy": right / max(1, len(probe)), "evaluations": cost, "nodes": len(nodes), "seconds": seconds}


def over_folds(results: DataFrame, *by: str) -> DataFrame:
    """Accuracy over all folds of a setting."""
    return results.groupBy(*by).agg((F.sum("correct") / F.sum("tuples")).alias("accuracy"), F.sum("evaluations").alias("evaluations"), F.round(F.sum("seconds"), 3).alias("seconds"))


# --- datasets ------------------------------------------------------------------------------------------------------

PART_ATTRS = ("size", "price")


def _planted(raw: DataFrame, attrs: tuple[str, ...], bands: tuple[str, str, str], classes: int, folds: int) -> DataFrame:
    """(tid, label, fold, points and standard normal numbers of each attribute): a class planted on bands of three attributes, scaled to [0, 1]."""
    at = raw.crossJoin(F.broadcast(pdfs.attr_ranges(raw, list(attrs))))
    label = ds.planted_label(*[(F.col(c) - F.col(f"{c}_lo")) / F.col(f"{c}_range") for c in bands], classes)
    return at.select("tid", label.alias("label"), fold_of("tid", folds=folds, salt="cv").alias("fold"), *[x for j, c in enumerate(attrs) for x in (F.array(c).alias(f"xs{j}"), F.array(F.lit(1.0)).alias(f"ps{j}"), normal("tid", salt=f"z{j}").alias(f"z{j}"))])


def planted_parts(spark: SparkSession, sf_dir: str, classes: int = 4, folds: int = 5) -> DataFrame:
    """All parts with size and price as points, a class planted on bands of both, and standard normal numbers for noise."""
    p = load(spark, sf_dir, "part", "p_partkey", "p_size", "p_retailprice")
    raw = p.select(F.col("p_partkey").alias("tid"), F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").cast("double").alias("price"))
    return _planted(raw, PART_ATTRS, ("size", "price", "size"), classes, folds)


def planted_items(spark: SparkSession, sf_dir: str, classes: int = 4, folds: int = 5) -> DataFrame:
    """All line items with their four numbers as points, a class planted on bands of quantity, price and discount, and standard normal numbers for noise."""
    li = ds.item_columns(spark, sf_dir)
    tid = F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    raw = li.select(tid.alias("tid"), *[F.col(a).cast("double").alias(b) for a, b in zip(("l_quantity", "l_extendedprice", "l_discount", "l_tax"), ds.ITEMS_SCHEMA.numeric, strict=True)])
    return _planted(raw, ds.ITEMS_SCHEMA.numeric, ("quantity", "price", "discount"), classes, folds)


# --- workloads -----------------------------------------------------------------------------------------------------

def accuracy_raw(spark: SparkSession, sf_dir: str, folds: int = 5) -> DataFrame:
    """Mean, median and distribution trees on raw repeated measurements: documents by lines, speakers by turns."""
    out = None
    for name, df, attrs in (("documents/lang", ds.documents_by_lines(spark, sf_dir), ds.LINE_ATTRS), ("speakers/role", ds.speakers(spark, sf_dir), ds.SPEAKERS_SCHEMA.numeric)):
        data = as_trial_data(df, attrs, folds)
        one = over_folds(run_trials(data, settings(name, range(folds), method=["mean", "median", "dist"]), len(attrs)), "dataset", "method")
        out = one if out is None else out.union(one)
    return out


def accuracy_grid(spark: SparkSession, sf_dir: str, noise: float = 0.3, folds: int = 5, measure: str = "entropy") -> DataFrame:
    """Gaussian and uniform error models by width, against the mean tree, on all line items and their four numbers, with noise."""
    data = planted_items(spark, sf_dir, folds=folds)
    f = range(folds)
    trials = settings("items", f, method=["mean"], u=[noise], measure=[measure])
    trials += settings("items", f, kind=["gaussian"], w=[0.01, 0.05, 0.1, 0.2, 0.4], u=[noise], measure=[measure]) + settings("items", f, kind=["uniform"], w=[0.02, 0.1, 0.2], u=[noise], measure=[measure])
    return over_folds(run_trials(data, trials, len(ds.ITEMS_SCHEMA.numeric)), "dataset", "method", "kind", "measure", "w")


def noise_grid(spark: SparkSession, sf_dir: str, us=(0.0, 0.2, 0.4), ws=(0.0, 0.1, 0.2, 0.4, 0.6), folds: int = 3) -> DataFrame:
    """Accuracy by injected noise u and modelled width w; w of 0 is the mean tree."""
    data = planted_parts(spark, sf_dir, folds=folds)
    trials = [t for u in us for t in settings("parts", range(folds), kind=["gaussian"], w=list(ws), u=[u])]
    return over_folds(run_trials(data, trials, 2), "u", "w").orderBy("u", "w")


def model_curve(spark: SparkSession, sf_dir: str, us=(0.0, 0.2, 0.4), trials: int = 3, folds: int = 3) -> DataFrame:
    """Accuracy at the width the rule gives for each u, its base estimated from the u = 0 curve."""
    data = planted_parts(spark, sf_dir, folds=folds)
    zero = run_trials(data, settings("parts", range(folds), kind=["gaussian"], w=[0.0, 0.05, 0.1, 0.2, 0.4], trial=list(range(trials))), 2)
    base = evaluate.estimate_base_width(zero.groupBy("w", "trial").agg((F.sum("correct") / F.sum("tuples")).alias("accuracy")))
    grid = [t for u in us for t in settings("parts", range(folds), kind=["gaussian"], w=[(base**2 + u**2) ** 0.5], u=[u])]
    return over_folds(run_trials(data, grid, 2), "u", "w").orderBy("u")


def build_costs(spark: SparkSession, sf_dir: str, measures=("entropy", "gini", "gain_ratio")) -> DataFrame:
    """Score evaluations and time of whole builds by strategy and measure, on documents by lines."""
    data = as_trial_data(ds.documents_by_lines(spark, sf_dir), ds.LINE_ATTRS, 1)
    grid = settings("documents/lang", [-1], measure=list(measures), strategy=["exhaustive", "skip_flat", "bound_local", "bound_global", "sampled_ends"])
    grid += settings("documents/lang", [-1], measure=list(measures), method=["mean"], strategy=["exhaustive"])
    r = run_trials(data, grid, len(ds.LINE_ATTRS))
    return r.select("dataset", "measure", "method", "strategy", "evaluations", "nodes", "accuracy")


def sweep_samples(spark: SparkSession, sf_dir: str, ss=(25, 50, 100, 150, 200), w: float = 0.1) -> DataFrame:
    """Accuracy, evaluations and time by samples a distribution."""
    data = planted_parts(spark, sf_dir, folds=3)
    return over_folds(run_trials(data, settings("parts", range(3), kind=["gaussian"], w=[w], u=[0.1], s=list(ss)), 2), "s").orderBy("s")


def sweep_width(spark: SparkSession, sf_dir: str, ws=(0.01, 0.05, 0.1, 0.2), s: int = 50) -> DataFrame:
    data = planted_parts(spark, sf_dir, folds=3)
    return over_folds(run_trials(data, settings("parts", range(3), kind=["gaussian"], w=list(ws), u=[0.1], s=[s]), 2), "w").orderBy("w")


def ablate_endpoint_fraction(spark: SparkSession, sf_dir: str, fracs=(0.01, 0.05, 0.1, 0.25, 1.0)) -> DataFrame:
    """Evaluations by the share of end-points sampled first."""
    data = as_trial_data(ds.documents_by_lines(spark, sf_dir), ds.LINE_ATTRS, 1)
    r = run_trials(data, settings("documents/lang", [-1], frac=list(fracs)), len(ds.LINE_ATTRS))
    return r.select("frac", "evaluations", "nodes", "accuracy").orderBy("frac")
