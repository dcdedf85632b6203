"""Classifying tuples: sums of leaf distributions weighted by the tuple's mass in each leaf's box."""

from __future__ import annotations

from functools import reduce
from operator import mul

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pdftree.functions.pdfs import mass_between, cdf_at
from pdftree.operators.tree import Node, Tree, prepared
from pdftree.plans.masses import numeric_factor
from pdftree.plans.schema import INF

#: Beyond so many leaves the tree is a broadcast row instead of expressions; results are the same.
MOST_EXPRESSIONS = 400


def leaf_mass(tree: Tree, leaf: Node) -> Column:
    """Mass of the current row's tuple in a leaf, over the attributes that the leaf's box bounds."""
    k, factors = len(tree.schema.numeric), []
    for a, (lo, hi) in sorted(leaf.box.bounds.items()):
        name = tree.schema.attributes[a]
        upper = F.lit(1.0) if hi == INF else cdf_at(name, F.lit(hi))
        lower = F.lit(0.0) if lo == -INF else cdf_at(name, F.lit(lo))
        factors.append(F.when(F.col(name).isNull(), F.lit(leaf.box.missing.get(a, 1.0))).otherwise(upper - lower))
    for a, v in sorted(leaf.box.cats.items()):
        name = tree.schema.categorical[a - k]
        # A map with none of the values of this split goes every way in proportion, like a missing one.
        parent_values = sorted({n.box.cats[a] for n in tree.nodes.values() if a in n.box.cats})
        known = reduce(lambda x, y: x | y, [F.map_contains_key(F.col(name), F.lit(p)) for p in parent_values])
        factors.append(F.when(F.col(name).isNull() | ~known, F.lit(leaf.box.missing.get(a, 1.0))).otherwise(F.coalesce(F.try_element_at(F.col(name), F.lit(v)), F.lit(0.0))))
    return reduce(mul, factors, F.lit(1.0))


def class_probabilities(tree: Tree) -> Column:
    """map<label, probability> of the current row; no shuffle, works on streams."""
    leaves = tree.leaves()
    masses = F.array(*[leaf_mass(tree, leaf) for leaf in leaves])
    shares = F.array(*[F.array(*[F.lit(tree.dist(leaf)[c]) for c in tree.classes]) for leaf in leaves])
    return _mixture(masses, shares, tree.classes)


def _mixture(masses: Column, shares: Column, classes: list[str]) -> Column:
    """Leaf distributions weighted by masses; all classes alike where no leaf has mass."""
    zero = F.array(*[F.lit(0.0) for _ in classes])
    sums = F.aggregate(F.arrays_zip(masses.alias("m"), shares.alias("d")), zero, lambda acc, e: F.zip_with(acc, e["d"], lambda s, p: s + p * e["m"]))
    total = F.aggregate(masses, F.lit(0.0), lambda s, m: s + m)
    return F.map_from_arrays(F.array(*[F.lit(c) for c in classes]), F.transform(sums, lambda p: F.when(total > 0, p / total).otherwise(F.lit(1.0 / len(classes)))))


def top_label(probs: Column) -> Column:
    """The likeliest class, the smallest label of several."""
    entries = F.transform(F.map_entries(probs), lambda e: F.struct((-F.round(e["value"], 12)).alias("p"), e["key"].alias("label")))
    return F.array_min(entries)["label"]


def predict_proba(df: DataFrame, tree: Tree) -> DataFrame:
    """df's id (and label if it has one) with probs map<string,double>; distributions are collapsed as the tree was built."""
    keep = [c for c in (tree.schema.id, tree.schema.label) if c in df.columns]
    data = prepared(df, tree.schema, tree.mode, keep_uniform=True)
    if len(tree.leaves()) > MOST_EXPRESSIONS:
        return _by_join(data, tree, keep)
    return data.select(*keep, class_probabilities(tree).alias("probs"))


def _by_join(data: DataFrame, tree: Tree, keep: list[str]) -> DataFrame:
    """The same with the leaves as one broadcast row, folded over in every tuple's own row: no grouping, so repeated and null ids stay apart."""
    s, k = tree.schema, len(tree.schema.numeric)
    leaves = [
        ([t.box.bounds.get(j, (-INF, INF))[0] for j in range(k)], [t.box.bounds.get(j, (-INF, INF))[1] for j in range(k)], [t.box.cats.get(j) for j in range(k, len(s.attributes))],
         [t.box.missing.get(j, 1.0) for j in range(len(s.attributes))], [tree.dist(t)[c] for c in tree.classes])
        for t in tree.leaves()
    ]
    known = [sorted({n.box.cats[j] for n in tree.nodes.values() if j in n.box.cats}) for j in range(k, len(s.attributes))]
    table = data.sparkSession.createDataFrame([(leaves, known)], "_leaves array<struct<lo:array<double>,hi:array<double>,cat:array<string>,miss:array<double>,d:array<double>>>, _known array<array<string>>")
    at = data.crossJoin(F.broadcast(table))
    met = [~F.col(c).isNull() & F.arrays_overlap(F.map_keys(c), F.col("_known")[j]) for j, c in enumerate(s.categorical)]
    at = at.withColumns({f"_met{j}": m for j, m in enumerate(met)})

    def mass(leaf: Column) -> Column:
        parts = [numeric_factor(c, leaf["lo"][j], leaf["hi"][j], leaf["miss"][j]) for j, c in enumerate(s.numeric)]
        for j, c in enumerate(s.categorical):
            share = F.coalesce(F.try_element_at(F.col(c), leaf["cat"][j]), F.lit(0.0))
            parts.append(F.when(leaf["cat"][j].isNull(), 1.0).when(F.coalesce(F.col(f"_met{j}"), F.lit(False)), share).otherwise(leaf["miss"][k + j]))
        return reduce(mul, parts, F.lit(1.0))

    at = at.withColumn("_m", F.transform("_leaves", mass))
    return at.select(*keep, _mixture(F.col("_m"), F.col("_leaves")["d"], tree.classes).alias("probs"))


def predict(df: DataFrame, tree: Tree) -> DataFrame:
    """predict_proba with predicted and, for labelled tuples, correct."""
    out = predict_proba(df, tree).withColumn("predicted", top_label(F.col("probs")))
    return out.withColumn("correct", F.col("predicted") == F.col(tree.schema.label)) if tree.schema.label in out.columns else out


def classified_by_join(df: DataFrame, tree: Tree) -> DataFrame:
    """(id, label, probs, predicted, correct) over a broadcast row of leaves, whatever their number: plans stay small."""
    out = _by_join(prepared(df, tree.schema, tree.mode, keep_uniform=True), tree, [tree.schema.id, tree.schema.label])
    out = out.withColumn("predicted", top_label(F.col("probs")))
    return out.withColumn("correct", F.col("predicted") == F.col(tree.schema.label))


def fractional_split(df: DataFrame, attr: str, z: float, weight: str = "w") -> DataFrame:
    """df with left_weight and right_weight: a tuple's parts at or below z and above it."""
    left = cdf_at(attr, F.lit(float(z)))
    return df.withColumns({"left_weight": F.col(weight) * left, "right_weight": F.col(weight) * (1 - left)})


__all__ = ["class_probabilities", "fractional_split", "leaf_mass", "mass_between", "predict", "predict_proba", "top_label"]
