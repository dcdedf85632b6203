"""The worked example: root scores, mean tree, full tree, pruned tree, classification."""

import pytest

from pdftree.operators.predict import predict
from pdftree.operators.prune import error_limit, post_prune
from pdftree.operators.tree import Tree, build_tree, trees_equal
from pdftree.plans.bestsplit import Level, Plan
from pdftree.plans.schema import Box
from pdftree.sources.datasets import EXAMPLE_SCHEMA, example


def probs(df, tree):
    return [r.probs["A"] for r in predict(df, tree).orderBy("tid").collect()]


def test_root_scores(spark):
    level = Level(example(spark), [Box(0)], EXAMPLE_SCHEMA, ["A", "B"], Plan(strategy="exhaustive"))
    got = {r.x: r.score for r in level.points().filter("candidate").collect()}
    assert got == pytest.approx({-10: 0.95946, -1: 0.73370, 0: 0.74298, 1: 0.96215}, abs=5e-5)


def test_mean_tree_gets_four_of_six(spark):
    ex = example(spark)
    tree = build_tree(ex, EXAMPLE_SCHEMA, mode="mean")
    assert [(c, label, round(p, 4)) for c, label, p, _ in tree.rules()] == [("v <= -2", "B", 0.6667), ("v > -2", "A", 0.6667)]
    assert predict(ex, tree).filter("correct").count() == 4


def test_full_tree_gets_all(spark):
    ex = example(spark)
    tree = build_tree(ex, EXAMPLE_SCHEMA)
    assert probs(ex, tree) == pytest.approx([0.9344, 0.8876, 0.8223, 0.1323, 0.1385, 0.0848], abs=5e-5)
    assert predict(ex, tree).filter("correct").count() == 6


@pytest.mark.parametrize("local", [0, 100])
def test_pruned_tree_has_one_split(spark, local):
    ex = example(spark)
    tree = build_tree(ex, EXAMPLE_SCHEMA, prune_cf=0.25, plan=Plan(strategy="bound_global"), local_tuples=local)
    assert tree.nodes[0].z == -1 and len(tree.leaves()) == 2
    assert probs(ex, tree) == pytest.approx([0.6395, 0.7999, 0.5793, 0.3975, 0.2117, 0.3721], abs=5e-5)
    assert probs(ex, tree)[2] == pytest.approx(0.5795, abs=5e-4)  # printed from rounded leaves
    assert predict(ex, tree).filter("correct").count() == 6


def test_error_limit():
    assert error_limit(0, 6) == pytest.approx(1 - 0.25 ** (1 / 6), abs=1e-9)
    assert error_limit(3, 3) == 1.0
    assert error_limit(1.5, 7.25) > 1.5 / 7.25


def test_json_round_trip(spark, tmp_path):
    tree = build_tree(example(spark), EXAMPLE_SCHEMA)
    tree.save(spark, str(tmp_path / "t"))
    back = Tree.load(spark, str(tmp_path / "t"))
    assert trees_equal(tree, back) and back.schema == tree.schema
    assert trees_equal(post_prune(tree), post_prune(back))


def test_tree_table(spark):
    rows = build_tree(example(spark), EXAMPLE_SCHEMA).table(spark).collect()
    assert sum(r.is_leaf for r in rows) == 5 and abs(sum(r.weight for r in rows if r.is_leaf) - 6) < 1e-9


def test_classification_of_one_tuple_over_a_small_tree(spark):
    """Left mass .3, right mass .7; leaf shares chosen so that the sum is .59."""
    from pdftree.operators.tree import Node
    from pdftree.plans.schema import INF

    low, high = Box(1, {0: (-INF, -1.0)}), Box(2, {0: (-1.0, INF)})
    tree = Tree(EXAMPLE_SCHEMA, ["A", "B"], {0: Node(0, -1, 0, Box(0), [1, 1], 0, -1.0, None, [1, 2]), 1: Node(1, 0, 1, low, [8, 2]), 2: Node(2, 0, 1, high, [5, 5])})
    pts = [(-2.5, 0.1, 0.1), (-1.5, 0.2, 0.3), (0.0, 0.5, 0.8), (2.0, 0.2, 1.0)]
    from pdftree.functions.pdfs import PDF

    df = spark.createDataFrame([(0, ("sample", -2.5, 2.0, None, None, pts))], f"tid int, v {PDF}")
    p = predict(df, tree).first().probs
    assert p["A"] == pytest.approx(0.59) and p["B"] == pytest.approx(0.41)
