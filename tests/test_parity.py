"""Strategies against exhaustive search, bounds against scores, distributed against local, boxes against recursion."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from pdftree.functions import dispersion
from pdftree.functions.pdfs import PDF
from pdftree.operators.predict import _by_join, predict_proba
from pdftree.operators.tree import StopRules, build_tree, prepared, trees_equal
from pdftree.plans.bestsplit import Plan, best_split
from pdftree.plans.local import Attribute, Tuples, bounds, scores, search
from pdftree.plans.schema import INF, Box, UncertainSchema

SCHEMA = UncertainSchema(("x", "y"), ("c",))


def random_rows(seed, m=60, s=8, missing=True):
    r = np.random.default_rng(seed)
    rows = []
    for t in range(m):
        label = "abc"[r.integers(3)]
        cols = []
        for j in range(2):
            mid = r.normal("abc".index(label) * (0.8 if j == 0 else 0.2), 1)
            x = np.unique(np.round(mid + r.normal(0, 0.5, s), 1 if j else 3))
            p = r.random(len(x)) + 0.05
            p /= p.sum()
            cum = np.cumsum(p)
            cum[-1] = 1.0
            cols.append(None if missing and r.random() < 0.05 else ("sample", float(x[0]), float(x[-1]), None, None, [(float(a), float(b), float(c)) for a, b, c in zip(x, p, cum)]))
        q = r.dirichlet([1, 1, 1 + 3 * (label == "a")])
        rows.append((t, label, 1.0, *cols, {k: float(v) for k, v in zip("pqr", q)}))
    return rows


def frame(spark, rows):
    return spark.createDataFrame(rows, f"tid int, label string, w double, x {PDF}, y {PDF}, c map<string,double>")


def attributes(seed, plan, missing=False):
    rows = random_rows(seed, missing=missing)
    pts = lambda v: ([e[0] for e in v[5]], [e[1] for e in v[5]])
    data = Tuples.of([r[1] for r in rows], [1.0] * len(rows), [[pts(r[3]) for r in rows], [pts(r[4]) for r in rows]], [], ["a", "b", "c"])
    m, f = data.masses(Box(0))
    return [Attribute(j, *data.at(j, Box(0), m, f), plan) for j in range(2)]


@pytest.mark.parametrize("measure", ["entropy", "gini", "gain_ratio"])
@pytest.mark.parametrize("ends", ["support", "percentile"])
def test_strategies_find_the_exhaustive_split(measure, ends):
    order = {s: 0 for s in ("exhaustive", "skip_flat", "bound_local", "bound_global", "sampled_ends")}
    for seed in range(25):
        want = None
        for s in order:
            plan = Plan(measure, s, endpoints=ends)
            got, cost = search(attributes(seed, plan), [], plan)
            want = want or got
            assert got[1:] == want[1:] and got[0] == pytest.approx(want[0], abs=1e-9), (s, seed)
            order[s] += sum(cost.values())
    assert order["bound_global"] <= order["bound_local"]
    assert order["bound_local"] <= order["exhaustive"] or ends == "percentile"


@pytest.mark.parametrize("measure", ["entropy", "gini", "gain_ratio"])
def test_bounds_never_exceed_scores(measure):
    r = np.random.default_rng(3)
    for _ in range(2000):
        n, k, m = r.random((3, 4)) * (r.random((3, 4)) > 0.3) * 5
        whole = n + k + m
        if whole.sum() < 1e-9:
            continue
        low = bounds(n[None], k[None], m[None], measure)[0]
        inside = n + k * r.random((20, 4))
        assert low <= scores(inside, whole, measure).min() + 1e-9


def test_column_bounds_equal_arrays(spark):
    r = np.random.default_rng(5)
    v = r.random((40, 9)) * (r.random((40, 9)) > 0.25)
    df = spark.createDataFrame(v.tolist(), ", ".join(f"{p}{i} double" for p in "nkm" for i in range(3)))
    cols = [[F.col(f"{p}{i}") for i in range(3)] for p in "nkm"]
    for name in ("entropy", "gini", "gain_ratio"):
        got = [x[0] for x in df.select(dispersion.MEASURES[name].bound(*cols)).collect()]
        assert got == pytest.approx(bounds(v[:, :3], v[:, 3:6], v[:, 6:], name).tolist(), abs=1e-9)
    simple = [x[0] for x in df.select(dispersion.gini_bound_simple(*cols)).collect()]
    assert all(a >= 0 for a in simple)


@pytest.mark.parametrize("measure,strategy", [("entropy", "sampled_ends"), ("gini", "bound_local"), ("gain_ratio", "bound_global")])
def test_distributed_equals_local(spark, measure, strategy):
    df = frame(spark, random_rows(11)).persist()
    stop = StopRules(max_depth=2, min_weight=4)
    a = build_tree(df, SCHEMA, plan=Plan(measure, strategy), stop=stop, local_tuples=0)
    b = build_tree(df, SCHEMA, plan=Plan(measure, strategy), stop=stop)
    assert trees_equal(a, b) and a.evaluations == b.evaluations


def test_bucketed_sums_and_row_order_change_nothing(spark):
    rows = random_rows(12, missing=False)
    df = frame(spark, rows)
    want = best_split(df, SCHEMA, ["a", "b", "c"], strategy="exhaustive")[0].collect()
    again = best_split(frame(spark, rows[::-1]).repartition(7), SCHEMA, ["a", "b", "c"], strategy="exhaustive", buckets=8)[0].collect()
    assert [(r.attr, r.z, round(r.score, 9)) for r in want] == [(r.attr, r.z, round(r.score, 9)) for r in again]


def recursive(tree, row, i=0, box=None):
    """Probabilities by splitting the tuple at every node, the definition boxes replace."""
    box = box or {}
    n = tree.nodes[i]
    if not n.children:
        return np.array(list(tree.dist(n).values()))
    a = n.attr
    if a < 2:
        lo, hi = box.get(a, (-INF, INF))
        if row[3 + a] is None:
            p = [tree.nodes[c].box.missing.get(a, 1.0) / n.box.missing.get(a, 1.0) for c in n.children]
        else:
            pts = [(x, q) for x, q, _ in row[3 + a][5] if lo < x <= hi]
            t = sum(q for _, q in pts)
            left = sum(q for x, q in pts if x <= n.z) / t
            p = [left, 1 - left]
        ways = [{**box, a: (lo, n.z)}, {**box, a: (n.z, hi)}]
    else:
        p = [row[5].get(tree.nodes[c].branch, 0.0) for c in n.children]
        ways = [box] * len(p)
    return sum(q * recursive(tree, row, c, w) for q, c, w in zip(p, n.children, ways) if q > 1e-15)


def test_boxes_equal_recursion_and_the_join_form(spark):
    rows = random_rows(13)
    df = frame(spark, rows)
    tree = build_tree(df, SCHEMA, stop=StopRules(max_depth=4, min_weight=3))
    got = {r.tid: r.probs for r in predict_proba(df, tree).collect()}
    for row in rows:
        p = recursive(tree, row)
        assert [got[row[0]][c] for c in "abc"] == pytest.approx((p / p.sum()).tolist(), abs=1e-9)
    joined = {r.tid: r.probs for r in _by_join(prepared(df, SCHEMA, "dist"), tree, ["tid"]).collect()}
    for t, p in got.items():
        assert [joined[t][c] for c in "abc"] == pytest.approx([p[c] for c in "abc"], abs=1e-9)


def test_leaves_as_a_row_keep_odd_tuples_apart(spark):
    """Categories never seen, missing attributes, repeated and null ids: the same by expressions and by the broadcast row."""
    df = frame(spark, random_rows(13))
    tree = build_tree(df, UncertainSchema((), ("c",)), stop=StopRules(max_depth=2))
    pdf = ("sample", 0.0, 1.0, None, None, [(0.0, 0.5, 0.5), (1.0, 0.5, 1.0)])
    odd = [(1, "a", 1.0, pdf, pdf, {"never": 1.0}), (1, "a", 1.0, pdf, pdf, {"p": 1.0}), (None, "b", 1.0, pdf, pdf, {"q": 1.0}), (None, "b", 1.0, pdf, pdf, {"r": 1.0}), (2, "c", 1.0, None, None, None)]
    say = lambda rows: sorted((str(r.tid), [round(r.probs[c], 9) for c in "abc"]) for r in rows)
    test = frame(spark, odd)
    by_row = _by_join(test, tree, ["tid"]).collect()
    assert len(by_row) == 5 and say(by_row) == say(predict_proba(test, tree).collect())


def test_edges(spark):
    one = lambda t, label, x: (t, label, 1.0, ("sample", x, x, None, None, [(x, 1.0, 1.0)]), None, None)
    for rows, leaves in (([one(0, "a", 1.0)], 1), ([one(0, "a", 1.0), one(1, "a", 2.0)], 1), ([one(0, "a", 1.0), one(1, "b", 1.0)], 1), ([one(0, "a", 1.0), one(1, "b", 2.0)], 2)):
        assert len(build_tree(frame(spark, rows), SCHEMA).leaves()) == leaves


def test_illegal_plans(spark):
    with pytest.raises(ValueError):
        best_split(frame(spark, random_rows(1, m=5)), SCHEMA, ["a", "b", "c"], strategy="uniform_ends")
    with pytest.raises(ValueError):
        Plan("gain_ratio", "uniform_ends")
    with pytest.raises(ValueError):
        Plan("nonsense")


@pytest.mark.parametrize("measure", ["entropy", "gain_ratio"])
def test_distributed_strategies_agree_with_the_local_search(spark, measure):
    """Same split and the same evaluations by broadcast end-points, by lists of points, and inside one task."""
    rows = random_rows(3, missing=False)
    df = frame(spark, rows).drop("c").persist()
    schema = UncertainSchema(("x", "y"))
    spent = {}
    for s in ("exhaustive", "skip_flat", "bound_local", "bound_global", "sampled_ends"):
        plan = Plan(measure, s)
        want, cost = search(attributes(3, plan), [], plan)
        for ways in ({}, {"max_grid": 40} if s == "sampled_ends" else {"buckets": 4, "max_grid": 0}):
            best, tally = best_split(df, schema, ["a", "b", "c"], plan, **ways)
            got, spent_here = best.first(), tally.first()
            assert (got.attr, got.z) == (want[1], pytest.approx(want[2])) and got.score == pytest.approx(want[0], abs=1e-9), (s, ways)
            if not ways:
                spent[s] = spent_here.endpoint_scores + spent_here.bound_scores + spent_here.interior_scores
                assert spent[s] == sum(cost.values()), s
    assert spent["exhaustive"] >= spent["skip_flat"] and spent["bound_local"] >= spent["bound_global"]
    assert spark.sparkContext._jsc.sc().getPersistentRDDs().size() <= 1 + 2  # only what this test keeps


def test_points_between_kept_end_points_only(spark):
    """Only points of surviving intervals are listed."""
    from pdftree.plans.bestsplit import Level

    rows = random_rows(4, m=80, missing=False)
    schema = UncertainSchema(("x", "y"))
    df = prepared(frame(spark, rows), schema, "dist")
    listed = {}
    for s in ("skip_flat", "bound_global"):
        level = Level(df, [Box(0)], schema, ["a", "b", "c"], Plan("entropy", s))
        scored, cost = level.search()
        listed[s] = scored.filter("origin = 'inner'").count()
        assert listed[s] == cost.first().interior_scores
        level.release()
    assert listed["bound_global"] < listed["skip_flat"]


def test_one_bucket_keeps_all_points(spark):
    """100,000 to 199,999 tuples give one bucket, which has no cuts: the same counts as without buckets, and no row is lost."""
    from pdftree.plans.intervals import cumulate

    points = spark.createDataFrame([(0, a, float(x), float(x % 3), 1.0, x % 4 == 0) for a in (0, 1) for x in range(20)], "node int, attr int, x double, m0 double, m1 double, is_end boolean")
    say = lambda buckets: sorted(tuple(r[c] for c in ("attr", "x", "c0", "c1", "t0", "t1", "x_last", "iv")) for r in cumulate(points, 2, buckets).collect())
    assert len(say(0)) == 40 and say(0) == say(1) == say(4)


def test_running_counts_stand_on_one_set_of_cuts(spark, monkeypatch):
    """Quantile sketches may give other cuts at every evaluation: the counts are those of one sort all the same, for end-points of either kind."""
    import random

    from pdftree.plans import bestsplit, intervals

    any_cut = F.udf(lambda a, b: sorted(random.uniform(a, b) for _ in range(3)), "array<double>").asNondeterministic()
    df = frame(spark, random_rows(6, missing=False)).drop("c").persist()

    def found(**plan):
        level = bestsplit.Level(df, [Box(0)], UncertainSchema(("x", "y")), ["a", "b", "c"], Plan("entropy", "bound_global", **plan))
        try:
            return sorted((r.attr, r.x, round(r.c0, 9), round(r.c2, 9), round(r.t1, 9), r.x_last, r.is_end, r.iv) for r in level.points().collect())
        finally:
            level.release()

    for ends in ("support", "percentile"):
        want = found(endpoints=ends, buckets=0)
        with monkeypatch.context() as m:
            m.setattr(intervals.F, "percentile_approx", lambda x, *_: any_cut(F.min(x), F.max(x)))
            assert len(want) > 400 and all(found(endpoints=ends, buckets=4) == want for _ in range(2)), ends
    df.unpersist()


@pytest.mark.parametrize("measure", ["entropy", "gini", "gain_ratio"])
def test_shapes_around_centres_equal_listed_points(measure, monkeypatch):
    """Points that are never listed, passed in blocks, against all of them in one list: the same trees, evaluations and votes."""
    from pdftree.functions.pdfs import grid_shares
    from pdftree.plans import local

    r = np.random.default_rng(8)
    g, label = np.array(grid_shares("gaussian", 12)), r.integers(0, 3, 300)
    mids = [np.round(r.normal(label * s, 1), 1) for s in (0.9, 0.2)]
    mids[1][::17] = np.nan
    wide = lambda c: [None if np.isnan(v) else (v + 1.5 * g[:, 0], g[:, 1]) for v in c]
    listed = Tuples.of(["abc"[i] for i in label], np.ones(300), [wide(c) for c in mids], [], ["a", "b", "c"])
    shaped = Tuples(listed.label, listed.weight, [local.Shifted(c, 1.5 * g[:, 0], g[:, 1]) for c in mids], [], 3)
    stop, train, test = StopRules(max_depth=4, min_weight=3), np.arange(0, 300, 2), np.arange(1, 300, 2)
    say = lambda nodes: [(n["up"], n["attr"], n["z"], n["cost"], np.round(n["counts"], 9).tolist()) for n in nodes]
    want = local.grow(listed, Box(0), Plan(measure), stop, rows=train)
    monkeypatch.setattr(local, "BLOCK", 100)
    got, again = (local.grow(d, Box(0), Plan(measure), stop, rows=train) for d in (shaped, listed))
    assert len(want) > 5 and say(got) == say(want) == say(again)
    assert np.allclose(local.votes(shaped, got, test), local.votes(listed, want, test), atol=1e-12)
    slow = sum(listed.masses(n["box"], test)[0][:, None] * np.array(n["counts"]) / sum(n["counts"]) for n in want if n["attr"] is None)
    assert np.allclose(local.votes(listed, want, test), slow, atol=1e-12)
    for s in ("exhaustive", "bound_global"):
        assert [(n["attr"], n["z"]) for n in local.grow(shaped, Box(0), Plan(measure, s), stop, rows=train)] == [(n["attr"], n["z"]) for n in want]


def test_points_of_a_node_are_gathered_once():
    """The points of the same tuples in the same bounds are the same arrays at every pass; other tuples or bounds get their own."""
    r = np.random.default_rng(2)
    data = Tuples.of(["a"] * 50, np.ones(50), [[(np.sort(r.random(6)), np.full(6, 1 / 6)) for _ in range(50)]], [], ["a"])
    points, rows = data.points[0], np.arange(0, 50, 2)
    once, again = (list(points.blocks(rows, 0.2, 0.7)) for _ in range(2))
    assert len(once) == 1 and all(a is b for a, b in zip(once[0], again[0], strict=True)) and ((once[0][1] > 0.2) & (once[0][1] <= 0.7)).all()
    wide, other = list(points.blocks(rows, -INF, INF)), list(points.blocks(rows + 1, 0.2, 0.7))
    assert len(wide[0][1]) == 150 and not np.array_equal(other[0][1], once[0][1])
    assert np.array_equal(list(points.blocks(rows, 0.2, 0.7))[0][1], once[0][1])


def test_shapes_are_summed_without_listing_points(monkeypatch):
    """Searches over shapes never list their points: cells and points of chosen cells are those of the listed points, equal centres and empty classes included."""
    from pdftree.functions.pdfs import grid_shares
    from pdftree.plans import local

    r = np.random.default_rng(4)
    g, label, weight, rows = np.array(grid_shares("gaussian", 9)), r.integers(0, 3, 200), r.random(200) * 1e5, np.arange(0, 400, 2)
    centre = np.where(np.arange(400) % 13 == 0, np.nan, np.round(r.normal(0, 1, 400), 1))
    shaped = local.Shifted(centre, 0.8 * g[:, 0], g[:, 1])
    there = np.flatnonzero(shaped.has)
    listed = local.Points(np.repeat(there, 9), np.add.outer(centre[there], shaped.offset).ravel(), np.tile(shaped.shares, len(there)), 400)
    ends = listed.ends(rows, -0.9, 2.5)
    cuts = np.unique(np.append(ends[::7], ends[-1]))
    label[:] = np.where(centre[rows] > 0.6, 0, label)  # some cells hold one class only
    (k, inner), flags = listed.cells(rows, -0.9, 2.5, label, weight, 3, cuts), np.arange(len(cuts)) % 2 == 0
    total = lambda of, x, m: [(c, v, round(m[(of == c) & (x == v)].sum(), 6)) for c in range(3) for v in np.unique(x[of == c])]
    want = total(*listed.inside(rows, -0.9, 2.5, label, weight, 3, cuts, flags))
    monkeypatch.setattr(local.Shifted, "blocks", None)
    got, same = shaped.cells(rows, -0.9, 2.5, label, weight, 3, cuts)
    assert np.allclose(got, k, rtol=1e-9, atol=1e-6) and np.array_equal(got > 0, k > 0) and not (k > 0).all() and np.array_equal(same, inner)
    assert total(*shaped.inside(rows, -0.9, 2.5, label, weight, 3, cuts, flags)) == want and len(want) > 20


@pytest.mark.parametrize("measure", ["entropy", "gain_ratio"])
def test_exhaustive_search_goes_by_cells(spark, monkeypatch, measure):
    """All points of several nodes scored in small cells equal those of one running sum an attribute, and no window runs over an attribute."""
    from pdftree.plans import bestsplit

    monkeypatch.setattr(bestsplit, "CELL", 25)
    schema = UncertainSchema(("x", "y"))
    df = prepared(frame(spark, random_rows(9)), schema, "dist").persist()
    boxes = [Box(0), Box(0).cut(1, 0, -INF, 0.4, 0.5), Box(0).cut(2, 0, 0.4, INF, 0.5)]
    level = bestsplit.Level(df, boxes, schema, ["a", "b", "c"], Plan(measure, "exhaustive"))
    say = lambda d: sorted((r.node, r.attr, r.x, round(r.score, 9) + 0.0, r.is_end) for r in d.select("node", "attr", "x", "score", "is_end").collect())
    scored = level._all_scored()
    want = say(level.points().filter("candidate"))
    assert len(want) > 200 and say(scored) == want
    assert "Window" not in level.search()[0]._jdf.queryExecution().executedPlan().toString()
    level.release()
    df.unpersist()


def test_points_are_made_once_and_cut_by_their_number(spark, monkeypatch):
    """Running counts go by as many buckets as the points fill, and the tuples are read once to learn that number; the counts are those of one sort."""
    from pdftree.plans import bestsplit

    df = frame(spark, random_rows(5, missing=False)).drop("c").persist()
    schema, read = UncertainSchema(("x", "y")), spark.sparkContext.accumulator(0)

    def counted(tables):
        for t in tables:
            read.add(t.num_rows)
            yield t

    def found(rows, **plan):
        level = bestsplit.Level(rows, [Box(0)], schema, ["a", "b", "c"], Plan(strategy="exhaustive", **plan))
        try:
            return sorted((r.attr, r.x, round(r.c0, 9), round(r.t2, 9), round(r.score, 9), r.iv, r.candidate) for r in level.points().collect())
        finally:
            level.release()

    want = found(df, buckets=0)
    monkeypatch.setattr(bestsplit, "CELL", 20)
    assert found(df.mapInArrow(counted, df.schema)) == want and len(want) > 40
    assert read.value == df.count()
    df.unpersist()
