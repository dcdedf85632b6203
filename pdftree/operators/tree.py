"""Decision trees as small tables, and growing them level by level.

All frontier nodes of a level share their jobs; between levels only boxes travel. The driver holds nodes, never tuples.
"""

from __future__ import annotations

import json
import math
from collections.abc import Iterable
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pdftree.functions import pdfs
from pdftree.plans.bestsplit import Level, Plan, argmin
from pdftree.plans.masses import TINY
from pdftree.plans.schema import INF, Box, UncertainSchema

TREE = (
    "node int, parent int, depth int, is_leaf boolean, attr int, z double, branch string, left int, right int, weight double, dist map<string,double>, "
    "box array<struct<attr:int,lo:double,hi:double>>, cats array<struct<attr:int,val:string>>, miss array<double>"
)


@dataclass
class Node:
    node: int
    parent: int
    depth: int
    box: Box
    counts: list[float]
    attr: int | None = None
    z: float | None = None
    branch: str | None = None
    children: list[int] = field(default_factory=list)

    @property
    def weight(self) -> float:
        return math.fsum(self.counts)


@dataclass
class StopRules:
    """When a node is a leaf: depth, least weight, least gain, purity. None of them by default."""

    max_depth: int = 30
    min_weight: float = 0.0
    min_gain: float = 0.0
    purity: float = 1.0


@dataclass
class Tree:
    schema: UncertainSchema
    classes: list[str]
    nodes: dict[int, Node]
    mode: str = "dist"
    cost: list[dict] = field(default_factory=list)

    def leaves(self) -> list[Node]:
        """Leaves reachable from the root, in order of number."""
        out, stack = [], [0]
        while stack:
            n = self.nodes[stack.pop()]
            stack += n.children
            out += [] if n.children else [n]
        return sorted(out, key=lambda n: n.node)

    def reachable(self) -> list[Node]:
        out, stack = [], [0]
        while stack:
            n = self.nodes[stack.pop()]
            stack += n.children
            out.append(n)
        return sorted(out, key=lambda n: n.node)

    def dist(self, node: Node) -> dict[str, float]:
        w = node.weight
        return {c: (x / w if w > 0 else 1 / len(self.classes)) for c, x in zip(self.classes, node.counts, strict=True)}

    def table(self, spark: SparkSession) -> DataFrame:
        n = len(self.schema.attributes)
        rows = [
            (
                t.node, t.parent, t.depth, not t.children, t.attr if t.children else None, t.z if t.children else None, t.branch,
                t.children[0] if len(t.children) == 2 and t.z is not None else None, t.children[1] if len(t.children) == 2 and t.z is not None else None, t.weight, self.dist(t),
                [(a, lo, hi) for a, (lo, hi) in sorted(t.box.bounds.items())], sorted(t.box.cats.items()), [t.box.missing.get(j, 1.0) for j in range(n)],
            )
            for t in self.reachable()
        ]
        return spark.createDataFrame(rows, TREE)

    def cost_table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(c["node"], c["endpoint_scores"], c["bound_scores"], c["interior_scores"]) for c in self.cost], "node int, endpoint_scores bigint, bound_scores bigint, interior_scores bigint")

    @property
    def evaluations(self) -> int:
        """Score evaluations of the whole build; a bound counts as one."""
        return sum(c["endpoint_scores"] + c["bound_scores"] + c["interior_scores"] for c in self.cost)

    def rules(self) -> list[tuple[str, str, float, float]]:
        """(condition, label, its share, weight) per leaf."""
        out, names = [], self.schema.attributes
        for t in self.leaves():
            say = [f"{names[a]} > {lo:.6g}" for a, (lo, _) in sorted(t.box.bounds.items()) if lo > -INF]
            say += [f"{names[a]} <= {hi:.6g}" for a, (_, hi) in sorted(t.box.bounds.items()) if hi < INF]
            say += [f"{names[a]} = {v}" for a, v in sorted(t.box.cats.items())]
            d = self.dist(t)
            best = min(d, key=lambda c: (-d[c], c))
            out.append((" and ".join(say) or "true", best, d[best], t.weight))
        return out

    # --- exchange -----------------------------------------------------------------------------------------------

    def to_json(self) -> str:
        return json.dumps({"schema": asdict(self.schema), "classes": self.classes, "mode": self.mode, "nodes": [
            {"node": t.node, "parent": t.parent, "depth": t.depth, "counts": t.counts, "attr": t.attr, "z": t.z, "branch": t.branch, "children": t.children,
             "bounds": {str(a): [None if math.isinf(v) else v for v in b] for a, b in t.box.bounds.items()}, "cats": t.box.cats, "missing": t.box.missing} for t in self.reachable()]})

    @staticmethod
    def from_json(text: str) -> Tree:
        d = json.loads(text)
        s = UncertainSchema(**{k: tuple(v) if isinstance(v, list) else v for k, v in d["schema"].items()})
        nodes = {}
        for t in d["nodes"]:
            bounds = {int(a): (-INF if b[0] is None else b[0], INF if b[1] is None else b[1]) for a, b in t["bounds"].items()}
            box = Box(t["node"], bounds, {int(a): v for a, v in t["cats"].items()}, {int(a): v for a, v in t["missing"].items()})
            nodes[t["node"]] = Node(t["node"], t["parent"], t["depth"], box, t["counts"], t["attr"], t["z"], t["branch"], t["children"])
        return Tree(s, d["classes"], nodes, d["mode"])

    def save(self, spark: SparkSession, path: str) -> None:
        """One JSON document as a text file at any path that Spark can write."""
        spark.createDataFrame([(self.to_json(),)], "value string").coalesce(1).write.mode("overwrite").text(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> Tree:
        return Tree.from_json(spark.read.text(path, wholetext=True).first().value)


def trees_equal(a: Tree, b: Tree, digits: int = 9) -> bool:
    """Same shape, tests and leaf shares, up to rounding."""
    def shape(t: Tree, i: int = 0):
        n = t.nodes[i]
        if not n.children:
            return tuple(round(x, digits - 3) for x in t.dist(n).values())
        return (n.attr, None if n.z is None else round(n.z, digits), tuple((t.nodes[c].branch, shape(t, c)) for c in n.children))

    return shape(a) == shape(b)


def prepared(df: DataFrame, schema: UncertainSchema, mode: str, samples: int = 100, keep_uniform: bool = False) -> DataFrame:
    """Attributes as the mode wants them: whole distributions as points, or their means or medians as single points."""
    collapse = {"mean": pdfs.pdf_mean, "median": pdfs.pdf_median, "mode": pdfs.pdf_mode}
    if mode in collapse:
        return df.withColumns({c: pdfs.point_pdf(F.round(collapse[mode](c), 9)) for c in schema.numeric})
    if mode not in ("dist", "point"):
        raise ValueError(f"no mode {mode}")
    if keep_uniform:
        return df
    closed = df.agg(*[F.max((F.col(c).isNotNull() & F.col(c)["pts"].isNull()).cast("int")).alias(c) for c in schema.numeric]).first() if schema.numeric else ()
    return df.withColumns({c: pdfs.sampled(c, samples) for c in schema.numeric if closed[c]}) if any(closed) else df


def class_list(df: DataFrame, schema: UncertainSchema, most: int = 32) -> list[str]:
    """The classes in order; their number is bounded, since each becomes a column."""
    found = sorted(r[0] for r in df.select(schema.label).filter(F.col(schema.label).isNotNull()).distinct().limit(most + 1).collect())
    if len(found) > most:
        raise ValueError(f"more than {most} classes")
    return found


def build_tree(
    df: DataFrame, schema: UncertainSchema, mode: str = "dist", plan: Plan | None = None, stop: StopRules | None = None, prune_cf: float | None = None, samples: int = 100,
    local_tuples: int = 20_000,
) -> Tree:
    """Grow a tree over df and prune it if a confidence is given. Tuples without a label take no part.

    Nodes that at most local_tuples tuples reach are finished in one task each; larger ones are split by distributed search, a
    level at a time. Both follow the same rules and give the same tree.
    """
    from pdftree.operators.prune import post_prune

    plan, stop = plan or Plan(), stop or StopRules()
    schema.check(df)
    df = df.filter(F.col(schema.label).isNotNull())
    classes = class_list(df, schema)
    uniform = plan.strategy == "uniform_ends"
    data = prepared(df, schema, mode, samples, uniform).select(schema.id, schema.label, schema.weight, *schema.attributes).persist()
    tree = Tree(schema, classes, {}, mode)
    try:
        _grow(data, tree, plan, stop, 0 if uniform else local_tuples)
    finally:
        data.unpersist()
    return post_prune(tree, prune_cf) if prune_cf is not None else tree


def _grow(data: DataFrame, tree: Tree, plan: Plan, stop: StopRules, local_tuples: int) -> None:
    n = len(tree.classes)
    boxes, depth = [Box(0)], 0
    parent: dict[int, tuple[int, str | None]] = {0: (-1, None)}
    small: list[Box] = []
    while boxes:
        level = Level(data, boxes, tree.schema, tree.classes, plan)
        stats = {r.node: ([r[f"t{i}"] for i in range(n)], r.tuples) for r in level.totals.collect()}
        for b in boxes:
            up, branch = parent[b.node]
            tree.nodes[b.node] = Node(b.node, up, depth, b, stats.get(b.node, ([0.0] * n, 0))[0], branch=branch)
        open_ = [b for b in boxes if _may_split(tree.nodes[b.node], stop)]
        if depth >= stop.max_depth:
            break
        small += [b for b in open_ if stats[b.node][1] <= local_tuples]
        open_ = [b for b in open_ if stats[b.node][1] > local_tuples]
        if not open_:
            break
        level = Level(data, open_, tree.schema, tree.classes, plan) if len(open_) < len(boxes) else level
        try:
            scored, cost = level.search()
            best = {r.node: r for r in argmin(scored).collect()}
            tree.cost += [r.asDict() for r in cost.collect()]
        finally:
            level.release()
        boxes = list(_children(tree, open_, best, level, plan, stop, parent))
        depth += 1
    if small:
        _finish(data, tree, small, plan, stop)


def _local_tuples(pdf, schema: UncertainSchema, classes: list[str]):
    """Arrow-made pandas rows of one group as arrays."""
    from pdftree.plans.local import Tuples

    points = lambda v: None if v is None or v["pts"] is None else ([e["x"] for e in v["pts"]], [e["p"] for e in v["pts"]])
    maps = lambda v: None if v is None else dict(v)
    return Tuples.of(pdf[schema.label].tolist(), pdf[schema.weight].to_numpy(float), [[points(v) for v in pdf[c]] for c in schema.numeric], [[maps(v) for v in pdf[c]] for c in schema.categorical], classes)


def _finish(data: DataFrame, tree: Tree, boxes: list[Box], plan: Plan, stop: StopRules) -> None:
    """Grow the subtrees of small nodes, one task a node, and hang them into the tree."""
    from pdftree.plans.masses import assign_mass

    schema, classes = tree.schema, tree.classes
    at = assign_mass(data, boxes, schema, True).select("node", schema.id, schema.label, schema.weight, *schema.attributes)
    todo, depths = {b.node: b for b in boxes}, {b.node: tree.nodes[b.node].depth for b in boxes}

    def one(pdf):
        import pandas as pd

        from pdftree.plans.local import grow

        node = int(pdf["node"].iloc[0])
        pdf = pdf.sort_values(schema.id, kind="stable")
        found = grow(_local_tuples(pdf, schema, classes), todo[node], plan, stop, depths[node])
        rows = [{**f, "box": {"bounds": {str(a): [None if math.isinf(v) else v for v in b] for a, b in f["box"].bounds.items()}, "cats": f["box"].cats, "missing": f["box"].missing}} for f in found]
        return pd.DataFrame({"node": [node], "subtree": [json.dumps(rows)]})

    for r in at.groupBy("node").applyInPandas(one, "node int, subtree string").collect():
        _hang(tree, r.node, json.loads(r.subtree))


def _hang(tree: Tree, root: int, found: list[dict]) -> None:
    first = max(tree.nodes) + 1
    number = {f["id"]: root if f["id"] == 0 else first + f["id"] - 1 for f in found}
    for f in found:
        i = number[f["id"]]
        b = f["box"]
        bounds = {int(a): (-INF if v[0] is None else v[0], INF if v[1] is None else v[1]) for a, v in b["bounds"].items()}
        box = Box(i, bounds, {int(a): v for a, v in b["cats"].items()}, {int(a): v for a, v in b["missing"].items()})
        if f["cost"]:
            tree.cost.append({"node": i, **f["cost"]})
        if f["id"] == 0:
            tree.nodes[root].attr, tree.nodes[root].z = f["attr"], f["z"]
            continue
        tree.nodes[i] = Node(i, number[f["up"]], f["depth"], box, f["counts"], f["attr"], f["z"], f["branch"])
        tree.nodes[number[f["up"]]].children.append(i)


def _may_split(node: Node, stop: StopRules) -> bool:
    w = node.weight
    return w > TINY and w >= stop.min_weight and max(node.counts) / w < min(stop.purity, 1 - 1e-12)


def _impurity(measure: str, counts: list[float]) -> float:
    w = math.fsum(counts)
    p = [c / w for c in counts if c > TINY]
    return 1 - sum(x * x for x in p) if measure == "gini" else -sum(x * math.log2(x) for x in p)


def _children(tree: Tree, open_: list[Box], best: dict, level: Level, plan: Plan, stop: StopRules, parent: dict) -> Iterable[Box]:
    k = len(tree.schema.numeric)
    splits = {}
    for b in open_:
        r, node = best.get(b.node), tree.nodes[b.node]
        if r is None:
            continue
        gain = -r.score if plan.measure == "gain_ratio" else _impurity(plan.measure, node.counts) - r.score
        if gain > max(stop.min_gain, 1e-9):
            splits[b.node] = r
    if not splits:
        return
    shares = _shares(level, tree, splits)
    boxes = {b.node: b for b in open_}
    nxt = max(tree.nodes) + 1
    for at, r in sorted(splits.items()):
        node, own = tree.nodes[at], shares[at]
        total = sum(own.values()) or 1.0
        node.attr, node.z = r.attr, r.z
        ways = [(None, -INF, r.z, own.get("L", 0.0)), (None, r.z, INF, own.get("R", 0.0))] if r.attr < k else [(v, None, None, own[v]) for v in sorted(own)]
        for value, lo, hi, mass in ways:
            box = boxes[at].pick(nxt, r.attr, value, mass / total) if value is not None else boxes[at].cut(nxt, r.attr, lo, hi, mass / total)
            node.children.append(nxt)
            parent[nxt] = (at, value)
            yield box
            nxt += 1


def _shares(level: Level, tree: Tree, splits: dict) -> dict[int, dict[str, float]]:
    """Mass of each way out of every split node: tuples without the attribute later go these ways in proportion."""
    from pdftree.functions.pdfs import cdf_at

    k, spark = len(tree.schema.numeric), level.at.sparkSession
    plans = spark.createDataFrame([(n, r.attr, r.z) for n, r in splits.items()], "node int, split_attr int, split_z double")
    at = level.at.join(F.broadcast(plans), "node")
    pieces = []
    for j, c in enumerate(tree.schema.numeric):
        if any(r.attr == j for r in splits.values()):
            low = (cdf_at(c, F.col("split_z")) - F.when(F.col("lo")[j] == -INF, 0.0).otherwise(cdf_at(c, F.col("lo")[j]))) / F.col(f"f{j}")
            one = at.filter((F.col("split_attr") == j) & F.col(c).isNotNull())
            pieces.append(one.select("node", F.explode(F.create_map(F.lit("L"), F.col("mass") * low, F.lit("R"), F.col("mass") * (1 - low))).alias("way", "m")))
    for j, c in enumerate(tree.schema.categorical):
        if any(r.attr == k + j for r in splits.values()):
            one = at.filter((F.col("split_attr") == k + j) & F.col(c).isNotNull())
            pieces.append(one.select("node", "mass", F.explode(c).alias("way", "s")).filter("s > 0").select("node", "way", (F.col("mass") * F.col("s")).alias("m")))
    rows = pieces[0]
    for p in pieces[1:]:
        rows = rows.union(p)
    out: dict[int, dict[str, float]] = {n: {} for n in splits}
    for r in rows.groupBy("node", "way").agg(F.sum("m").alias("m")).collect():
        out[r.node][r.way] = r.m
    return out
