"""Best splits of all nodes of a tree level, by strategies that prune candidates without changing the result.

Every strategy scores end-points first (but exhaustive, for which all points are alike), then decides by
intervals which inner points are fetched and scored:

  exhaustive     all points
  skip_flat      inner points of intervals in which more than one class has mass
  bound_local    of these, intervals whose bound reaches the best end-point of the attribute
  bound_global   the same against the best end-point of all attributes (and categorical splits)
  sampled_ends   first with a sample of the end-points, then with all of them inside surviving coarse intervals
  uniform_ends   end-points only; legal for closed-form uniform distributions alone

Ties go to the smaller score rounded to 9 digits, then the lower attribute number, then the lower split point.

The pruning strategies never list the points they skip: class masses of whole intervals are summed inside the tasks against the
broadcast end-points (plans/grid.py), and a second pass returns the points of surviving intervals alone. Where a level has
more than max_grid end-points, sampled_ends takes its sample at approximate quantiles instead, which is as safe (any cuts are),
and the other strategies list all points and decide afterwards. So do percentile end-points, which need running counts.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pdftree.functions.dispersion import MEASURES, Measure, x_lg
from pdftree.plans import grid as gp
from pdftree.plans.intervals import BY, TINY, bucket_cuts, cumulate, endpoint_sample, interval_table, percentile_ends
from pdftree.plans.masses import assign_mass, class_sums, explode_masses, node_totals, point_masses
from pdftree.plans.schema import Box, UncertainSchema

STRATEGIES = ("exhaustive", "skip_flat", "uniform_ends", "bound_local", "bound_global", "sampled_ends")
SLACK = 1e-12
#: Points of one attribute that a task scores at once in exhaustive search, or counts at once in running counts.
CELL = 250_000


@dataclass(frozen=True)
class Plan:
    """How to search: measure, strategy and their parameters."""

    measure: str = "entropy"
    strategy: str = "sampled_ends"
    endpoint_frac: float = 0.1
    endpoints: str = "support"  # or "percentile"
    steps: int = 9
    prune_ties: bool = False
    buckets: int | None = None  # None: by the number of points
    max_grid: int = 2_000_000

    def __post_init__(self):
        if self.measure not in MEASURES:
            raise ValueError(f"no measure {self.measure}")
        if self.strategy not in STRATEGIES:
            raise ValueError(f"no strategy {self.strategy}")
        if self.endpoints not in ("support", "percentile"):
            raise ValueError(f"no end-points {self.endpoints}")
        if self.strategy == "uniform_ends" and self.measure == "gain_ratio":
            raise ValueError("end-points alone are not enough for gain ratio")

    @property
    def rule(self) -> Measure:
        return MEASURES[self.measure]


def cols(prefix: str, n: int) -> list[Column]:
    return [F.col(f"{prefix}{i}") for i in range(n)]


class Level:
    """The tuples of all nodes of one level with what every strategy needs. release() gives back what it holds in memory."""

    def __init__(self, df: DataFrame, boxes: list[Box], schema: UncertainSchema, classes: list[str], plan: Plan):
        self.schema, self.classes, self.plan, self.n = schema, classes, plan, len(classes)
        self.at = assign_mass(df, boxes, schema, plan.strategy != "uniform_ends")
        self.totals = node_totals(self.at, classes, schema)
        self._held: list[DataFrame] = []

    def held(self, df: DataFrame) -> DataFrame:
        """df kept for several reads; a lost part is computed again."""
        self._held.append(df.persist())
        return df

    def release(self) -> None:
        for df in self._held:
            df.unpersist()
        self._held.clear()

    # --- tables -------------------------------------------------------------------------------------------------

    def points(self) -> DataFrame:
        """Distinct points with running counts, attribute totals, scores, end-point marks and interval numbers."""
        base = point_masses(explode_masses(self.at, self.schema), self.classes)
        buckets = self.plan.buckets
        if buckets != 0:
            base = self.held(base)
        if buckets is None:  # the count fills what is held, so distributions are made once
            most = base.groupBy(*BY).count().agg(F.max("count")).first()[0] or 0
            buckets = min(1024, most // CELL)
            if not buckets:
                self._held.pop().unpersist()
        cuts = bucket_cuts(base, self.n, buckets) if buckets > 1 else None
        run = cumulate(base, self.n, buckets, cuts)
        if self.plan.endpoints == "percentile":
            run = percentile_ends(run, self.n, self.plan.steps)
            run = cumulate(run, self.n, buckets, cuts)  # numbers the intervals anew
        score = self.plan.rule.score(cols("c", self.n), cols("t", self.n))
        return run.withColumns({"score": score, "candidate": F.col("x") < F.col("x_last")})

    def categorical(self) -> DataFrame:
        """(node, attr, z null, score) of splits into one branch a value, for attributes not used above the node."""
        if not self.schema.categorical:
            return None
        k = len(self.schema.numeric)
        parts = [
            self.at.filter(F.col("cat")[j].isNull()).select("node", F.col(self.schema.label).alias("label"), F.lit(k + j).alias("attr"), "mass", F.explode(c).alias("value", "share"))
            for j, c in enumerate(self.schema.categorical)
        ]
        rows = reduce(DataFrame.unionByName, parts).filter("share > 0")
        sums = rows.groupBy("node", "attr", "value").agg(*class_sums(self.classes, F.col("label"), F.col("mass") * F.col("share"), "b"))
        rule, b = self.plan.rule, cols("b", self.n)
        size = reduce(Column.__add__, b)
        by = sums.withColumns({"size": size, "impure": rule.impurity(b)}).groupBy("node", "attr").agg(
            F.sum("impure").alias("impure"), F.count("*").alias("branches"), F.sum("size").alias("whole"), F.sum(x_lg(F.col("size"), F.col("size"))).alias("lg"),
            *[F.sum(f"b{i}").alias(f"t{i}") for i in range(self.n)],
        )
        info = F.log2("whole") - F.col("lg") / F.col("whole")
        return by.filter("branches > 1").select("node", "attr", F.lit(None).cast("double").alias("z"), rule.multiway(F.col("impure"), cols("t", self.n), info).alias("score"))

    def uniform_points(self) -> DataFrame:
        """Distinct end-points of closed-form uniform distributions with exact running counts, by sums over slopes.

        Each distribution adds mass / (b - a) per unit from a on and takes it back from b on, so counts at all
        end-points come from running sums over 2 rows a tuple.
        """
        arrays = []
        for j, c in enumerate(self.schema.numeric):
            a, b = F.greatest(F.col(c)["a"], F.col("lo")[j]), F.least(F.col(c)["b"], F.col("hi")[j])
            slope = F.when(b > a, F.col("mass") / (b - a)).otherwise(0.0)
            step = F.when(b > a, 0.0).otherwise(F.col("mass"))
            row = lambda q, s, jump, j=j: F.struct(F.lit(j).alias("attr"), q.alias("x"), s.alias("s"), (s * q).alias("sq"), jump.alias("jump"))
            arrays.append(F.when(F.col(c).isNotNull(), F.array(row(a, slope, step), row(b, -slope, F.lit(0.0)))).otherwise(F.array().cast("array<struct<attr:int,x:double,s:double,sq:double,jump:double>>")))
        rows = self.at.select("node", F.col(self.schema.label).alias("label"), F.inline(F.concat(*arrays)))
        parts = [e for i, c in enumerate(self.classes) for e in [F.sum(F.when(F.col("label") == c, F.col(v)).otherwise(0.0)).alias(f"{v}{i}") for v in ("s", "sq", "jump")]]
        events = rows.groupBy("node", "attr", "x").agg(*parts)
        whole = Window.partitionBy(*BY)
        upto = whole.orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
        run = events.withColumns({f"c{i}": F.col("x") * F.sum(f"s{i}").over(upto) - F.sum(f"sq{i}").over(upto) + F.sum(f"jump{i}").over(upto) for i in range(self.n)} | {"x_last": F.max("x").over(whole)})
        run = run.join(F.broadcast(self.totals.drop("tuples")), "node")
        return run.withColumns({"score": self.plan.rule.score(cols("c", self.n), cols("t", self.n)), "candidate": F.col("x") < F.col("x_last"), "is_end": F.lit(True)})

    # --- strategies ---------------------------------------------------------------------------------------------

    def _lively(self) -> int:
        """Least kind of interval whose inner points may beat its ends."""
        return 2 if self.plan.rule.skips_homogeneous else 1

    def _bounded(self, table: DataFrame, best: DataFrame, keys: list[str]) -> DataFrame:
        """Intervals worth bounding, with their bound and whether they survive."""
        low = self.plan.rule.bound(cols("n", self.n), cols("k", self.n), cols("r", self.n))
        worth = table.filter((F.col("kind") >= self._lively()) & (F.col("inner") > 0)).withColumn("bound", low)
        keep = F.col("bound") < F.col("best") if self.plan.prune_ties else F.col("bound") <= F.col("best") + SLACK
        return worth.join(F.broadcast(best), keys, "left").withColumn("survives", F.coalesce(keep, F.lit(True)))

    def _best(self, scored: DataFrame, cats: DataFrame | None, keys: list[str]) -> DataFrame:
        found = scored.groupBy(*keys).agg(F.min("score").alias("best"))
        if cats is None or keys != ["node"]:
            return found
        return found.union(cats.groupBy("node").agg(F.min("score"))).groupBy("node").agg(F.min("best").alias("best"))

    def search(self) -> tuple[DataFrame, DataFrame]:
        """(scored candidates, cost): candidates(node, attr, z, score, origin); cost(node, endpoint_scores, bound_scores, interior_scores)."""
        s, cats = self.plan.strategy, self.categorical()
        if cats is not None:
            cats = self.held(cats)
        bounds = None
        if s == "uniform_ends":
            scored = self.uniform_points().filter("candidate").select(*BY, "x", "score", F.lit("end").alias("origin"))
        elif s == "exhaustive":
            points = self._all_scored() if self.schema.numeric and self.plan.endpoints == "support" and self.plan.buckets is None else self.points().filter("candidate")
            scored = points.select(*BY, "x", "score", F.when(F.col("is_end"), "end").otherwise("inner").alias("origin"))
        elif not self.schema.numeric:
            scored = self.at.sparkSession.createDataFrame([], "node int, attr int, x double, score double, origin string")
        else:
            ends, chosen, bounds = self._over_points(cats) if self.plan.endpoints == "percentile" else self._over_grid(cats)
            scored = ends.select(*BY, "x", "score", F.lit("end").alias("origin")).union(chosen.select(*BY, "x", "score", F.lit("inner")))
        scored = self.held(scored.withColumnRenamed("x", "z"))
        tally = scored.groupBy("node").agg(F.count_if(F.col("origin") == "end").alias("endpoint_scores"), F.count_if(F.col("origin") == "inner").alias("interior_scores"), F.lit(0).cast("long").alias("bound_scores"))
        if bounds is not None:
            more = bounds.groupBy("node").agg(F.lit(0).cast("long").alias("endpoint_scores"), F.lit(0).cast("long").alias("interior_scores"), F.count("*").alias("bound_scores"))
            tally = tally.unionByName(more).groupBy("node").agg(*[F.sum(c).alias(c) for c in ("endpoint_scores", "interior_scores", "bound_scores")])
        cost = tally.select("node", "endpoint_scores", "bound_scores", "interior_scores")
        if cats is not None:
            scored = scored.union(cats.select(*BY, "z", "score", F.lit("category")))
        return scored, cost

    def _live(self, table: DataFrame, ends: DataFrame, cats: DataFrame | None) -> tuple[DataFrame, DataFrame | None]:
        """Intervals whose inner points must be scored, and one row a bound computed to find them."""
        if self.plan.strategy == "skip_flat":
            return table.filter((F.col("kind") >= self._lively()) & (F.col("inner") > 0)), None
        keys = BY if self.plan.strategy == "bound_local" else ["node"]
        bounded = self.held(self._bounded(table, self._best(ends, cats, keys), keys))
        return bounded.filter("survives"), bounded.select("node")

    def _all_scored(self) -> DataFrame:
        """Every candidate point with its score: by cells cut at approximate quantiles of the end-points, each of about CELL points, instead of one sort of an attribute."""
        k = len(self.schema.numeric)
        rows = gp.sampled_rows(self.at, self.schema, self.classes)
        ends = self.held(gp.endpoints(rows, k))
        sizes = rows.groupBy("node").agg(*[F.sum(F.coalesce(F.array_size(f"x{j}"), F.lit(0))).alias(f"s{j}") for j in range(k)]).agg(*[F.max(f"s{j}") for j in range(k)]).first()
        steps = min(1024, 1 + max(s or 0 for s in sizes) // CELL)
        cuts = ends.groupBy(*BY).agg(F.percentile_approx("x", [i / steps for i in range(steps + 1)], 10_000).alias("cuts"), F.max("x").alias("last")).collect()
        grid = gp.Grid({(r.node, r.attr): np.unique([*r.cuts, r.last]) for r in cuts})
        found = self._interval_counts(gp.interval_sums(rows, grid, k, self.n)).collect()  # a row a cell
        below = {(r.node, r.attr, r.iv): np.array([r[f"n{i}"] for i in range(self.n)]) for r in found}
        whole = {(r.node, r.attr): np.array([r[f"t{i}"] for i in range(self.n)]) for r in found}
        return gp.scored_points(rows, grid, below, whole, k, self.n, self.plan.measure)

    # --- over the broadcast end-points ----------------------------------------------------------------------------

    def _grid_of(self, ends: DataFrame, counts: dict[tuple[int, int], int]) -> gp.Grid | None:
        """The cuts to sum by: all end-points, or a sample of them for sampled_ends; None if the strategy needs more than fit."""
        sampled, total = self.plan.strategy == "sampled_ends", sum(counts.values())
        if total <= self.plan.max_grid:
            found = ends.toArrow().sort_by([("node", "ascending"), ("attr", "ascending"), ("x", "ascending")])
            node, attr, x = (found[c].to_numpy() for c in (*BY, "x"))
            new = np.flatnonzero((np.diff(node, prepend=-1) != 0) | (np.diff(attr, prepend=-1) != 0))
            cuts = {(int(node[a]), int(attr[a])): v for a, v in zip(new, np.split(x, new[1:]), strict=True)} if len(x) else {}
            if sampled:
                step = max(1, round(1 / self.plan.endpoint_frac))
                cuts = {key: x if len(x) < 3 else np.unique(np.append(x[::step], x[-1])) for key, x in cuts.items()}
            return gp.Grid(cuts)
        if not sampled:
            return None
        share = min(self.plan.endpoint_frac, self.plan.max_grid / total)
        steps = max(2, int(share * max(counts.values())))
        rows = ends.groupBy(*BY).agg(F.percentile_approx("x", [i / steps for i in range(steps + 1)], 4 * steps).alias("cuts"), F.min("x").alias("a"), F.max("x").alias("b")).collect()
        return gp.Grid({(r.node, r.attr): np.unique([r.a, *r.cuts, r.b]) for r in rows})

    def _interval_counts(self, sums: DataFrame) -> DataFrame:
        """interval_sums with counts below (n), inside (k) and above (r), the score of each interval's end, and kind. One row an end-point: the grid bounds it."""
        whole = Window.partitionBy(*BY)
        upto = whole.orderBy("iv").rowsBetween(Window.unboundedPreceding, 0)
        run = sums.withColumns({f"c{i}": F.sum(f"k{i}").over(upto) for i in range(self.n)} | {f"t{i}": F.sum(f"k{i}").over(whole) for i in range(self.n)} | {"last": F.max("iv").over(whole)})
        n = {f"n{i}": F.greatest(F.col(f"c{i}") - F.col(f"k{i}"), F.lit(0.0)) for i in range(self.n)}
        r = {f"r{i}": F.greatest(F.col(f"t{i}") - F.col(f"c{i}"), F.lit(0.0)) for i in range(self.n)}
        kind = sum(F.when(F.col(f"k{i}") > TINY, 1).otherwise(0) for i in range(self.n))
        more = {"kind": kind, "x": F.col("hi"), "candidate": F.col("iv") < F.col("last"), "score": self.plan.rule.score(cols("c", self.n), cols("t", self.n))}
        return run.withColumns(n | r | more).drop("last")

    def _over_grid(self, cats: DataFrame | None) -> tuple[DataFrame, DataFrame, DataFrame | None]:
        """Ends scored, inner points scored and one row a bound."""
        k, sampled = len(self.schema.numeric), self.plan.strategy == "sampled_ends"
        rows = gp.sampled_rows(self.at, self.schema, self.classes)
        ends = self.held(gp.endpoints(rows, k))
        counts = {(r.node, r.attr): r["count"] for r in ends.groupBy(*BY).count().collect()}
        grid = self._grid_of(ends, counts)
        if grid is None:
            return self._over_points(cats)
        table = self.held(self._interval_counts(gp.interval_sums(rows, grid, k, self.n)))
        scored = table.filter("candidate")
        live, bounds = self._live(table, scored, cats)
        alive: dict[tuple[int, int], list[int]] = defaultdict(list)
        for r in live.select(*BY, "iv").collect():  # cells of the grid, which is bounded
            alive[r.node, r.attr].append(r.iv)
        points = gp.points_inside(rows, grid, {key: np.sort(v) for key, v in alive.items()}, k, self.n, with_ends=sampled)
        cells = live.select(*BY, "iv", *[f"n{i}" for i in range(self.n)], *[f"t{i}" for i in range(self.n)], F.col("hi").alias("wide_hi"))
        upto = Window.partitionBy(*BY, "iv").orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
        run = points.join(cells, [*BY, "iv"]).withColumns({f"c{i}": F.col(f"n{i}") + F.sum(f"m{i}").over(upto) for i in range(self.n)})
        run = run.withColumn("score", self.plan.rule.score(cols("c", self.n), cols("t", self.n))).drop(*[f"n{i}" for i in range(self.n)])
        # After the last interval's end nothing is left; a point before it is a candidate like any other.
        if not sampled:
            return scored, run, bounds
        return self._refined(run, ends, scored, bounds, cats)

    def _refined(self, run: DataFrame, ends: DataFrame, coarse: DataFrame, bounds: DataFrame, cats: DataFrame | None) -> tuple[DataFrame, DataFrame, DataFrame]:
        """The second round of sampled_ends: all end-points of surviving coarse intervals, then inner points between those that survive again."""
        run = run.withColumnRenamed("iv", "wide").withColumn("is_coarse", F.col("x") == F.col("wide_hi"))
        run = self.held(run.join(ends.withColumn("is_end", F.lit(True)), [*BY, "x"], "left").withColumn("is_end", F.coalesce("is_end", F.lit(False))))
        before = Window.partitionBy(*BY, "wide").orderBy("x").rowsBetween(Window.unboundedPreceding, -1)
        run = run.withColumns({"iv": F.coalesce(F.sum(F.col("is_end").cast("int")).over(before), F.lit(0)), "x_last": F.lit(float("inf"))})
        fresh = run.filter("is_end and not is_coarse")
        scored = coarse.select(*BY, "x", "score").union(fresh.select(*BY, "x", "score"))
        fine = self.held(self._bounded(interval_table(run, self.n, "iv", "is_end", ("wide",)), self._best(scored, cats, ["node"]), ["node"]))
        chosen = run.filter("not is_end").join(fine.filter("survives").select(*BY, "wide", "iv"), [*BY, "wide", "iv"], "left_semi")
        return scored, chosen, bounds.union(fine.select("node"))

    # --- over all points --------------------------------------------------------------------------------------------

    def _over_points(self, cats: DataFrame | None) -> tuple[DataFrame, DataFrame, DataFrame | None]:
        """The same decisions over running counts of all points: for percentile end-points, and for more end-points than can be broadcast."""
        points = self.held(self.points())
        if self.plan.strategy == "sampled_ends":
            return self._sampled(points, cats)
        ends = points.filter("candidate and is_end")
        live, bounds = self._live(interval_table(points, self.n), ends, cats)
        return ends, points.filter("candidate and not is_end").join(live.select(*BY, "iv"), [*BY, "iv"], "left_semi"), bounds

    def _sampled(self, points: DataFrame, cats: DataFrame | None) -> tuple[DataFrame, DataFrame, DataFrame]:
        """The two-round search over a sample of the end-points."""
        points = self.held(endpoint_sample(points, self.plan.endpoint_frac))
        coarse = points.filter("candidate and is_coarse")
        table = interval_table(points, self.n, "wide", "is_coarse")
        first = self.held(self._bounded(table, self._best(coarse, cats, ["node"]), ["node"]))
        alive = self.held(points.join(first.filter("survives").select(*BY, "wide"), [*BY, "wide"], "left_semi"))
        ends = coarse.unionByName(alive.filter("candidate and is_end and not is_coarse"))
        # Inner intervals of what is left; their first one begins at a coarse end that lies outside, so bounds come from counts, not from neighbours.
        fine = self.held(self._bounded(interval_table(alive, self.n), self._best(ends, cats, ["node"]), ["node"]))
        chosen = alive.filter("candidate and not is_end").join(fine.filter("survives").select(*BY, "iv"), [*BY, "iv"], "left_semi")
        return ends, chosen, first.select("node").union(fine.select("node"))


def argmin(scored: DataFrame) -> DataFrame:
    """One row a node: its best split under the tie rule."""
    order = F.struct(F.round("score", 9).alias("r"), "attr", "z", "score", "origin")
    return scored.groupBy("node").agg(F.min(order).alias("b")).select("node", "b.attr", "b.z", "b.score", "b.origin")


COST = "node int, endpoint_scores bigint, bound_scores bigint, interior_scores bigint"


def best_split(df: DataFrame, schema: UncertainSchema, classes: list[str], plan: Plan | None = None, boxes: list[Box] | None = None, shapes: list | None = None, **params) -> tuple[DataFrame, DataFrame]:
    """(node, attr, z, score, origin) of the best split of every box (the whole space by default), and its cost.

    The search runs at once; what it returns has a row a box, and nothing of it stays in executor memory. shapes: the (offsets, shares) that all
    distributions of each numeric attribute have in common; df's attributes are then the numbers they lie around, and the points are never a table.
    """
    plan, spark = replace(plan or Plan(), **params), df.sparkSession
    if shapes is not None:
        from pdftree.plans import shaped

        if boxes or schema.categorical or plan.endpoints != "support" or plan.strategy == "uniform_ends":
            raise ValueError("shapes are searched at the root, by all their points")
        best, spent = shaped.search(df, schema.label, schema.weight, schema.numeric, shapes, classes, plan)
        return spark.createDataFrame(best, "node int, attr int, z double, score double, origin string"), spark.createDataFrame(spent, COST)
    if plan.strategy == "uniform_ends":
        for c in schema.numeric:
            if df.filter(F.col(c)["kind"] != "uniform").limit(1).count():
                raise ValueError(f"uniform_ends needs closed-form uniform distributions; {c} has others")
    held = [df.select(schema.label, schema.weight, *schema.attributes).persist()]  # distributions may be long expressions: made once, read at every pass
    if plan.strategy != "uniform_ends":
        from pdftree.operators.tree import prepared

        points = prepared(held[0], schema, "dist")  # closed forms become points
        if points is not held[0]:
            held.append(points.persist())
    level = Level(held[-1], boxes or [Box(0)], schema, classes, plan)
    try:
        scored, cost = level.search()
        best, spent = argmin(scored).collect(), cost.collect()
    finally:
        level.release()
        for h in held[::-1]:
            h.unpersist()
    return spark.createDataFrame(best, "node int, attr int, z double, score double, origin string"), spark.createDataFrame(spent, COST)


def expected_candidates(tuples: int, attributes: int, samples: int) -> dict[str, int]:
    """Candidate splits to score without pruning: one value a tuple, and samples a tuple; and the end-points at most."""
    return {"mean": attributes * (tuples - 1), "distribution": attributes * (tuples * samples - 1), "endpoints": attributes * 2 * tuples}


def top_splits(scored: DataFrame, n: int = 5) -> DataFrame:
    """The n best candidates of each node."""
    order = Window.partitionBy("node").orderBy(F.round("score", 9), "attr", "z")
    return scored.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= n)
