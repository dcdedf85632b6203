"""Best split of tuples whose distributions of an attribute have one shape around a number each, at any size.

Such points are never a table: a tuple is its centre, its class and its weight, and tasks move the centres by the offsets of the shape.
The axis of each attribute is cut at end-points into slabs; a task gets the centres that have points in its slab, knows the class masses
below it, and walks the slab's points in order, a block at a time. What is shuffled and kept are centres (a few times each, as slabs
share those whose points reach into several), not points, and what returns to the driver is one row a slab and round.

The strategies are those of bestsplit: end-points first, then bounds against the best end-point of all slabs, then inner points of
surviving intervals. With several slabs sampled_ends takes each slab's own sample and its last end-point.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pdftree.plans.bestsplit import CELL, SLACK, Plan
from pdftree.plans.local import TINY, bounds, scores

INF = float("inf")
#: Points of a slab, as far as there are few slabs; more slabs share more centres, so beyond FEW they grow first.
SLAB, FEW, LONGEST = 1 << 22, 32, 1 << 28
#: Tuples that a task holds before it passes them on; end-points of a task that may become limits of slabs.
HELD, OFFERED = 1 << 20, 256

Shape = tuple[np.ndarray, np.ndarray]  # offsets, rising, and their shares


def _tuples(batches: Iterator[pa.RecordBatch], attrs: int) -> Iterator[list[tuple[np.ndarray, np.ndarray, np.ndarray]]]:
    """(centre, class, weight) of every attribute, equal ones merged, centres rising: for about HELD tuples at a time."""
    held, size = [], 0

    def merged() -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        t, out = pa.Table.from_batches(held), []
        label, w = t.column(0).to_numpy(), t.column(1).to_numpy()
        for j in range(attrs):
            c = t.column(2 + j).to_numpy()
            ok = ~np.isnan(c) & (w > TINY)
            c, of, mass = c[ok], label[ok], w[ok]
            order = np.lexsort((of, c))
            c, of, mass = c[order], of[order], mass[order]
            new = np.flatnonzero((np.diff(c, prepend=-INF) > 0) | (np.diff(of, prepend=-1) != 0))
            out.append((c[new], of[new].astype(np.int8), np.add.reduceat(mass, new) if len(new) else mass))
        return out

    for b in batches:
        held.append(b)
        size += b.num_rows
        if size >= HELD:
            yield merged()
            held, size = [], 0
    if size:
        yield merged()


class Slab:
    """Points in (lo, hi] of an attribute: rows are (centre, class, weight), centres rising; below has the class masses at or below lo, whole those of the attribute."""

    def __init__(self, rows: tuple[np.ndarray, np.ndarray, np.ndarray], shape: Shape, lo: float, hi: float, below: np.ndarray, whole: np.ndarray, last: float):
        self.c, self.label, self.w = rows
        (self.offset, self.share), self.lo, self.hi, self.below, self.whole, self.last, self.n = shape, lo, hi, below, whole, last, len(whole)
        ends = np.concatenate([self.c + self.offset[0], self.c + self.offset[-1]])
        self.ends = np.unique(ends[(ends > lo) & (ends <= hi)])

    def _upto(self, d: float, z: np.ndarray) -> np.ndarray:
        """Rows with centre + d at or below each z (rising); sums are compared, as for listed points."""
        k = np.searchsorted(self.c, z - d, side="right")
        a, b = max(0, int(k[0]) - 1), min(len(self.c), int(k[-1]) + 1)
        while a > 0 and self.c[a - 1] + d > z[0]:
            a -= 1
        while b < len(self.c) and self.c[b] + d <= z[-1]:
            b += 1
        return a + np.searchsorted(self.c[a:b] + d, z, side="right")

    def cells(self, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Class masses of the cells from lo up to each cut, and which have points besides the cut: rows are counted between the moved cuts, not listed."""
        run = np.zeros((len(self.c) + 1, self.n))
        for i in range(self.n):
            np.cumsum(np.where(self.label == i, self.w, 0.0), out=run[1:, i])
        k, inner = np.zeros((len(cuts), self.n)), np.zeros(len(cuts), bool)
        some = np.zeros((len(cuts), self.n), bool)
        seen = np.zeros((len(self.c) + 1, self.n), np.int32)
        for i in range(self.n):
            np.cumsum(self.label == i, out=seen[1:, i])
        step = 1 << 15
        for a in range(0, len(cuts), step):
            low = np.append(self.lo if a == 0 else cuts[a - 1], cuts[a : a + step])
            for d, share in zip(self.offset, self.share, strict=True):
                u = self._upto(d, low)
                if u[-1] == u[0]:
                    continue
                k[a : a + step] += np.diff(run[u], axis=0) * share
                some[a : a + step] |= np.diff(seen[u], axis=0) > 0
                inner[a : a + step] |= (u[1:] > u[:-1]) & (self.c[np.minimum(u[:-1], len(self.c) - 1)] + d != low[1:])
        return np.where(some, k, 0.0), inner

    def blocks(self, cuts: np.ndarray, flags: np.ndarray | None = None, before: np.ndarray | None = None) -> Iterator[tuple]:
        """(x, own masses, masses at or below, is an end-point) of the distinct points of cells (all, or the flagged ones), about CELL points at a time, cells whole.

        before: class masses below each cell; by default they are counted along the way.
        """
        if flags is None:  # how many points lie between two cuts is asked about an eighth of a block apart
            most = sum(int(np.diff(self._upto(d, np.array([self.lo, cuts[-1]])))[0]) for d in self.offset)
            cuts = cuts[np.unique(np.append(np.arange(0, len(cuts), max(1, len(cuts) * CELL // max(1, 8 * most))), len(cuts) - 1))]
        cells = np.arange(len(cuts)) if flags is None else np.flatnonzero(flags)
        if not len(cells):
            return
        low = np.append(self.lo, cuts)[cells]
        size = np.zeros(len(cells), np.int64)
        for d in self.offset:
            size += self._upto(d, cuts[cells]) - self._upto(d, low)
        part = np.cumsum(size) // CELL
        upto = self.below
        for a, b in zip(first := np.flatnonzero(np.diff(part, prepend=-1)), [*first[1:], len(cells)], strict=True):
            # Neighbouring cells are one stretch
            stretches = np.flatnonzero(np.diff(cells[a:b], prepend=-2) != 1)
            for s, e in zip(stretches, [*stretches[1:], b - a], strict=True):
                lo, hi = low[a + s], cuts[cells[a + e - 1]]
                if before is not None:
                    upto = before[cells[a + s]]
                found = self._points(lo, hi, upto)
                if found is not None:
                    yield found
                    upto = found[2][-1]

    def _points(self, lo: float, hi: float, upto: np.ndarray) -> tuple | None:
        at, x, mass = [], [], []
        edge = np.array([lo, hi])
        for d, share in zip(self.offset, self.share, strict=True):
            a, b = self._upto(d, edge)
            if b > a:
                x.append(self.c[a:b] + d)
                at.append(self.label[a:b])
                mass.append(self.w[a:b] * share)
        if not x:
            return None
        x, at, mass = np.concatenate(x), np.concatenate(at), np.concatenate(mass)
        order = np.argsort(x)
        x, at, mass = x[order], at[order], mass[order]
        last = np.append(np.flatnonzero(np.diff(x) > 0), len(x) - 1)
        run = np.empty((len(last), self.n))
        for i in range(self.n):
            run[:, i] = np.cumsum(np.where(at == i, mass, 0.0))[last]
        own = np.diff(run, axis=0, prepend=0.0)
        x = x[last]
        a, b = np.searchsorted(self.ends, (x[0], x[-1]))
        e = self.ends[a : b + 1]
        return x, own, upto + run, (e[np.minimum(np.searchsorted(e, x), len(e) - 1)] == x) if len(e) else np.zeros(len(x), bool)


def _least(found: list, attr: int, x: np.ndarray, upto: np.ndarray, slab: Slab, measure: str, origin: str) -> int:
    """Scores candidates and keeps the best; their number."""
    can = x < slab.last
    if not can.all():
        x, upto = x[can], upto[can]
    if len(x):
        sc = scores(upto, slab.whole, measure)
        r = np.round(sc, 9)
        i = int(r.argmin())
        found.append((float(r[i]), attr, float(x[i]), float(sc[i]), origin, float(sc.min())))
    return len(x)


def _intervals(x: np.ndarray, own: np.ndarray, upto: np.ndarray, end: np.ndarray, slab: Slab, lively: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(interval of each point, first point of each, class masses, whether it is worth a bound or its inner points) of the intervals of a block."""
    iv = np.concatenate(([0], np.cumsum(end)[:-1]))
    first = np.flatnonzero(np.diff(iv, prepend=-1))
    k = np.add.reduceat(own, first, axis=0)
    inner = np.bincount(iv[~end & (x < slab.last)], minlength=len(first))
    return iv, first, k, ((k > TINY).sum(1) >= lively) & (inner > 0)


def _bounds(first: np.ndarray, k: np.ndarray, own: np.ndarray, upto: np.ndarray, worth: np.ndarray, slab: Slab, measure: str) -> np.ndarray:
    last = np.append(first[1:], len(upto)) - 1
    return bounds(np.maximum(upto[first] - own[first], 0)[worth], k[worth], np.maximum(slab.whole - upto[last], 0)[worth], measure)


def _round(slab: Slab, attr: int, plan: Plan, number: int, limits: list[float]) -> tuple[list, list[int]]:
    """What one round finds in a slab: candidates, and the numbers of (end-points, bounds, inner points) scored. limits: best scores for this attribute, one a finished round."""
    s, m, lively, found, cost = plan.strategy, plan.measure, 2 if plan.rule.skips_homogeneous else 1, [], [0, 0, 0]
    if not len(slab.ends):
        return found, cost
    keep = (lambda b, t: b < t) if plan.prune_ties else (lambda b, t: b <= t + SLACK)
    if s != "sampled_ends":
        for x, own, upto, end in slab.blocks(slab.ends):
            if number == 0:
                cost[0] += _least(found, attr, x[end], upto[end], slab, m, "end")
            if s == "exhaustive":
                cost[2] += _least(found, attr, x[~end], upto[~end], slab, m, "inner")
            elif s == "skip_flat" or number == 1:
                iv, first, k, live = _intervals(x, own, upto, end, slab, lively)
                if number == 1:
                    low = _bounds(first, k, own, upto, live, slab, m)
                    cost[1] += len(low)
                    live[np.flatnonzero(live)[~keep(low, limits[0])]] = False
                pick = ~end & live[iv]
                cost[2] += _least(found, attr, x[pick], upto[pick], slab, m, "inner")
        return found, cost
    coarse = np.unique(np.append(slab.ends[:: max(1, round(1 / plan.endpoint_frac))], slab.ends[-1]))
    k, inner = slab.cells(coarse)
    run = slab.below + np.cumsum(k, axis=0)
    if number == 0:
        cost[0] += _least(found, attr, coarse, run, slab, m, "end")
        return found, cost
    worth = np.flatnonzero(((k > TINY).sum(1) >= lively) & inner)
    low = bounds(np.maximum(run - k, 0)[worth], k[worth], np.maximum(slab.whole - run, 0)[worth], m)
    flags = np.zeros(len(coarse), bool)
    flags[worth[keep(low, limits[0])]] = True
    cost[1] += len(worth) if number == 1 else 0
    for x, own, upto, end in slab.blocks(coarse, flags, run - k):
        if number == 1:
            fresh = end & (coarse[np.minimum(np.searchsorted(coarse, x), len(coarse) - 1)] != x)
            cost[0] += _least(found, attr, x[fresh], upto[fresh], slab, m, "end")
            continue
        iv, first, mass, live = _intervals(x, own, upto, end, slab, lively)
        low = _bounds(first, mass, own, upto, live, slab, m)
        cost[1] += len(low)
        live[np.flatnonzero(live)[~keep(low, min(limits))]] = False
        pick = ~end & live[iv]
        cost[2] += _least(found, attr, x[pick], upto[pick], slab, m, "inner")
    return found, cost


def _limits(offers: list[np.ndarray], points: int, most: int | None) -> np.ndarray:
    """Inner limits of the slabs of an attribute, all of them end-points."""
    wanted = most or min(1 + points // SLAB, max(FEW, points // LONGEST))
    x = np.sort(np.concatenate(offers))
    return np.unique(x[(np.arange(1, wanted) * len(x)) // wanted])


def apart(spark: SparkSession, n: int) -> list[int]:
    """n numbers that repartition(n, number) puts into a partition each: hashes of 0 to n - 1 would meet in some and leave others without work."""
    found = spark.range(100 * n + 1000).select(F.col("id").cast("int").alias("id")).groupBy(F.pmod(F.hash("id"), F.lit(n)).alias("part")).agg(F.min("id").alias("id"))
    keys = [r.id for r in found.collect()]
    return keys + [-1 - i for i in range(n - len(keys))]


def search(df: DataFrame, label: str, weight: str, columns: tuple[str, ...], shapes: list[Shape], classes: list[str], plan: Plan, slabs: int | None = None) -> tuple[list[tuple], list[tuple]]:
    """((0, attr, z, score, origin) of the best split, if there is one; (0, endpoint_scores, bound_scores, interior_scores)) over df's tuples, whose columns hold centres."""
    spark, n, k = df.sparkSession, len(classes), len(columns)
    shapes = [(o[:1], np.array([p.sum()])) if o[0] == o[-1] else (o, p) for o, p in shapes]
    number = F.array_position(F.array(*[F.lit(c) for c in classes]), F.col(label)).cast("int") - 1
    rows = df.filter(F.col(label).isin(classes)).select(number.alias("label"), F.col(weight).cast("double").alias("w"), *[F.coalesce(F.col(c).cast("double"), F.lit(float("nan"))).alias(c) for c in columns]).persist()
    dealt = None

    def offer(batches):
        for found in _tuples(batches, k):
            for j, (c, _, _) in enumerate(found):
                if len(c):
                    e = np.unique(np.concatenate([c + shapes[j][0][0], c + shapes[j][0][-1]]))
                    some = e[np.maximum(0, (np.arange(1, OFFERED + 1) * len(e)) // OFFERED - 1)]
                    yield pa.RecordBatch.from_arrays([pa.array([j], pa.int32()), pa.array([len(c)], pa.int64()), pa.array([float(e[-1])]), pa.array([some.tolist()], pa.list_(pa.float64()))], names=["attr", "size", "last", "some"])

    try:
        offers = rows.mapInArrow(offer, "attr int, size bigint, last double, some array<double>").collect()
        edges, last = {}, {}
        for j in sorted({r.attr for r in offers}):
            mine = [r for r in offers if r.attr == j]
            last[j] = max(r.last for r in mine)
            inner = _limits([np.array(r.some) for r in mine], sum(r.size for r in mine) * len(shapes[j][0]), slabs)
            edges[j] = np.concatenate([[-INF], inner[inner < last[j]], [INF]])
        if not edges:
            return [], [(0, 0, 0, 0)]
        places = [(j, i) for j in edges for i in range(len(edges[j]) - 1)]
        keys = apart(spark, len(places))

        def below(batches):
            sums = {j: np.zeros((len(e) - 1, n)) for j, e in edges.items()}
            for found in _tuples(batches, k):
                for j, (c, of, w) in enumerate(found):
                    if len(c):
                        run = np.zeros((len(c) + 1, n))
                        for i in range(n):
                            np.cumsum(np.where(of == i, w, 0.0), out=run[1:, i])
                        for d, share in zip(*shapes[j], strict=True):
                            sums[j] += np.diff(run[np.searchsorted(c + d, edges[j], side="right")], axis=0) * share
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([v.ravel().tolist() for v in sums.values()], pa.list_(pa.float64()))], names=["attr", "sums"])

        mass = {j: np.zeros((len(e) - 1, n)) for j, e in edges.items()}
        for r in rows.mapInArrow(below, "attr int, sums array<double>").collect():
            mass[r.attr] += np.array(r.sums).reshape(-1, n)
        start = {j: np.cumsum(v, axis=0) - v for j, v in mass.items()}
        whole = {j: v.sum(0) for j, v in mass.items()}

        def deal(batches):
            for found in _tuples(batches, k):
                for at, (j, i) in enumerate(places):
                    (c, of, w), o = found[j], shapes[j][0]
                    a = int(np.searchsorted(c + o[-1], edges[j][i], side="right"))
                    b = int(np.searchsorted(c + o[0], edges[j][i + 1], side="right"))
                    if b > a:
                        yield pa.RecordBatch.from_arrays([pa.array([keys[at]], pa.int32()), *[pa.array([v[a:b].tobytes()], pa.binary()) for v in (c, of, w)]], names=["place", "c", "label", "w"])

        dealt = rows.mapInArrow(deal, "place int, c binary, label binary, w binary").repartition(len(places), "place").persist()
        best, spent, limits = [], [0, 0, 0], []
        rounds = {"exhaustive": 1, "skip_flat": 1, "bound_local": 2, "bound_global": 2, "sampled_ends": 3}[plan.strategy]
        for number in range(rounds):
            tops = {j: INF for j in edges}
            for r in dealt.mapInArrow(_worker(dict(zip(keys, places, strict=True)), edges, shapes, start, whole, last, plan, number, list(limits)), "found array<struct<r:double,attr:int,z:double,score:double,origin:string,low:double>>, cost array<bigint>").collect():
                best += [tuple(f)[:5] for f in r.found]
                for f in r.found:
                    tops[f.attr] = min(tops[f.attr], f.low)
                spent = [a + b for a, b in zip(spent, r.cost, strict=True)]
            limits.append(tops if plan.strategy == "bound_local" else dict.fromkeys(edges, min(tops.values())))
        top = min(best) if best else None
        return [(0, top[1], top[2], top[3], top[4])] if top else [], [(0, spent[0], spent[1], spent[2])]
    finally:
        if dealt is not None:
            dealt.unpersist()
        rows.unpersist()


def _worker(places: dict, edges: dict, shapes: list[Shape], start: dict, whole: dict, last: dict, plan: Plan, number: int, limits: list[dict]) -> Callable:
    """One round over the slabs of a partition."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple]] = {}
        for b in batches:
            for at, *parts in zip(*(c.to_pylist() for c in b.columns), strict=True):
                held.setdefault(at, []).append(tuple(np.frombuffer(v, t) for v, t in zip(parts, (np.float64, np.int8, np.float64), strict=True)))
        for at in sorted(held):
            c, of, w = (np.concatenate(v) for v in zip(*held.pop(at), strict=True))
            order = np.lexsort((of, c))
            c, of, w = c[order], of[order], w[order]
            new = np.flatnonzero((np.diff(c, prepend=-INF) > 0) | (np.diff(of, prepend=-1) != 0))
            j, i = places[at]
            slab = Slab((c[new], of[new], np.add.reduceat(w, new)), shapes[j], edges[j][i], edges[j][i + 1], start[j][i], whole[j], last[j])
            found, cost = _round(slab, j, plan, number, [t[j] for t in limits])
            if found:  # one a slab: the best, with the least score
                found = [min(f[:5] for f in found) + (min(f[5] for f in found),)]
            names = ("r", "attr", "z", "score", "origin", "low")
            kind = pa.list_(pa.struct([("r", pa.float64()), ("attr", pa.int32()), ("z", pa.float64()), ("score", pa.float64()), ("origin", pa.string()), ("low", pa.float64())]))
            yield pa.RecordBatch.from_arrays([pa.array([[dict(zip(names, f, strict=True)) for f in found]], kind), pa.array([cost], pa.list_(pa.int64()))], names=["found", "cost"])

    return run
