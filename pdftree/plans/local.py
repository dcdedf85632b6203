"""Split search and growth for a bounded set of tuples inside one task, with numpy.

The same rules as the distributed search: used for subtrees whose tuples are few, for experiment trials that run one per
task, and as an independent check of the distributed plans.
"""

from __future__ import annotations

import numpy as np

from pdftree.plans.bestsplit import SLACK, Plan
from pdftree.plans.schema import INF, Box

TINY = 1e-12
#: Points that one step over an attribute holds at once.
BLOCK = 1 << 20
#: Cuts that shapes are summed by at once: what is looked up stays in the processor's cache.
CUTS = 1 << 13


def xlg(x: np.ndarray, p: np.ndarray) -> np.ndarray:
    ok = (x > TINY) & (p > TINY)
    return np.where(ok, x * np.log2(np.where(ok, p, 1.0)), 0.0)


def impurity(c: np.ndarray, measure: str) -> np.ndarray:
    """Mass times impurity of class counts along the last axis."""
    t = c.sum(-1)
    safe = np.where(t > TINY, t, 1.0)
    if measure == "gini":
        return t - np.where(t > TINY, (c * c).sum(-1) / safe, 0.0)
    return -xlg(c, np.where(t[..., None] > TINY, c / safe[..., None], 0.0)).sum(-1)


def binary_entropy(p: np.ndarray) -> np.ndarray:
    return -(xlg(p, p) + xlg(1 - p, 1 - p))


def scores(left: np.ndarray, whole: np.ndarray, measure: str) -> np.ndarray:
    """Scores of splits with the given left counts; smaller is better."""
    n = whole.sum()
    d = (impurity(left, measure) + impurity(np.maximum(whole - left, 0), measure)) / n
    if measure != "gain_ratio":
        return d
    info = binary_entropy(left.sum(-1) / n)
    return np.where(info > TINY, -(impurity(whole, measure) / n - d) / np.where(info > TINY, info, 1.0), 0.0)


def bounds(n: np.ndarray, k: np.ndarray, m: np.ndarray, measure: str) -> np.ndarray:
    """Lower bounds of scores inside intervals with class masses n below, k inside, m above (rows)."""
    tn, tk, tm = n.sum(-1, keepdims=True), k.sum(-1, keepdims=True), m.sum(-1, keepdims=True)
    whole = (tn + tk + tm)[..., 0]
    ceil = lambda own, rest: np.where(rest + k > TINY, (own + k) / np.where(rest + k > TINY, rest + k, 1.0), 0.0)
    u, v = ceil(n, tn), ceil(m, tm)
    if measure == "gini":
        u2, v2 = (u * u).sum(-1), (v * v).sum(-1)
        inner = np.minimum((k * (u * u + v * v)).sum(-1), tk[..., 0] * np.maximum(u2, v2))
        return 1 - (tn[..., 0] * u2 + tm[..., 0] * v2 + inner) / whole
    low = -(xlg(n, u) + xlg(m, v) + xlg(k, np.maximum(u, v))).sum(-1) / whole
    if measure == "entropy":
        return low
    least = np.minimum(binary_entropy(tn[..., 0] / whole), binary_entropy((tn + tk)[..., 0] / whole))
    return np.where(least > TINY, -(impurity(n + k + m, measure) / whole - low) / np.where(least > TINY, least, 1.0), -np.inf)


class Points:
    """Listed points of all tuples at one attribute, one tuple after the other (t is rising, x rises within a tuple)."""

    def __init__(self, t: np.ndarray, x: np.ndarray, p: np.ndarray, tuples: int):
        self.x, self.p = x, p
        self.sizes = np.bincount(t, minlength=tuples)
        self.first = np.cumsum(self.sizes) - self.sizes
        self.has = self.sizes > 0
        self._seen: tuple | None = None

    def blocks(self, rows: np.ndarray, lo: float, hi: float):
        """(place in rows, x, p) of these tuples' points inside (lo, hi], about BLOCK of them at a time. What is one block is kept until other rows are asked for."""
        if self._seen and self._seen[0] is rows and self._seen[1:3] == (lo, hi):
            yield self._seen[3]
            return
        self._seen = None
        upto, a = np.cumsum(self.sizes[rows]), 0
        one = len(rows) and upto[-1] <= BLOCK
        while a < len(rows):
            b = max(a + 1, int(np.searchsorted(upto, (upto[a - 1] if a else 0) + BLOCK, side="right")))
            sizes = self.sizes[rows[a:b]]
            i = np.arange(sizes.sum()) + np.repeat(self.first[rows[a:b]] - (np.cumsum(sizes) - sizes), sizes)
            at, x, p = np.repeat(np.arange(a, b), sizes), self.x[i], self.p[i]
            keep = (x > lo) & (x <= hi) & (p > 0)
            found = (at, x, p) if keep.all() else (at[keep], x[keep], p[keep])
            if one:
                self._seen = (rows, lo, hi, found)
            yield found
            a = b

    def listed(self, rows: np.ndarray) -> int:
        """Number of points of these tuples."""
        return int(self.sizes[rows].sum())

    def cells(self, rows: np.ndarray, lo: float, hi: float, label: np.ndarray, weight: np.ndarray, n: int, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Class masses of the cells up to each cut, and which have points besides the cut."""
        k, inner = np.zeros(len(cuts) * n), np.zeros(len(cuts), bool)
        for at, x, p in self.blocks(rows, lo, hi):
            cell = np.searchsorted(cuts, x)
            k += np.bincount(cell * n + label[at], weight[at] * p, minlength=len(k))
            inner[cell[x != cuts[cell]]] = True
        return k.reshape(-1, n), inner

    def inside(self, rows: np.ndarray, lo: float, hi: float, label: np.ndarray, weight: np.ndarray, n: int, cuts: np.ndarray, flags: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(class, x, mass) of the points in the flagged cells."""
        parts = []
        for at, x, p in self.blocks(rows, lo, hi):
            s = flags[np.searchsorted(cuts, x)]
            parts.append((label[at[s]], x[s], weight[at[s]] * p[s]))
        return tuple(np.concatenate(v) for v in zip(*parts, strict=True))

    def share(self, rows: np.ndarray, lo: float, hi: float) -> np.ndarray:
        """Mass of each of these tuples inside (lo, hi]."""
        f = np.zeros(len(rows))
        for at, _, p in self.blocks(rows, lo, hi):
            f += np.bincount(at, p, minlength=len(rows))
        return f

    def ends(self, rows: np.ndarray, lo: float, hi: float) -> np.ndarray:
        """Distinct first and last points of these tuples inside (lo, hi]."""
        found = [np.empty(0)]
        for at, x, _ in self.blocks(rows, lo, hi):
            new = np.flatnonzero(np.diff(at, prepend=-1))
            found += [x[new], x[np.append(new[1:], len(x))[: len(new)] - 1]]
        return np.unique(np.concatenate(found))


class Shifted:
    """One shape of points (offsets, rising, with their shares) around a centre a tuple, NaN for none: the points are never listed as a whole."""

    def __init__(self, centre: np.ndarray, offset: np.ndarray, share: np.ndarray):
        flat = offset[0] == offset[-1]
        self.centre, self.offset, self.shares = centre, offset[:1] if flat else offset, np.array([share.sum()]) if flat else share
        self.run = np.append(0.0, np.cumsum(self.shares))
        self.run[-1] = 1.0
        self.has = ~np.isnan(centre)
        self._seen: tuple | None = None

    def listed(self, rows: np.ndarray) -> int:
        return int(self.has[rows].sum()) * len(self.offset)

    def _upto(self, c: np.ndarray, z: float) -> np.ndarray:
        """Number of points at or below z around each centre; sums are compared, as for listed points, not differences."""
        last = len(self.offset) - 1
        k = np.searchsorted(self.offset, z - c, side="right")
        k -= (k > 0) & (c + self.offset[np.maximum(k - 1, 0)] > z)
        return k + ((k <= last) & (c + self.offset[np.minimum(k, last)] <= z))

    def _below(self, c: np.ndarray, z: float) -> np.ndarray:
        """Mass at or below z around each centre: only centres with points on both sides of z are looked up."""
        if z in (INF, -INF):
            return np.full(len(c), float(z > 0))
        f = (c + self.offset[-1] <= z).astype(float)
        some = np.flatnonzero((f == 0) & (c + self.offset[0] <= z))
        f[some] = self.run[self._upto(c[some], z)]
        return f

    def share(self, rows: np.ndarray, lo: float, hi: float) -> np.ndarray:
        f, at = np.zeros(len(rows)), np.flatnonzero(self.has[rows])
        c = self.centre[rows[at]]
        f[at] = self._below(c, hi) - self._below(c, lo)
        return f

    def ends(self, rows: np.ndarray, lo: float, hi: float) -> np.ndarray:
        c = self.centre[rows[self.has[rows]]]
        a, b = self._upto(c, lo), self._upto(c, hi)
        c, a, b = c[b > a], a[b > a], b[b > a]
        return np.unique(np.concatenate([c + self.offset[a], c + self.offset[b - 1]]))

    def blocks(self, rows: np.ndarray, lo: float, hi: float):
        at = np.flatnonzero(self.has[rows])
        at = at[np.argsort(self.centre[rows[at]], kind="stable")]  # points in order are found faster among cuts
        c, step = self.centre[rows[at]], max(1, BLOCK // max(1, len(at)))
        for k in range(0, len(self.offset), step):
            d = self.offset[k : k + step]
            t, x, p = np.tile(at, len(d)), np.add.outer(d, c).ravel(), np.repeat(self.shares[k : k + step], len(c))
            keep = (x > lo) & (x <= hi)
            yield (t, x, p) if keep.all() else (t[keep], x[keep], p[keep])


    def _merged(self, rows: np.ndarray, label: np.ndarray, weight: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Distinct centres, rising, the weight of every class at each, and running weights and numbers of tuples before each; kept until other rows are asked for."""
        if not (self._seen and self._seen[0] is rows and self._seen[1] is weight):
            at = np.flatnonzero(self.has[rows])
            at = at[np.argsort(self.centre[rows[at]])]
            c = self.centre[rows[at]]
            new = np.diff(c, prepend=-np.inf) > 0
            place = (np.cumsum(new) - 1) * n + label[at]
            c = c[new]
            w, many = (np.bincount(place, v, len(c) * n).reshape(-1, n) for v in (weight[at], None))
            run, before = np.zeros((len(c) + 1, n)), np.zeros((len(c) + 1, n), np.int32)
            np.cumsum(w, axis=0, out=run[1:])
            np.cumsum(many, axis=0, out=before[1:])
            self._seen = (rows, weight, (c, w, run, before))
        return self._seen[2]

    def cells(self, rows: np.ndarray, lo: float, hi: float, label: np.ndarray, weight: np.ndarray, n: int, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Cuts are looked up among the centres moved by each offset, not all points among the cuts; masses are differences of running weights, and none where no tuple is."""
        c, _, run, before = self._merged(rows, label, weight, n)
        k, inner = np.empty((len(cuts), n)), np.zeros(len(cuts), bool)
        for a in range(0, len(cuts), CUTS):
            low = np.append(lo if a == 0 else cuts[a - 1], cuts[a : a + CUTS])
            sums, many = np.zeros((len(low), n)), np.zeros((len(low), n), np.int64)
            for d, share in zip(self.offset, self.shares, strict=True):
                first, past = np.searchsorted(c, (low[0] - d, low[-1] - d))
                first, past = max(0, first - 1), min(len(c), past + 2)
                while first > 0 and c[first - 1] + d > low[0]:  # sums are compared, not differences
                    first -= 1
                while past < len(c) and c[past] + d <= low[-1]:
                    past += 1
                x = c[first:past] + d
                upto = np.searchsorted(x, low, side="right")
                if len(x):
                    inner[a : a + CUTS] |= (upto[1:] > upto[:-1]) & (x[np.minimum(upto[:-1], len(x) - 1)] != low[1:])
                upto += first
                sums += share * np.take(run, upto, axis=0)
                many += np.take(before, upto, axis=0)
            k[a : a + CUTS] = np.where(np.diff(many, axis=0) > 0, np.diff(sums, axis=0), 0.0)
        return k, inner

    def inside(self, rows: np.ndarray, lo: float, hi: float, label: np.ndarray, weight: np.ndarray, n: int, cuts: np.ndarray, flags: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        c, w, *_ = self._merged(rows, label, weight, n)
        b, parts = np.flatnonzero(flags), []
        a = np.append(lo, cuts)[b]
        for d, share in zip(self.offset, self.shares, strict=True):
            x = c + d
            first = np.searchsorted(x, a, side="right")
            sizes = np.searchsorted(x, cuts[b], side="right") - first
            t = np.arange(sizes.sum()) + np.repeat(first - (np.cumsum(sizes) - sizes), sizes)
            of, mass = np.tile(np.arange(n), len(t)), (w[t] * share).ravel()
            some = mass > 0
            parts.append((of[some], np.repeat(x[t], n)[some], mass[some]))
        return tuple(np.concatenate(v) for v in zip(*parts, strict=True))


class Tuples:
    """Tuples as arrays: labels, weights, and per numeric attribute the points of all tuples (Points or Shifted). Methods look at the named rows, all by default."""

    def __init__(self, label: np.ndarray, weight: np.ndarray, points: list, cats: list[list[dict | None]], classes: int):
        self.label, self.weight, self.points, self.cats, self.classes = label, weight, points, cats, classes

    @staticmethod
    def of(labels, weights, columns: list[list], cats: list[list], classes: list[str]) -> Tuples:
        """columns: per attribute a list of (xs, ps) or None for each tuple."""
        points = []
        for col in columns:
            sizes = [0 if c is None else len(c[0]) for c in col]
            x = np.concatenate([np.asarray(c[0], float) for c in col if c is not None]) if sum(sizes) else np.empty(0)
            p = np.concatenate([np.asarray(c[1], float) for c in col if c is not None]) if sum(sizes) else np.empty(0)
            points.append(Points(np.repeat(np.arange(len(col)), sizes), x, p, len(col)))
        place = {c: i for i, c in enumerate(classes)}
        return Tuples(np.array([place[v] for v in labels], int), np.asarray(weights, float), points, cats, len(classes))

    def rows(self, rows: np.ndarray | None) -> np.ndarray:
        return np.arange(len(self.label)) if rows is None else rows

    def masses(self, box: Box, rows: np.ndarray | None = None) -> tuple[np.ndarray, list[np.ndarray]]:
        """Mass of each tuple in a box, and the factor of each numeric attribute."""
        rows = self.rows(rows)
        m, factors = self.weight[rows], []
        k = len(self.points)
        for j, column in enumerate(self.points):
            f = np.ones(len(m))
            if j in box.bounds:
                f = column.share(rows, *box.bounds[j])
                f[~column.has[rows]] = box.missing.get(j, 1.0)
            factors.append(f)
            m = m * f
        for a, v in box.cats.items():
            col = [self.cats[a - k][t] for t in rows]
            m = m * np.array([box.missing.get(a, 1.0) if c is None else c.get(v, 0.0) for c in col])
        return m, factors

    def at(self, j: int, box: Box, m: np.ndarray, factors: list[np.ndarray], rows: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
        """Distinct points of attribute j in the box, their class masses, and which are some tuple's first or last."""
        rows, bounds_ = self.rows(rows), box.bounds.get(j, (-INF, INF))
        met = np.flatnonzero(m > TINY)
        reached = rows if len(met) == len(rows) else rows[met]
        parts = list(self.points[j].blocks(reached, *bounds_))
        if not sum(len(b[1]) for b in parts):
            return None
        t, x, p = (np.concatenate(v) for v in zip(*parts, strict=True))
        u, inv = np.unique(x, return_inverse=True)
        mass = m[met][t] * p / factors[j][met][t]
        c = np.bincount(inv * self.classes + self.label[reached][t], mass, minlength=len(u) * self.classes).reshape(-1, self.classes)
        end = np.zeros(len(u), bool)
        end[np.searchsorted(u, self.points[j].ends(reached, *bounds_))] = True
        return u, c, end


class Attribute:
    """Points of one attribute at one node, ready for any strategy."""

    def __init__(self, number: int, x: np.ndarray, c: np.ndarray, end: np.ndarray, plan: Plan):
        self.number, self.x, self.m = number, x, plan.measure
        self.run = np.cumsum(c, axis=0)
        self.whole = self.run[-1]
        if plan.endpoints == "percentile":
            parts = plan.steps + 1
            place = lambda r: np.minimum(np.floor(parts * r / np.where(self.whole > TINY, self.whole, 1.0) + 1e-9), plan.steps)
            end = ((place(self.run) > place(self.run - c)) & (self.whole > TINY)).any(1)
        self.end, self.c = end, c
        self.can = np.arange(len(x)) < len(x) - 1

    def score(self, which: np.ndarray) -> np.ndarray:
        return scores(self.run[which], self.whole, self.m)

    def intervals(self, ends: np.ndarray, within: np.ndarray | None = None):
        """(interval of each point, first point, last point) of the cuts at ends, only those within."""
        iv = np.concatenate(([0], np.cumsum(ends)[:-1]))
        keep = np.arange(len(self.x)) if within is None else np.flatnonzero(within)
        ids, first = np.unique(iv[keep], return_index=True)
        last = np.append(first[1:], len(keep)) - 1
        return iv, ids, keep[first], keep[last]

    def bounded(self, ends: np.ndarray, lively: int, within: np.ndarray | None = None):
        """Intervals worth a bound: (interval of each point, ids, bounds)."""
        iv, ids, first, last = self.intervals(ends, within)
        hi, lo = self.run[last], self.run[first] - self.c[first]
        k = hi - lo
        inner = np.bincount(iv[self.can & ~ends], minlength=iv.max() + 1)[ids]
        worth = ((k > TINY).sum(1) >= lively) & (inner > 0)
        return iv, ids[worth], bounds(np.maximum(lo, 0)[worth], k[worth], np.maximum(self.whole - hi, 0)[worth], self.m)


def search(attrs: list[Attribute], cats: list[tuple[int, float]], plan: Plan) -> tuple[tuple | None, dict[str, int]]:
    """Best (score, attribute, z or None) and the number of evaluations."""
    s, lively = plan.strategy, 2 if plan.rule.skips_homogeneous else 1
    cost = {"endpoint_scores": 0, "bound_scores": 0, "interior_scores": 0}
    found: list[tuple[float, int, float, float]] = []
    low = min((c[1] for c in cats), default=INF)

    def take(a: Attribute, which: np.ndarray, kind: str) -> float:
        idx = np.flatnonzero(which)
        if not len(idx):
            return INF
        sc = a.score(idx)
        cost[kind] += len(idx)
        r = np.round(sc, 9)
        best = idx[np.flatnonzero(r == r.min())[0]]
        found.append((float(r.min()), a.number, float(a.x[best]), float(sc[idx == best][0])))
        return float(sc.min())

    keep = (lambda b, t: b < t) if plan.prune_ties else (lambda b, t: b <= t + SLACK)
    if s == "exhaustive":
        for a in attrs:
            take(a, a.can & a.end, "endpoint_scores")
            take(a, a.can & ~a.end, "interior_scores")
    elif s == "skip_flat":
        for a in attrs:
            take(a, a.can & a.end, "endpoint_scores")
            iv, ids, first, last = a.intervals(a.end)
            live = ids[((a.run[last] - a.run[first] + a.c[first]) > TINY).sum(1) >= lively]
            take(a, a.can & ~a.end & np.isin(iv, live), "interior_scores")
    elif s in ("bound_local", "bound_global"):
        tops = [take(a, a.can & a.end, "endpoint_scores") for a in attrs]
        for a, top in zip(attrs, tops, strict=True):
            limit = top if s == "bound_local" else min([low, *tops])
            iv, ids, b = a.bounded(a.end, lively)
            cost["bound_scores"] += len(ids)
            take(a, a.can & ~a.end & np.isin(iv, ids[keep(b, limit)]), "interior_scores")
    elif s == "sampled_ends":
        step, coarse, tops = max(1, round(1 / plan.endpoint_frac)), [], []
        for a in attrs:
            at = np.flatnonzero(a.end)
            c = np.zeros(len(a.x), bool)
            c[at[::step]] = True
            if len(at):
                c[at[-1]] = True
            coarse.append(c)
            tops.append(take(a, a.can & c, "endpoint_scores"))
        limit, alive = min([low, *tops]), []
        for a, c in zip(attrs, coarse, strict=True):
            iv, ids, b = a.bounded(c, lively)
            cost["bound_scores"] += len(ids)
            alive.append(np.isin(iv, ids[keep(b, limit)]))
        limit = min([limit, *[take(a, a.can & a.end & ~c & w, "endpoint_scores") for a, c, w in zip(attrs, coarse, alive, strict=True)]])
        for a, w in zip(attrs, alive, strict=True):
            if not w.any():
                continue
            iv, ids, b = a.bounded(a.end, lively, w)
            cost["bound_scores"] += len(ids)
            take(a, a.can & ~a.end & w & np.isin(iv, ids[keep(b, limit)]), "interior_scores")
    else:
        raise ValueError(f"{s} has no local form")
    return _least(found, cats), cost


def sampled_search(data: Tuples, rows: np.ndarray, box: Box, m: np.ndarray, factors: list[np.ndarray], cats: list[tuple[int, float]], plan: Plan) -> tuple[tuple | None, dict[str, int]]:
    """search for sampled_ends, with the same result and evaluations, over tuples that have mass in the box.

    Points pass by in blocks: once to sum class masses between the sampled end-points, once more to list those of surviving intervals.
    """
    n, lively = data.classes, 2 if plan.rule.skips_homogeneous else 1
    cost = {"endpoint_scores": 0, "bound_scores": 0, "interior_scores": 0}
    found: list[tuple[float, int, float, float]] = []
    limit = min((c[1] for c in cats), default=INF)
    label, step = data.label[rows], max(1, round(1 / plan.endpoint_frac))
    keep = (lambda b, t: b < t) if plan.prune_ties else (lambda b, t: b <= t + SLACK)

    def take(j: int, x: np.ndarray, run: np.ndarray, whole: np.ndarray, kind: str) -> float:
        if not len(x):
            return INF
        sc = scores(run, whole, plan.measure)
        cost[kind] += len(x)
        r = np.round(sc, 9)
        best = int(r.argmin())
        found.append((float(r[best]), j, float(x[best]), float(sc[best])))
        return float(sc.min())

    tables, tops = [], []
    for j, column in enumerate(data.points):
        bounds_ = box.bounds.get(j, (-INF, INF))
        ends = column.ends(rows, *bounds_)
        if not len(ends):
            continue
        coarse = np.unique(np.append(ends[::step], ends[-1]))
        weight = m / factors[j]
        k, inner = column.cells(rows, *bounds_, label, weight, n, coarse)
        run = np.cumsum(k, axis=0)
        tables.append((j, ends, coarse, k, run, inner, weight))
        tops.append(take(j, coarse[:-1], run[:-1], run[-1], "endpoint_scores"))
    limit = near = min([limit, *tops])
    alive = []
    for j, ends, coarse, k, run, inner, weight in tables:
        worth = np.flatnonzero(((k > TINY).sum(1) >= lively) & inner)
        low = bounds(np.maximum(run - k, 0)[worth], k[worth], np.maximum(run[-1] - run, 0)[worth], plan.measure)
        cost["bound_scores"] += len(worth)
        chosen, column, whole = worth[keep(low, limit)], data.points[j], run[-1]
        for cells in np.array_split(chosen, 1 + int(column.listed(rows) * len(chosen) / len(coarse)) // BLOCK) if len(chosen) else ():
            flags = np.zeros(len(coarse), bool)
            flags[cells] = True
            of, x, mass = column.inside(rows, *box.bounds.get(j, (-INF, INF)), label, weight, n, coarse, flags)
            if not len(x):
                continue
            u, inv = np.unique(x, return_inverse=True)
            c = np.bincount(inv * n + of, mass, minlength=len(u) * n).reshape(-1, n)
            del of, x, mass, inv
            cell = np.searchsorted(coarse, u)
            first = np.flatnonzero(np.diff(cell, prepend=-1))
            base = np.cumsum(c, axis=0) - c
            upto = (run - k)[cell] + base - np.repeat(base[first], np.diff(np.append(first, len(u))), axis=0) + c
            end = ends[np.minimum(np.searchsorted(ends, u), len(ends) - 1)] == u
            fresh = end & (u != coarse[cell])
            near = min(near, take(j, u[fresh], upto[fresh], whole, "endpoint_scores"))
            iv = np.concatenate(([0], np.cumsum(end)[:-1]))
            first = np.flatnonzero(np.diff(iv, prepend=-1))
            last = np.append(first[1:], len(u)) - 1
            inside = np.add.reduceat(c, first, axis=0)
            worth = ((inside > TINY).sum(1) >= lively) & (np.bincount(iv[~end], minlength=len(first)) > 0)
            low = np.full(len(first), INF)
            low[worth] = bounds(np.maximum(upto[first] - c[first], 0)[worth], inside[worth], np.maximum(whole - upto[last], 0)[worth], plan.measure)
            cost["bound_scores"] += int(worth.sum())
            worth[worth] = keep(low[worth], near)  # the limit only falls: what it excludes now stays out
            s = np.flatnonzero(~end & worth[iv])
            alive.append((j, u[s], upto[s], whole, low[iv[s]]))
    for j, u, upto, whole, low in alive:
        s = keep(low, near)
        take(j, u[s], upto[s], whole, "interior_scores")
    return _least(found, cats), cost


def _least(found: list[tuple[float, int, float, float]], cats: list[tuple[int, float]]) -> tuple | None:
    options = found + [(round(sc, 9), a, -INF, sc) for a, sc in cats]
    if not options:
        return None
    _, a, z, sc = min(options)
    return sc, a, None if z == -INF else z


def categorical_scores(data: Tuples, box: Box, m: np.ndarray, measure: str, rows: np.ndarray) -> list[tuple[int, float, dict[str, float]]]:
    """(attribute, score, mass by value) of splits into one branch a value."""
    out, k = [], len(data.points)
    for i, col in enumerate(data.cats):
        if k + i in box.cats:
            continue
        sums: dict[str, np.ndarray] = {}
        for t, mass in zip(rows, m, strict=True):
            for v, share in (col[t] or {}).items():
                if share > 0:
                    sums.setdefault(v, np.zeros(data.classes))[data.label[t]] += mass * share
        if len(sums) > 1:
            b = np.array([sums[v] for v in sorted(sums)])
            whole, n = b.sum(0), b.sum()
            d = impurity(b, measure).sum() / n
            if measure == "gain_ratio":
                p = b.sum(1) / n
                info = -xlg(p, p).sum()
                d = -(impurity(whole, measure) / n - d) / info if info > TINY else 0.0
            out.append((k + i, float(d), {v: float(sums[v].sum()) for v in sorted(sums)}))
    return out


def grow(data: Tuples, root: Box, plan: Plan, stop, depth: int = 0, rows: np.ndarray | None = None) -> list[dict]:
    """Nodes of the subtree at root over the named rows, as dicts; local numbers, 0 is root. A node looks at the tuples its parent had mass of, no others."""
    nodes: list[dict] = []
    todo = [(root, -1, None, depth, data.rows(rows))]
    while todo:
        box, up, branch, d, rows = todo.pop(0)
        m, factors = data.masses(box, rows)
        counts = np.bincount(data.label[rows], m, minlength=data.classes)
        me = {"id": len(nodes), "up": up, "branch": branch, "depth": d, "box": box, "counts": counts.tolist(), "attr": None, "z": None, "cost": None}
        nodes.append(me)
        w = counts.sum()
        if not (w > TINY and w >= stop.min_weight and counts.max() / w < min(stop.purity, 1 - 1e-12)) or d >= stop.max_depth:
            continue
        met = m > TINY
        rows, m, factors = rows[met], m[met], [f[met] for f in factors]
        cats = categorical_scores(data, box, m, plan.measure, rows)
        ways = [(a, s) for a, s, _ in cats]
        if plan.strategy == "sampled_ends" and plan.endpoints == "support":
            best, me["cost"] = sampled_search(data, rows, box, m, factors, ways, plan)
        else:
            points = [(j, data.at(j, box, m, factors, rows)) for j in range(len(data.points))]
            best, me["cost"] = search([Attribute(j, *pt, plan) for j, pt in points if pt is not None], ways, plan)
        if best is None:
            continue
        score, a, z = best
        gain = -score if plan.measure == "gain_ratio" else float(impurity(counts, plan.measure)) / w - score
        if gain <= max(stop.min_gain, 1e-9):
            continue
        me["attr"], me["z"] = a, z
        if z is None:
            ways = next(s for b, _, s in cats if b == a)
            total = sum(ways.values())
            todo += [(box.pick(0, a, v, ways[v] / total), me["id"], v, d + 1, rows) for v in sorted(ways)]
        else:
            lo, hi = box.bounds.get(a, (-INF, INF))
            weight = m / factors[a]
            left = float(weight @ data.points[a].share(rows, lo, z) / (weight @ data.points[a].share(rows, lo, hi)))
            todo += [(box.cut(0, a, -INF, z, left), me["id"], None, d + 1, rows), (box.cut(0, a, z, INF, 1 - left), me["id"], None, d + 1, rows)]
    return nodes


def votes(data: Tuples, nodes: list[dict], rows: np.ndarray) -> np.ndarray:
    """Class shares of the named rows by a tree that grow made: leaf shares by mass, going down only where a tuple has some."""
    out, at, place = np.zeros((len(rows), data.classes)), {0: np.arange(len(rows))}, {}
    for n in nodes:
        place.setdefault(n["up"], []).append(n["id"])
    for n in nodes:
        mine = at.pop(n["id"])
        m = data.masses(n["box"], rows[mine])[0]
        if n["attr"] is None:
            c = np.array(n["counts"])
            out[mine] += m[:, None] * (c / c.sum() if c.sum() > 0 else 1 / data.classes)
        at |= dict.fromkeys(place.get(n["id"], []), mine[m > 0])
    return out
