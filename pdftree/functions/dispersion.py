"""Dispersion measures of splits and their bounds over intervals, as expressions over per-class columns.

Counts of C classes are lists of Columns. A score is better when smaller; gain ratio is negated to fit. Bounds hold
for every split inside an interval (a, b] with class masses n (at or below a), k (inside) and m (above b).
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import add

from pyspark.sql import Column
from pyspark.sql import functions as F

EPS = 1e-12


def total(xs: list[Column]) -> Column:
    return reduce(add, xs)


def share(x: Column, of: Column) -> Column:
    return F.when(of > EPS, x / of).otherwise(F.lit(0.0))


def x_lg(x: Column, p: Column) -> Column:
    """x * log2(p) with 0 * log2(0) = 0: the one place that guards it."""
    return F.when((x > EPS) & (p > EPS), x * F.log2(p)).otherwise(F.lit(0.0))


def entropy_mass(xs: list[Column]) -> Column:
    """Total mass times entropy in bits."""
    t = total(xs)
    return -total([x_lg(x, share(x, t)) for x in xs])


def gini_mass(xs: list[Column]) -> Column:
    t = total(xs)
    return t - F.when(t > EPS, total([x * x for x in xs]) / t).otherwise(F.lit(0.0))


def binary_entropy(p: Column) -> Column:
    return -(x_lg(p, p) + x_lg(1 - p, 1 - p))


def _ceilings(n, k, m):
    tn, tm = total(n), total(m)
    return [share(a + b, tn + b) for a, b in zip(n, k, strict=True)], [share(a + b, tm + b) for a, b in zip(m, k, strict=True)]


def entropy_bound(n: list[Column], k: list[Column], m: list[Column]) -> Column:
    """Every share at its ceiling; each unit of inner mass on its better side."""
    u, v = _ceilings(n, k, m)
    terms = [x_lg(a, p) + x_lg(c, q) + x_lg(b, F.greatest(p, q)) for a, b, c, p, q in zip(n, k, m, u, v, strict=True)]
    return -total(terms) / total(n + k + m)


def gini_bound(n: list[Column], k: list[Column], m: list[Column]) -> Column:
    u, v = _ceilings(n, k, m)
    u2, v2 = total([p * p for p in u]), total([q * q for q in v])
    fixed = total(n) * u2 + total(m) * v2
    inner = F.least(total([b * (p * p + q * q) for b, p, q in zip(k, u, v, strict=True)]), total(k) * F.greatest(u2, v2))
    return 1 - (fixed + inner) / total(n + k + m)


def gini_bound_simple(n: list[Column], k: list[Column], m: list[Column]) -> Column:
    """A looser bound with a one-line proof: sums of mass times ceiling share."""
    u, v = _ceilings(n, k, m)
    return 1 - total([a * p + c * q + b * F.greatest(p, q) for a, b, c, p, q in zip(n, k, m, u, v, strict=True)]) / total(n + k + m)


@dataclass(frozen=True)
class Measure:
    """A dispersion measure with what pruning it allows."""

    name: str
    skips_homogeneous: bool = True

    def impurity(self, xs: list[Column]) -> Column:
        """Mass times impurity."""
        return gini_mass(xs) if self.name == "gini" else entropy_mass(xs)

    def dispersion(self, left: list[Column], whole: list[Column]) -> Column:
        right = [F.greatest(t - x, F.lit(0.0)) for x, t in zip(left, whole, strict=True)]
        return (self.impurity(left) + self.impurity(right)) / total(whole)

    def score(self, left: list[Column], whole: list[Column]) -> Column:
        """Smaller is better."""
        d = self.dispersion(left, whole)
        if self.name != "gain_ratio":
            return d
        info = binary_entropy(total(left) / total(whole))
        return F.when(info > EPS, -(self.impurity(whole) / total(whole) - d) / info).otherwise(F.lit(0.0))

    def gain(self, score: Column, whole: list[Column]) -> Column:
        """How much a split improves on no split; its own scale for gain ratio."""
        return -score if self.name == "gain_ratio" else self.impurity(whole) / total(whole) - score

    def bound(self, n: list[Column], k: list[Column], m: list[Column]) -> Column:
        """No score inside the interval is smaller."""
        if self.name == "gini":
            return gini_bound(n, k, m)
        low = entropy_bound(n, k, m)
        if self.name == "entropy":
            return low
        whole = [a + b + c for a, b, c in zip(n, k, m, strict=True)]
        t = total(whole)
        least = F.least(binary_entropy(total(n) / t), binary_entropy((total(n) + total(k)) / t))
        return F.when(least > EPS, -(self.impurity(whole) / t - low) / least).otherwise(F.lit(float("-inf")))

    def multiway(self, buckets_impurity: Column, whole: list[Column], info: Column) -> Column:
        """Score of a split into many buckets: summed impurity mass of the buckets, whole counts, split information."""
        d = buckets_impurity / total(whole)
        if self.name != "gain_ratio":
            return d
        return F.when(info > EPS, -(self.impurity(whole) / total(whole) - d) / info).otherwise(F.lit(0.0))


MEASURES = {"entropy": Measure("entropy"), "gini": Measure("gini"), "gain_ratio": Measure("gain_ratio", skips_homogeneous=False)}


def split_entropy(left: list[Column], whole: list[Column]) -> Column:
    return MEASURES["entropy"].score(left, whole)


def split_gini(left: list[Column], whole: list[Column]) -> Column:
    return MEASURES["gini"].score(left, whole)


def split_gain_ratio(left: list[Column], whole: list[Column]) -> Column:
    """Larger is better."""
    return -MEASURES["gain_ratio"].score(left, whole)


def info_gain(left: list[Column], whole: list[Column]) -> Column:
    return MEASURES["entropy"].gain(split_entropy(left, whole), whole)
