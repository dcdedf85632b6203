"""Pessimistic pruning of grown trees, on the driver: a tree is small."""

from __future__ import annotations

import math
from copy import deepcopy

from pdftree.operators.tree import Tree


def _log_beta_cf(x: float, a: float, b: float) -> float:
    """Continued fraction of the incomplete beta function (modified Lentz)."""
    tiny = 1e-300
    c, d = 1.0, 1.0 / max(1 - (a + b) * x / (a + 1), tiny)
    h = d
    for m in range(1, 500):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + num * d
            d = 1 / (d if abs(d) > tiny else tiny)
            c = 1 + num / (c if abs(c) > tiny else tiny)
            h *= c * d
        if abs(c * d - 1) < 1e-14:
            break
    return h


def beta_cdf(x: float, a: float, b: float) -> float:
    if x <= 0 or x >= 1:
        return 0.0 if x <= 0 else 1.0
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x))
    return front * _log_beta_cf(x, a, b) / a if x < (a + 1) / (a + b + 2) else 1 - front * _log_beta_cf(1 - x, b, a) / b


def error_limit(errors: float, weight: float, cf: float = 0.25) -> float:
    """Upper confidence limit of an error rate after errors in weight (fractional) cases: exact binomial."""
    if weight <= 0 or errors >= weight - 1e-12:
        return 1.0
    lo, hi = 0.0, 1.0
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if beta_cdf(mid, errors + 1, weight - errors) < 1 - cf else (lo, mid)
    return (lo + hi) / 2


def leaf_estimate(counts: list[float], cf: float) -> float:
    w = math.fsum(counts)
    return w * error_limit(w - max(counts), w, cf)


def post_prune(tree: Tree, cf: float = 0.25) -> Tree:
    """A copy in which subtrees no better than a leaf, by their pessimistic errors, are leaves."""
    out = deepcopy(tree)

    def visit(i: int) -> float:
        node = out.nodes[i]
        own = leaf_estimate(node.counts, cf)
        if not node.children:
            return own
        below = math.fsum(visit(c) for c in node.children)
        if own <= below + 1e-12:
            node.children, node.attr, node.z = [], None, None
            return own
        return below

    visit(0)
    keep = {n.node for n in out.reachable()}
    out.nodes = {i: n for i, n in out.nodes.items() if i in keep}
    return out
