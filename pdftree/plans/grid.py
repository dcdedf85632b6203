"""Passes over sampled distributions that return sums by interval instead of points.

A level's end-points, a sorted array for every (node, attribute), are broadcast once their counted number is within a limit. A pass
looks sample points up in them with numpy, adds up class masses inside its task, and returns one row a cell (interval): what is
shuffled does not grow with the tuples. Only points inside cells that a strategy keeps ever leave the tasks one by one, merged
by value before they do.

  endpoints       first and last points of the tuples at a node
  interval_sums   class masses of every cell, and whether it has points besides its end
  points_inside   class masses of the distinct points of chosen cells
  scored_points   every distinct point with its score, cell by cell

Expressing the look-up with higher-order functions costs one comparison a grid point for every sample; here it is a binary search.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pdftree.plans.schema import UncertainSchema

#: Distinct points that a task holds before it passes its sums on.
HELD = 1 << 19


@dataclass(frozen=True)
class Grid:
    """Sorted cut points of each (node, attr): cell i of one is (cut i - 1, cut i]."""

    cuts: dict[tuple[int, int], np.ndarray]

    def __post_init__(self):
        at, first = 0, {}
        for key in sorted(self.cuts):
            first[key] = at
            at += len(self.cuts[key])
        object.__setattr__(self, "first", first)
        object.__setattr__(self, "size", at)


def sampled_rows(at: DataFrame, schema: UncertainSchema, classes: list[str]) -> DataFrame:
    """(node, label number, and x, p, weight, lo, hi of each numeric attribute) of tuples at nodes, in plain arrays."""
    label = F.array_position(F.array(*[F.lit(c) for c in classes]), F.col(schema.label)).cast("int") - 1
    per: list[Column] = []
    for j, c in enumerate(schema.numeric):
        pts = F.col(c)["pts"]
        per += [pts["x"].alias(f"x{j}"), pts["p"].alias(f"p{j}"), (F.col("mass") / F.col(f"f{j}")).alias(f"w{j}"), F.col("lo")[j].alias(f"lo{j}"), F.col("hi")[j].alias(f"hi{j}")]
    return at.select("node", label.alias("label"), *per)


def _pieces(batch: pa.RecordBatch, attrs: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(node, attr, row, label, x, mass) of the points with mass inside the box of every node and attribute of a batch."""
    node, label = batch.column(0).to_numpy(), batch.column(1).to_numpy()
    nodes = np.unique(node)
    for j in range(attrs):
        x, p, w, lo, hi = (batch.column(2 + 5 * j + i) for i in range(5))
        sizes = x.value_lengths().fill_null(0).to_numpy()
        if not sizes.sum():
            continue
        at = np.repeat(np.arange(len(sizes)), sizes)
        x, p = x.flatten().to_numpy(), p.flatten().to_numpy()
        w, lo, hi = (v.to_numpy(zero_copy_only=False) for v in (w, lo, hi))
        mass = p * w[at]
        inside = mass > 0
        if np.isfinite(lo).any() or np.isfinite(hi).any():
            inside &= (x > lo[at]) & (x <= hi[at])
        if not inside.all():
            at, x, mass = at[inside], x[inside], mass[inside]
        if len(nodes) == 1:
            yield int(nodes[0]), j, at, label[at], x, mass
            continue
        of = node[at]
        order = np.argsort(of, kind="stable")
        cut = np.searchsorted(of[order], nodes, side="left").tolist() + [len(of)]
        for n, a, b in zip(nodes, cut[:-1], cut[1:], strict=True):
            if b > a:
                o = order[a:b]
                yield int(n), j, at[o], label[at[o]], x[o], mass[o]


def endpoints(rows: DataFrame, attrs: int) -> DataFrame:
    """(node, attr, x): the distinct first and last points of tuples."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], np.ndarray] = {}

        def flush():
            for (n, j), x in held.items():
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), n, np.int32)), pa.array(np.full(len(x), j, np.int32)), pa.array(x)], names=["node", "attr", "x"])
            held.clear()

        for batch in batches:
            for n, j, at, _, x, _ in _pieces(batch, attrs):
                new = np.flatnonzero(np.diff(at, prepend=-1))
                ends = np.concatenate([x[new], x[np.append(new[1:] - 1, len(x) - 1)]])
                held[n, j] = np.union1d(held.get((n, j), np.empty(0)), ends)
            if sum(map(len, held.values())) > HELD:
                yield from flush()
        yield from flush()

    return rows.mapInArrow(run, "node int, attr int, x double").distinct()


def class_columns(prefix: str, n: int) -> list[str]:
    return [f"{prefix}{i}" for i in range(n)]


def interval_sums(rows: DataFrame, grid: Grid, attrs: int, classes: int) -> DataFrame:
    """(node, attr, iv, hi, inner, k0, k1, ...) of every cell with mass."""
    shared = rows.sparkSession.sparkContext.broadcast(grid)
    names = ["node", "attr", "iv", "hi", "inner", *class_columns("k", classes)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grid: Grid = shared.value
        sums, inner = np.zeros(grid.size * classes), np.zeros(grid.size, bool)
        for batch in batches:
            for n, j, _, label, x, mass in _pieces(batch, attrs):
                cuts, first = grid.cuts[n, j], grid.first[n, j]
                cell = np.searchsorted(cuts, x)
                known = cell < len(cuts)
                if not known.all():
                    cell, label, x, mass = cell[known], label[known], x[known], mass[known]
                mine = np.bincount(cell * classes + label, mass, len(cuts) * classes)
                sums[first * classes : first * classes + len(mine)] += mine
                inner[first + cell[x != cuts[cell]]] = True
        sums = sums.reshape(-1, classes)
        for (n, j), cuts in grid.cuts.items():
            k = sums[grid.first[n, j] : grid.first[n, j] + len(cuts)]
            at = np.flatnonzero(k.any(1))
            if len(at):
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(at), n, np.int32)), pa.array(np.full(len(at), j, np.int32)), pa.array(at.astype(np.int32)), pa.array(cuts[at]), pa.array(inner[grid.first[n, j] + at].astype(np.int32)), *[pa.array(k[at, c]) for c in range(classes)]],
                    names=names,
                )

    parts = rows.mapInArrow(run, f"node int, attr int, iv int, hi double, inner int, {', '.join(f'{k} double' for k in class_columns('k', classes))}")
    return parts.groupBy("node", "attr", "iv", "hi").agg(F.max("inner").alias("inner"), *[F.sum(k).alias(k) for k in class_columns("k", classes)])


def points_inside(rows: DataFrame, grid: Grid, alive: dict[tuple[int, int], np.ndarray], attrs: int, classes: int, with_ends: bool) -> DataFrame:
    """(node, attr, iv, x, m0, m1, ...) of the distinct points of cells that alive (numbers of cells, rising) names; cells' ends only with with_ends."""
    shared = rows.sparkSession.sparkContext.broadcast((grid, alive))
    names = ["node", "attr", "iv", "x", *class_columns("m", classes)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grid, alive = shared.value
        flags = {}
        for key, cells in alive.items():
            flags[key] = np.zeros(len(grid.cuts[key]) + 1, bool)
            flags[key][cells] = True
        held: dict[tuple[int, int], list[tuple]] = {}
        count = 0

        def flush():
            for (n, j), parts in held.items():
                cell, label, x, mass = (np.concatenate(v) for v in zip(*parts, strict=True))
                xs, at = np.unique(x, return_inverse=True)
                m = np.bincount(at * classes + label, mass, len(xs) * classes).reshape(-1, classes)
                of = np.empty(len(xs), np.int32)
                of[at] = cell
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(xs), n, np.int32)), pa.array(np.full(len(xs), j, np.int32)), pa.array(of), pa.array(xs), *[pa.array(m[:, c]) for c in range(classes)]], names=names)
            held.clear()

        for batch in batches:
            for n, j, _, label, x, mass in _pieces(batch, attrs):
                if (n, j) not in flags:
                    continue
                cuts = grid.cuts[n, j]
                cell = np.searchsorted(cuts, x)
                keep = flags[n, j][cell]
                if not with_ends:
                    keep &= x != cuts[np.minimum(cell, len(cuts) - 1)]
                if keep.any():
                    held.setdefault((n, j), []).append((cell[keep], label[keep], x[keep], mass[keep]))
                    count += int(keep.sum())
            if count > 4 * HELD:
                yield from flush()
                count = 0
        yield from flush()

    parts = rows.mapInArrow(run, f"node int, attr int, iv int, x double, {', '.join(f'{m} double' for m in class_columns('m', classes))}")
    return parts.groupBy("node", "attr", "iv", "x").agg(*[F.sum(m).alias(m) for m in class_columns("m", classes)])


def scored_points(rows: DataFrame, grid: Grid, below: dict[tuple[int, int, int], np.ndarray], whole: dict[tuple[int, int], np.ndarray], attrs: int, classes: int, measure: str) -> DataFrame:
    """(node, attr, x, score, is_end) of all distinct points but the last of each attribute.

    Every cell's points are one group: running counts start from the class masses below the cell, so no task sorts a whole attribute. Points that
    a task holds several times travel once a class.
    """
    shared = rows.sparkSession.sparkContext.broadcast((grid, below, whole))
    names = ["node", "attr", "iv", "x", "label", "m", "is_end"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grid = shared.value[0]
        held: dict[tuple[int, int], list[tuple]] = {}
        count = 0

        def flush():
            for (n, j), parts in held.items():
                label, x, mass, end = (np.concatenate(v) for v in zip(*parts, strict=True))
                xs, at = np.unique(x, return_inverse=True)
                m = np.bincount(at * classes + label, mass, len(xs) * classes)
                ends = np.zeros(len(xs), bool)
                ends[at[end]] = True
                got = np.flatnonzero(m)
                of, c = got // classes, got % classes
                cell = np.searchsorted(grid.cuts[n, j], xs)[of]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(got), n, np.int32)), pa.array(np.full(len(got), j, np.int32)), pa.array(cell.astype(np.int32)), pa.array(xs[of]), pa.array(c.astype(np.int32)), pa.array(m[got]), pa.array(ends[of])], names=names)
            held.clear()

        for batch in batches:
            for n, j, at, label, x, mass in _pieces(batch, attrs):
                new = np.flatnonzero(np.diff(at, prepend=-1))
                end = np.zeros(len(x), bool)
                end[new] = end[np.append(new[1:], len(x))[: len(new)] - 1] = True
                held.setdefault((n, j), []).append((label, x, mass, end))
                count += len(x)
            if count > 4 * HELD:
                yield from flush()
                count = 0
        yield from flush()

    def score(table: pa.Table) -> pa.Table:
        from pdftree.plans.local import scores

        grid, below, whole = shared.value
        n, j, iv = (table.column(c)[0].as_py() for c in ("node", "attr", "iv"))
        xs, at = np.unique(table.column("x").to_numpy(), return_inverse=True)
        m = np.bincount(at * classes + table.column("label").to_numpy(), table.column("m").to_numpy(), len(xs) * classes).reshape(-1, classes)
        end = np.zeros(len(xs), bool)
        end[at[table.column("is_end").to_numpy()]] = True
        upto, can = below[n, j, iv] + np.cumsum(m, axis=0), xs < grid.cuts[n, j][-1]
        size = int(can.sum())
        return pa.table({"node": pa.array(np.full(size, n, np.int32)), "attr": pa.array(np.full(size, j, np.int32)), "x": pa.array(xs[can]), "score": pa.array(scores(upto[can], whole[n, j], measure)), "is_end": pa.array(end[can])})

    parts = rows.mapInArrow(run, "node int, attr int, iv int, x double, label int, m double, is_end boolean")
    return parts.groupBy("node", "attr", "iv").applyInArrow(score, "node int, attr int, x double, score double, is_end boolean")
