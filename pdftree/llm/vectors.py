"""Vectors in blocks: valid rows packed into matrices without a shuffle, and query blocks met with data blocks.

A data block holds a bounded number of vectors of one input partition; a query block a bounded number of queries. Every
query block meets every data block that may matter to it once; the blocks travel as binary rows, so a task holds one pair at a time.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pdftree.llm.common import materialise

BLOCK = "block bigint, n int, ids binary, matrix binary, reach double"


def valid_vectors(df: DataFrame, id_col: str = "vec_id", vector: str = "embedding", zero: bool = True) -> DataFrame:
    """(vec_id, v array<double>, norm2) of rows with an id whose vectors have finite components only, all of the commonest length.

    Vectors of another length than the commonest (ties: the longest) cannot be compared and take no part.
    """
    v = F.col(vector).cast("array<double>")
    good = df.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).filter(
        F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0)
        & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    )
    lengths = good.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), F.desc("d")).limit(1).collect()
    good = good.filter(F.size("v") == (lengths[0].d if lengths else 0))
    good = good.withColumn("norm2", F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))
    return good if zero else good.filter("norm2 > 0")


def packed(rows: DataFrame, size: int, prepare: Callable[[np.ndarray], np.ndarray] | None = None) -> DataFrame:
    """Blocks of at most size vectors of rows(vec_id, v); prepare maps a matrix; reach is the largest norm."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        turn = TaskContext.get().partitionId() << 32
        ids, parts, held = [], [], 0

        def flush():
            i, x = np.concatenate(ids), np.concatenate(parts)
            reach = float(np.sqrt((x * x).sum(1).max()))
            return pa.RecordBatch.from_arrays(
                [pa.array([turn]), pa.array([len(i)], pa.int32()), pa.array([i.tobytes()], pa.binary()), pa.array([x.tobytes()], pa.binary()), pa.array([reach])],
                names=[c.split()[0] for c in BLOCK.split(", ")],
            )

        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(n, -1).astype(np.float64)
            x = prepare(x) if prepare else x
            i = batch.column(0).to_numpy()
            for a in range(0, n, size):
                for b in _cuts(a, min(n, a + size), size - held):
                    ids.append(i[b])
                    parts.append(x[b])
                    held += len(ids[-1])
                    if held >= size:
                        yield flush()
                        turn, ids, parts, held = turn + 1, [], [], 0
        if held:
            yield flush()

    return rows.select("vec_id", "v").mapInArrow(run, BLOCK)


def _cuts(a: int, b: int, room: int) -> list[slice]:
    return [slice(a, b)] if b - a <= room else [slice(a, a + room), slice(a + room, b)]


def matrix_of(ids: pa.Scalar, matrix: pa.Scalar) -> tuple[np.ndarray, np.ndarray]:
    i = np.frombuffer(ids.as_buffer(), np.int64)
    return i, np.frombuffer(matrix.as_buffer(), np.float64).reshape(len(i), -1)


def met(data: DataFrame, queries: DataFrame, broadcast_bytes: int = 64 << 20, worth: Column | None = None) -> Iterator[DataFrame]:
    """(block, ids, matrix, reach, and q_<column> of a query block) for the pairs that are worth it (a condition on these; all by default).

    Query blocks are broadcast in portions of at most broadcast_bytes (measured), one DataFrame a portion: data blocks are read once a
    portion and never copied or shuffled. A data block's pairs come one after another.
    """
    sizes = queries.select("block", (F.length("matrix") + F.length("ids")).alias("b")).orderBy("block").collect()  # one short row a block of queries
    portions, held = [[]], 0
    for r in sizes:
        if portions[-1] and held + r.b > broadcast_bytes:
            portions.append([])
            held = 0
        portions[-1].append(r.block)
        held += r.b
    q = queries.select([F.col(c).alias(f"q_{c}") for c in queries.columns])
    for blocks in portions:
        # Blocks are in order, so a portion is a range of them.
        part = q.filter(F.col("q_block").between(blocks[0], blocks[-1])) if blocks else q
        yield data.join(F.broadcast(part), worth if worth is not None else F.lit(True))


def searched(pairs: Iterator[DataFrame], search: Callable, schema: str, k: int) -> DataFrame:
    """best_of what search finds in the pairs of every portion; a query is in one portion, so its result is whole there."""
    found = [best_of(p.mapInArrow(search, schema), k) for p in pairs]
    if len(found) > 1:
        found = [materialise(f, "found") for f in found]
    return reduce(DataFrame.union, found)


def best_of(found: DataFrame, k: int) -> DataFrame:
    """The k largest scores of each query, ties to the smaller vec_id, with ranks from 1."""
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def top_rows(q_ids: np.ndarray, ids: list[np.ndarray], scores: list[np.ndarray], k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best of each query's candidates, as columns query_id, vec_id, score."""
    out_q, out_v, out_s = [], [], []
    for q, i, s in zip(q_ids, ids, scores, strict=True):
        if len(s) > 4 * k:  # keep ties with the k-th
            keep = np.flatnonzero(s >= np.partition(s, len(s) - k)[len(s) - k])
            i, s = i[keep], s[keep]
        best = np.lexsort((i, -s))[:k]
        out_q.append(np.full(len(best), q))
        out_v.append(i[best])
        out_s.append(s[best])
    return tuple(np.concatenate(x) if x else np.empty(0, np.int64) for x in (out_q, out_v, out_s))
