"""Exact largest inner products over whole-number vectors, with pruning.

Vectors are range-partitioned by falling norm and packed into blocks in that order. All are rotated onto the singular
directions of a bounded sample, so that the first coordinates carry most of the length. For a query, the
k-th best score of the longest vectors of all is the first bar. A block whose largest norm times the largest norm of a block of
queries is below all their bars never meets them (a condition of the join, in the JVM); inside a block, slices of falling norm are tested by the partial sum of the first
coordinates plus the product of the two residual norms (Cauchy-Schwarz), and only survivors get exact scores, which raise the bar. The rotation
affects speed only.

Defined results: null vectors and those with null or non-finite components take no part, nor do those of another
length than the commonest; an empty table gives no rows; a repeated id is a candidate as often as it occurs and asks once; extra columns
are left alone. Components must stay below 2^25 in size, so that scores are whole numbers a double holds exactly.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pdftree.llm.common import materialise
from pdftree.llm.vectors import matrix_of, met, packed, searched, top_rows, valid_vectors

FOUND = "query_id bigint, vec_id bigint, score bigint"


def whole_numbers(x: np.ndarray, scale: float = 256.0) -> np.ndarray:
    return np.floor(x * scale)


def rotation_of(rows: DataFrame, sample: int) -> np.ndarray | None:
    """Right singular vectors of at most about sample vectors drawn by a hash of their ids."""
    share = int((1 << 30) * min(1.0, sample / max(rows.count(), 1)))
    drawn = rows.filter(F.pmod(F.xxhash64("vec_id"), F.lit(1 << 30)) < share).select("v").limit(2 * sample).collect()
    if not drawn:
        return None
    x = np.array([r.v for r in drawn])
    return np.linalg.eigh(x.T @ x)[1][:, ::-1].copy()  # eigenvectors of the Gram matrix, largest first


def search_block(ids: np.ndarray, x: np.ndarray, q_ids: np.ndarray, q: np.ndarray, bar: np.ndarray, rotation: np.ndarray, k: int, head: int, slice_rows: int) -> tuple:
    """The k best of a block for each query, leaving out what cannot reach bar. ids and x fall in norm."""
    rx, rq = x @ rotation, q @ rotation
    rest_x = np.sqrt(np.maximum((rx[:, head:] ** 2).sum(1), 0))
    rest_q = np.sqrt(np.maximum((rq[:, head:] ** 2).sum(1), 0))
    norm_x, norm_q = np.linalg.norm(x, axis=1), np.linalg.norm(q, axis=1)
    slack = 1e-9 * norm_q * max(norm_x[0], 1.0) + 0.5  # scores are whole numbers
    bar = bar.copy()
    got = [np.empty(0, np.int64) for _ in q_ids]
    scores = [np.empty(0) for _ in q_ids]
    tested = 0
    for a in range(0, len(x), slice_rows):
        b = slice(a, a + slice_rows)
        live = np.flatnonzero(norm_q * norm_x[a] >= bar - slack)
        if not len(live):
            break
        bound = rq[live, :head] @ rx[b, :head].T + rest_q[live, None] * rest_x[None, b]
        for r, row in zip(live, bound, strict=True):
            c = a + np.flatnonzero(row >= bar[r] - slack[r])
            c = c[ids[c] != q_ids[r]]
            if not len(c):
                continue
            tested += len(c)
            got[r], scores[r] = np.append(got[r], ids[c]), np.append(scores[r], x[c] @ q[r])
            if len(scores[r]) >= k:
                best = np.lexsort((got[r], -scores[r]))[:k]
                got[r], scores[r] = got[r][best], scores[r][best]
                bar[r] = max(bar[r], scores[r][-1])
    return got, scores, tested


BARRED = "block bigint, n int, ids binary, matrix binary, reach double, bars binary, bar double"


def _bars(longest: tuple[np.ndarray, np.ndarray], k: int):
    """Query blocks with each query's first bar, and the lowest of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bars, least = [], []
            for i, mat in zip(batch.column(2), batch.column(3), strict=True):
                q_ids, q = matrix_of(i, mat)
                first = q @ longest[1].T
                first[q_ids[:, None] == longest[0][None, :]] = -np.inf
                bar = np.sort(first, axis=1)[:, -k] if first.shape[1] >= k else np.full(len(q), -np.inf)
                bars.append(bar.tobytes())
                least.append(float(bar.min()))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(bars, pa.binary()), pa.array(least)], names=[c.split()[0] for c in BARRED.split(", ")])

    return run


def _search(k: int, rotation: np.ndarray, head: int, slice_rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, mat, qi, qm, bars in zip(*[batch.column(c) for c in ("ids", "matrix", "q_ids", "q_matrix", "q_bars")], strict=True):
                ids, x = matrix_of(i, mat)
                order = np.argsort(-(x * x).sum(1), kind="stable")
                q_ids, q = matrix_of(qi, qm)
                got, scores, _ = search_block(ids[order], x[order], q_ids, q, np.frombuffer(bars.as_buffer()), rotation, k, head, slice_rows)
                cols = top_rows(q_ids, got, scores, k)
                yield pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in cols], names=["query_id", "vec_id", "score"])

    return run


def exact_top_k(
    vectors: DataFrame, queries: DataFrame, k: int = 5, sample: int = 10_000, head: int = 24, longest: int = 1024, block: int = 4096, query_block: int = 512,
    slice_rows: int = 512, id_col: str = "vec_id", vector: str = "embedding",
) -> DataFrame:
    """(query_id, rank, vec_id, score) of the k largest inner products of floor(256 x) vectors for each row of queries."""
    data = valid_vectors(vectors, id_col, vector)
    asked = valid_vectors(queries, id_col, vector).dropDuplicates(["vec_id"])
    rotation = rotation_of(data, sample)
    if rotation is None:
        return vectors.sparkSession.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score bigint")
    top = data.orderBy(F.desc("norm2"), "vec_id").limit(longest).select("vec_id", "v").collect()
    bar = np.array([r.vec_id for r in top]), whole_numbers(np.array([r.v for r in top]))
    n = int(vectors.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = data.repartitionByRange(n, F.desc("norm2"), "vec_id").sortWithinPartitions(F.desc("norm2"), "vec_id")
    blocks = materialise(packed(ordered, block, whole_numbers), "blocks")
    asking = materialise(packed(asked, query_block, whole_numbers).mapInArrow(_bars(bar, k), BARRED), "queries")
    pairs = met(blocks, asking, worth=F.col("reach") * F.col("q_reach") >= F.col("q_bar") - 1)  # scores are whole numbers
    return searched(pairs, _search(k, rotation, head, slice_rows), FOUND, k)
