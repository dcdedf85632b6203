"""Vector searches against brute force, and the pipeline end to end."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from pdftree.llm import collision_search, exact_topk
from pdftree.llm.vectors import valid_vectors

SF = "/root/testdata/sf0.001"


def vectors(n=400, d=16, seed=0):
    r = np.random.default_rng(seed)
    x = r.normal(size=(n, d)) * r.uniform(0.2, 2, (n, 1))
    x[7] = x[3]
    rows = [(i, [float(v) for v in x[i]], "t") for i in range(n)]
    bad = [(n, None, "t"), (n + 1, [float("nan")] * d, "t"), (n + 2, [1.0] * (d - 1) + [None], "t"), (n + 3, [0.0] * d, "t"), (n + 4, [1.0] * (d + 3), "t"), (None, [1.0] * d, "t")]
    return x, rows + bad


def test_exact_top_k(spark):
    x, rows = vectors()
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, score string").repartition(3)
    got = exact_topk.exact_top_k(df, df.filter("vec_id % 50 = 0"), k=5, block=64, query_block=3, longest=50, slice_rows=16).collect()
    w = np.floor(256 * np.vstack([x, np.zeros(x.shape[1])]))
    ids = np.array([*range(400), 403])
    want = []
    for q in range(0, 400, 50):
        s = w @ w[q]
        order = [i for i in np.lexsort((ids, -s)) if ids[i] != q][:5]
        want += [(q, k + 1, int(ids[i]), int(s[i])) for k, i in enumerate(order)]
    assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in got if r.query_id < 400) == sorted(want)


def test_collision_search_recall(spark):
    x, rows = vectors(3000, 24, 1)
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, score string").repartition(3)
    got = collision_search.nearest(df, df.filter("vec_id % 20 = 0"), k=20, block=1024)
    found = {}
    for r in got.collect():
        assert r.score == pytest.approx(float(x[r.query_id] @ x[r.vec_id]))
        found.setdefault(r.query_id, set()).add(r.vec_id)
    hits = []
    for q, v in found.items():
        s = x @ x[q]
        s[q] = -np.inf
        hits.append(len(v & set(np.argsort(-s)[:20])) / 20)
    assert len(found) == 150 and np.mean(hits) >= 0.9


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.1"), reason="no test tables")
def test_collision_search_of_the_given_embeddings():
    """Recall of the 20 nearest within one block, and the share of vectors verified for it."""
    import pyarrow.parquet as pq

    x = np.array(pq.read_table("/root/testdata/sf0.1/embeddings.parquet")["embedding"].to_pylist(), float)
    directions = np.random.default_rng(11).standard_normal((x.shape[1] + 1, 192))
    index = collision_search.SortedProjections(x, directions, float(np.linalg.norm(x, axis=1).max()))
    at = np.arange(0, len(x), 20)
    hits, verified = [], []
    for r, c in zip(at, index.candidates(x[at] / np.linalg.norm(x[at], axis=1)[:, None] @ directions[:-1], 0.8, 400, 1.03), strict=True):
        s = x @ x[r]
        s[r] = -np.inf
        hits.append(len(set(c) & set(np.argsort(-s)[:20])) / 20)
        verified.append(len(c) / len(x))
    assert np.mean(hits) >= 0.9 and 0.2 <= np.mean(verified) < 0.3


def test_collisions_are_counted_once_as_windows_grow():
    r = np.random.default_rng(3)
    x, directions = r.normal(size=(300, 8)), r.normal(size=(9, 32))
    largest = float(np.linalg.norm(x, axis=1).max())
    index = collision_search.SortedProjections(x, directions, largest)
    q = x[:5] / np.linalg.norm(x[:5], axis=1)[:, None] @ directions[:-1]
    got = index.candidates(q, 0.75, 30, 1.2)
    p = np.hstack([x, np.sqrt(np.maximum(largest**2 - (x * x).sum(1), 0))[:, None]]) @ directions / largest
    for a, c in enumerate(got):
        gap = np.sort(np.abs(p - q[a]), axis=1)[:, 23]  # the width from which a vector is in 24 of 32 windows
        assert len(c) >= 30 and gap[c].max() <= np.delete(gap, c).min()


def test_queries_in_portions_and_blocks_across_batches(spark):
    """A task never holds more than a block and a portion of the queries: the same rows as in one portion, and blocks are filled across batches."""
    import pyarrow as pa

    _, rows = vectors(600, 8, 5)
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, score string").repartition(2)
    say = lambda **ways: sorted(map(tuple, collision_search.nearest(df, df.filter("vec_id % 20 = 0"), k=5, least=600, **ways).collect()))
    whole = say()
    assert len(whole) == 30 * 5 and say(broadcast_bytes=512) == whole and say(block=100, query_block=7) == whole
    batches = [pa.RecordBatch.from_arrays([pa.array(range(a, a + n)), pa.array([[float(i), 1.0] for i in range(a, a + n)])], names=["vec_id", "v"]) for a, n in ((0, 5), (5, 0), (5, 9))]
    got = list(collision_search._blocks(iter(batches), 6))
    assert [i.tolist() for i, _ in got] == [[*range(6)], [*range(6, 12)], [12, 13]] and got[1][1].tolist() == [[float(i), 1.0] for i in range(6, 12)]


def test_blocks_that_cannot_reach_the_bar_never_meet_queries(spark):
    from pdftree.llm import vectors as v

    r = np.random.default_rng(6)
    x = r.normal(size=(256, 8))
    x[64:] *= 0.001
    df = spark.createDataFrame([(i, [float(a) for a in x[i]]) for i in range(256)], "vec_id bigint, embedding array<double>").coalesce(1)
    data = v.valid_vectors(df)
    blocks = v.packed(data, 64, exact_topk.whole_numbers)
    longest = np.arange(64), exact_topk.whole_numbers(x[:64])
    asking = v.packed(data.filter("vec_id < 8"), 8, exact_topk.whole_numbers).mapInArrow(exact_topk._bars(longest, 5), exact_topk.BARRED)
    pairs = list(v.met(blocks, asking, worth=F.col("reach") * F.col("q_reach") >= F.col("q_bar") - 1))
    assert len(pairs) == 1 and pairs[0].count() == 1 and len(list(v.met(blocks, v.packed(data, 64), broadcast_bytes=1))) == 4
    got = exact_topk.exact_top_k(df, df.filter("vec_id < 8"), block=64).collect()
    w = exact_topk.whole_numbers(x)
    for q in range(8):
        s = w @ w[q]
        s[q] = -np.inf
        assert [e.score for e in sorted((e for e in got if e.query_id == q), key=lambda e: e["rank"])] == [int(a) for a in np.sort(s)[::-1][:5]]


def test_empty_and_small(spark):
    none = spark.createDataFrame([], "vec_id bigint, embedding array<float>")
    assert valid_vectors(none).count() == 0 and collision_search.nearest(none, none).count() == 0 and exact_topk.exact_top_k(none, none).count() == 0
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.5, 0.5]), (2, [1.0, 0.0])], "vec_id bigint, embedding array<float>")
    got = collision_search.nearest(few, few.filter("vec_id = 0"), k=20).collect()
    assert [(r["rank"], r.vec_id) for r in got] == [(1, 2), (2, 1)]


@pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")
def test_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    n = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == spark.read.parquet(f"{SF}/documents.parquet").columns, name
        out = out.persist()
        assert 0 < out.count() <= n
        n, docs = out.count(), out
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert pieces.select("doc_id").distinct().count() == n
