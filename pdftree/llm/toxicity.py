"""Toxicity scores by non-negative positive-unlabelled learning.

Confirmed toxic documents are the positives; documents drawn without a look at labels are the unlabelled set. The
risk is pi * R_p(+) + max(0, R_u(-) - pi * R_p(-)): the class prior pi, estimated from all labelled rows, takes the hidden
positives out of the unlabelled part, and when that part falls below zero its gradient is reversed.

Features are the presence of hashed words and word beginnings. Both sets are bounded samples (parameters
max_positives and max_unlabelled); document counts of a fixed-size table of features over them choose those that are
significantly commoner among positives, and a linear model is trained on these with numpy on the driver. Every text is scored whole.

Defined results: null and empty texts have no feature and get the score of the bias; repeated rows are scored
alike; with no positive example every score is the prior; extra columns are left alone.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pdftree.llm.shingles import U
from pdftree.llm.wordhash import chunks, word_features

BITS = 22


def _present(texts: list[str | None], keep: np.ndarray | None = None) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first text, texts, text index, feature) of distinct features of each text; keep maps buckets to features or -1."""
    for first, n, joined, begins in chunks(texts):
        doc, h = word_features(joined, begins)
        f = (h >> U(64 - BITS)).astype(np.int64)
        if keep is not None:
            f = keep[f].astype(np.int64)
            doc, f = doc[f >= 0], f[f >= 0]
        pair = np.unique(doc << BITS | f)
        yield first, n, pair >> BITS, pair & ((1 << BITS) - 1)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Document counts of every feature in positives and unlabelled rows of this task."""
    table, rows = np.zeros((2, 1 << BITS), np.int32), np.zeros(2, np.int64)
    for batch in batches:
        group = np.array(batch.column(0), np.int64)
        rows += np.bincount(group, minlength=2)
        for first, _, doc, f in _present(batch.column(1).to_pylist()):
            for g in (0, 1):
                np.add.at(table[g], f[group[first + doc] == g], 1)
    for g in (0, 1):
        used = np.flatnonzero(table[g])
        if rows[g]:
            yield pa.RecordBatch.from_arrays(
                [pa.array([g], pa.int32()), pa.array([rows[g]], pa.int64()), pa.array([zlib.compress(used.astype(np.int32).tobytes() + table[g][used].astype(np.int32).tobytes(), 1)], pa.binary())],
                names=["g", "n", "counts"],
            )


def _unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Ascending feature buckets and their document counts."""
    used, counts = np.split(np.frombuffer(zlib.decompress(blob), np.int32), 2)
    return used, counts


def _add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total, rows = {}, {}
    for batch in batches:
        for g, n, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            used, counts = _unpack(blob)
            np.add.at(total.setdefault(g, np.zeros(1 << BITS, np.int32)), used, counts)
            rows[g] = rows.get(g, 0) + n
    for g in total:
        used = np.flatnonzero(total[g])
        blob = zlib.compress(used.astype(np.int32).tobytes() + total[g][used].tobytes(), 1)
        yield pa.RecordBatch.from_arrays([pa.array([g], pa.int32()), pa.array([rows[g]], pa.int64()), pa.array([blob], pa.binary())], names=["g", "n", "counts"])


def lookup(buckets: np.ndarray) -> np.ndarray:
    """bucket -> place in buckets, or -1."""
    keep = np.full(1 << BITS, -1, np.int32)
    keep[buckets] = np.arange(len(buckets))
    return keep


def _rows_of(buckets: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep = lookup(buckets)
        for batch in batches:
            out = [[] for _ in range(batch.num_rows)]
            for first, _, doc, f in _present(batch.column(1).to_pylist(), keep):
                for d, x in zip(doc.tolist(), f.tolist(), strict=True):
                    out[first + d].append(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.list_(pa.int32()))], names=["g", "f"])

    return run


def select_features(pos: tuple[np.ndarray, np.ndarray], unl: tuple[np.ndarray, np.ndarray], n_pos: int, n_unl: int, prior: float, most: int, precision: float = 0.5) -> np.ndarray:
    """Buckets commoner among positives beyond chance, the surest first; pos and unl are ascending buckets and their counts.

    prior * P(f | toxic) / P(f) is the share of toxic documents among those with feature f; it must reach precision
    with P(f) two standard errors above its estimate. Only buckets that enough positives have are looked at.
    """
    enough = pos[1] >= max(5, 0.005 * n_pos)
    bucket, in_pos = pos[0][enough], pos[1][enough].astype(np.float64)
    in_unl = np.zeros(len(bucket))
    if len(unl[0]):
        at = np.minimum(np.searchsorted(unl[0], bucket), len(unl[0]) - 1)
        in_unl = np.where(unl[0][at] == bucket, unl[1][at], 0).astype(np.float64)
    p, u = in_pos / max(n_pos, 1), in_unl / max(n_unl, 1)
    both = (in_pos + in_unl) / max(n_pos + n_unl, 1)
    z = (p - u) / np.sqrt(np.maximum(both * (1 - both) * (1 / max(n_pos, 1) + 1 / max(n_unl, 1)), 1e-12))
    good = np.flatnonzero((z > 4) & (prior * p >= precision * (in_unl + 2 * np.sqrt(in_unl) + 2) / max(n_unl, 1)))
    return bucket[good[np.argsort(-z[good], kind="stable")][:most]].astype(np.int64)


@dataclass
class Presence:
    """Which of n documents have which features: document doc[i] has feature f[i]."""

    doc: np.ndarray
    f: np.ndarray
    n: int

    def sums(self, theta: np.ndarray) -> np.ndarray:
        """The linear score of each document; the last of theta is the bias."""
        return np.bincount(self.doc, theta[self.f], self.n) + theta[-1]

    def mean_gradient(self, slope: np.ndarray, k: int) -> np.ndarray:
        return np.append(np.bincount(self.f, slope[self.doc], k), slope.sum()) / self.n


@dataclass
class Model:
    buckets: np.ndarray  # sorted feature buckets
    weights: np.ndarray
    bias: float
    prior: float


def train_nnpu(pos: Presence, unl: Presence, k: int, prior: float, steps: int = 400, rate: float = 0.05, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Weights of k features and the bias that minimise the non-negative risk under the logistic loss (Adam, full batch)."""
    theta, m, v = np.zeros(k + 1), np.zeros(k + 1), np.zeros(k + 1)
    theta[-1] = np.log(prior / (1 - prior))
    for t in range(1, steps + 1):
        sp, su = (1 / (1 + np.exp(-np.clip(x.sums(theta), -40, 40))) for x in (pos, unl))
        neg = np.mean(-np.log1p(-np.minimum(su, 1 - 1e-12))) - prior * np.mean(-np.log1p(-np.minimum(sp, 1 - 1e-12)))
        g_neg = unl.mean_gradient(su, k) - prior * pos.mean_gradient(sp, k)
        g_pos = prior * pos.mean_gradient(sp - 1, k)
        g = g_pos + g_neg if neg >= 0 else -g_neg
        g[:-1] += decay * theta[:-1]
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        theta -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return theta[:-1], float(theta[-1])


def held_out(doc_id):
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0


def fit(docs: DataFrame, labels: DataFrame, max_positives: int = 6_000, max_unlabelled: int = 20_000, max_features: int = 512) -> Model:
    """Learn from labels whose ids are not held out."""
    usable = labels.filter(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")) & F.col("toxic").isNotNull())
    size = usable.agg(F.count("*").alias("n"), F.sum("toxic").alias("p")).first()
    prior = min(max((size.p or 0) / size.n if size.n else 0.0, 1e-4), 0.999)
    empty = Model(np.zeros(0, np.int64), np.zeros(0), float(np.log(prior / (1 - prior))), prior)
    if not size.p:
        return empty
    draw = F.xxhash64(F.col("doc_id"), F.lit("draw"))
    chosen = usable.filter("toxic = 1").select("doc_id").distinct().orderBy(draw, "doc_id").limit(max_positives).withColumn("g", F.lit(1))
    total = docs.count()
    share = F.pmod(F.xxhash64(F.col("doc_id"), F.lit("unlabelled")), F.lit(1 << 30)) < F.lit(int((1 << 30) * min(1.0, max_unlabelled / max(total, 1))))
    rows = docs.select("doc_id", "text").filter(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    sample = rows.join(F.broadcast(chosen), "doc_id").select("g", "text").union(rows.filter(share).select(F.lit(0), "text"))
    counted = sample.mapInArrow(_count, "g int, n bigint, counts binary").repartition(2, "g").mapInArrow(_add_up, "g int, n bigint, counts binary")
    counts = {r.g: (r.n, _unpack(r.counts)) for r in counted.collect()}  # a row a group, of at most 2^BITS counts
    if 1 not in counts:
        return empty
    (n1, c1), (n0, c0) = counts[1], counts.get(0, (0, (np.zeros(0, np.int32), np.zeros(0, np.int32))))
    buckets = np.sort(select_features(c1, c0, n1, n0, prior, max_features))
    drawn = sample.mapInArrow(_rows_of(buckets), "g int, f array<int>").toArrow()  # bounded by max_positives and max_unlabelled
    g, f = drawn["g"].to_numpy(), drawn["f"].combine_chunks()
    if not len(buckets) or not (g == 0).any():
        return empty
    doc, flat = np.repeat(np.arange(len(g)), np.diff(f.offsets.to_numpy())), f.flatten().to_numpy()

    def group(which: int) -> Presence:
        own, place = g == which, np.cumsum(g == which) - 1
        return Presence(place[doc[own[doc]]], flat[own[doc]], int(own.sum()))

    weights, bias = train_nnpu(group(1), group(0), len(buckets), prior)
    return Model(buckets, weights, bias, prior)


def score(docs: DataFrame, model: Model, extra: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, score, *extra) per row; score is the probability that the document is toxic."""
    buckets, weights, bias = model.buckets, model.weights, model.bias

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep = lookup(buckets)
        for batch in batches:
            sums = np.full(batch.num_rows, bias)
            for first, n, doc, f in _present(batch.column(1).to_pylist(), keep):
                sums[first : first + n] += np.bincount(doc, weights[f], minlength=n)
            value = pa.array(1 / (1 + np.exp(-np.clip(sums, -40, 40))))
            yield pa.RecordBatch.from_arrays([batch.column(0), value, *batch.columns[2:]], names=["doc_id", "score", *extra])

    rows = docs.select("doc_id", "text", *extra)
    kinds = {f.name: f.dataType.simpleString() for f in rows.schema}
    return rows.mapInArrow(run, ", ".join([f"doc_id {kinds['doc_id']}", "score double", *[f"`{c}` {kinds[c]}" for c in extra]]))


def toxicity_query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def reject_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """docs without the rows that score threshold or more; same columns."""
    model = fit(docs, labels)
    rest = tuple(c for c in docs.columns if c not in ("doc_id", "text"))
    carried = tuple(f"_{i}" for i in range(len(rest)))
    renamed = docs.select("doc_id", "text", *[F.col(f"`{c}`").alias(a) for c, a in zip(rest, carried, strict=True)], F.col("text").alias("_text"))
    kept = score(renamed, model, (*carried, "_text")).filter(F.col("score") < threshold)
    back = dict(zip(rest, carried, strict=True)) | {"doc_id": "doc_id", "text": "_text"}
    return kept.select(*[F.col(back[c]).alias(c) for c in docs.columns])
