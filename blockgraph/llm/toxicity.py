"""Toxicity by non-negative positive-unlabelled learning.

A linear classifier over hashed word and word-prefix features is fitted with numpy from
confirmed toxic texts and unlabelled texts.  The risk estimator corrects the unlabelled loss
by the class prior, ``prior * E_pos[l(f)] + max(0, E_unl[l(-f)] - prior * E_pos[l(-f)])``;
when the bracket would fall below zero its gradient is turned round, which stops the fit from
memorising the unlabelled set.  An l1 step keeps only features that carry weight.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T


@dataclass(frozen=True)
class ToxicityParams:
    """Bounds of the training sample (rows), feature space and optimiser."""

    positives: int = 3000
    unlabelled: int = 6000
    buckets: int = 1 << 20
    prefixes: tuple[int, ...] = (4, 5, 6)
    least_share: float = 0.02
    epochs: int = 200
    l1: float = 1e-3
    rate: float = 0.1
    threshold: float = 0.7


def features(column: pa.Array, p: ToxicityParams) -> Iterator[np.ndarray]:
    """Per row the sorted distinct feature buckets of the whole text."""
    data, offsets = T.utf8(column)
    for i, j in T.slices(offsets):
        lo, hi = int(offsets[i]), int(offsets[j])
        h, rows, _, _ = T.words(data[lo:hi], offsets[i : j + 1] - lo, punctuation=True, prefixes=p.prefixes)
        buckets = (h % np.uint64(p.buckets)).astype(np.int32)
        for r in range(j - i):
            yield np.unique(buckets[rows[r] : rows[r + 1]])


@dataclass(frozen=True)
class ToxicityModel:
    """Sparse weights (sorted bucket, weight), intercept and feature layout."""

    buckets: np.ndarray
    weights: np.ndarray
    intercept: float
    params: ToxicityParams

    def score(self, column: pa.Array) -> np.ndarray:
        table = np.zeros(self.params.buckets, dtype=np.float32)
        table[self.buckets] = self.weights
        z = np.array([table[f].sum(dtype=np.float64) for f in features(column, self.params)]) + self.intercept
        return 1.0 / (1.0 + np.exp(-np.clip(z, -40, 40)))


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -40, 40)))


def fit_nnpu(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, p: ToxicityParams) -> ToxicityModel:
    """Minimise the non-negative risk with logistic loss by proximal Adam on the full sample.

    Without positives the model scores every text near 0.  The two lists are emptied on the way:
    only features that enough positives have are kept, as 32-bit places.
    """
    if not positive or not unlabelled:
        return ToxicityModel(np.zeros(0, np.int64), np.zeros(0, np.float32), -6.0, p)
    prior = min(max(prior, 1e-4), 0.9)
    share = np.zeros(p.buckets, dtype=np.int64)
    for row in positive:
        share[row] += 1  # a row's features are distinct
    kept = np.flatnonzero(share >= max(3.0, p.least_share * len(positive)))
    place = np.full(p.buckets, -1, dtype=np.int32)
    place[kept] = np.arange(len(kept))

    def csr(rows: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        mapped = []
        while rows:
            m = place[rows.pop()]
            mapped.append(m[m >= 0])
        mapped.reverse()
        return np.concatenate(mapped), np.concatenate([[0], np.cumsum([len(m) for m in mapped])])

    pi, po = csr(positive)
    ui, uo = csr(unlabelled)
    n = len(kept)
    w, b = np.zeros(n + 1), np.log(prior / (1 - prior))
    w[n] = b
    m1, m2 = np.zeros(n + 1), np.zeros(n + 1)

    def back(idx: np.ndarray, off: np.ndarray, g: np.ndarray) -> np.ndarray:
        return np.append(np.bincount(idx, weights=np.repeat(g, np.diff(off)), minlength=n), g.sum())

    for step in range(1, p.epochs + 1):
        fp, fu = T.row_sum(w[pi], po) + w[n], T.row_sum(w[ui], uo) + w[n]
        negative_part = np.logaddexp(0, fu).mean() - prior * np.logaddexp(0, fp).mean()
        grad_p = -_sigmoid(-fp) * prior / len(fp)
        part = (back(ui, uo, _sigmoid(fu) / len(fu)) - back(pi, po, _sigmoid(fp) * prior / len(fp)))
        g = back(pi, po, grad_p) + (part if negative_part >= 0 else -0.1 * part)
        m1 = 0.9 * m1 + 0.1 * g
        m2 = 0.99 * m2 + 0.01 * g * g
        scale = p.rate / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-4)
        w = w - scale * m1 / (1 - 0.9**step)
        shrink = np.minimum(scale, 50.0) * p.l1
        shrink[n] = 0
        w[:n] = np.maximum(w[:n] - shrink[:n], 0)  # evidence only adds: no word makes a text less toxic
    cut = decision_cut(T.row_sum(w[pi], po), T.row_sum(w[ui], uo), prior)
    w[n] = np.log(p.threshold / (1 - p.threshold)) - cut
    live = np.flatnonzero(w[:n])
    return ToxicityModel(kept[live], w[live].astype(np.float32), float(w[n]), p)


def decision_cut(positive: np.ndarray, unlabelled: np.ndarray, prior: float) -> float:
    """Where to cut the evidence: the middle of the widest near-best gap.

    Recall comes from the positives; the false-positive rate is what the unlabelled rows above
    the cut exceed ``prior * recall``, so no negative label is needed.
    """
    at = np.unique(np.concatenate([positive, unlabelled]))
    recall = 1 - np.searchsorted(np.sort(positive), at, side="right") / len(positive)
    above = 1 - np.searchsorted(np.sort(unlabelled), at, side="right") / len(unlabelled)
    wrong = np.maximum(0, above - prior * recall) / (1 - prior)
    gain = recall - 5 * wrong
    good = np.flatnonzero(gain[:-1] >= gain[:-1].max() - 0.002) if len(at) > 1 else []
    if not len(good):
        return float(at[-1]) + 1.0
    i = int(good[np.argmax(at[good + 1] - at[good])])
    return float((at[i] + at[i + 1]) / 2)


def in_training_fold(doc_id="doc_id"):
    """Rows whose labels may be learnt: crc32 of the id as text, modulo 3, is not 1."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 != 1


def train(docs: DataFrame, labels: DataFrame, p: ToxicityParams = ToxicityParams()) -> ToxicityModel:
    """Fit on a bounded sample: at most ``positives`` toxic rows and ``unlabelled`` texts.

    Labels outside the training fold are never read for learning; null labels are no labels.
    """
    known = labels.where("doc_id is not null and toxic is not null").where(in_training_fold()).select("doc_id", "toxic")
    counts = known.agg(F.count("*").alias("n"), F.sum("toxic").alias("t")).first()
    prior = (counts["t"] or 0) / counts["n"] if counts["n"] else 0.0
    order = F.xxhash64(F.col("doc_id"), F.lit(7))
    pos = known.where("toxic = 1").select("doc_id").distinct().orderBy(order, "doc_id").limit(p.positives).select("doc_id", F.lit(1).alias("kind"))
    unl = docs.where("doc_id is not null").where(in_training_fold()).select(F.col("doc_id").cast("long")).orderBy(order, "doc_id").limit(p.unlabelled).select("doc_id", F.lit(0).alias("kind"))
    chosen = pos.unionByName(unl)  # at most positives + unlabelled rows of two numbers

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array([f.tobytes() for f in features(batch.column(0), p)], pa.binary())], names=["kind", "f"])

    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("text", "kind").mapInArrow(extract, "kind int, f binary").collect()
    sets: dict[int, list[np.ndarray]] = {0: [], 1: []}
    rows.reverse()
    while rows:
        kind, raw = rows.pop()
        sets[kind].append(np.frombuffer(raw, dtype=np.int32))
    return fit_nnpu(sets.pop(1), sets.pop(0), prior, p)


def score(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """Adds nothing to ``docs``: returns doc_id, score, predicted for every row.

    A null or empty text has no features and gets the intercept's score; a null doc_id is kept.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = model.score(batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s, pa.float64()), pa.array((s >= model.params.threshold).astype(np.int32), pa.int32())], names=["doc_id", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, score double, predicted int")


def keep_clean(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """``docs`` without the rows the model rejects, row by row, all columns as they were."""
    columns, schema = docs.columns, docs.schema
    at = columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = model.score(batch.column(at)) < model.params.threshold
            yield batch.filter(pa.array(keep))

    return docs.mapInArrow(run, schema)
