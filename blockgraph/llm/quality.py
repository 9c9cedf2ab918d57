"""Quality by ordinal cumulative-link regression on graded ratings.

``P(grade <= k) = sigmoid(t_k - w x)``: one weight vector over hashed text features is shared by
all grades and the thresholds t_k are ordered, so the model gives the expected grade and the
tail probability of reaching a grade, by which documents are selected.  Features are hashed byte
trigrams of the whole text as shares of the text, whose score is a mean over positions.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockgraph.llm import text as T
from blockgraph.llm.toxicity import in_training_fold


@dataclass(frozen=True)
class QualityParams:
    """rows: bound of the training sample; select: tail probability from which a document is kept."""

    rows: int = 6000
    buckets: int = 1 << 16
    epochs: int = 150
    rate: float = 0.1
    l2: float = 1e-4
    select: float = 0.5


def _trigrams(data: np.ndarray, p: QualityParams) -> np.ndarray:
    """Bucket of the byte trigram that begins at each position but the last two."""
    d = data.astype(np.uint32)
    code = (d[:-2] << np.uint32(16)) | (d[1:-1] << np.uint32(8)) | d[2:]
    return ((code * np.uint32(2654435761)) >> np.uint32(32 - int(np.log2(p.buckets)))).astype(np.int64)


def features(column: pa.Array, p: QualityParams) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Per row the distinct trigram buckets of the whole text and their shares."""
    data, offsets = T.utf8(column)
    for lo, hi in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        total: np.ndarray | None = None
        for at in range(lo, hi, 4 * T.SLICE):
            own = data[at : min(hi, at + 4 * T.SLICE + 2)]
            if len(own) >= 3:
                count = np.bincount(_trigrams(own, p), minlength=p.buckets)
                total = count if total is None else total + count
        if total is None:
            yield np.zeros(0, np.int32), np.zeros(0, np.float32)
        else:
            found = np.flatnonzero(total)
            yield found.astype(np.int32), (total[found] / total.sum()).astype(np.float32)


@dataclass(frozen=True)
class QualityModel:
    """Weights per bucket, ordered thresholds, and the grades in order."""

    weights: np.ndarray
    thresholds: np.ndarray
    grades: np.ndarray
    params: QualityParams

    def evidence(self, column: pa.Array) -> np.ndarray:
        """w x of every row: the mean weight over the positions of its whole text."""
        data, offsets = T.utf8(column)
        total, count = np.zeros(len(offsets) - 1), np.maximum(1, np.diff(offsets) - 2)
        for i, j in T.slices(offsets):
            for at in range(int(offsets[i]), int(offsets[j]), 4 * T.SLICE):
                stop = min(int(offsets[j]), at + 4 * T.SLICE)
                own = data[at : min(stop + 2, int(offsets[j]))]
                if len(own) < 3:
                    continue
                w = np.concatenate([[0.0], np.cumsum(self.weights[_trigrams(own, self.params)], dtype=np.float64)])
                a = np.clip(offsets[i:j] - at, 0, len(w) - 1)
                b = np.clip(offsets[i + 1 : j + 1] - 2 - at, 0, len(w) - 1)
                total[i:j] += np.where(b > a, w[b] - w[a], 0.0)
        return total / count

    def tails(self, evidence: np.ndarray) -> np.ndarray:
        """P(grade >= grades[k + 1]) for k = 0.., one column each."""
        return 1.0 / (1.0 + np.exp(np.clip(self.thresholds[None, :] - evidence[:, None], -40, 40)))


def fit_ordinal(rows: list[tuple[np.ndarray, np.ndarray]], grades: np.ndarray, p: QualityParams) -> QualityModel:
    """Maximum likelihood by Adam; thresholds stay ordered through positive increments.

    Without two grades in the sample every text gets the only grade (or grade 0).
    """
    levels = np.unique(grades)
    if len(levels) < 2:
        return QualityModel(np.zeros(p.buckets, np.float32), np.zeros(0), levels if len(levels) else np.zeros(1, int), p)
    y = np.searchsorted(levels, grades)
    k = len(levels) - 1
    idx = np.concatenate([r[0] for r in rows]).astype(np.int64)
    val = np.concatenate([r[1] for r in rows]).astype(np.float64)
    off = np.concatenate([[0], np.cumsum([len(r[0]) for r in rows])])
    # a bucket's scale: the spread of its shares over the sample
    n = len(rows)
    mean = np.bincount(idx, weights=val, minlength=p.buckets) / n
    spread = np.sqrt(np.maximum(np.bincount(idx, weights=val * val, minlength=p.buckets) / n - mean**2, 0)) + 1e-4
    val = val / spread[idx]
    shift = mean / spread
    share = (1 - np.cumsum(np.bincount(y, minlength=k + 1)) / n)[:-1]
    start = -np.log(share / (1 - share))
    theta = np.concatenate([np.zeros(p.buckets), [start[0]], np.log(np.expm1(np.maximum(np.diff(start), 1e-3)))])
    m1, m2 = np.zeros_like(theta), np.zeros_like(theta)
    balance = 1.0 / np.bincount(y, minlength=k + 1)[y]
    balance *= n / balance.sum() / n
    for step in range(1, p.epochs + 1):
        w, raw = theta[: p.buckets], theta[p.buckets :]
        t = np.cumsum(np.concatenate([raw[:1], np.logaddexp(0, raw[1:])]))
        f = T.row_sum(w[idx] * val, off) - shift @ w
        c = 1 / (1 + np.exp(-np.clip(np.concatenate([np.full((n, 1), -50.0), t[None, :] - f[:, None], np.full((n, 1), 50.0)], axis=1), -50, 50)))
        at = np.arange(n)
        hi, lo = c[at, y + 1], c[at, y]
        prob = np.maximum(hi - lo, 1e-12)
        dhi, dlo = hi * (1 - hi) / prob * balance, lo * (1 - lo) / prob * balance
        gf = dhi - dlo  # of the loss in f
        gt = np.zeros(k + 2)
        np.add.at(gt, y + 1, -dhi)
        np.add.at(gt, y, dlo)
        gt = gt[1:-1]
        after = np.cumsum(gt[::-1])[::-1]
        graw = np.concatenate([after[:1], after[1:] / (1 + np.exp(-raw[1:]))])
        gw = np.bincount(idx, weights=np.repeat(gf, np.diff(off)) * val, minlength=p.buckets) - gf.sum() * shift + p.l2 * w
        g = np.concatenate([gw, graw])
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.99 * m2 + 0.01 * g * g
        theta = theta - p.rate * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-3)
    w, raw = theta[: p.buckets], theta[p.buckets :]
    t = np.cumsum(np.concatenate([raw[:1], np.logaddexp(0, raw[1:])])) + shift @ w
    return QualityModel((w / spread).astype(np.float32), t, levels, p)


def train(docs: DataFrame, ratings: DataFrame, p: QualityParams = QualityParams()) -> QualityModel:
    """Fit on at most ``rows`` graded documents of the training fold: ratings(doc_id, grade).

    Null grades are no ratings; of the rows over the bound those with the least hashed ids stay.
    """
    known = ratings.where("doc_id is not null and grade is not null").where(in_training_fold()).groupBy("doc_id").agg(F.max("grade").alias("grade"))
    chosen = known.orderBy(F.xxhash64("doc_id", F.lit(3)), "doc_id").limit(p.rows)

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = list(features(batch.column(0), p))
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array([f[0].tobytes() for f in found], pa.binary()), pa.array([f[1].tobytes() for f in found], pa.binary())], names=["grade", "idx", "val"])

    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("text", F.col("grade").cast("int").alias("grade")).mapInArrow(extract, "grade int, idx binary, val binary").collect()
    sets = [(np.frombuffer(r["idx"], dtype=np.int32), np.frombuffer(r["val"], dtype=np.float32)) for r in rows]
    return fit_ordinal(sets, np.array([r["grade"] for r in rows], dtype=np.int64), p)


def grade(docs: DataFrame, model: QualityModel) -> DataFrame:
    """doc_id, expected_grade, tail (probability of the highest grade), selected, for every row.

    A null text or one under three bytes has no features: it gets the thresholds' own
    probabilities.  A null doc_id is kept.
    """
    p = model.params

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            e = model.evidence(batch.column(1))
            tails = model.tails(e)
            expected = model.grades[0] + tails @ np.diff(model.grades).astype(float) if tails.shape[1] else np.full(len(e), float(model.grades[0]))
            top = tails[:, -1] if tails.shape[1] else np.ones(len(e))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(expected, pa.float64()), pa.array(top, pa.float64()), pa.array(top >= p.select)], names=["doc_id", "expected_grade", "tail", "selected"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, expected_grade double, tail double, selected boolean")
