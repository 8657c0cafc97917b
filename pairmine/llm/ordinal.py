"""Quality by ordinal cumulative-link regression: hashed words with shared weights, and ordered thresholds."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, held_out
from .wordhash import chunks, mix64, word_hashes, word_spans

#: Slots of the hashed features.
SLOTS = 1 << 16
#: Labelled documents of each grade that are learned from, at most.
SAMPLE = 2500

_CLASS = np.full(256, 3, dtype=np.uint64)  # other signs
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58], _CLASS[128:] = 0, 1, 2, 0


def features(texts: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(slots, values) of each text: its words and the shapes of its words, square roots of their shares in the text."""
    for _, data, offsets in chunks(texts):
        start, end, text = word_spans(data, offsets)
        word = (word_hashes(data, start, end) % np.uint64(SLOTS - 4096)).astype(np.int64)
        shape = np.zeros(len(start), dtype=np.uint64)
        for k in range(3):  # what a word begins and ends with, and about how long it is
            shape = shape * np.uint64(4) + _CLASS[data[np.maximum(end - 1 - k, start)]]
        shape = (shape * np.uint64(4) + _CLASS[data[start]]) * np.uint64(8) + np.minimum(7, (end - start) // 3).astype(np.uint64)
        sign = data[end - 1].astype(np.uint64) if len(start) else shape
        shape = (mix64(shape * np.uint64(256) + np.where(_CLASS[data[end - 1]] == 3, sign, 0).astype(np.uint64)) % np.uint64(4095) + np.uint64(SLOTS - 4096)).astype(np.int64)
        ends = np.searchsorted(text, np.arange(len(offsets)), "left")
        for i in range(len(offsets) - 1):
            a, b = ends[i], ends[i + 1]
            slots, n = np.unique(np.concatenate([word[a:b], shape[a:b]]), return_counts=True)
            distinct = len(np.unique(word[a:b])) / max(1, b - a)
            yield np.append(slots, SLOTS - 1), np.append(np.sqrt(n / max(1, b - a)), distinct)


@dataclass
class Ordinal:
    """P(grade > k) = sigmoid(w x - cuts[k]); cuts rise."""

    weights: np.ndarray
    cuts: np.ndarray

    def predict(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(expected grade, [text, k] probability of a grade above k)."""
        z = np.array([self.weights[s] @ v for s, v in features(texts)])
        tail = 1 / (1 + np.exp(np.clip(self.cuts[None, :] - z[:, None], -40, 40))) if len(z) else np.zeros((0, len(self.cuts)))
        return tail.sum(1), tail


@dataclass
class Graded:
    """Features of graded texts as (row, slot, value) triples, with the weight of each text."""

    rows: np.ndarray
    slots: np.ndarray
    values: np.ndarray
    y: np.ndarray
    weight: np.ndarray
    slots_all: int

    def objective(self, w: np.ndarray, theta: np.ndarray, l2: float) -> tuple[float, np.ndarray]:
        """Mean weighted negative log likelihood with penalty, and its gradient in (w, theta). theta: the first cut, and logarithms of the steps to the later ones."""
        y, n = self.y, len(self.y)
        cuts = np.cumsum(np.r_[theta[0], np.exp(theta[1:])])
        z = np.bincount(self.rows, w[self.slots] * self.values, n)
        s = 1 / (1 + np.exp(np.clip(cuts[None, :] - z[:, None], -40, 40)))
        # the likelihood of grade k is S(k-1) - S(k); its slopes in z and in the two cuts around it
        tail = np.column_stack([np.ones(n), s, np.zeros(n)])
        d = np.column_stack([np.zeros(n), s * (1 - s), np.zeros(n)])
        i = np.arange(n)
        like = np.maximum(tail[i, y] - tail[i, y + 1], 1e-9)
        gz = -self.weight * (d[i, y] - d[i, y + 1]) / like
        gcut = np.zeros((n, len(theta) + 2))
        gcut[i, y] += self.weight * d[i, y] / like
        gcut[i, y + 1] -= self.weight * d[i, y + 1] / like
        gc = gcut.sum(0)[1:-1]
        gtheta = np.r_[gc.sum(), np.cumsum(gc[::-1])[::-1][1:] * np.exp(theta[1:])]
        value = -(self.weight * np.log(like)).sum() / n + l2 / 2 * (w @ w)
        return value, np.r_[np.bincount(self.slots, gz[self.rows] * self.values, self.slots_all) / n + l2 * w, gtheta / n]


def learn(texts: Sequence[str | None], grades: Sequence[int], *, steps: int = 150, rate: float = 0.05, l2: float = 2e-4) -> Ordinal:
    """Proportional odds by full-batch Adam, every grade with the same total weight.

    The first cut is free and the later ones are it plus exponentials, so that they rise. Grades are 0..max; with none or
    one grade the weights are 0.
    """
    y = np.array(grades, dtype=int)
    top = int(y.max(initial=0))
    w = np.zeros(SLOTS)
    if not len(y) or top == 0:
        return Ordinal(w, np.zeros(max(1, top)))
    fs = list(features(pa.array(list(texts), pa.string())))
    weight = np.bincount(y, minlength=top + 1)
    weight = (len(y) / (np.maximum(weight, 1) * (weight > 0).sum()))[y]
    data = Graded(np.repeat(np.arange(len(fs)), [len(s) for s, _ in fs]), np.concatenate([s for s, _ in fs]), np.concatenate([v for _, v in fs]), y, weight, SLOTS)
    theta = np.r_[-1.0, np.zeros(top - 1)]
    m, v = np.zeros(SLOTS + top), np.zeros(SLOTS + top)
    for t in range(1, steps + 1):
        _, g = data.objective(w, theta, l2)
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, theta = w - step[:SLOTS], theta - step[SLOTS:]
    return Ordinal(w, np.cumsum(np.r_[theta[0], np.exp(theta[1:])]))


def grades(labels: DataFrame) -> DataFrame:
    """(doc_id, grade): 0 bad, 1 good but toxic, 2 good; null quality has no grade. A document with two has the lower."""
    q, t = F.col("quality"), F.coalesce(F.col("toxic"), F.lit(0))
    return labels.where(q.isNotNull()).groupBy("doc_id").agg(F.min(F.when(q <= 0, 0).when(t > 0, 1).otherwise(2)).alias("grade"))


def fit(docs: DataFrame, graded: DataFrame, *, sample: int = SAMPLE) -> Ordinal:
    """Learned from at most `sample` whole documents of each grade that aren't held out (the bound of the fit)."""
    rows = graded.where(F.col("grade").isNotNull() & ~held_out(F.col("doc_id")))
    picked = bounded_sample(rows, ["grade"], "doc_id", sample)
    got = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").collect()
    got = sorted(got, key=lambda r: (r["doc_id"], r["text"] or ""))
    return learn([r["text"] for r in got], [r["grade"] for r in got])


def grade_documents(docs: DataFrame, graded: DataFrame, *, least: float = 0.5, sample: int = SAMPLE) -> DataFrame:
    """(doc_id, held_out, expected_grade, tail_good, tails, kept) for every row.

    tails: probabilities of a grade above 0, above 1 and so on; tail_good: the first; kept where it reaches `least`. Null and empty texts have no words and
    are graded by the cuts alone.
    """
    model = fit(docs, graded, sample=sample)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            e, tail = model.predict(b.column("text"))
            t = tail[:, 0] if len(e) else np.zeros(0)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(e), pa.array(t), pa.array(list(tail), pa.list_(pa.float64()))], names=["doc_id", "expected_grade", "tail_good", "tails"])

    out = docs.select("doc_id", "text").mapInArrow(run, "doc_id long, expected_grade double, tail_good double, tails array<double>")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "expected_grade", "tail_good", "tails", (F.col("tail_good") >= least).alias("kept"))
