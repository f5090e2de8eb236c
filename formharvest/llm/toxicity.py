"""Toxicity by cumulative-link (proportional odds) ordinal regression on sparse text features.

P(grade <= j) = sigmoid(threshold_j - w.x): one weight vector is shared by all ordered thresholds. x holds
the hashed words of a text and their beginnings (log counts, scaled by the root of the number of words), so the evidence of a
few words is not lost in a long text. Output: the expected grade and the chance of each grade.

The label table has a binary mark only, so grades of the learnt texts are made from it: 0 for unmarked texts;
marked ones get 1, 2 or 3 by thirds of the evidence that a two-grade model (fitted on the *other* half of the
sample) finds in them. The sample is at most ``MAX_LABELLED`` texts of at most ``quality_knn.MAX_CHARS`` characters, those
whose ids hash lowest - documented bounds; fitting is done on the driver, prediction reads every whole text.

Edge cases: null and empty texts have no features and get the model's base rate; without labels (or with one
class only) the expected grade is the constant of the sample (0 without labels); equal texts have equal
results; a null label or text isn't learnt from; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from formharvest.llm._io import ship
from formharvest.llm._text import slices, utf8, word_hashes
from formharvest.llm.quality_knn import labelled_sample

BITS = 18
GRADES = 4
MAX_LABELLED = 6_000
RIDGE = 1.0
#: Words also count by their first so many bytes, so that inflected and compound forms share weights.
PREFIXES = (4, 5, 6, 7)

#: Letters only count, in lower case; all other ASCII characters are blanks, bytes of longer characters stay.
_WORDS = bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c > 127 else 32 for c in range(256))


def features(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, feature, value), sorted by row and feature."""
    hashes, at, *prefixes = word_hashes([utf8(t).translate(_WORDS) for t in texts], PREFIXES)
    sizes = np.diff(at)
    rows = np.repeat(np.arange(len(texts)), sizes)
    every = np.concatenate([h[at[0] : at[-1]] for h in (hashes, *prefixes)])
    owner = np.tile(rows, 1 + len(PREFIXES))[every != 0]
    keys, counts = np.unique((owner << BITS) | (every[every != 0] >> np.uint64(64 - BITS)).astype(np.int64), return_counts=True)
    rows = keys >> BITS
    return rows, keys & ((1 << BITS) - 1), (1 + np.log(counts)) * (10 / (10 + np.sqrt(np.maximum(sizes, 1))))[rows]


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    thresholds: np.ndarray

    def evidence(self, texts: list[str | None]) -> np.ndarray:
        rows, cells, values = features(texts)
        return np.bincount(rows, values * self.weights[cells], minlength=len(texts))

    def grades(self, texts: list[str | None]) -> np.ndarray:
        """Chance of each grade, one row per text."""
        at_most = sigmoid(self.thresholds[None, :] - self.evidence(texts)[:, None])
        return np.diff(at_most, axis=1, prepend=0, append=1)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def fit_cumulative(rows: np.ndarray, cells: np.ndarray, values: np.ndarray, grades: np.ndarray, levels: int, steps: int = 150, rate: float = 0.15) -> Model:
    """Ridge-penalised maximum likelihood by Adam; thresholds stay ordered as a start and positive gaps."""
    n = len(grades)
    used, cells = np.unique(cells, return_inverse=True)
    w = np.zeros(len(used))
    share = np.clip([(grades <= j).mean() for j in range(levels - 1)], 0.5 / n, 1 - 0.5 / n)
    logits = np.log(share / (1 - share))
    raw = np.concatenate([logits[:1], np.log(np.maximum(np.diff(logits), 1e-2))])
    moment, square = np.zeros(len(w) + levels - 1), np.zeros(len(w) + levels - 1)
    balance = np.where(grades > 0, n / (2 * max(1, (grades > 0).sum())), n / (2 * max(1, (grades == 0).sum())))
    balance = np.sqrt(balance)
    for step in range(1, steps + 1):
        theta = np.concatenate([raw[:1], raw[0] + np.cumsum(np.exp(raw[1:]))])
        eta = np.bincount(rows, values * w[cells], minlength=n)
        edge = np.concatenate([[-np.inf], theta, [np.inf]])
        low, high = sigmoid(edge[grades] - eta), sigmoid(edge[grades + 1] - eta)
        low[grades == 0], high[grades == levels - 1] = 0, 1
        p = np.maximum(high - low, 1e-9)
        d_high, d_low = high * (1 - high) / p * balance, low * (1 - low) / p * balance
        grad_w = np.bincount(cells, values * (d_high - d_low)[rows], minlength=len(w)) / n + RIDGE / n * w
        grad_theta = np.asarray([(-d_high[grades == j]).sum() + d_low[grades == j + 1].sum() for j in range(levels - 1)]) / n
        grad_raw = np.concatenate([[grad_theta.sum()], [grad_theta[j:].sum() * np.exp(raw[j]) for j in range(1, levels - 1)]])
        grad = np.concatenate([grad_w, grad_raw])
        moment, square = 0.9 * moment + 0.1 * grad, 0.99 * square + 0.01 * grad**2
        move = rate * moment / (1 - 0.9**step) / (np.sqrt(square / (1 - 0.99**step)) + 1e-8) * (1 - step / (steps + 1))
        w, raw = w - move[: len(w)], raw - move[len(w) :]
    weights = np.zeros(1 << BITS, np.float32)
    weights[used] = w
    return Model(weights, np.concatenate([raw[:1], raw[0] + np.cumsum(np.exp(raw[1:]))]))


def fit(sample: list[tuple[str | None, int]], levels: int = GRADES) -> Model:
    """Grades from the binary mark by cross-fitting, then the ordinal model."""
    texts, marks = [t for t, _ in sample], np.asarray([int(y > 0) for _, y in sample], int)
    if len(set(marks.tolist())) < 2:
        always = bool(len(marks)) and bool(marks[0])
        return Model(np.zeros(1 << BITS, np.float32), np.arange(levels - 1) * 1e-3 + (-30 if always else 30))
    parts = [features(texts[i : i + 128]) for i in range(0, len(texts), 128)]
    rows = np.concatenate([r + 128 * i for i, (r, _, _) in enumerate(parts)])
    cells, values = (np.concatenate([p[k] for p in parts]) for k in (1, 2))
    half = np.arange(len(texts)) % 2
    evidence = np.zeros(len(texts))
    for side in (0, 1):
        inside = half[rows] == side
        place = np.cumsum(half == side) - 1
        if len(set(marks[half == side].tolist())) < 2:
            continue
        other = fit_cumulative(place[rows[inside]], cells[inside], values[inside], marks[half == side], 2, steps=60)
        evidence += np.where(half != side, np.bincount(rows, values * other.weights[cells], minlength=len(texts)), 0)
    grades = np.zeros(len(texts), int)
    marked = np.flatnonzero(marks)
    order = marked[np.argsort(evidence[marked], kind="stable")]
    grades[order] = 1 + np.arange(len(order)) * (levels - 1) // len(order)
    return fit_cumulative(rows, cells, values, grades, levels)


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, expected_severity, grade (likeliest), score (chance of any toxic grade), predicted of every row."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 2^18 weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                chance = shared.value.grades(part.column(1).to_pylist())
                score = 1 - chance[:, 0]
                columns = [pa.array(chance @ np.arange(chance.shape[1])), pa.array(np.argmax(chance, axis=1).astype(np.int32)), pa.array(score), pa.array((score >= 0.5).astype(np.int32))]
                yield pa.RecordBatch.from_arrays([part.column(0), *columns], ["doc_id", "expected_severity", "grade", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, expected_severity double, grade int, score double, predicted int")


def train(docs: DataFrame, labels: DataFrame) -> Model:
    return fit(labelled_sample(docs, labels, "toxic", bound=MAX_LABELLED))
