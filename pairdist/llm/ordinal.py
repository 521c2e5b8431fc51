"""Quality classifier: ordinal cumulative-link regression on graded ratings.

The grades are 0 (poor), 1 (good but toxic) and 2 (good and not toxic), taken from
``labels``. One score, a weighted sum of hashed text features shared by all grades,
is cut by two ordered thresholds: P(grade > k) = sigmoid(score - threshold k). The
result has the expected grade and the tail probability P(grade >= 1), by which rows
are selected.

Null and empty texts have no features and get the score of the bias alone, which
the thresholds hold. Repeated rows get equal results; an empty table gives an empty
result; with fewer than two grades among the labels everything is kept. Further
columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairdist.llm import features, labelled
from pairdist.llm import textcore as tc

GRADES = 3
KEEP_AT = 0.5
SCHEMA = "doc_id bigint, score double, expected_grade double, p_tail double, kept boolean"


class Ordinal(NamedTuple):
    weights: np.ndarray
    thresholds: np.ndarray  # ascending

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade > k) for each row and each threshold."""
        return features.sigmoid(score[:, None] - self.thresholds[None, :])


def fit_ordinal(data: features.Sparse, grade: np.ndarray, steps: int = 80, decay: float = 1e-5) -> Ordinal:
    """Maximum likelihood; the gaps between thresholds are exponentials, so they stay ordered."""
    if len(set(grade.tolist())) < 2:
        return Ordinal(np.zeros(features.DIMENSIONS, np.float32), np.full(GRADES - 1, -30.0))
    n, d = len(grade), features.DIMENSIONS

    def cuts(x: np.ndarray) -> np.ndarray:
        return x[d] + np.concatenate([[0.0], np.cumsum(np.exp(x[d + 1 :]))])

    def gradient(x: np.ndarray) -> np.ndarray:
        score = data.dot(x[:d])
        edge = np.concatenate([[-np.inf], cuts(x), [np.inf]])
        lower, upper = features.sigmoid(edge[grade] - score), features.sigmoid(edge[grade + 1] - score)
        dl, du = lower * (1 - lower), upper * (1 - upper)
        dl[grade == 0], du[grade == GRADES - 1] = 0, 0
        p = np.maximum(np.where(grade == GRADES - 1, 1.0, upper) - np.where(grade == 0, 0.0, lower), 1e-9)
        by_edge = np.zeros(GRADES + 1)
        np.add.at(by_edge, grade + 1, -du / p / n)
        np.add.at(by_edge, grade, dl / p / n)
        inner = by_edge[1:-1]
        gaps = [inner[k:].sum() * np.exp(x[d + k]) for k in range(1, GRADES - 1)]
        return np.concatenate([data.back((du - dl) / p / n) + decay * x[:d], [inner.sum()], gaps])

    x = features.descend(gradient, np.zeros(d + GRADES - 1), steps, 1.0)
    return Ordinal(x[:d].astype(np.float32), cuts(x))


def fit(docs: DataFrame, labels: DataFrame, rows: int = labelled.MAX_LABELLED) -> Ordinal:
    data, quality, toxic, _ = labelled.sample(docs, labels, rows)
    return fit_ordinal(data, np.where(quality == 0, 0, np.where(toxic == 1, 1, 2)))


def apply(docs: DataFrame, model: Ordinal, keep_at: float = KEEP_AT) -> DataFrame:
    """Score, expected grade, tail probability and selection of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for t in tc.slices(batch.column("text")):
                z = features.linear(t, shared.value.weights)
                tails = shared.value.tails(z)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(t.first, t.n), *map(pa.array, (z, tails.sum(1), tails[:, 0], tails[:, 0] >= keep_at))], ["doc_id", "score", "expected_grade", "p_tail", "kept"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(score, SCHEMA)
