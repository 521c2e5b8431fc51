"""Quality rules: base counts with fixed thresholds, then a calibrated logistic model.

The model is a logistic regression over hashed word and character n-grams, fitted
on a bounded sample of labelled rows; four folds fit the weights, the fifth gives
the two parameters of the calibration (Platt). A row is kept if the base rules pass
and the calibrated probability of good quality reaches ``KEEP_AT``.

Null and empty texts have no words and fail the base rules. Repeated rows get
equal results. An empty table gives an empty result. Without usable labels of both
kinds the model keeps whatever passes the base rules. Further columns are ignored.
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

#: Fixed values of the base rules.
SYMBOLS = np.zeros(256, bool)
SYMBOLS[[ord(c) for c in "#*$%&|<>"]] = True
LEAST_WORDS, REPEAT_SHARE = 10, 20
KEEP_AT = 0.5

SCHEMA = "doc_id bigint, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, kept boolean, p_good double"


class Model(NamedTuple):
    weights: np.ndarray
    bias: float
    slope: float
    shift: float

    def probability(self, z: np.ndarray) -> np.ndarray:
        return features.sigmoid(self.slope * (z + self.bias) + self.shift)


#: Used where there is nothing to learn from.
KEEP_ALL = Model(np.zeros(features.DIMENSIONS, np.float32), 0.0, 0.0, 30.0)


def fit_logistic(data: features.Sparse, target: np.ndarray, fold: np.ndarray, steps: int = 80, decay: float = 1e-5) -> Model:
    """Weights from folds 1 to 4, calibration from fold 0."""
    if len(set(target[fold > 0].tolist())) < 2 or len(set(target[fold == 0].tolist())) < 2:
        return KEEP_ALL
    use = (fold > 0).astype(float)
    use /= use.sum()

    def gradient(x: np.ndarray) -> np.ndarray:
        residual = (features.sigmoid(data.dot(x[:-1]) + x[-1]) - target) * use
        return np.append(data.back(residual) + decay * x[:-1], residual.sum())

    x = features.descend(gradient, np.zeros(features.DIMENSIONS + 1), steps, 1.0)
    held = fold == 0
    z, y = (data.dot(x[:-1]) + x[-1])[held], target[held]
    soft = np.where(y > 0, (y.sum() + 1) / (y.sum() + 2), 1 / (len(y) - y.sum() + 2))

    def calibration(c: np.ndarray) -> np.ndarray:
        r = features.sigmoid(c[0] * z + c[1]) - soft
        return np.array([(r * z).mean(), r.mean()])

    slope, shift = features.descend(calibration, np.array([1.0, 0.0]), 400, 0.05)
    return Model(x[:-1].astype(np.float32), float(x[-1]), float(slope), float(shift))


def _learn(sample: labelled.Sample) -> dict[str, pa.Array]:
    data, quality, _, fold = sample
    weights, *rest = fit_logistic(data, quality.astype(float), fold)
    return {"weights": pa.array([weights.tobytes()]), **{name: pa.array([x]) for name, x in zip(Model._fields[1:], rest, strict=True)}}


def fit(docs: DataFrame, labels: DataFrame, rows: int = labelled.MAX_LABELLED) -> Model:
    """The model of the sample, fitted in one task; the driver gets its weights alone."""
    got = labelled.fitted(docs, labels, _learn, "weights binary, bias double, slope double, shift double", rows)
    return Model(np.frombuffer(got[0].weights, np.float32), *got[0][1:]) if got else KEEP_ALL


def base_counts(t: tc.Texts) -> dict[str, np.ndarray]:
    """The base counts of every text of a slice."""
    w = tc.words(t)
    prefix = tc.sums(t.data)
    n_words = tc.count(w.text, t.n)
    lead = (t.data & 0xC0) != 0x80  # first bytes of code points
    points = np.concatenate([[0], np.cumsum(lead & ~tc.WHITE[t.data])])
    symbols = np.concatenate([[0], np.cumsum(SYMBOLS[t.data])])
    cut = np.flatnonzero(t.data == 10)
    line_text = np.concatenate([np.arange(t.n), tc.owner(t, cut)])
    starts = np.concatenate([t.offsets[:-1], cut + 1])
    order = np.lexsort((np.arange(len(starts)), starts, line_text))
    starts, line_text = starts[order], line_text[order]
    last = np.append(line_text[1:] != line_text[:-1], True) if len(line_text) else np.zeros(0, bool)
    ends = np.where(last, t.offsets[line_text + 1], np.append(starts[1:], 0) - 1)
    filled = np.searchsorted(w.start, starts) < np.searchsorted(w.start, ends)
    starts, ends, line_text = starts[filled], ends[filled], line_text[filled]
    _, first = tc.repeated(tc.span_hash(prefix, starts, ends), line_text)
    five, at = tc.windows(tc.span_hash(prefix, w.start, w.end), w.text, 5)
    again, _ = tc.repeated(five, w.text[at])
    marks = np.zeros(len(w.text) + 6, np.int64)
    np.add.at(marks, at[again], 1)
    np.add.at(marks, at[again] + 5, -1)
    covered = np.cumsum(marks)[: len(w.text)] > 0
    n_repeat = tc.count(w.text[covered], t.n)
    return {
        "n_words": n_words,
        "word_chars": points[t.offsets[1:]] - points[t.offsets[:-1]],
        "n_symbols": symbols[t.offsets[1:]] - symbols[t.offsets[:-1]],
        "n_dup_lines": tc.count(line_text[~first], t.n),
        "n_repeat_words": n_repeat,
        "base_failed": (n_words < LEAST_WORDS) | (100 * n_repeat > REPEAT_SHARE * n_words),
    }


def apply(docs: DataFrame, model: Model, keep_at: float = KEEP_AT) -> DataFrame:
    """Counts and verdict of every row, in Arrow batches."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for t in tc.slices(batch.column("text")):
                out = base_counts(t)
                p = shared.value.probability(features.linear(t, shared.value.weights))
                out |= {"kept": ~out["base_failed"] & (p >= keep_at), "p_good": p}
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(t.first, t.n), *map(pa.array, out.values())], ["doc_id", *out])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(score, SCHEMA)


def accepted(docs: DataFrame, model: Model, keep_at: float = KEEP_AT) -> DataFrame:
    """The rows of ``docs`` that are kept, whole; only their texts travel to Python, and only verdicts back."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("boolean")
    def good(texts: pa.Array) -> pa.Array:
        verdicts = [np.zeros(0, bool)]
        for t in tc.slices(texts):
            p = shared.value.probability(features.linear(t, shared.value.weights))
            verdicts.append(~base_counts(t)["base_failed"] & (p >= keep_at))
        return pa.array(np.concatenate(verdicts))

    return docs.where(good(F.col("text")))
