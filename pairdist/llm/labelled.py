"""A bounded, documented sample of labelled rows, as sparse feature vectors on the driver or in one task."""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from pairdist.llm import features
from pairdist.llm import textcore as tc

#: Most labelled rows that a classifier is fitted on, those with the least hash of the id.
MAX_LABELLED = 2000


def _vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for t in tc.slices(batch.column("text")):
            rows = list(features.vectors(t))
            rest = [batch.column(c).slice(t.first, t.n) for c in ("doc_id", "quality", "toxic")]
            yield pa.RecordBatch.from_arrays([*rest, pa.array([r[0] for r in rows], pa.list_(pa.int16())), pa.array([r[1] for r in rows], pa.list_(pa.float32()))], ["doc_id", "quality", "toxic", "slots", "shares"])


SCHEMA = "doc_id bigint, quality int, toxic int, slots array<smallint>, shares array<float>"

Sample = tuple[features.Sparse, np.ndarray, np.ndarray, np.ndarray]


def _chosen(docs: DataFrame, labels: DataFrame, rows: int) -> DataFrame:
    known = labels.select("doc_id", F.col("quality").cast("int").alias("quality"), F.col("toxic").cast("int").alias("toxic")).dropna()
    chosen = known.withColumn("h", F.xxhash64("doc_id", F.lit("fit"))).orderBy("h", "doc_id", "quality", "toxic").limit(rows).drop("h")
    return docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").mapInArrow(_vectors, SCHEMA)


def _unpacked(batches: Iterable[pa.RecordBatch]) -> Sample:
    """Rows in the order of their ids; of each batch narrow arrays are kept."""
    held = [[np.zeros(0, np.int64)] for _ in range(3)]
    slots, shares = [np.zeros(0, np.int16)], [np.zeros(0, np.float32)]
    for batch in batches:
        for kept, name in zip(held, ("doc_id", "quality", "toxic"), strict=True):
            kept.append(np.array(batch.column(name)))
        for column, parts in ((batch.column("slots"), slots), (batch.column("shares"), shares)):
            ends = column.offsets.to_numpy()
            flat = column.values.to_numpy()
            parts += [flat[a:b].copy() for a, b in itertools.pairwise(ends.tolist())]
    ids, quality, toxic = map(np.concatenate, held)
    order = np.lexsort((toxic, quality, ids))
    slots, shares = ([parts[0], *(parts[i + 1] for i in order)] for parts in (slots, shares))
    sizes = np.array([len(x) for x in slots[1:]], np.int64)
    fold = (tc.mix(ids[order].astype(np.uint64), 11) % tc.U64(5)).astype(int)
    return features.Sparse(sizes, np.concatenate(slots), np.concatenate(shares)), quality[order], toxic[order], fold


def sample(docs: DataFrame, labels: DataFrame, rows: int = MAX_LABELLED) -> Sample:
    """Vectors, quality, toxicity and fold (0 to 4, by hash) of at most ``rows`` labelled rows.

    Rows with a null id or label are left out of the fit. Ties of the hash are broken by id.
    """
    return _unpacked(_chosen(docs, labels, rows).toArrow().to_batches())


def fitted(docs: DataFrame, labels: DataFrame, fit: Callable[[Sample], dict[str, pa.Array]], schema: str, rows: int = MAX_LABELLED) -> list[Row]:
    """The rows (none without labelled ones) that ``fit`` makes of the same sample in one task: only they reach the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if len((held := _unpacked(batches))[-1]):
            yield pa.RecordBatch.from_pydict(fit(held))

    return _chosen(docs, labels, rows).repartition(1).mapInArrow(run, schema).collect()
