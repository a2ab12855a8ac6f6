"""Bounded samples of labelled documents for fitting classifiers."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topgrove.llm.common import fold_of, texts

#: Folds of crc32(doc_id); the held-out one is never learned from.
FOLDS, HELD_OUT = 4, 2


def held_out(docs: DataFrame) -> DataFrame:
    return docs.withColumn("held_out", fold_of(F.col("doc_id"), FOLDS) == HELD_OUT)


def training_sample(docs: DataFrame, labels: DataFrame, label: str, most: int) -> DataFrame:
    """doc_id, text, y of at most `most` labelled documents outside the held-out fold, lowest id hashes first.

    Several labels of one document count as 1 if any is 1; rows without id or label are left out.  Only the ids of the
    sample are broadcast, `most` of them.
    """
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).where("doc_id is not null and y is not null")
    marks = marks.groupBy("doc_id").agg(F.max("y").alias("y")).where(fold_of(F.col("doc_id"), FOLDS) != HELD_OUT)
    chosen = marks.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    return texts(docs).join(F.broadcast(chosen), "doc_id").dropDuplicates(["doc_id"]).select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "y")


def fitted(sample: DataFrame, fit: Callable[[pa.Array, np.ndarray], Any]) -> Any:
    """The model that `fit` makes of a bounded sample, fitted in one task so that the driver holds the model alone."""
    empty = sample.isEmpty()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(list(batches)).sort_by("doc_id")
        model = fit(rows.column("text").combine_chunks(), rows.column("y").to_numpy())
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(model)], pa.binary())], names=["model"])

    if empty:
        return fit(pa.array([], pa.string()), np.zeros(0, np.int32))
    return pickle.loads(sample.repartition(1).mapInArrow(run, "model binary").first()["model"])
