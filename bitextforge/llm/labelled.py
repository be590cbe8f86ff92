"""A bounded, documented sample of labelled documents, and row-wise scoring by features."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SAMPLE = 6000


FOLDS = 4


def chosen(docs: DataFrame, labels: DataFrame, label: str, per_class: int = SAMPLE) -> DataFrame:
    """(label, fold, text) of at most `per_class` labelled documents of each class, in the order of a hash of the id.

    `labels` has doc_id and the label (0 or 1); the caller has already filtered the rows
    that may be learnt from. Its sample is the one thing broadcast, of at most
    2 * per_class rows of two numbers.
    """
    rows = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label")).filter("doc_id is not null")
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    ids = None
    for value in (0, 1):
        part = rows.filter(F.col("label") == value).orderBy(*order).limit(per_class)
        ids = part if ids is None else ids.union(part)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(ids), "doc_id")
    return texts.select("label", F.pmod(F.xxhash64("doc_id"), F.lit(FOLDS)).cast("int").alias("fold"), "text")


def class_weights(labels: DataFrame, label: str, per_class: int = SAMPLE) -> np.ndarray:
    """How many labelled documents each chosen one stands for, of the classes 0 and 1; 1 where a class was taken whole."""
    of = F.col(label).cast("int")
    n = labels.filter("doc_id is not null").agg(*(F.count_if(of == v) for v in (0, 1))).first()
    return np.array([max(1.0, x / per_class) for x in n])


def gathered(rows: DataFrame, features, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of the chosen rows; features takes the texts and the folds."""

    def run(batches):
        for batch in batches:
            x = features(batch.column("text"), np.asarray(batch.column("fold")))
            yield pa.RecordBatch.from_arrays([batch.column("label"), pa.FixedSizeListArray.from_arrays(pa.array(x.reshape(-1)), width).cast(pa.list_(pa.float64()))], ["label", "x"])

    got = rows.select("label", "fold", "text").mapInArrow(run, "label int, x array<double>").toArrow()
    x = np.array(got.column("x").to_pylist(), float).reshape(-1, width)
    y = np.array(got.column("label").to_pylist(), float)
    order = np.lexsort((*x.T, y))  # the rows' order must not change the model
    return x[order], y[order]


def scored(docs: DataFrame, features, model) -> DataFrame:
    """(doc_id, score) of every row of docs."""

    def run(batches):
        for batch in batches:
            s = model(features(batch.column("text"))) if batch.num_rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(s, pa.float64())], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double")
