"""Quality by a hashed word n-gram logistic regression, trained by follow-the-regularised-leader."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .linear import BITS, SAMPLE_ROWS, fit, held_out, quality_features, texts

#: A row's features of one family add up to this; one place more is the constant.
FAMILY_MASS = 8.0


def labelled_sample(labels: DataFrame, label: str, rows: int = SAMPLE_ROWS) -> DataFrame:
    """(doc_id, label, order) of at most ``rows`` rows with a label that are not held out, by hash."""
    order = F.xxhash64("doc_id", F.lit(5))
    known = labels.where(~held_out() & F.col(label).isNotNull() & F.col("doc_id").isNotNull())
    return known.select("doc_id", F.col(label).cast("double").alias("label"), order.alias("order")).orderBy("order", "doc_id", "label").limit(rows)


def _sparse(data: np.ndarray, at: np.ndarray) -> list[pa.Array]:
    n, size = len(at) - 1, 1 << BITS
    keys, values = [np.arange(n) * (size + 1) + size], [np.ones(n)]
    for place, row in quality_features(data, at):
        of, count = np.unique(row * (size + 1) + place, return_counts=True)
        keys.append(of)
        values.append(FAMILY_MASS * count / np.bincount(row, minlength=n)[of // (size + 1)])
    keys, values = np.concatenate(keys), np.concatenate(values)
    keys, back = np.unique(keys, return_inverse=True)
    values = np.bincount(back, values).astype("<f4")
    cuts = np.searchsorted(keys, np.arange(n + 1) * (size + 1))
    ids = (keys % (size + 1)).astype("<i4")
    pick = lambda x: pa.array([x[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary())
    return [pick(ids), pick(values)]


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> np.ndarray:
    sample = labelled_sample(labels, "quality", rows)  # bounded by ``rows``
    texts_of = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").select("order", "label", "text")
    return fit(texts_of.mapInArrow(texts(_sparse, ["order", "label"], ["at", "value"], once=["order", "label"]), "order long, label double, at binary, value binary"), (1 << BITS) + 1)


def score_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, rows: int = SAMPLE_ROWS) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row; a text without words scores by the constant.

    Repeated rows score alike, and of rows that share a doc_id one is learned from. Without usable
    labels every score is 0.5. A label row without its document, or a document without label,
    changes nothing.
    """
    weights = train(docs, labels, rows)

    def run(data: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
        n = len(at) - 1
        total = np.full(n, weights[1 << BITS])
        for place, row in quality_features(data, at):
            total += FAMILY_MASS * np.bincount(row, weights[place], n) / np.maximum(1, np.bincount(row, minlength=n))
        return [1 / (1 + np.exp(-np.clip(total, -35, 35)))]

    kind = docs.schema["doc_id"].dataType.simpleString()
    scored = docs.select("doc_id", "text").mapInArrow(texts(run, ["doc_id"], ["score"]), f"doc_id {kind}, score double")
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
