"""Quality classifier: regularised quadratic discriminant over transformed document statistics.

Each class has a mean and a covariance, shrunk towards the pooled covariance and towards a multiple
of the identity. The class moments are sums, taken in Spark over labelled rows that aren't held out;
only they reach the driver. A score is the logistic of the difference of two log densities, computed
from Mahalanobis distances by the cached Cholesky factors.

It is fitted on a hash-chosen share of about `fit_rows` labelled rows. Edge cases: a null text is an
empty text and gets a score; a row with null id is scored but teaches nothing; contradicting labels
of one id all count; with fewer than two classes the score is the share of label 1 (0.5 if none).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map, materialize
from conceptframe.llm.common import hash_share, held_out, learnable
from conceptframe.llm.text_stats import FEATURES, features

FIT_ROWS = 200_000


def feature_rows(docs: DataFrame) -> DataFrame:
    """docs(doc_id, text) -> doc_id, x array<double>."""

    def run(batches):
        for batch in batches:
            x = np.array([features(t.as_py()) for t in batch.column(1)], np.float64).reshape(-1)
            offsets = np.arange(0, len(x) + 1, len(FEATURES), dtype=np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(offsets, pa.array(x))], ["doc_id", "x"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).transform(arrow_map, run, "doc_id long, x array<double>")


class Discriminant:
    def __init__(self, means: np.ndarray, factors: np.ndarray, offset: float):
        """factors: inverse Cholesky factor of each class covariance; offset: what doesn't depend on x."""
        self.means, self.factors, self.offset = means, factors, offset

    def score(self, x: np.ndarray) -> np.ndarray:
        """Posterior of class 1 for each row of x, with the log-odds held within +-30."""
        if not len(self.means):
            return np.full(len(x), self.offset)
        far = [(((x - m) @ f.T) ** 2).sum(axis=1) for m, f in zip(self.means, self.factors)]
        return 1 / (1 + np.exp(-np.clip(self.offset + (far[0] - far[1]) / 2, -30, 30)))


def moments(rows: DataFrame) -> DataFrame:
    """rows(label, x) -> label, n, s (sums), p (sums of products): one row a label and task, then summed."""
    d = len(FEATURES)

    def run(batches):
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            label = np.array(batch.column(0).to_pylist())
            x = np.array(batch.column(1).to_pylist(), np.float64).reshape(-1, d)
            z = np.concatenate([np.ones((len(x), 1)), x], axis=1)
            for k in set(label.tolist()):
                total[k] = total.get(k, 0) + z[label == k].T @ z[label == k]
        if total:
            at = np.arange((d + 1) ** 2)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(list(total), len(at)), pa.int32()), pa.array(np.tile(at, len(total)), pa.int32()), pa.array(np.concatenate([m.reshape(-1) for m in total.values()]))], ["label", "at", "v"])

    return rows.select("label", "x").transform(arrow_map, run, "label int, at int, v double").groupBy("label", "at").agg(F.sum("v").alias("v"))


def fit(rows: DataFrame, to_pooled: float = 0.2, to_identity: float = 0.02) -> Discriminant:
    """rows(label 0/1, x). Covariance of a class: a mix of its own, the pooled one and the identity."""
    d = len(FEATURES)
    grams = {k: np.zeros((d + 1) ** 2) for k in (0, 1)}
    for r in moments(rows).collect():
        grams[r["label"]][r["at"]] = r["v"]
    n = [grams[k][0] for k in (0, 1)]
    if min(n) < 2:
        return Discriminant(np.zeros((0, d)), np.zeros((0, d, d)), n[1] / sum(n) if sum(n) else 0.5)
    means, scatter = [], []
    for k in (0, 1):
        g = grams[k].reshape(d + 1, d + 1)
        means.append(g[0, 1:] / n[k])
        scatter.append(g[1:, 1:] - n[k] * np.outer(means[k], means[k]))
    pooled = sum(scatter) / sum(n)
    scale = np.diag(np.maximum(np.diag(pooled), 1e-6))
    factors, offset = [], float(np.log(n[1] / n[0]))
    for k, sign in ((0, 1), (1, -1)):
        cov = (1 - to_pooled) * scatter[k] / n[k] + to_pooled * pooled
        chol = np.linalg.cholesky((1 - to_identity) * cov + to_identity * scale + 1e-6 * np.eye(d))
        factors.append(np.linalg.inv(chol))
        offset += sign * float(np.log(np.diag(chol)).sum())
    return Discriminant(np.array(means), np.array(factors), offset)


def predict(rows: DataFrame, model: Discriminant) -> DataFrame:
    """rows(doc_id, x) -> doc_id, held_out, score, predicted."""
    shared = rows.sparkSession.sparkContext.broadcast((model.means, model.factors, model.offset))

    def run(batches):
        qda = Discriminant(*shared.value)
        for batch in batches:
            score = qda.score(np.array(batch.column(1).to_pylist(), np.float64).reshape(-1, len(FEATURES)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], ["doc_id", "score", "predicted"])

    out = rows.select("doc_id", "x").transform(arrow_map, run, "doc_id long, score double, predicted int")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def classify(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """docs(doc_id, text), labels(doc_id, quality) -> doc_id, held_out, score, predicted."""
    rows = materialize(feature_rows(docs), "features")
    known = labels.where(learnable(F.col("doc_id")) & F.col("quality").isin(0, 1)).select("doc_id", F.col("quality").cast("int").alias("label"))
    share = hash_share(known, "doc_id", known.count(), fit_rows)
    return predict(rows, fit(share.join(rows, "doc_id")))
