"""Quality classifier: regularised quadratic discriminant analysis over document statistics.

Each class has a mean and a shrinkage covariance over transformed counts of the whole text. The
score is a logistic curve over the difference of the two Gaussian log densities, computed as
Mahalanobis distances through cached Cholesky factors. Class moments are sums, added up per
(class, entry) on the executors; only the finished moments (about 200 numbers a class) reach the
driver.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.durable import cut
from .docstats import COUNTS, with_counts

FEATURES = ("log_words", "word_length", "symbols", "line_words", "same_lines", "same_words", "distinct", "capitals", "digits", "stops", "cries", "long_words")
SHRINK = 0.1
RIDGE = 0.05
STEPS = 1 << 16


def features(counts: pd.DataFrame) -> np.ndarray:
    """Statistics with their heavy tails tamed: logarithms of sizes, square roots of ratios."""
    c = {k: counts[k].to_numpy(float) for k in COUNTS}
    words, chars, lines = np.maximum(c["n_words"], 1), np.maximum(c["word_chars"], 1), np.maximum(c["n_lines"], 1)
    root = lambda top, below: np.sqrt(c[top] / below)
    return np.column_stack([
        np.log1p(c["n_words"]), np.log(chars / words), root("n_symbols", chars), np.log1p(c["n_words"] / lines), root("n_dup_lines", lines), root("n_repeat_words", words),
        np.sqrt(np.minimum(1, c["n_distinct_words"] / words)), root("n_upper", chars), root("n_digits", chars), root("n_stops", words), root("n_cries", words), root("n_long_words", words),
    ])


@dataclass
class Discriminant:
    """Means, inverses of the Cholesky factors (computed once, when fitted) and constants of the two classes."""

    mean: np.ndarray
    factor: np.ndarray
    constant: np.ndarray
    scale: float

    @staticmethod
    def from_moments(count: np.ndarray, first: np.ndarray, second: np.ndarray, shrink: float = SHRINK, ridge: float = RIDGE, scale: float = 0.5) -> Discriminant:
        """count (2,), first (2, d), second (2, d, d): numbers, sums and sums of products of each class."""
        d, total = first.shape[1], max(count.sum(), 1)
        n = np.maximum(count, 1)[:, None]
        mean = first / n
        scatter = second - n[:, :, None] * mean[:, :, None] * mean[:, None, :]
        pooled = scatter.sum(0) / total
        spread = np.diag(np.maximum(np.diag(pooled), 1e-6))
        factor, constant = [], []
        for k in (0, 1):
            own = scatter[k] / max(count[k], 1)
            weight = min(1.0, shrink + d / (count[k] + 2 * d))
            cov = (1 - weight) * own + weight * pooled + ridge * spread + 1e-6 * np.eye(d)
            low = np.linalg.cholesky(cov)
            factor.append(np.linalg.inv(low))
            constant.append(np.log((count[k] + 1) / (total + 2)) - np.log(np.diag(low)).sum())
        return Discriminant(mean, np.array(factor), np.array(constant), scale)

    def scores(self, x: np.ndarray) -> np.ndarray:
        log = [self.constant[k] - 0.5 * (((x - self.mean[k]) @ self.factor[k].T) ** 2).sum(1) for k in (0, 1)]
        return 1 / (1 + np.exp(-np.clip(self.scale * (log[1] - log[0]), -60, 60)))


def fit(counted: DataFrame, label_col: str) -> Discriminant:
    """From rows of counts with a 0/1 label. Moments are sums of integers (features in steps of 1 / STEPS), so they do
    not depend on the order in which tasks finish."""
    d = len(FEATURES)

    def moments(batches):
        for pdf in batches:
            for label, part in pdf.groupby(label_col):
                x = np.rint(features(part) * STEPS).astype(np.int64)
                flat = np.concatenate(([len(x)], x.sum(0), (x.T @ x).ravel()))
                yield pd.DataFrame({"label": int(label), "entry": np.arange(len(flat)), "value": flat})

    summed = counted.select(label_col, *COUNTS).mapInPandas(moments, "label int, entry int, value long").groupBy("label", "entry").agg(F.sum(F.col("value").cast("decimal(38,0)")).alias("value"))
    table = np.zeros((2, 1 + d + d * d))
    for r in summed.collect():  # 1 + d + d * d numbers a class
        table[r.label, r.entry] = float(r.value)
    table[:, 1 : d + 1] /= STEPS
    table[:, d + 1 :] /= STEPS**2
    return Discriminant.from_moments(table[:, 0], table[:, 1 : d + 1], table[:, d + 1 :].reshape(2, d, d))


def quality_scores(docs: DataFrame, labels: DataFrame, train, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> DataFrame:
    """One row per row of ``docs``: doc_id, score (0 to 1, higher: label 1 likelier).

    ``train`` is a Column over ``id_col`` that says which labelled rows may be learned from. Labels
    other than 0 and 1, nulls included, are not learned from; of several labels of one document the
    largest counts. Neither ids nor labels, language or source enter a score. Null and empty
    texts have zero counts and are scored like any text. Without any training row all scores are 1/2
    (both classes have the same moments). Other columns are ignored.
    """
    counted = cut(with_counts(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")), {"doc_id": "long"}, "text"))
    known = labels.select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("label")).where("label in (0, 1) and doc_id is not null").where(train).groupBy("doc_id").agg(F.max("label").alias("label"))
    model = fit(counted.join(known, "doc_id"), "label")

    def run(batches):
        for pdf in batches:
            yield pd.DataFrame({"doc_id": pdf["doc_id"].array, "score": model.scores(features(pdf))})

    return counted.mapInPandas(run, "doc_id long, score double")
