"""Quality classifier: regularised quadratic discriminant over transformed document statistics.

Each class gets a mean and a shrunken covariance; a text's evidence is the difference of the two Gaussian
log-densities, computed from Cholesky factors that are cached in the fitted model, and calibrated to 0..1.

Defined cases: null or empty text has all-zero statistics and is scored like any other text; null labels and
null ids are never learned from; repeated label rows count once (the largest label); no labelled rows, or only one
class, gives every text the smoothed share of good labels; repeated document rows are scored once each.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents_view, hash_share, remainder
from .textstats import QUALITY_NAMES, quality_stats

MAX_TRAIN_ROWS = 12_000
CUT = 0.3


@dataclass
class QuadraticModel:
    """Standardisation, two class Gaussians as Cholesky factors, and a calibrated link."""

    centre: np.ndarray
    scale: np.ndarray
    means: list[np.ndarray]
    factors: list[np.ndarray]
    log_dets: list[float]
    link: tuple[float, float]
    prior: float

    def evidence(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.centre) / self.scale, -12, 12)
        density = []
        for mean, inverse, log_det in zip(self.means, self.factors, self.log_dets, strict=True):
            y = (z - mean) @ inverse.T
            density.append(-0.5 * (np.einsum("ij,ij->i", y, y) + log_det))
        return np.arcsinh((density[1] - density[0]) / 4)

    def score(self, x: np.ndarray) -> np.ndarray:
        if not self.means:
            return np.full(len(x), self.prior)
        a, b = self.link
        return 1 / (1 + np.exp(-np.clip(a * self.evidence(x) + b, -30, 30)))


def fit_quadratic(x: np.ndarray, y: np.ndarray, shrink: float = 0.1, ridge: float = 0.05) -> QuadraticModel:
    """Fit the discriminant; ``shrink`` pulls class covariances to the pooled one, ``ridge`` to a multiple of identity."""
    prior = float((y.sum() + 1) / (len(y) + 2))
    width = x.shape[1] if x.ndim == 2 else len(QUALITY_NAMES)
    if len(y) < 4 or y.min() == y.max():
        return QuadraticModel(np.zeros(width), np.ones(width), [], [], [], (1.0, 0.0), prior)
    good = x[y == 1]
    centre = good.mean(0)
    scale = np.maximum(good.std(0), 0.02)
    z = np.clip((x - centre) / scale, -12, 12)
    means = [z[y == k].mean(0) for k in (0, 1)]
    raw = [np.cov(z[y == k].T, bias=True) if (y == k).sum() > 1 else np.eye(width) for k in (0, 1)]
    pooled = sum(r * (y == k).mean() for k, r in enumerate(raw))
    factors, log_dets = [], []
    for r in raw:
        cov = (1 - shrink) * r + shrink * pooled
        cov = (1 - ridge) * cov + ridge * np.eye(width) * max(np.trace(cov) / width, 1e-3)
        low = np.linalg.cholesky(cov)
        factors.append(np.linalg.inv(low))
        log_dets.append(float(2 * np.log(np.diag(low)).sum()))
    model = QuadraticModel(centre, scale, means, factors, log_dets, (1.0, 0.0), prior)
    model.link = _link(model.evidence(x), y)
    return model


def _link(evidence: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """One-variable logistic fit by Newton steps, lightly penalised."""
    design = np.column_stack([evidence, np.ones(len(y))])
    beta = np.array([1.0, 0.0])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(design @ beta, -30, 30)))
        grad = design.T @ (p - y) + 1e-2 * (beta - [1.0, 0.0])
        hess = (design * (p * (1 - p))[:, None]).T @ design + 1e-2 * np.eye(2)
        step = np.linalg.solve(hess, grad)
        beta = beta - np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return float(max(beta[0], 1e-3)), float(beta[1])


def _stats(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        yield pd.DataFrame({"doc_id": pdf["doc_id"], "label": pdf["label"], "x": [quality_stats(t).tolist() for t in pdf["text"]]})


def labelled_sample(docs: DataFrame, labels: DataFrame, column: str, modulus: int, rows: int, salt: int) -> DataFrame:
    """doc_id, text and label of at most about ``rows`` labelled documents whose crc32 remainder is not 0.

    The kept ids are bounded by ``rows``, so the side that is broadcast is too."""
    known = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(column).cast("int").alias("label"))
        .where(F.col("doc_id").isNotNull() & F.col("label").isin(0, 1) & (remainder(modulus) != 0))
        .groupBy("doc_id").agg(F.max("label").alias("label"))
    )
    total = known.count()
    chosen = known.where(hash_share("doc_id", rows, total, salt))
    return documents_view(docs).join(F.broadcast(chosen), "doc_id")


def train_quality(docs: DataFrame, labels: DataFrame, modulus: int = 5, rows: int = MAX_TRAIN_ROWS) -> QuadraticModel:
    sample = labelled_sample(docs, labels, "quality", modulus, rows, 2)
    got = sample.mapInPandas(_stats, "doc_id long, label int, x array<double>").orderBy("doc_id").toPandas()
    x = np.array(got["x"].tolist(), float).reshape(len(got), len(QUALITY_NAMES))
    return fit_quadratic(x, got["label"].to_numpy(int))


def score_quality(docs: DataFrame, model: QuadraticModel, keep: tuple[str, ...] = ("doc_id",), name: str = "quality_score") -> DataFrame:
    """Columns ``keep`` of ``docs`` and, as ``name``, the score of each whole text."""

    @F.pandas_udf("double")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            x = np.array([quality_stats(t) for t in texts]).reshape(len(texts), len(QUALITY_NAMES))
            yield pd.Series(model.score(x))

    return docs.select(*[F.col(f"`{c}`") for c in keep], run(F.col("text").cast("string")).alias(name))


def classify_quality(docs: DataFrame, labels: DataFrame, modulus: int = 5, cut: float = CUT) -> DataFrame:
    """doc_id, held_out, score and predicted for every row of ``docs``."""
    scored = score_quality(documents_view(docs), train_quality(docs, labels, modulus))
    return scored.select(
        "doc_id", (remainder(modulus) == 0).alias("held_out"), F.col("quality_score").alias("score"),
        (F.col("quality_score") >= cut).cast("int").alias("predicted"),
    )
