"""Quality classifier: regularised quadratic discriminant over transformed text statistics.

Each class gets its mean and a covariance that is shrunk towards the pooled one and towards a
multiple of the identity; Cholesky factors are computed once and shipped with the kernel. A score
is the logistic of the difference of log densities (Mahalanobis terms and log determinants) plus
log priors.

Defined cases: null and empty texts are scored by their zero statistics; with labels of one class
or none, every score is that class's share (0.5 without labels); rows with null ids are scored, as
not held out.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import held_out, materialize, table
from .textstats import FEATURES, transformed, with_stats


@dataclass
class Discriminant:
    means: np.ndarray
    inverse_factors: np.ndarray
    log_dets: np.ndarray
    log_priors: np.ndarray
    #: Score where both classes are not known.
    fallback: float | None = None

    @classmethod
    def fit(cls, counts: np.ndarray, sums: np.ndarray, squares: np.ndarray, pooled_share: float = 0.2, ridge: float = 1e-3) -> Discriminant:
        """From the number, the sum and the sum of outer products of the rows of class 0 and 1."""
        if (counts < 2).any():
            total = counts.sum()
            return cls(sums, squares, counts, counts, float(counts[1] / total) if total else 0.5)
        means = sums / counts[:, None]
        covs = squares / counts[:, None, None] - means[:, :, None] * means[:, None, :]
        pooled = np.tensordot(counts / counts.sum(), covs, axes=1)
        shares = np.clip(pooled_share + len(means[0]) / counts, 0, 1)
        shrunk = (1 - shares)[:, None, None] * covs + shares[:, None, None] * pooled
        scale = np.trace(pooled) / len(pooled)
        shrunk = shrunk + max(ridge * scale, 1e-9) * np.eye(len(pooled))
        factors = np.linalg.cholesky(shrunk)
        return cls(means, np.linalg.inv(factors), 2 * np.log(np.diagonal(factors, axis1=1, axis2=2)).sum(axis=1), np.log(counts / counts.sum()))

    def score(self, rows: np.ndarray) -> np.ndarray:
        if self.fallback is not None:
            return np.full(len(rows), self.fallback)
        logs = []
        for k in (0, 1):
            z = (rows - self.means[k]) @ self.inverse_factors[k].T
            logs.append(self.log_priors[k] - 0.5 * (self.log_dets[k] + (z * z).sum(axis=1)))
        return 1 / (1 + np.exp(np.clip(logs[0] - logs[1], -500, 500)))


def class_moments(rows: DataFrame, label: str, dims: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts, sums and sums of products by class, as one aggregate over all rows of ``x``."""
    x = [F.col("x")[i] for i in range(dims)]
    pairs = [(i, j) for i in range(dims) for j in range(i, dims)]
    found = rows.groupBy(label).agg(F.count("*").alias("n"), F.array(*[F.sum(v) for v in x]).alias("s"), F.array(*[F.sum(x[i] * x[j]) for i, j in pairs]).alias("q")).collect()
    counts, sums, squares = np.zeros(2), np.zeros((2, dims)), np.zeros((2, dims, dims))
    for r in found:
        k = int(r[label])
        counts[k], sums[k] = r["n"], r["s"]
        for (i, j), v in zip(pairs, r["q"]):
            squares[k, i, j] = squares[k, j, i] = v
    return counts, sums, squares


def score_quality(docs: DataFrame, labels: DataFrame, label: str = "quality", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, held_out, score, predicted) of every document; labels are learnt outside the held-out fold."""
    dims = len(FEATURES)
    stats = with_stats(docs, id_col, text_col)
    names, first = stats.columns, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in stats.schema if f.name == id_col)

    def shape(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in rows:
            flat = np.asarray(batch.column(names.index("features")).flatten(), dtype=float).reshape(-1, dims)
            x = transformed(flat)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(np.arange(0, x.size + 1, dims, dtype=np.int32), x.ravel())], names=[id_col, "x"])

    rows = materialize(stats.mapInArrow(shape, f"{first}, x array<double>").withColumn("held_out", held_out(id_col)), "classifier-stats")
    marks = labels.where(F.col(label).isin(0, 1) & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.min(label).alias("_label"))
    model = Discriminant.fit(*class_moments(rows.where(~F.col("held_out")).join(marks, id_col), "_label", dims))

    def kernel(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.asarray(batch.column(1).flatten(), dtype=float).reshape(-1, dims)
            score = model.score(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=[id_col, "held_out", "score", "predicted"])

    return rows.mapInArrow(kernel, f"{first}, held_out boolean, score double, predicted int")


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every document, as labels.quality marks it."""
    return score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
