"""Small dense models fitted on the driver from bounded samples, and the sampling itself."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -35, 35)))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float, steps: int = 200) -> np.ndarray:
    """Weights (bias last) of a ridge logistic regression by accelerated gradient steps."""
    x = np.hstack([x, np.ones((len(x), 1), x.dtype)])
    v = np.ones(x.shape[1], x.dtype)
    for _ in range(12):  # the largest curvature, by power iteration
        v = x.T @ (x @ (v / max(np.linalg.norm(v), 1e-30)))
    size = 1.1 * float(np.linalg.norm(v)) / len(x) / 4 + ridge
    w = last = np.zeros(x.shape[1])
    for t in range(steps):
        v = w + (t / (t + 3)) * (w - last)
        off = sigmoid((x @ v.astype(x.dtype)).astype(float)) - y  # no copy of x in another precision
        slope = (x.T @ off.astype(x.dtype)).astype(float) / len(x) + ridge * np.append(v[:-1], 0)
        last, w = w, v - slope / size
    return w


def chosen(ids: DataFrame, bound: int) -> DataFrame:
    """At most ``bound`` distinct ids, those of smallest hash: the same ones in every run.

    A cut on the hash leaves about twice the bound before the sort, so the last task of
    the sort reads that many rows however large the table or the number of partitions.
    """
    span = 1 << 30
    ids = ids.where(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    n, key = ids.count(), F.pmod(F.xxhash64("doc_id"), F.lit(span))
    if n > 2 * bound:
        ids = ids.where(key < int(span * 2 * bound / n))
    return ids.orderBy(key, "doc_id").limit(bound)
