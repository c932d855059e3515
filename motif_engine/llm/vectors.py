"""Shared handling of embedding columns: validity, one matrix a batch, classes of equal vectors."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def valid(column: str) -> F.Column:
    """Whether a vector takes part: not null, not empty, finite components only, not zero."""
    c = F.col(column)
    return F.coalesce(
        (F.size(c) > 0)
        & F.forall(c, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
        & F.exists(c, lambda x: x != 0), F.lit(False))


def width(vectors: DataFrame, vector_col: str) -> str:
    """The least type that holds the components unchanged: ``<f4`` for float columns, else ``<f8``."""
    return "<f4" if vectors.schema[vector_col].dataType.elementType.typeName() == "float" else "<f8"


def packed(vectors: DataFrame, id_col: str, vector_col: str, kind: str = "<f8") -> DataFrame:
    """``(id, vec)`` of the vectors that take part, ``vec`` being their components as bytes."""
    size = int(kind[2])

    def run(batches):
        for b in batches:
            flat = b.column(1).flatten().to_numpy(zero_copy_only=False).astype(kind)
            edge = size * np.concatenate(([0], np.cumsum(b.column(1).value_lengths().to_numpy())))
            raw = flat.tobytes()
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([raw[i:j] for i, j in zip(edge[:-1].tolist(), edge[1:].tolist())], pa.binary())],
                names=["id", "vec"])

    return vectors.where(F.col(id_col).isNotNull() & valid(vector_col)).select(
        F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v")).mapInArrow(run, "id long, vec binary")


def matrix(column, kind: str = "<f8") -> np.ndarray:
    """Rows of equal dimension as one matrix of doubles."""
    parts = column.to_pylist()
    return np.frombuffer(b"".join(parts), kind).reshape(len(parts), -1).astype(float)
